"""WARC, suffix arrays, decontamination, packing."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F
from spatial_layout.llm import decontaminate, packing, suffix_dedup, warc
from tests.conftest import rows


def pages(spark, items):
    return spark.createDataFrame([(i, u, h, 1, "x") for i, u, h in items], "page_id long, url string, html string, digest long, keeper string").repartition(3)


def test_warc_round_trip(spark):
    big = "<p>é</p>" * 200
    items = [(1, "http://a/1", big), (2, "http://a/2", big), (9, "http://a/9", big), (4, "http://a/4", "x" * 999), (5, "http://a/5", "x" * 999), (6, None, None), (7, "", ""), (8, "http://a\r\nb", "line\r\n\r\nline"), (None, "http://n", big), (9, "http://a/9", big)]
    index = warc.write_archives(pages(spark, items))
    got = warc.read_records(index).collect()
    assert len(got) == len(items)
    by = {}
    for r in got:
        by.setdefault(r.page_id, []).append(r)
    html = {i: (h or "").encode() for i, _, h in items}
    for i, rs in by.items():
        for r in rs:
            assert (r.payload_bytes, r.payload_digest) == (len(html[i]), hashlib.sha1(html[i]).hexdigest())
            assert r.payload == (html[i] if r.record_type == "response" else None)
    assert [by[i][0].refers_to for i in (1, 2, 9, 4, 5, None)] == [9, 9, None, None, None, 9]
    some = warc.read_records(index.where("page_id in (4, 8)"))
    assert {bytes(r.payload) for r in some.collect()} == {b"x" * 999, b"line\r\n\r\nline"}
    assert warc.round_trip(pages(spark, [])).count() == 0


def test_archives_are_gzip_members_of_warc_records(spark):
    index = warc.write_archives(pages(spark, [(i, f"http://h/{i}", f"text {i}" * 50) for i in range(20)])).orderBy("file", "offset").collect()
    for r in index:
        with open(r.file.removeprefix("file://"), "rb") as f:
            f.seek(r.offset)
            raw = zlib.decompress(f.read(r.length), 31)
        assert raw.startswith(b"WARC/1.1\r\nWARC-Type: response") and raw.endswith(b"\r\n\r\n")


def plain_repeats(pairs, w):
    first = {}
    for d, t in pairs:
        b = (t or "").encode()
        for j in range(len(b) - w + 1):
            if d is not None:
                first[b[j : j + w]] = min(d, first.get(b[j : j + w], d))
    out = []
    for d, t in pairs:
        b = (t or "").encode()
        gone = np.zeros(len(b), bool)
        for j in range(len(b) - w + 1):
            if d is not None and first[b[j : j + w]] < d:
                gone[j : j + w] = True
        spans = int((gone[1:] & ~gone[:-1]).sum() + gone[:1].sum())
        out.append((d, len(b), int(gone.sum()), spans, hashlib.sha256(np.frombuffer(b, np.uint8)[~gone].tobytes()).hexdigest()))
    return sorted(out, key=lambda t: [(x is not None, str(type(x)), x) for x in t])


def repeated(seed, n=60):
    r = random.Random(seed)
    passage = ["".join(r.choice("abcdefgh \n") for _ in range(r.randrange(40, 200))) for _ in range(6)]
    out = []
    for i in range(n):
        parts = [r.choice(passage) if r.random() < 0.4 else "".join(r.choice("abcdefghijklmnop é\0") for _ in range(r.randrange(0, 120))) for _ in range(r.randrange(0, 6))]
        out.append((i if r.random() < 0.9 else i // 2, "".join(parts)))
    out += [(100, "ab" * 400), (101, "ab" * 300), (102, "und " * 90), (103, "und " * 40), (104, "x" * 49), (105, "x" * 50), (106, "x" * 51), (107, "y" * 50)]
    return out


@pytest.mark.parametrize("hot", [4096, 3])
def test_repeats_equal_plain_search(documents, monkeypatch, hot):
    monkeypatch.setattr(suffix_dedup, "HOT", hot)
    monkeypatch.setattr(suffix_dedup, "SHARD", 400)
    monkeypatch.setattr(suffix_dedup, "GROUP", 2000)
    monkeypatch.setattr(suffix_dedup, "SEGMENT", 4096 if hot > 3 else 70)
    pairs = repeated(hot)
    got = suffix_dedup.remove_repeats(documents(pairs)).drop("kept")
    assert rows(got) == plain_repeats(pairs, 50)


def test_repeats_in_small_packs_leave_no_shuffle_of_runs(spark, documents, monkeypatch):
    """Texts go out in several packs a task, and what resolving the runs shuffled is gone when the result is made."""
    for name, value in (("SHARD", 400), ("GROUP", 2000), ("PACK", 300)):
        monkeypatch.setattr(suffix_dedup, name, value)
    seen, whole = [], suffix_dedup.cut
    held = spark.sparkContext._jsc.sc().env().blockManager().diskBlockManager()
    shuffles = lambda: set(re.findall(r"shuffle_(\d+)_", held.getAllFiles().mkString("\n")))
    pairs = repeated(11)

    def noted(df, name):
        before = shuffles()
        out = whole(df, name)
        seen.append(shuffles() - before)
        return out

    monkeypatch.setattr(suffix_dedup, "cut", noted)
    got = suffix_dedup.remove_repeats(documents(pairs)).drop("kept")
    assert seen == [set()]
    assert rows(got) == plain_repeats(pairs, 50)


def test_repeats_awkward(documents):
    pairs = [(1, None), (2, ""), (None, "z" * 60), (None, "z" * 60), (None, None), (None, "n" * 40 + "z" * 70), (3, "z" * 60), (3, "q" * 70), (4, "q" * 70), (3, "q" * 70), (5, "日本語" * 30), (6, "語日本" * 30)]
    assert rows(suffix_dedup.remove_repeats(documents(pairs)).drop("kept")) == plain_repeats(pairs, 50)
    assert suffix_dedup.remove_repeats(documents([])).count() == 0


@pytest.mark.parametrize("hot", [4096, 3])
def test_only_runs_that_can_share_a_window_move_as_text(spark, documents, monkeypatch, hot):
    """A common phrase is the minimizer of many contents: of these only the two that share more travel, and not by window where it is hot."""
    monkeypatch.setattr(suffix_dedup, "HOT", hot)
    r = random.Random(5)
    word = lambda n: "".join(r.choice("abcdefghijklmnop") for _ in range(n))
    pairs = [(i, f"{word(60)}. In addition to that, {word(60)}") for i in range(200)]
    pairs[150] = (150, word(20) + pairs[50][1][34:90] + word(20))
    seen, whole = [], suffix_dedup.cut
    monkeypatch.setattr(suffix_dedup, "cut", lambda df, name: seen.append(whole(df, name)) or seen[-1])
    got = suffix_dedup.remove_repeats(documents(pairs)).drop("kept")
    assert rows(got) == plain_repeats(pairs, 50)
    x = suffix_dedup.unpacked([r.blob for r in seen[0].where("part = 'open'").collect()], suffix_dedup.ANSWER)
    assert set(x["doc"].tolist()) == {50, 150} and set(x["open"].tolist()) == {1}


@pytest.mark.parametrize("window", [16, 17, 18, 24, 50, 51])
@pytest.mark.parametrize("hot", [4096, 1])
def test_repeats_of_any_length_equal_plain_search(documents, monkeypatch, window, hot):
    """Runs meet by what lies before their minimizer or behind it; where its string stands twice, all of them meet."""
    monkeypatch.setattr(suffix_dedup, "HOT", hot)
    r = random.Random(window)
    common = ["of the general kind ", "and so on and so on ", "xyxyxyxyxyxyxyxyxyxyxyxyxy", "a" * 30]
    pairs = [(i, "".join(r.choice(common) if r.random() < 0.6 else "".join(r.choice("ab cd") for _ in range(r.randrange(1, 12))) for _ in range(r.randrange(1, 14)))) for i in range(60)]
    got = suffix_dedup.remove_repeats(documents(pairs), window=window).drop("kept")
    assert rows(got) == plain_repeats(pairs, window)


@pytest.mark.parametrize("many", [0, 128, 1 << 40])
def test_suffix_arrays_and_common_prefixes(monkeypatch, many):
    """Both ways of inducing, at all levels of the recursion."""
    monkeypatch.setattr(suffix_dedup, "MANY", many)
    depth, whole = [], suffix_dedup.suffix_array
    monkeypatch.setattr(suffix_dedup, "suffix_array", lambda t, size: depth.append(size) or whole(t, size))
    r = np.random.default_rng(7)
    for n, s in ((0, 2), (5000, 2), (30_000, 200)):
        t = np.concatenate([r.integers(0, s, n), np.tile(r.integers(0, s, 60), n // 200)]).astype(np.int64)
        t = np.concatenate([t, t[n // 2 :]])
        sa, x = suffix_dedup.suffix_array(t, s), t.astype(np.uint8).tobytes()
        assert sa.tolist() == sorted(range(len(x)), key=lambda i: x[i : i + 40_000])
    assert max(depth) > 4096  # a string of names over more than that
    for n, s in ((1, 2), (2, 2), (40, 2), (300, 3), (900, 4), (1200, 250), (1000, 6000)):
        t = r.integers(0, s, n)
        t = np.concatenate([t, t[: n // 2], t[n // 3 :]])
        sa = suffix_dedup.suffix_array(t, max(s, 2))
        x = t.tolist()
        assert sa.tolist() == sorted(range(len(x)), key=lambda i: x[i:])
        p = suffix_dedup.permuted_common_prefixes(t, sa, 20)
        for i, j in list(zip(sa, sa[1:]))[:200]:
            k = 0
            while k < 20 and max(i, j) + k < len(x) and x[i + k] == x[j + k]:
                k += 1
            assert p[j] == k


def test_signatures_meet_in_every_partition():
    """A document that keeps as few of an item's shingles as it may shares a hash of both signatures, whatever is left out."""
    r = np.random.default_rng(3)
    for n in (1, 2, 4, 5, 9, 64, 200):
        items = [np.unique(r.integers(0, 2**63, n).astype(np.uint64)) for _ in range(8)]
        part = decontaminate.Partition(items, np.arange(8), 80)
        for i, item in enumerate(items):
            kept = -(-80 * len(item) // 100)
            for some in (item[-kept:], r.choice(item, kept, replace=False)):
                document = np.unique(np.concatenate([some, r.integers(0, 2**63, 5000).astype(np.uint64)]))
                own = decontaminate.signature(document, part.bound)
                assert i in part.named(document) and len(own) <= len(document) and (own <= part.bound).all()


def plain_contained(docs, items, k, percent):
    def sets(t):
        w = (t or "").encode().lower().split()
        return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set()

    out = []
    for d, t in docs:
        s = sets(t)
        for i, u in items:
            q = sets(u) if i is not None else set()
            if q and 100 * len(s & q) >= percent * len(q):
                out.append((d, i, len(q), len(s & q)))
    return sorted(out, key=lambda t: [(x is not None, str(type(x)), x) for x in t])


def test_containment_equals_plain_search(spark, documents, awkward, monkeypatch):
    r = random.Random(8)
    words = lambda n: [f"w{r.randrange(400)}" for _ in range(n)]
    items = [(i, " ".join(words(r.randrange(1, 60)))) for i in range(30)] + [(None, "a b c d e f"), (90, None), (91, ""), (92, "one two"), (93, items_text := "one two three four five six"), (93, items_text)]
    docs = list(awkward)
    for d in range(100, 160):
        w = r.choice(items[:30])[1].split()
        for _ in range(r.randrange(0, 4)):
            w[r.randrange(len(w))] = "changed"
        docs.append((d, " ".join([*words(r.randrange(0, 400)), *w, *words(30)]).upper()))
    table = spark.createDataFrame([(i, t, 0) for i, t in items], "item_id long, text string, doc_id long")
    for block in (20_000, 7):
        monkeypatch.setattr(decontaminate, "BLOCK", block)
        assert rows(decontaminate.contaminated(documents(docs), table)) == plain_contained(docs, items, 5, 80)
    bad = {r[0] for r in plain_contained(docs, items, 5, 80)}
    kept = decontaminate.clean(documents(docs), table)
    assert {r.doc_id for r in kept.collect()} == {d for d, t in docs if not any(x[0] == d for x in plain_contained([(d, t)], items, 5, 80))} and bad
    none = table.limit(0)
    assert decontaminate.contaminated(documents(docs), none).count() == 0 and decontaminate.clean(documents(docs), none).count() == len(docs)
    assert decontaminate.contaminated(documents([]), table).count() == 0


def check_packing(got, capacity, documents=None, cost=None):
    bins = {}
    for r in got:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in bins.values():
        at = 0
        for o, n in sorted(parts):
            assert o == at
            at += n
        assert at <= capacity and (documents is None or len(parts) <= documents) and (cost is None or sum(n * n for _, n in parts) <= cost)
    return len(bins)


def test_packing_round_trip(documents, awkward):
    docs = awkward + [(i, "some words here " * (i % 700)) for i in range(200, 420)]
    docs.append((999, "a <|endoftext|> b"))
    got = packing.pack(documents(docs)).collect()
    n = check_packing(got, 2048)
    assert n <= 1.02 * sum(r.length for r in got) / 2048 + 1
    t = packing.public_tokenizer()
    want = []
    for d, text in docs:
        ids = np.append(np.array(t.base.encode(text or "", add_special_tokens=False).ids, np.uint32), 0).astype("<u4")
        cuts = [0, *range(len(ids) % 2048 or 2048, len(ids) + 1, 2048)]
        want += [(d, i, a, b - a, zlib.crc32(ids[a:b].tobytes())) for i, (a, b) in enumerate(zip(cuts, cuts[1:]))]
    assert sorted(map(str, want)) == sorted(str((r.doc_id, r.piece, r.start, r.length, r.ids_crc32)) for r in got)
    assert packing.pack(documents([])).count() == 0


@pytest.mark.parametrize("score", ["dot", "norm"])
def test_packing_holds_every_capacity(documents, score):
    docs = [(i, "word " * (i % 60)) for i in range(300)]
    got = packing.pack(documents(docs), capacity=128, documents=4, cost=9000, score=score)
    check_packing(got.collect(), 128, 4, 9000)


def plain_best_fit(lengths, full, score):
    """Pieces one by one, longest first, each into the open sequence with the best score."""
    full, open_ = np.array(full), []
    for n in sorted(lengths, reverse=True):
        need = np.array([n, 1, n * n])
        fits = [(((x * need) / full**2).sum() if score == "dot" else ((((x - need) / full) ** 2).sum()), i) for i, x in enumerate(open_) if (x >= need).all()]
        if fits:
            open_[min(fits)[1]] -= need
        else:
            open_.append(full - need)
    return len(open_)


@pytest.mark.parametrize("score", ["dot", "norm"])
@pytest.mark.parametrize(("documents_", "cost"), [(None, None), (3, None), (None, 6000), (4, 5000)])
def test_plan_packs_as_well_as_plain_best_fit(score, documents_, cost):
    r = random.Random(15)
    for spread in (lambda: r.randrange(1, 65), lambda: min(64, 1 + int(r.expovariate(0.08))), lambda: r.choice([64, 33, 32, 31, 20, 3])):
        lengths = [spread() for _ in range(400)]
        count = {n: lengths.count(n) for n in set(lengths)}
        placed = packing.plan(count, 64, documents_, cost, score)
        used = max(int(p[3] + p[2] - p[1]) for p in placed)
        plain = plain_best_fit(lengths, (64, documents_ or 64, cost or 64**2), score)
        least = max(-(-sum(lengths) // 64), -(-400 // (documents_ or 64)), -(-sum(n * n for n in lengths) // (cost or 64**2)))
        assert least <= used <= 1.03 * plain + 1


def test_plan_places_each_rank_once():
    r = random.Random(9)
    count = {r.randrange(1, 513): r.randrange(1, 90) for _ in range(200)}
    for options in ({}, {"documents": 3}, {"cost": 300_000}):
        rows_ = packing.plan(count, 512, **options)
        for length, n in count.items():
            own = sorted((a, b) for k, a, b, _, _ in rows_.tolist() if k == length)
            assert own[0][0] == 0 and own[-1][1] == n and all(x[1] == y[0] for x, y in zip(own, own[1:]))
    used = max(s + b - a for _, a, b, s, _ in packing.plan(count, 512).tolist())
    assert used <= 1.02 * sum(k * v for k, v in count.items()) / 512 + 1
    with pytest.raises(ValueError):
        packing.plan({600: 1}, 512)


def test_common_length_is_spread(documents):
    got = packing.pieces_of(documents([(i, "same text") for i in range(50)]), 2048)
    assert got.select(F.countDistinct("length")).first()[0] == 1 and check_packing(packing.pack(documents([(i, "same text") for i in range(50)])).collect(), 2048) == 1
