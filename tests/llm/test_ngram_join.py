import random
from collections import Counter, defaultdict

import numpy as np
import pytest
from spatial_layout.llm import ngram_join as join
from spatial_layout.llm.common import membership, shingle_sets

from tests.conftest import rows


def plain(pairs, k, percent):
    """Components by comparing all pairs of word shingle sets."""
    sets = []
    for _, t in pairs:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set())
    up = list(range(len(pairs)))

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            both = len(a & sets[j])
            if a and sets[j] and 100 * both >= percent * len(a | sets[j]):
                up[top(i)] = top(j)
    group = defaultdict(list)
    for i, (d, _) in enumerate(pairs):
        if d is not None:
            group[top(i)].append(d)
    return sorted(((d, len(s), min(group[top(i)]) if d is not None else None) for i, ((d, _), s) in enumerate(zip(pairs, sets, strict=True))), key=lambda t: [(x is not None, str(type(x)), x) for x in t])


def copies(seed, documents=60, edits=6):
    """Documents, edited copies of some, and a line that most share."""
    r, out = random.Random(seed), []
    line = " ".join(f"common{i}" for i in range(12))
    for i in range(documents):
        w = [f"w{r.randrange(900)}" for _ in range(r.randrange(1, 90))] + (line.split() if r.random() < 0.6 else [])
        out.append((10 * i, " ".join(w)))
        for c in range(r.randrange(0, 5)):
            v = list(w)
            for _ in range(r.randrange(0, edits)):
                v[r.randrange(len(v))] = f"e{r.randrange(99)}"
            out.append((10 * i + 1 + c, " ".join(v)))
    return out


@pytest.mark.parametrize(("seed", "k", "percent"), [(1, 4, 85), (2, 5, 80), (3, 2, 85)])
def test_equals_all_pairs(documents, seed, k, percent):
    pairs = copies(seed)
    assert rows(join.similarity_components(documents(pairs), k, percent)) == plain(pairs, k, percent)


def test_frequent_tokens_and_blocks(documents, monkeypatch):
    """Most tokens frequent, buckets in several blocks: combinations carry the join."""
    monkeypatch.setattr(join, "FREQUENT", (0.02, 0.2))
    monkeypatch.setattr(join, "BLOCKED", 5)
    monkeypatch.setattr(join, "FEW", 2)
    pairs = copies(4, 25, 9)
    assert rows(join.similarity_components(documents(pairs), 4, 85)) == plain(pairs, 4, 85)


def test_awkward_rows(documents, awkward):
    assert rows(join.similarity_components(documents(awkward), 4, 85)) == plain(awkward, 4, 85)


def test_empty_table(documents):
    assert join.similarity_components(documents([]), 4, 85).count() == 0


def test_prefixes_of_linked_sets_share_a_signature():
    r = np.random.default_rng(5)
    frequent = np.sort(r.choice(2000, 1500, replace=False).astype(np.uint64))
    level = r.integers(2, 4, len(frequent))
    tried = 0
    for _ in range(300):
        x = np.unique(r.choice(2000, r.integers(4, 60)).astype(np.uint64))
        y = np.unique(np.concatenate([x[r.random(len(x)) > 0.05], r.choice(2000, 2).astype(np.uint64)]))
        if join.linked(x, y, 85) and not np.array_equal(x, y):
            tried += 1
            a, b = (set(join.signatures(s, frequent, level, 85).tolist()) for s in (x, y))
            assert a & b
            assert join.may_link(len(x), join.bitmap(x), len(y), join.bitmap(y), 85)
    assert tried > 50


def test_shingles_are_sets_of_words():
    a, b, c = shingle_sets(["A b  c d", "a B c D", "a b c d e"], 4)
    assert np.array_equal(a, b) and len(c) == 2 and len(np.intersect1d(a, c)) == 1
    assert Counter(map(len, shingle_sets([None, "", "x"], 4))) == {0: 2, 1: 1}


def test_low_thresholds_are_refused(documents):
    with pytest.raises(ValueError):
        join.similarity_components(documents([(1, "a b c")]), percent=49)


def test_membership_filter_misses_no_key(spark):
    r = random.Random(4)
    keys = sorted({r.randrange(-(2**63), 2**63) for _ in range(200_000)})
    test = membership(spark.createDataFrame([(k,) for k in keys[::2]], "key long"))()
    passed = test(np.array(keys, np.int64))
    assert passed[::2].all() and passed[1::2].mean() < 0.1
    assert not membership(spark.createDataFrame([], "key long"))()(np.array(keys[:9], np.int64)).any()
