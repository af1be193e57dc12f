"""Removal of repeated byte strings with suffix arrays by induced sorting, sharded by minimizers.

Every W-byte window (W = 50) belongs to its minimizer, the least hash of the GRAM-byte strings in
it (strings of mostly letters first), so that equal windows share it wherever they stand.
Consecutive windows with one minimizer form a run. A run is resolved by its hash where an equal run
stands in a smaller document. Of runs with one minimizer and differing contents those go to the shard
of the minimizer as text that can share a window: what a window has besides the string of its minimizer
lies half or more on one side of it, so both runs have the same half before that string, or behind it,
and hashes of the two halves travel with each run. A shard puts aside texts none of whose windows has the hash of a window
of another document, builds its suffix array (suffixes are classed as larger or smaller than their
successor, the leftmost smaller substrings are sorted and, where names repeat, the string of names
recursively, whatever its alphabet; all others are induced in linear time), then the permuted common
prefixes, and groups the windows by common prefixes of W or more. Windows of a group are repeats in
all but its smallest document. Names and prefixes are compared by value, not by hash.

Texts and runs travel in packed, compressed arrays; the runs' shuffle is deleted when they are resolved. Runs of one task with equal content are
resolved there, so that a hot passage sends one entry a task. Of minimizers with more than HOT
contents a run is dealt by its halves instead, to a shard for each that another document has too. Where
the string of the minimizer stands more than once in a run, halves say nothing: with such a run all runs
of the minimizer count as sharing, and those of a hot one are dealt by window.

Defined cases: null text is empty; texts under W bytes keep everything; rows with a null doc_id
keep everything and give no first place; rows that share a doc_id don't repeat each other and
return as often as they come; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import zlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BASE, Powers, cut, mixed

GRAM = 16
LETTER = np.zeros(256, bool)
LETTER[65:91] = LETTER[97:123] = LETTER[128:] = True
#: Entries a shard should hold, bytes of text a group of documents should hold.
SHARD, GROUP = 600_000, 24_000_000
#: Bytes of text that a task deals out to groups at a time: much more than there are groups, so that what goes to one compresses well.
PACK = 32_000_000
HOT = 4096
#: Windows of a text that are hashed at a time.
SEGMENT = 1 << 18


def classes(t: np.ndarray) -> np.ndarray:
    """True where the suffix is smaller than the next one (the end counts as smallest)."""
    n = len(t)
    differs = np.flatnonzero(t[:-1] != t[1:])
    small = np.zeros(n, bool)
    if len(differs):
        at = np.searchsorted(differs, np.arange(n - 1))
        known = at < len(differs)
        i = differs[np.minimum(at, len(differs) - 1)]
        small[:-1] = known & (t[i] < t[i + 1])
    return small


def induced(t: np.ndarray, small: np.ndarray, leftmost: np.ndarray, size: int) -> np.ndarray:
    """Suffix order from the sorted leftmost-smaller suffixes, a bucket at a time."""
    n = len(t)
    count = np.bincount(t, minlength=size)
    end = np.cumsum(count)
    start = end - count
    sa = np.full(n, -1, np.int64)
    of = t[leftmost]
    tail = np.bincount(of, minlength=size)
    first = np.concatenate(([0], np.cumsum(tail)[:-1]))
    sa[(end - tail)[of] + np.arange(len(of)) - first[of]] = leftmost  # leftmost is sorted, so also by its character
    head = start.copy()

    def place(before: np.ndarray) -> None:
        c = t[before]
        order = np.argsort(c, kind="stable")
        c, before = c[order], before[order]
        values, at, many = np.unique(c, return_index=True, return_counts=True)
        sa[np.repeat(head[values] - at, many) + np.arange(len(c))] = before
        head[values] += many

    if n and not small[n - 1]:
        place(np.array([n - 1]))
    for c in np.flatnonzero(count):
        lo = start[c]
        while lo < head[c]:
            hi = head[c]
            before = sa[lo:hi] - 1
            before = before[before >= 0]
            place(before[~small[before]])
            lo = hi
        kept = sa[end[c] - tail[c] : end[c]] if tail[c] else sa[:0]
        before = kept[kept >= 0] - 1
        before = before[before >= 0]
        place(before[~small[before]])
    foot = end.copy()

    def place_back(before: np.ndarray) -> None:
        c = t[before]
        order = np.argsort(c, kind="stable")
        c, before = c[order], before[order]
        values, at, many = np.unique(c, return_index=True, return_counts=True)
        nth = np.arange(len(c)) - np.repeat(at, many)
        sa[np.repeat(foot[values], many) - 1 - nth] = before
        foot[values] -= many

    for c in np.flatnonzero(count)[::-1]:
        hi = end[c]
        while hi > foot[c]:
            lo = foot[c]
            before = sa[lo:hi][::-1] - 1
            before = before[before >= 0]
            place_back(before[small[before]])
            hi = lo
        before = sa[start[c] : head[c]][::-1] - 1
        before = before[before >= 0]
        place_back(before[small[before]])
    return sa


def induced_singly(t: np.ndarray, small: np.ndarray, leftmost: np.ndarray, size: int) -> np.ndarray:
    """The same order, a suffix at a time: for strings of names, whose buckets hold few suffixes each."""
    n, value, is_small = len(t), t.tolist(), small.tolist()
    end = np.cumsum(np.bincount(t, minlength=size))
    head, foot = [0, *end[:-1].tolist()], end.tolist()
    sa = [-1] * n
    at = foot.copy()
    for i in reversed(leftmost.tolist()):
        c = value[i]
        at[c] -= 1
        sa[at[c]] = i
    if n and not is_small[n - 1]:
        c = value[n - 1]
        sa[head[c]] = n - 1
        head[c] += 1
    for k in range(n):
        i = sa[k] - 1
        if i >= 0 and not is_small[i]:
            c = value[i]
            sa[head[c]] = i
            head[c] += 1
    for k in range(n - 1, -1, -1):
        i = sa[k] - 1
        if i >= 0 and is_small[i]:
            c = value[i]
            foot[c] -= 1
            sa[foot[c]] = i
    return np.array(sa, np.int64)


#: Suffixes a bucket, on average, from which on they are induced a bucket at a time instead of one by one; the order is the same.
MANY = 128


def suffix_array(t: np.ndarray, size: int) -> np.ndarray:
    """Suffix array of t (integers below size) by induced sorting, recursive at any size of the alphabet."""
    n = len(t)
    if n < 2:
        return np.arange(n)
    order_from = induced if n >= MANY * size else induced_singly
    small = classes(t)
    left = np.flatnonzero(small[1:] & ~small[:-1]) + 1
    if len(left) == 0:
        return order_from(t, small, left, size)
    rough = order_from(t, small, left[np.argsort(t[left], kind="stable")], size)
    mark = np.zeros(n, bool)
    mark[left] = True
    order = rough[mark[rough]]
    stop = np.append(left[1:] + 1, n)
    length = np.zeros(n, np.int64)
    length[left] = stop - left
    a, b = order[:-1], order[1:]
    same = length[a] == length[b]
    same[(a + length[a] >= n) | (b + length[b] >= n)] = False
    pick = np.flatnonzero(same)
    if len(pick):  # neighbours of one length are compared symbol by symbol
        many = length[a[pick]]
        first = np.cumsum(many) - many
        step = np.arange(int(many.sum())) - np.repeat(first, many)
        equal = t[np.repeat(a[pick], many) + step] == t[np.repeat(b[pick], many) + step]
        same[pick] = np.logical_and.reduceat(equal, first)
    name = np.concatenate(([0], np.cumsum(~same)))
    if name[-1] + 1 == len(left):
        return order_from(t, small, order, size)
    names = np.zeros(n, np.int64)
    names[order] = name
    inner = suffix_array(names[left], int(name[-1]) + 1)
    return order_from(t, small, left[inner], size)


def permuted_common_prefixes(t: np.ndarray, sa: np.ndarray, most: int) -> np.ndarray:
    """For each suffix its common prefix with the suffix before it in order, at most `most`.

    Symbols (below 65 536) are compared four at a time for all positions at once, as far as they agree.
    """
    n = len(t)
    before = np.full(n, -1, np.int64)
    before[sa[1:]] = sa[:-1]
    four = np.zeros(n + most + 4, np.uint64)
    for k in range(4):
        four[: max(n - k, 0)] |= t[k:].astype(np.uint64) << np.uint64(16 * k)
    out = np.zeros(n, np.int64)
    at = np.flatnonzero(before >= 0)
    for done in range(0, most, 4):
        apart = four[at + done] ^ four[before[at] + done]
        out[at] = done + np.where(apart > 0, np.bitwise_count((apart & (~apart + np.uint64(1))) - np.uint64(1)) // 16, 4)
        at = at[apart == 0]
        at = at[np.maximum(at, before[at]) + done + 4 < n]
    room = n - np.maximum(np.arange(n), before)
    return np.minimum(np.minimum(out, most), room)


#: Bits of the hash of a half; below, a run that has no such half, and one that has the minimizer's string more than once.
HALF, NO_HALF, UNSURE = 24, 0, 1


def minimizer_runs(raw: np.ndarray, window: int) -> tuple[np.ndarray, ...]:
    """For each run of windows with one minimizer: minimizer, hash of its bytes, first window, number of windows, hashes of the halves before and behind the minimizer's string."""
    n = len(raw) - window + 1
    if n <= 0:
        none = np.zeros(0, np.uint64)
        return none, none, none.astype(np.int64), none.astype(np.int64), none.astype(np.uint32), none.astype(np.uint32)
    up, down = Powers.upto(max(len(raw) + 1, 1 << 16))
    total = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * up[: len(raw)], out=total[1:])
    grams = len(raw) - GRAM + 1
    h = mixed((total[GRAM:] - total[:-GRAM]) * down[:grams])
    # blanks, rules and number columns repeat everywhere: they are minimizers only where nothing else is
    letters = np.concatenate(([0], np.cumsum(LETTER[raw], dtype=np.int32)))
    h = h >> np.uint64(1) | (letters[GRAM:] - letters[:-GRAM] < GRAM // 2).astype(np.uint64) << np.uint64(63)
    wide, low = 1, h
    span = window - GRAM + 1
    while 2 * wide <= span:
        low = np.minimum(low[:-wide], low[wide:])
        wide *= 2
    if span > wide:
        low = np.minimum(low[: len(low) - (span - wide)], low[span - wide :])
    first = np.flatnonzero(np.concatenate(([True], low[1:] != low[:-1])))
    many = np.diff(np.append(first, n))
    stop = first + many + window - 1
    value = (total[stop] - total[first]) * down[first]
    # the first window has the first place of the string in the run, the last window its last place
    every = np.lib.stride_tricks.sliding_window_view(h, span)
    at = first + every[first].argmin(axis=1)
    once = at == first + many - 1 + span - 1 - every[first + many - 1, ::-1].argmin(axis=1)
    half = (span - 1) // 2
    before, behind = at - half, at + GRAM
    halves = []
    for start, there in ((before, before >= first), (behind, behind + half <= stop)):
        start = np.where(there, start, 0)
        x = mixed((total[start + half] - total[start]) * down[start]) >> np.uint64(64 - HALF)
        halves.append(np.where(once, np.where(there, np.maximum(x, UNSURE + 1), NO_HALF), UNSURE).astype(np.uint32))
    return low[first], mixed(value + many.astype(np.uint64) * np.uint64(BASE)), first, many, *halves


def runs_of(raw: np.ndarray, window: int) -> tuple[np.ndarray, ...]:
    """minimizer_runs of a text, SEGMENT windows at a time; a run over a border counts as two."""
    parts = []
    for lo in range(0, max(len(raw) - window + 1, 1), SEGMENT):
        m, f, first, many, before, behind = minimizer_runs(raw[lo : lo + SEGMENT + window - 1], window)
        parts.append((m, f, first + lo, many, before, behind))
    return tuple(np.concatenate(x) for x in zip(*parts, strict=True))


def packed(**arrays: np.ndarray) -> bytes:
    return zlib.compress(b"".join(np.ascontiguousarray(a).tobytes() for a in arrays.values()), 1)


#: row is a checksum of the text, which tells rows with one doc_id apart; f and g are 48 bits of a run's hash.
KINDS = {"m": np.uint32, "f": np.uint32, "g": np.uint16, "doc": np.int64, "row": np.uint32, "start": np.uint32, "many": np.uint32}
#: The hashes of the halves, 16 bits of each, then their other 8 together: whole bytes that travel.
HALVES = {"before": np.uint16, "behind": np.uint16, "rest": np.uint16}
ANSWER = {"doc": np.int64, "row": np.uint32, "start": np.uint32, "many": np.uint32, "open": np.uint32, "m": np.uint32}


def unpacked(blobs: list[bytes], kinds: dict = KINDS) -> dict[str, np.ndarray]:
    width, out = sum(np.dtype(k).itemsize for k in kinds.values()), {k: [] for k in kinds}
    for blob in blobs:
        raw, at = zlib.decompress(blob), 0
        n = len(raw) // width
        for name, kind in kinds.items():
            size = n * np.dtype(kind).itemsize
            out[name].append(np.frombuffer(raw, kind, n, at))
            at += size
    return {k: np.concatenate(v) if v else np.zeros(0, kinds[k]) for k, v in out.items()}


def slices(key: np.ndarray) -> list[tuple[int, int]]:
    """Ranges of equal values in a sorted array."""
    at = np.flatnonzero(starts_of_groups(key)).tolist()
    return list(zip(at, [*at[1:], len(key)], strict=True)) if at else []


def checksum(text) -> int:
    return xxhash.xxh32_intdigest(text or b"")


def own_rows(doc: np.ndarray, row: np.ndarray, d: int | None, r: int) -> tuple[int, int]:
    """Range of the entries of a row in arrays sorted by doc and row."""
    if d is None:
        return 0, 0
    lo, hi = np.searchsorted(doc, d), np.searchsorted(doc, d, side="right")
    return lo + np.searchsorted(row[lo:hi], r), lo + np.searchsorted(row[lo:hi], r, side="right")


def starts_of_groups(*keys: np.ndarray) -> np.ndarray:
    change = np.zeros(len(keys[0]), bool)
    change[:1] = True
    for k in keys:
        change[1:] |= k[1:] != k[:-1]
    return change


def split_halves(before: np.ndarray, behind: np.ndarray) -> dict[str, np.ndarray]:
    """The columns of HALVES."""
    return {"before": before.astype(np.uint16), "behind": behind.astype(np.uint16), "rest": (before >> 16 | behind >> 16 << 8).astype(np.uint16)}


def whole_halves(x: dict[str, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    rest = x["rest"].astype(np.uint32)
    return x["before"] | (rest & 255) << 16, x["behind"] | rest >> 8 << 16


def in_two_documents(key: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """True where the key also occurs with another document."""
    out = np.zeros(len(key), bool)
    if len(key):
        order = np.argsort(key, kind="stable")
        at = np.flatnonzero(starts_of_groups(key[order]))
        apart = np.minimum.reduceat(doc[order], at) < np.maximum.reduceat(doc[order], at)
        out[order] = np.repeat(apart, np.diff(np.append(at, len(key))))
    return out


def to_compare(m: np.ndarray, f: np.ndarray, doc: np.ndarray, before: np.ndarray, behind: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Runs that can share a window with a run of another document: their places, open (1 as text, 2 by window) and minimizer.

    Runs are sorted by m and f and stand in the smallest document of their content. A run of a hot minimizer comes
    once for each half that others have, with a minimizer made of both.
    """
    new = starts_of_groups(m, f)
    at = np.flatnonzero(starts_of_groups(m)) if len(m) else np.zeros(0, np.int64)
    size = np.diff(np.append(at, len(m)))
    each = lambda x: np.repeat(x, size)
    if not len(m):
        return at, at.astype(np.uint32), m
    hot = each(np.add.reduceat(new.astype(np.int64), at) > HOT)
    apart = each(np.minimum.reduceat(doc, at) < np.maximum.reduceat(doc, at))
    unsure = each(np.logical_or.reduceat(before == UNSURE, at))
    place, kind, to = [np.flatnonzero(unsure & apart)], [], [m[unsure & apart]]
    kind.append(np.where(hot[place[0]], 2, 1).astype(np.uint32))
    found = []
    for half in (before, behind):
        own = np.flatnonzero(apart & ~unsure & (half != NO_HALF))
        both = m[own].astype(np.uint64) << np.uint64(HALF) | half[own]
        pick = in_two_documents(both, doc[own])
        found.append(own[pick])
        many = hot[own[pick]]
        place.append(own[pick][many])
        to.append((mixed(both[pick][many] * np.uint64(2) + np.uint64(half is behind)) >> np.uint64(32)).astype(np.uint32))
    plain = np.union1d(*(x[~hot[x]] for x in found))
    place.append(plain)
    to.append(m[plain])
    place, to = np.concatenate(place), np.concatenate(to)
    return place, np.concatenate([*kind, np.ones(len(place) - len(kind[0]), np.uint32)]), to


def sharing(texts: list[bytes], docs: np.ndarray, window: int) -> np.ndarray:
    """True for texts with a window whose hash also stands in another document: only those need sorting."""
    lengths = np.array([len(x) for x in texts])
    raw = np.frombuffer(b"".join(texts), np.uint8)
    up, down = Powers.upto(len(raw) + 1)
    total = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * up[: len(raw)], out=total[1:])
    many = np.maximum(lengths - window + 1, 0)
    owner = np.repeat(np.arange(len(texts)), many)
    at = np.arange(len(owner)) - np.repeat(np.cumsum(many) - many, many) + np.repeat(np.cumsum(lengths) - lengths, many)
    h = (total[at + window] - total[at]) * down[at]
    order = np.argsort(h)
    group = np.cumsum(starts_of_groups(h[order])) - 1
    doc, n = docs[owner[order]], int(group[-1]) + 1 if len(group) else 0
    least, most = np.full(n, np.iinfo(np.int64).max), np.full(n, np.iinfo(np.int64).min)
    np.minimum.at(least, group, doc)
    np.maximum.at(most, group, doc)
    out = np.zeros(len(texts), bool)
    out[owner[order][(least < most)[group]]] = True
    return out


def repeats_in_shard(texts: list[bytes], docs: np.ndarray, window: int) -> list[np.ndarray]:
    """For each text True at windows that also start in a text of a smaller document, by suffix array."""
    lengths = np.array([len(x) for x in texts])
    joined = np.frombuffer(b"".join(x + b"\0" for x in texts), np.uint8).astype(np.int64) + 1
    ends = np.cumsum(lengths + 1) - 1
    joined[ends] = 0
    sa = suffix_array(joined, 257)
    common = permuted_common_prefixes(joined, sa, window)
    owner = np.repeat(np.arange(len(texts)), lengths + 1)
    inside = np.arange(len(joined)) + window <= ends[owner]
    sa = sa[inside[sa]]
    # a suffix that has no room for a window sorts apart, so neighbours among the rest share what lies between
    group = np.cumsum(common[sa] < window)
    least = np.full(int(group[-1]) + 1 if len(group) else 1, np.iinfo(np.int64).max)
    np.minimum.at(least, group, docs[owner[sa]])
    flag = np.zeros(len(joined), bool)
    flag[sa] = docs[owner[sa]] > least[group]
    begin = ends - lengths
    return [flag[b : b + max(n - window + 1, 0)] for b, n in zip(begin.tolist(), lengths.tolist(), strict=True)]


def remove_repeats(docs: DataFrame, window: int = 50) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, kept (bytes) of every row."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    total = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    shards, groups = max(1, total // 18 // SHARD), max(1, total // GROUP)
    parts = 8 * shards
    of = lambda doc: xxhash.xxh3_64_intdigest(str(doc)) % groups

    def runs(batches):
        """Runs by shard (kind 0), and runs that a smaller document of the task has too, by group (kind 1)."""

        def sent(held):
            m, f, first, many, before, behind, doc, row = (np.concatenate(x) for x in zip(*held, strict=True))
            order = np.lexsort((doc, f, m))
            m, f, first, many, before, behind, doc, row = (x[order] for x in (m, f, first, many, before, behind, doc, row))
            new = starts_of_groups(m, f)
            low = doc[np.maximum.accumulate(np.where(new, np.arange(len(new)), 0))]
            again, keep = doc > low, doc == low
            shard = (m % np.uint64(shards)).astype(np.int64)
            group = np.array([of(d) for d in doc[again].tolist()], np.int64)
            for kind, pick, key in ((0, np.flatnonzero(keep), shard[keep]), (1, np.flatnonzero(again), group)):
                pick = pick[np.argsort(key, kind="stable")]
                key = np.sort(key, kind="stable")
                for lo, hi in slices(key):
                    p = pick[lo:hi]
                    p = p[np.argsort(doc[p], kind="stable")]
                    halves = {} if kind else split_halves(before[p], behind[p])
                    yield kind, int(key[lo]), packed(m=(m[p] // np.uint64(shards)).astype(np.uint32), f=f[p].astype(np.uint32), g=(f[p] >> np.uint64(32)).astype(np.uint16), doc=doc[p], row=row[p], start=first[p].astype(np.uint32), many=many[p].astype(np.uint32), **halves)

        def table(found):
            kind, key, blob = zip(*found, strict=True) if found else ((), (), ())
            return pa.RecordBatch.from_arrays([pa.array(kind, pa.int32()), pa.array(key, pa.int64()), pa.array(blob, pa.binary())], ["kind", "key", "blob"])

        held, size = [], 0
        for batch in batches:
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if doc is None:
                    continue
                found = runs_of(np.frombuffer(text.as_buffer() or b"", np.uint8), window)
                if m := len(found[0]):
                    held.append((*found, np.full(m, doc, np.int64), np.full(m, checksum(text.as_buffer()), np.uint32)))
                    size += m
                if size > SHARD:
                    yield table(list(sent(held)))
                    held, size = [], 0
        if held:
            yield table(list(sent(held)))

    found = rows.mapInArrow(runs, "kind int, key long, blob binary")
    def grouped(doc: np.ndarray, **values: np.ndarray):
        """Packed rows by group of documents, in their order, as that compresses better."""
        key = np.array([of(d) for d in doc.tolist()], np.int64)
        order = np.lexsort((doc, key))
        key = key[order]
        return [(int(key[lo]), packed(doc=doc[order[lo:hi]], **{k: v[order[lo:hi]] for k, v in values.items()})) for lo, hi in slices(key)]

    def resolve(shard: pa.Table) -> pa.Table:
        """Of the runs of a shard: resolved repeats (part done), those to compare (part open) as text (open 1) or by window (2).

        What was resolved in its task (kind 1, part local) passes as it is, so that all runs are made and moved once.
        """
        if shard.column("kind")[0].as_py() == 1:
            return pa.table({"key": shard.column("key"), "blob": shard.column("blob"), "part": pa.array(["local"] * len(shard), pa.string())})
        x = unpacked(shard.column("blob").to_pylist(), KINDS | HALVES)
        before, behind = whole_halves(x)
        for name in HALVES:
            del x[name]
        x["f"] = x["f"].astype(np.uint64) | x.pop("g").astype(np.uint64) << np.uint64(32)
        order = np.lexsort((x["doc"], x["f"], x["m"]))
        m, doc, row, start, many, f = (x[k][order] for k in ("m", "doc", "row", "start", "many", "f"))
        before, behind = before[order], behind[order]
        new = starts_of_groups(m, f)
        low = doc[np.maximum.accumulate(np.where(new, np.arange(len(new)), 0))]
        done, own = np.flatnonzero(doc > low), np.flatnonzero(doc == low)
        place, kind, to = to_compare(m[own], f[own], doc[own], before[own], behind[own])
        out = []
        for part, p, state, min_ in (("done", done, np.zeros(len(done), np.uint32), m[done]), ("open", own[place], kind, to)):
            out += [(key, blob, part) for key, blob in grouped(doc[p], row=row[p], start=start[p], many=many[p], open=state, m=min_)]
        key, blob, part = zip(*out, strict=True) if out else ((), (), ())
        return pa.table({"key": pa.array(key, pa.int64()), "blob": pa.array(blob, pa.binary()), "part": pa.array(part, pa.string())})

    answers = cut(found.groupBy("kind", "key").applyInArrow(resolve, "key long, blob binary, part string"), "answers")
    compared = answers.where("part = 'open'").select("key", "blob")

    def pack_texts(batches):
        """Documents by group, compressed together, about PACK bytes of text at a time."""
        codec = pa.Codec("zstd", compression_level=6)

        def dealt(ids: list, texts: list[bytes]):
            # rows without an id look nothing up: they are spread by their text
            key = np.array([of(d) if d is not None else checksum(t) % groups for d, t in zip(ids, texts, strict=True)])
            order = np.argsort(key, kind="stable")
            key = key[order]
            for lo, hi in slices(key):
                p = order[lo:hi]
                doc = np.array([0 if ids[i] is None else ids[i] for i in p], np.int64)
                none = np.array([ids[i] is None for i in p], np.uint8)
                size = np.array([len(texts[i]) for i in p], np.int64)
                body = codec.compress(b"".join(texts[i] for i in p), asbytes=True)
                blob = np.array([len(p)], np.int64).tobytes() + doc.tobytes() + size.tobytes() + none.tobytes() + body
                yield pa.RecordBatch.from_arrays([pa.array([int(key[lo])], pa.int64()), pa.array([blob], pa.binary())], ["key", "blob"])

        ids, texts, held = [], [], 0
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                ids += part.column(0).to_pylist()
                texts += part.column(1).cast(pa.binary()).to_pylist()
                held += sum(map(len, texts[-part.num_rows :]))
                if held > PACK:
                    yield from dealt(ids, texts)
                    ids, texts, held = [], [], 0
        if ids:
            yield from dealt(ids, texts)

    texts = rows.mapInArrow(pack_texts, "key long, blob binary")

    def read_texts(blobs):
        codec = pa.Codec("zstd")
        for blob in blobs:
            n = int(np.frombuffer(blob, np.int64, 1)[0])
            doc, size, none = np.frombuffer(blob, np.int64, n, 8), np.frombuffer(blob, np.int64, n, 8 + 8 * n), np.frombuffer(blob, np.uint8, n, 8 + 16 * n)
            body, at = codec.decompress(blob[8 + 17 * n :], int(size.sum()), asbytes=True), 0
            for d, s, gone in zip(doc.tolist(), size.tolist(), none.tolist(), strict=True):
                yield None if gone else d, body[at : at + s]
                at += s

    def fragments(key, left: pa.Table, right: pa.Table) -> pa.Table:
        """Texts of the runs to compare, by shard."""
        x = unpacked(right.column("blob").to_pylist(), ANSWER)
        doc, row, start, many, kind, m = (x[k] for k in ANSWER)
        order = np.lexsort((row, doc))
        doc, row, start, many, kind, m = doc[order], row[order], start[order], many[order], kind[order], m[order]
        shard, owner, rows_, at, body = [], [], [], [], []
        for d, text in read_texts(left.column("blob").to_pylist()):
            r = checksum(text)
            lo, hi = own_rows(doc, row, d, r)
            for i in range(lo, hi):
                b, n = int(start[i]), int(many[i])
                for o in [b] if kind[i] == 1 else range(b, b + n):
                    piece = text[o : o + (n if kind[i] == 1 else 1) + window - 1]
                    shard.append(int(m[i]) % parts if kind[i] == 1 else parts + xxhash.xxh3_64_intdigest(piece) % parts)
                    owner.append(d)
                    rows_.append(r)
                    at.append(o)
                    body.append(piece)
        return pa.table({"shard": pa.array(shard, pa.int64()), "doc": pa.array(owner, pa.int64()), "row": pa.array(rows_, pa.int64()), "at": pa.array(at, pa.int64()), "body": pa.array(body, pa.binary())})

    pieces = texts.groupBy("key").cogroup(compared.groupBy("key")).applyInArrow(fragments, "shard long, doc long, row long, at long, body binary")

    def shard_repeats(shard: pa.Table) -> pa.Table:
        body, (doc, row, at) = shard.column("body").to_pylist(), (shard.column(c).to_numpy() for c in ("doc", "row", "at"))
        pick = np.flatnonzero(sharing(body, doc, window))
        body, doc, row, at = [body[i] for i in pick], doc[pick], row[pick], at[pick]
        found = repeats_in_shard(body, doc, window) if len(body) else []
        where = [np.flatnonzero(x) for x in found]
        n = np.array([len(w) for w in where], np.int64)
        start = np.concatenate(where) + np.repeat(at, n) if len(where) else np.zeros(0, np.int64)
        out = grouped(np.repeat(doc, n), row=np.repeat(row, n).astype(np.uint32), start=start.astype(np.uint32), many=np.ones(len(start), np.uint32), open=np.zeros(len(start), np.uint32), m=np.zeros(len(start), np.uint32))
        key, blob = zip(*out, strict=True) if out else ((), ())
        return pa.table({"key": pa.array(key, pa.int64()), "blob": pa.array(blob, pa.binary())})

    late = pieces.groupBy("shard").applyInArrow(shard_repeats, "key long, blob binary")

    def cleared(key, left: pa.Table, right: pa.Table) -> pa.Table:
        local = right.column("part").to_numpy() == "local"
        plain, other = right.filter(pa.array(local)), right.filter(pa.array(~local))
        a, b = unpacked(plain.column("blob").to_pylist()), unpacked(other.column("blob").to_pylist(), ANSWER)
        doc, row, start, many = (np.concatenate([a[k], b[k]]).astype(np.int64) for k in ("doc", "row", "start", "many"))
        order = np.lexsort((row, doc))
        doc, row, start, many = doc[order], row[order], start[order], many[order]
        out = []
        for d, text in read_texts(left.column("blob").to_pylist()):
            lo, hi = own_rows(doc, row, d, checksum(text))
            mark = np.zeros(len(text) + 1, np.int32)
            if hi > lo:
                end = start[lo:hi] + many[lo:hi] + window - 1
                np.add.at(mark, start[lo:hi], 1)
                np.add.at(mark, end, -1)
            gone = np.cumsum(mark[:-1]) > 0
            kept = np.frombuffer(text, np.uint8)[~gone].tobytes() if hi > lo else text
            spans = int((gone[1:] & ~gone[:-1]).sum() + gone[:1].sum())
            out.append((d, len(text), int(gone.sum()), spans, hashlib.sha256(kept).hexdigest(), kept))
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary())
        return pa.table([pa.array(c, k) for c, k in zip(zip(*out, strict=True) if out else [()] * 6, kinds, strict=True)], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])

    spans = answers.where("part <> 'open'").union(late.withColumn("part", F.lit("done")))
    return texts.groupBy("key").cogroup(spans.groupBy("key")).applyInArrow(cleared, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")
