"""Benchmark decontamination: size-partitioned MinHash containment search, verified by exact shingles.

Items are parted by the size of their shingle set (powers of two). An item's signature is its least
hashes: as containment of percent / 100 leaves out at most n - ceil(percent n / 100) of its n
shingles, of its floor((100 - percent) n / 100) + 1 least hashes at least one is in a document that
holds it. A document has a signature for each partition: its hashes up to the partition's bound, the
largest hash in the signature of any item there, so that what the two share is all that could
be shared, and search of long documents for short items has no misses, which banded signatures of
a fixed length would have (their Jaccard similarity tends to 0). Shared hashes name items, and
those are verified on whole sets.

Items are a stated query set: they are taken in blocks of BLOCK items, each with a pass over
all documents, so that what is broadcast is bounded.

Defined cases: items or documents without words match nothing; an item with fewer words than a
shingle matches a document with the same whole sequence; items with a null id or text are ignored;
a null doc_id is kept in pairs; repeated rows and items that share an id give repeated pairs;
documents of any length are searched whole; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import handed_out, shingle_sets, sliced

BLOCK = 20_000


def signature(hashes: np.ndarray, bound: np.uint64) -> np.ndarray:
    """MinHash signature of a document (sorted hashes) for a partition: its hashes up to the bound."""
    return hashes[: np.searchsorted(hashes, bound, side="right")]


class Partition:
    """Signatures of the items of one size class, sorted together."""

    def __init__(self, sets: list[np.ndarray], items: np.ndarray, percent: int):
        least = [s[: (100 - percent) * len(s) // 100 + 1] for s in sets]
        token, owner = np.concatenate(least), np.repeat(items, [len(x) for x in least])
        order = np.argsort(token, kind="stable")
        self.token, self.owner, self.bound = token[order], owner[order], token.max()
        self.bits = np.zeros(1 << 16, bool)
        self.bits[(self.token >> np.uint64(48)).astype(np.int64)] = True

    def named(self, hashes: np.ndarray) -> set[int]:
        """Items with a hash in common with a document's signature."""
        own = signature(hashes, self.bound)
        own = own[self.bits[(own >> np.uint64(48)).astype(np.int64)]]
        lo, hi = np.searchsorted(self.token, own), np.searchsorted(self.token, own, side="right")
        return {int(o) for a in np.flatnonzero(hi > lo) for o in self.owner[lo[a] : hi[a]]}


class Sketches:
    """A block of items: signatures by size partition, and whole sets to verify."""

    def __init__(self, ids: list[int], texts: list[str], k: int, percent: int):
        sets = shingle_sets(texts, k)
        keep = [i for i, s in enumerate(sets) if len(s)]
        self.ids, self.sets = [ids[i] for i in keep], [sets[i] for i in keep]
        size = np.array([len(s) for s in self.sets], np.int64)
        self.need = -(-percent * size // 100)
        part = np.ceil(np.log2(np.maximum(size, 1))).astype(np.int64)
        self.parts = [Partition([self.sets[i] for i in at], at, percent) for at in (np.flatnonzero(part == p) for p in np.unique(part))]

    def contained(self, s: np.ndarray) -> list[tuple[int, int, int]]:
        """(item, its shingles, shared shingles) for items that a document's sorted shingles contain."""
        out = []
        for i in sorted(set().union(*(p.named(s) for p in self.parts))):
            item = self.sets[i]
            p = np.minimum(np.searchsorted(s, item), len(s) - 1)
            shared = int((s[p] == item).sum())
            if shared >= self.need[i]:
                out.append((self.ids[i], len(item), shared))
        return out


def blocks(items: DataFrame, k: int, percent: int):
    """Broadcast sketches of the items, BLOCK at a time in order of their ids."""
    items = items.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("item_id is not null and text is not null")
    last = None
    while True:
        rest = items if last is None else items.where(F.col("item_id") > last)
        got = rest.orderBy("item_id").limit(BLOCK).toPandas()
        if not len(got):
            return
        last = int(got.item_id.iloc[-1])
        if len(got) == BLOCK:  # rows that share the last id belong to this block
            got = items.where(F.col("item_id") <= last).where(F.col("item_id") >= int(got.item_id.iloc[0])).toPandas()
        yield handed_out(items.sparkSession, Sketches(got.item_id.tolist(), got.text.tolist(), k, percent))


PAIRS = "doc_id long, item_id long, n_item_shingles long, n_shared long"


def contaminated(docs: DataFrame, items: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, item_id, n_item_shingles, n_shared: documents that hold percent / 100 or more of an item's k-word shingles."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    out = docs.sparkSession.createDataFrame([], PAIRS)
    for held in blocks(items, k, percent):

        def search(batches, held=held):
            sketches = held()
            for batch in sliced(batches):
                found = []
                for doc, s in zip(batch.column(0).to_pylist(), shingle_sets(batch.column(1).to_pylist(), k), strict=True):
                    if len(s):
                        found += [(doc, *x) for x in sketches.contained(s)]
                columns = list(zip(*found, strict=True)) or [()] * 4
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], ["doc_id", "item_id", "n_item_shingles", "n_shared"])

        out = out.union(rows.mapInArrow(search, PAIRS))
    return out


def clean(docs: DataFrame, items: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """The rows of docs that hold no item."""
    at = docs.columns.index("text")
    for held in blocks(items, k, percent):

        def search(batches, held=held):
            sketches = held()
            for batch in sliced(batches):
                keep = [not (len(s) and sketches.contained(s)) for s in shingle_sets(batch.column(at).cast(pa.string()).to_pylist(), k)]
                yield batch.filter(pa.array(keep, pa.bool_()))

        docs = docs.mapInArrow(search, docs.schema)
    return docs
