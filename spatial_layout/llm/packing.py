"""Packing of token pieces into sequences by vector best fit.

A sequence has capacities for tokens, documents and attention cost (sum of squared lengths). Only
counts matter for the choice: pieces of one length are alike, so the driver places length classes
(at most `capacity` of them), longest first, into groups of sequences with equal residuals, those
with the best score first: the residual weighted by the piece's demands (dot product, the least
fits best) or the norm of what would be left. Every constraint must hold. The plan has rows
(length, first rank, last rank, first sequence, place); its size follows the number of distinct
residuals, not the number of pieces. Pieces are ranked within salted length classes, counted
before, so that a common length is no hot group, and look up their place.

Token ids are those of the tokenizers library; texts without a special token's string take the
same vocabulary's ranks through tiktoken, which gives equal ids.

Defined cases: a null or empty text is one piece holding only the end id; a null doc_id is packed
as any other; repeated rows are packed each; a text of any length is encoded whole and cut into as many
pieces as it needs; of sequences with equal scores the first is taken, and pieces of one length are
ranked by id, piece and start; other columns are ignored.
"""

from __future__ import annotations

import base64
import math
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, sliced

END = 0
#: Pieces for each salt of the ranking, on average over all lengths.
SALTED = 200_000


class Tokenizer:
    """Ids of a byte-level BPE given as a tokenizers file and, optionally, as ranks of the same vocabulary."""

    def __init__(self, vocabulary: str, ranks: str | None = None, pattern: str | None = None):
        from tokenizers import Tokenizer as Base

        self.base, self.fast, self.special = Base.from_file(vocabulary), None, []
        self.special = [t.content for t in self.base.get_added_tokens_decoder().values()]
        if ranks:
            import tiktoken

            table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(ranks, "rb"))}
            self.fast = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=table, special_tokens={})

    def ids(self, text: str | None) -> np.ndarray:
        if not text:
            return np.zeros(0, np.uint32)
        if self.fast and not any(s in text for s in self.special):
            return np.array(self.fast.encode_ordinary(text), np.uint32)
        return np.array(self.base.encode(text, add_special_tokens=False).ids, np.uint32)


def public_tokenizer(folder: str | None = None) -> Tokenizer:
    import os

    from spatial_layout import _tokenizer_assets as public

    path = public.path if folder is None else lambda name: os.path.join(folder, name)
    return Tokenizer(path("byte_bpe_50k.json"), path("byte_bpe_50k.tiktoken"), public.PATTERN)


PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def pieces_of(docs: DataFrame, capacity: int, tokenizer=public_tokenizer) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32: documents end with id END; longer ones are cut, the first piece taking the rest."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))

    def run(batches):
        known = tokenizer()
        for batch in sliced(batches):
            out = []
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids = np.append(known.ids(text), np.uint32(END)).astype("<u4")
                cuts = [0, *range(len(ids) % capacity or capacity, len(ids) + 1, capacity)]
                out += [(doc, i, a, b - a, zlib.crc32(ids[a:b].tobytes())) for i, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False))]
            columns = list(zip(*out, strict=True)) or [()] * 5
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], [f.split()[0] for f in PIECES.split(", ")])

    return rows.mapInArrow(run, PIECES)


def plan(count: dict[int, int], capacity: int, documents: int | None = None, cost: int | None = None, score: str = "dot", weights=(1.0, 1.0, 1.0)) -> np.ndarray:
    """Rows (length, rank from, rank to, first sequence, place in it) that place count[length] pieces of each length."""
    full = np.array([capacity, documents or capacity, cost or capacity**2], np.int64)
    scale = np.array(weights) / full
    state, begin, many, sequences, rows = np.zeros((0, 3), np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64), 0, []
    for length in sorted(count, reverse=True):
        need = np.array([length, 1, length * length], np.int64)
        if (need > full).any():
            raise ValueError(f"a piece of {length} tokens exceeds a capacity")
        left, rank = count[length], 0
        while left:
            fits = np.flatnonzero((state >= need).all(1))
            if not len(fits):
                per = int((full // need).min())
                # all that remains opens new sequences: whole columns of equal pieces at once
                sets, over = divmod(left, per)
                for bins, depth in ((sets, per), (1, over)):
                    if bins and depth:
                        for j in range(depth):
                            rows.append((length, rank, rank + bins, sequences, j * length))
                            rank += bins
                        state = np.concatenate([state, [full - depth * need]])
                        begin, many = np.append(begin, sequences), np.append(many, bins)
                        sequences += bins
                left = 0
                break
            rest = state[fits]
            value = (rest * scale * (need / full)).sum(1) if score == "dot" else (((rest - need) * scale) ** 2).sum(1)
            order = fits[np.lexsort((begin[fits], value))]
            taken = np.minimum(np.cumsum(many[order]), left)
            taken = np.diff(np.concatenate(([0], taken)))
            order, taken = order[taken > 0], taken[taken > 0]
            firsts = rank + np.cumsum(taken) - taken
            rows += list(zip([length] * len(order), firsts.tolist(), (firsts + taken).tolist(), begin[order].tolist(), (capacity - state[order, 0]).tolist(), strict=True))
            state = np.concatenate([state, state[order] - need])
            begin, many2 = np.concatenate([begin, begin[order]]), many.copy()
            begin[order] += taken
            many2[order] -= taken
            many = np.concatenate([many2, taken])
            rank, left = rank + int(taken.sum()), left - int(taken.sum())
            keep = (many > 0) & (state[:, :2] > 0).all(1) & (state[:, 2] > 0)
            state, begin, many = state[keep], begin[keep], many[keep]
    return np.array(rows, np.int64).reshape(-1, 5)


def packed_pieces(pieces: DataFrame, capacity: int, documents: int | None = None, cost: int | None = None, score: str = "dot") -> DataFrame:
    """pieces (a stage table) with sequence_id and offset."""
    spark = pieces.sparkSession
    salts = max(1, math.ceil(pieces.count() / SALTED))
    salt = F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(salts))
    rows = pieces.withColumn("salt", salt)
    count = rows.groupBy("length", "salt").agg(F.count("*").alias("n"))
    total = count.groupBy("length").agg(F.sum("n").alias("n")).collect()  # at most capacity rows
    placed = plan({r["length"]: r["n"] for r in total}, capacity, documents, cost, score)
    placed = placed[np.lexsort((placed[:, 1], placed[:, 0]))]
    before = Window.partitionBy("length").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    base = count.select("length", "salt", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    held = spark.sparkContext.broadcast(placed)
    own = Window.partitionBy("length", "salt").orderBy("doc_id", "piece", "start", "ids_crc32")
    ranked = rows.withColumn("rank", F.row_number().over(own) - 1).join(base, ["length", "salt"]).withColumn("rank", F.col("rank") + F.col("base"))
    ranked = ranked.select("doc_id", "piece", "start", "length", "ids_crc32", "rank")

    def look_up(batches):
        placed = held.value
        key = placed[:, 0] * (1 << 44) + placed[:, 1]
        for batch in batches:
            c = {n: batch.column(n) for n in batch.schema.names}
            length, rank = c["length"].to_numpy(), c["rank"].to_numpy()
            at = np.searchsorted(key, length * (1 << 44) + rank, side="right") - 1
            sequence, place = placed[at, 3] + rank - placed[at, 1], placed[at, 4]
            names = ["doc_id", "piece", "start", "length", "ids_crc32"]
            yield pa.RecordBatch.from_arrays([*(c[n] for n in names), pa.array(sequence), pa.array(place)], [*names, "sequence_id", "offset"])

    return ranked.mapInArrow(look_up, PIECES + ", sequence_id long, offset long")


def pack(docs: DataFrame, capacity: int = 2048, documents: int | None = None, cost: int | None = None, score: str = "dot", tokenizer=public_tokenizer) -> DataFrame:
    """Pieces of all documents with the sequence and place of each; capacities None don't bind."""
    return packed_pieces(cut(pieces_of(docs, capacity, tokenizer), "pieces"), capacity, documents, cost, score)
