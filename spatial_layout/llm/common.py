"""Shared pieces of the corpus operators: stage tables, components, shingles."""

from __future__ import annotations

import pickle
import tempfile
import uuid
from collections.abc import Callable
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.stage import passing_shuffles, settings


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or one of our own if unset."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        at = held.get() if held.isDefined() else None
    if not at:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        at = "file://" + tempfile.mkdtemp(prefix="stages-")
        spark.sparkContext.setCheckpointDir(at)
    return at.rstrip("/")


#: Rows that a stage hands to Python at a time: whole texts, so fewer than Spark's default.
BATCH = 1024


@contextmanager
def small_batches(spark: SparkSession):
    """Arrow batches of BATCH rows while an action runs; the session's own setting comes back after it."""
    with settings(spark, {"spark.sql.execution.arrow.maxRecordsPerBatch": BATCH}):
        yield


def cut(df: DataFrame, name: str) -> DataFrame:
    """Write df as a stage table in the shared folder and read it back, so that lineage ends there.

    A lost executor costs only tasks of the current stage. The table stays until the folder is
    cleaned, as checkpoints do; what was shuffled for it is deleted once it is written.
    """
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    with small_batches(df.sparkSession), passing_shuffles(df.sparkSession):
        df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.stage_path = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete stage tables from cut() that nothing reads any more."""
    for t in tables:
        path = t.sparkSession._jvm.org.apache.hadoop.fs.Path(t.stage_path)
        path.getFileSystem(t.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


#: Bits of a membership filter for each key, and at most; a full filter lets all keys pass.
FILTER_BITS, FILTER_MOST = 16, 1 << 28
#: Bits of a filter that one task makes.
FILTER_PART = 1 << 20


def membership(keys: DataFrame) -> Callable:
    """A filter of the distinct longs of a one-column table: tasks call the result to get f(array) -> mask.

    No key of the table is missed, few others pass. The filter's size follows the number of keys up to
    FILTER_MOST bits (32 MB), so what is broadcast is bounded; its parts are made in tasks.
    """
    spark, name = keys.sparkSession, keys.columns[0]
    bits = FILTER_PART
    while bits < min(FILTER_MOST, FILTER_BITS * keys.count()):
        bits *= 2

    def parts(part: pa.Table) -> pa.Table:
        at = part.column("at").to_numpy() % FILTER_PART
        mask = np.zeros(FILTER_PART, bool)
        mask[at] = True
        return pa.table({"part": pa.array([int(part.column("at")[0].as_py()) // FILTER_PART], pa.int64()), "mask": pa.array([np.packbits(mask).tobytes()], pa.binary())})

    at = F.pmod(F.col(name), F.lit(bits))
    got = keys.select(at.alias("at")).distinct().groupBy(F.floor(F.col("at") / FILTER_PART)).applyInArrow(parts, "part long, mask binary").collect()
    table = np.zeros(bits // 8, np.uint8)
    for r in got:
        table[r.part * FILTER_PART // 8 : (r.part + 1) * FILTER_PART // 8] = np.frombuffer(r.mask, np.uint8)
    held = handed_out(spark, table)

    def passing():
        bytes_ = held()

        def test(key: np.ndarray) -> np.ndarray:
            at = key & (bits - 1)
            return (bytes_[at >> 3] >> (7 - (at & 7)).astype(np.uint8)) & 1 > 0

        return test

    return passing


def handed_out(spark: SparkSession, value) -> Callable:
    """Broadcast a value of bounded size, its classes with it; tasks call the result to get it."""
    held = spark.sparkContext.broadcast(cloudpickle.dumps(value))
    return lambda: pickle.loads(held.value)


def connected_components(edges: DataFrame) -> DataFrame:
    """(a, b) links -> (node, component), component the smallest node; nodes without links are absent.

    Alternates a step that hangs larger neighbours under the smallest one with a step that does
    it for smaller neighbours, until the set of links stands still. Hubs are joined, not
    collected, so that a skewed hub is split by adaptive execution.
    """
    link = cut(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "links")
    seen = None
    while True:
        both = link.union(link.select("v", "u"))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        up = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = up.groupBy("u").agg(F.min("v").alias("m"))
        down = up.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        before, link = link, cut(low.select("u", F.col("m").alias("v")).union(down).distinct(), "links")
        discard(before)
        now = link.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == seen:
            break
        seen = now
    return link.select(F.col("u").alias("node"), F.col("v").alias("component")).union(
        link.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    )


MIX = np.uint64(0x9E3779B97F4A7C15)  # fixed value: odd multiplier near 2^64 / golden ratio


def mixed(h: np.ndarray) -> np.ndarray:
    """Finish 64-bit hashes so that all bits depend on all bits."""
    h = (h ^ (h >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)  # fixed value: odd multiplier
    return h ^ (h >> np.uint64(32))


LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
BASE = 0x5851F42D4C957F2D  # fixed value: odd multiplier of the polynomial hash
#: Bytes hashed together; a longer word is hashed in one piece.
PIECE = 1 << 18


class Powers:
    """Powers of BASE and of its inverse modulo 2^64, as many as were asked for."""

    up = down = np.ones(1, np.uint64)

    @classmethod
    def upto(cls, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls.up) < n:
            for name, base in (("up", BASE), ("down", pow(BASE, -1, 1 << 64))):
                table = np.full(n, base, np.uint64)
                table[0] = 1
                setattr(cls, name, np.cumprod(table))
        return cls.up[:n], cls.down[:n]


def words_hashed(raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Start and 64-bit hash of each word between white space, A-Z lower-cased."""
    starts, hashes, at = [np.zeros(0, np.int64)], [np.zeros(0, np.uint64)], 0
    whole = np.frombuffer(raw, np.uint8)
    while at < len(raw):
        end = min(at + PIECE, len(raw))
        if end < len(raw):
            gaps = np.flatnonzero(SPACE[whole[at:end]])
            if len(gaps):
                end = at + int(gaps[-1]) + 1
            else:
                while end < len(raw) and not SPACE[whole[end]]:
                    end += 1
        b = LOWER[whole[at:end]]
        word = ~SPACE[b]
        turn = np.flatnonzero(np.diff(np.concatenate(([False], word, [False])).astype(np.int8)))
        lo, hi = turn[::2], turn[1::2]
        up, down = Powers.upto(max(len(b), min(PIECE, len(raw))))
        total = np.zeros(len(b) + 1, np.uint64)
        np.cumsum(b * up[: len(b)], out=total[1:])
        hashes.append(mixed((total[hi] - total[lo]) * down[lo] + (hi - lo).astype(np.uint64) * MIX))
        starts.append(lo + at)
        at = end
    return np.concatenate(starts), np.concatenate(hashes)


def distinct_sorted(x: np.ndarray) -> np.ndarray:
    """Sorts x in place."""
    x.sort()
    return x[np.concatenate(([True], x[1:] != x[:-1]))] if len(x) else x


def shingle_lists(texts: list[str | None], k: int) -> list[np.ndarray]:
    """For each text the 64-bit hashes of its k-word shingles in order; fewer words count as one shingle."""
    parts = [t.encode("utf-8", "surrogatepass") if t else b"" for t in texts]
    starts, h = words_hashed(b" ".join(parts))
    bound = np.searchsorted(starts, np.cumsum([0] + [len(p) + 1 for p in parts]))
    n = max(len(h) - k + 1, 0)
    s = h[:n].copy()
    for j in range(1, k):
        s = s * MIX + h[j : n + j]
    s, out = mixed(s), []
    for lo, hi in zip(bound[:-1].tolist(), bound[1:].tolist(), strict=True):
        if hi - lo >= k:
            out.append(s[lo : hi - k + 1])
        elif hi > lo:
            out.append(np.array([xxhash.xxh3_64_intdigest(h[lo:hi].tobytes())], np.uint64))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def shingle_sets(texts: list[str | None], k: int) -> list[np.ndarray]:
    """For each text the sorted distinct hashes of its k-word shingles."""
    return [distinct_sorted(s.copy()) for s in shingle_lists(texts, k)]


def sliced(batches, rows: int = 256):
    """The same batches in smaller pieces, so that a worker never holds many texts as Python objects."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def table_of(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
