"""Cost and quality measures."""

from __future__ import annotations

import time
from collections.abc import Callable
from functools import reduce
from operator import mul

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.expressions import AXES
from ..functions.model import Decomposition, Domain, PartitionFactor, file_count
from ..sources.stage import passing_shuffles
from . import metadata, reader
from .aggregators import uniform_rank

ROW_BYTES = 124  # fixed value: 15 doubles and a float


def file_sizes(counts: DataFrame, row_bytes: int = ROW_BYTES) -> DataFrame:
    """files, bytes_min, bytes_avg, bytes_max over partitions (agg_id, n)."""
    size = counts.groupBy("agg_id").agg((F.sum("n") * row_bytes).alias("bytes"))
    return size.agg(F.count("*").alias("files"), F.min("bytes").alias("bytes_min"), F.round(F.avg("bytes"), 6).alias("bytes_avg"), F.max("bytes").alias("bytes_max"))


def comm_volume(counts: DataFrame, decomp: Decomposition, factor: PartitionFactor) -> DataFrame:
    """group_size, messages, self_messages, rows_moved: from count messages (rank, agg_id, n) and the uniform placement."""
    to = uniform_rank(F.col("agg_id"), decomp.ranks, file_count(decomp, factor))
    stay = F.col("rank") == to
    return counts.agg(
        F.lit(factor.px * factor.py * factor.pz).alias("group_size"),
        F.count("*").alias("messages"),
        F.sum(F.when(stay, 1).otherwise(0)).alias("self_messages"),
        F.sum(F.when(stay, 0).otherwise(F.col("n"))).alias("rows_moved"),
    )


def load_balance(counts: DataFrame) -> DataFrame:
    """aggregators, empty, rows_max, imbalance (largest over mean) of rows (agg_id, n), empty ones counted."""
    return counts.agg(
        F.count("*").alias("aggregators"),
        F.sum(F.when(F.col("n") == 0, 1).otherwise(0)).alias("empty"),
        F.max("n").alias("rows_max"),
        F.round(F.max("n") / F.avg("n"), 6).alias("imbalance"),
    )


def files_opened(index: DataFrame, boxes: DataFrame) -> DataFrame:
    """files and rows that each reader's box opens."""
    hit = reader.files_for_boxes(index, boxes).join(index.select("agg_id", "n"), "agg_id")
    return hit.groupBy("reader_id").agg(F.count("*").alias("files"), F.sum("n").alias("rows"))


def read_amplification(index: DataFrame, boxes: DataFrame, df: DataFrame) -> DataFrame:
    """files_opened, rows_read, rows_wanted, summed over readers."""
    opened = files_opened(index, boxes).agg(F.sum("files").alias("files_opened"), F.sum("rows").alias("rows_read"))
    test = " and ".join(f"{a} between qlo_{a} and qhi_{a}" for a in AXES)
    wanted = df.join(F.broadcast(boxes), F.expr(test)).agg(F.count("*").alias("rows_wanted"))
    return opened.join(wanted)  # one row each


def locality(index: DataFrame, domain: Domain) -> DataFrame:
    """volume, overlap: the files' boxes and their pairwise overlaps as shares of the domain (axes without width left out)."""
    axes = [(a, hi - lo) for a, lo, hi in zip(AXES, domain.lo, domain.hi, strict=True) if hi > lo]
    volume = reduce(mul, ((F.col(f"hi_{a}") - F.col(f"lo_{a}")) / F.lit(w) for a, w in axes))
    pairs = metadata.overlaps(index)
    for side in ("a", "b"):
        own = index.select(F.col("agg_id").alias(side), *(F.col(f"{e}_{x}").alias(f"{side}{e}_{x}") for x, _ in axes for e in ("lo", "hi")))
        pairs = pairs.join(own, side)
    shared = reduce(mul, ((F.least(f"ahi_{x}", f"bhi_{x}") - F.greatest(f"alo_{x}", f"blo_{x}")) / F.lit(w) for x, w in axes))
    return index.agg(F.sum(volume).alias("volume")).join(pairs.agg(F.coalesce(F.sum(shared), F.lit(0.0)).alias("overlap")))


def lod_overhead(sizes: list[int], rows: int) -> int:
    """Particles stored beyond the data itself: none, as levels are parts of it."""
    return sum(sizes) - rows


def timed(spark: SparkSession, name: str, config: str, rows: int, work: Callable[[], None], row_bytes: int = ROW_BYTES) -> DataFrame:
    """workload, config, secs, bytes, rate of a run."""
    began = time.time()
    work()
    secs = time.time() - began
    return spark.createDataFrame([(name, config, secs, rows * row_bytes, rows * row_bytes / secs)], "workload string, config string, secs double, bytes long, rate double")


def to_nowhere(df: DataFrame) -> None:
    """Runs a plan completely without keeping its rows or what it shuffled."""
    with passing_shuffles(df.sparkSession):
        df.write.format("noop").mode("overwrite").save()
