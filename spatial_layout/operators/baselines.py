"""What the layout is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.expressions import AXES, cell_index, flat_index, in_box
from ..functions.model import Box, Decomposition, Domain, PartitionFactor, file_count
from ..sources.stage import cut, passing_shuffles
from . import grid, lod, reader
from .aggregators import uniform_rank
from .writer import LayoutConfig, write_layout


def file_per_patch(df: DataFrame, domain: Domain, decomp: Decomposition) -> DataFrame:
    """One file for each writer in the own format: partition and patch are the same."""
    return grid.assign_aligned(grid.assign_patch(df, domain, decomp), decomp, PartitionFactor.per_patch())


def raw_per_writer(df: DataFrame, path: str, n: int) -> None:
    """n plain files, one in the folder of each writer, neither ordered nor indexed; a task writes those of several writers.

    Rows are dealt in turn, each input partition beginning with a writer of its own.
    """
    tasks = min(n, 2 * df.sparkSession.sparkContext.defaultParallelism)
    row = F.monotonically_increasing_id()
    start = F.floor(F.spark_partition_id() * 0.6180339887498949 * n)
    dealt = df.withColumn("writer", F.pmod(row.bitwiseAND((1 << 33) - 1) + start, F.lit(n)).cast("int"))
    moved = dealt.withColumn("task", F.floor(F.col("writer").cast("long") * tasks / n).cast("int")).repartitionById(tasks, F.col("task")).drop("task")
    with passing_shuffles(df.sparkSession):
        moved.write.partitionBy("writer").parquet(path)


def raw_shared(df: DataFrame, path: str, most: int | None = None) -> None:
    """One plain file of any number of rows, which one task streams; a given `most` refuses larger tables."""
    if most is not None and df.count() > most:
        raise ValueError(f"a single shared file is limited to {most} rows")
    df.coalesce(1).write.parquet(path)


def segments(df: DataFrame, k: int) -> DataFrame:
    """patch_id, n, first_row, gatherer: where each writer's rows begin in one shared array of all, and which of k gatherers that place is in.

    Writers are in order of their number, gatherers hold equal shares of the array, without regard to space.
    """
    counts = df.groupBy("patch_id").agg(F.count("*").alias("n"))
    # a row for each writer
    before = F.coalesce(F.sum("n").over(Window.orderBy("patch_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    placed = counts.withColumn("first_row", before)
    return placed.withColumn("gatherer", F.floor(F.col("first_row") * k / F.sum("n").over(Window.partitionBy())).cast("int"))


def collective(df: DataFrame, path: str, k: int) -> None:
    """A collective write in two phases: writers (patch_id) send to k gatherers, these write their part of one shared array.

    data holds the array as one folder whose files follow each other, segments where each writer's rows
    begin in it. One file that several tasks write at offsets is nothing that Spark's writers can make.
    """
    at = cut(segments(df, k), "segments")
    moved = df.join(at.select("patch_id", "gatherer"), "patch_id").repartitionById(k, F.col("gatherer"))
    with passing_shuffles(df.sparkSession):
        moved.sortWithinPartitions("patch_id").drop("gatherer").write.parquet(f"{path}/data")
    at.coalesce(1).write.parquet(f"{path}/segments")


def rank_groups(df: DataFrame, ranks: int, k: int, how: str = "contiguous") -> DataFrame:
    """Adds agg_id: writers grouped by number, without regard to space."""
    r = F.col("patch_id")
    group = {"contiguous": F.floor(r.cast("long") * k / ranks), "strided": r % k, "hashed": F.pmod(F.conv(F.substring(F.md5(r.cast("string")), 1, 8), 16, 10).cast("long"), F.lit(k))}[how]
    return df.withColumn("agg_id", group.cast("int"))


def dump_then_convert(df: DataFrame, path: str, cfg: LayoutConfig) -> None:
    """An unstructured dump, read back by a conversion job."""
    df.write.parquet(f"{path}/dump")
    write_layout(df.sparkSession.read.parquet(f"{path}/dump"), f"{path}/layout", cfg)


def read_no_index(layout: reader.Layout, boxes: DataFrame) -> DataFrame:
    """Every reader reads all files and picks its particles; boxes are few and stated."""
    test = " and ".join(f"{a} between qlo_{a} and qhi_{a}" for a in AXES)
    return layout.data.join(F.broadcast(boxes), F.expr(test))


def static_grid(spark: SparkSession, counts: DataFrame, decomp: Decomposition, factor: PartitionFactor) -> DataFrame:
    """All partitions of the whole domain with their aggregators, empty ones too."""
    files = file_count(decomp, factor)
    every = spark.range(files).select(F.col("id").cast("int").alias("agg_id"))
    df = every.join(counts.groupBy("agg_id").agg(F.sum("n").alias("n")), "agg_id", "left")
    return df.select("agg_id", F.coalesce("n", F.lit(0)).alias("n"), uniform_rank(F.col("agg_id"), decomp.ranks, files).alias("aggregator_rank"))


def representative_levels(df: DataFrame, domain: Domain, levels: list[int]) -> DataFrame:
    """Coarse levels of additional particles: the mean of every occupied voxel of b^3, for each b."""
    out = None
    for level, b in enumerate(levels):
        cell = flat_index([cell_index(F.col(a), lo, hi, b) for a, lo, hi in zip(AXES, domain.lo, domain.hi, strict=True)], (b, b, b))
        part = df.groupBy(cell.alias("voxel")).agg(*(F.avg(a).alias(a) for a in AXES), F.count("*").alias("stands_for"))
        part = part.select(F.lit(level).alias("level"), "voxel", *AXES, "stands_for")
        out = part if out is None else out.unionByName(part)
    return out


def prefix_unshuffled(df: DataFrame, arrival: str) -> DataFrame:
    """Adds lod_pos by order of arrival. The order is global, so ranks are offsets of ranges of arrival, not one sorted task."""
    lo, hi, n = df.agg(F.min(arrival), F.max(arrival), F.count("*")).first()
    spans = max(1, -(-n // lod.RANKED))
    span = F.least(F.floor((F.col(arrival) - F.lit(lo or 0)) * spans / F.lit(max(1, (hi or 0) - (lo or 0)))), F.lit(spans - 1))
    return lod.ranked_by_ranges(df, span, arrival).withColumnRenamed("rank_", "lod_pos")


def brute_box(df: DataFrame, box: Box) -> DataFrame:
    """The truth that box reads are held against: a plain filter."""
    return df.where(in_box(box))
