"""Count messages, buffers and the exchange itself."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.model import Decomposition, PartitionFactor
from ..sources.stage import cut
from .grid import aligned_id


def count_messages(df: DataFrame) -> DataFrame:
    """rank, agg_id, n: what each writer will send where; combined before the shuffle."""
    return df.groupBy(F.col("patch_id").alias("rank"), "agg_id").agg(F.count("*").alias("n"))


def buffer_plan(counts: DataFrame) -> DataFrame:
    """Adds row_offset, where a sender's rows begin in its aggregator's buffer."""
    before = Window.partitionBy("agg_id").orderBy("rank").rowsBetween(Window.unboundedPreceding, -1)
    return counts.withColumn("row_offset", F.coalesce(F.sum("n").over(before), F.lit(0)))


def exchange(df: DataFrame, partitions: int) -> DataFrame:
    """Every particle to the task of its partition: one exchange, exactly one partition a task."""
    return df.repartitionById(partitions, F.col("agg_id"))


def merge_aligned(patches: DataFrame, decomp: Decomposition, factor: PartitionFactor) -> DataFrame:
    """For input stored by patch (a partition column patch_id): its agg_id without any exchange."""
    i = F.col("patch_id")
    df = patches.withColumn("ix", i % decomp.nx).withColumn("iy", F.floor(i / decomp.nx) % decomp.ny).withColumn("iz", F.floor(i / (decomp.nx * decomp.ny)))
    return df.withColumn("agg_id", aligned_id(decomp, factor))


def split_oversize(df: DataFrame, counts: DataFrame, most: int, key: str = "lod_key") -> DataFrame:
    """Adds parts and sub: partitions of over `most` rows fall into parts by ranges of the order key, so that parts keep the order."""
    size = counts.groupBy("agg_id").agg(F.ceil(F.sum("n") / most).cast("int").alias("parts"))
    at = F.conv(F.substring(key, 1, 8), 16, 10).cast("double") / F.lit(float(1 << 32))
    return df.join(size, "agg_id").withColumn("sub", F.floor(at * F.col("parts")).cast("int"))


def part_offsets(parts: DataFrame) -> DataFrame:
    """agg_id, sub, base: rows of a partition in the parts before, from rows (agg_id, sub, rows_)."""
    before = Window.partitionBy("agg_id").orderBy("sub").rowsBetween(Window.unboundedPreceding, -1)
    return parts.withColumn("base", F.coalesce(F.sum("rows_").over(before), F.lit(0))).drop("rows_")


def position_in_parts(df: DataFrame, key: str = "lod_key") -> DataFrame:
    """lod_pos over all parts of a partition: rank in the part plus the rows of the parts before."""
    base = part_offsets(df.groupBy("agg_id", "sub").agg(F.count("*").alias("rows_")))
    own = Window.partitionBy("agg_id", "sub").orderBy(key, "particle_key")
    return df.withColumn("rank_", F.row_number().over(own) - 1).join(base, ["agg_id", "sub"]).withColumn("lod_pos", F.col("rank_") + F.col("base")).drop("rank_", "base")


#: Rows of a task from which on a sort by a number spares more than it takes.
PRESORTED = 500_000


def nearly_ordered(df: DataFrame) -> DataFrame:
    """Rows sorted in their task by one number of agg_id and the first digits of lod_key.

    Such a sort compares no rows, and the window's own sort then compares each row with the next one, instead of
    comparing by both keys as text over and over; ties and what the number leaves out are its work, so the order is the same.
    """
    digits = F.conv(F.substring("lod_key", 1, 10), 16, 10).cast("long")
    return df.sortWithinPartitions(F.shiftleft(F.col("agg_id").cast("long"), 40).bitwiseOR(digits))


def reorder_in_runs(df: DataFrame, partitions: int, tasks: int, key: Column, rows: int = 0) -> DataFrame:
    """Rows (agg_id) exchanged so that each task has a run of whole partitions, and in order, with lod_key and lod_pos.

    The order key is made where rows arrive, so that it isn't exchanged. `rows` is about how many there are, which only
    decides how they are sorted.
    """
    task = F.floor(F.col("agg_id").cast("long") * tasks / partitions).cast("int")
    moved = df.withColumn("task", task).repartitionById(tasks, F.col("task")).withColumn("lod_key", key)
    if rows > PRESORTED * tasks:
        moved = nearly_ordered(moved)
    own = Window.partitionBy("agg_id", "task").orderBy("lod_key", "particle_key")
    return moved.withColumn("lod_pos", F.row_number().over(own).cast("long") - 1).drop("task")


#: Parts that get a task each; of more parts several share one, up to about TASK_ROWS rows.
PARTS, TASK_ROWS = 512, 100_000


def tasks_of_parts(sizes: DataFrame) -> tuple[DataFrame, int]:
    """agg_id, sub, task, base: runs of parts (agg_id, sub, rows_) by task, and the rows of a partition before its first part there."""
    n, rows = sizes.agg(F.count("*"), F.coalesce(F.sum("rows_"), F.lit(0))).first()
    tasks = min(n, max(PARTS, rows // TASK_ROWS))
    parts = part_offsets(sizes.withColumn("own", F.col("rows_")))
    order = Window.orderBy("agg_id", "sub")  # over a row for each part
    if tasks == n:
        return parts.withColumn("task", (F.row_number().over(order) - 1).cast("int")).drop("own"), tasks
    before = F.sum("own").over(order.rowsBetween(Window.unboundedPreceding, 0)) - F.col("own")
    parts = parts.withColumn("task", F.floor(before * tasks / rows).cast("int")).drop("own")
    return parts.withColumn("base", F.min("base").over(Window.partitionBy("agg_id", "task"))), tasks


def reorder_in_parts(df: DataFrame, counts: DataFrame, most: int, key: Column) -> DataFrame:
    """Rows (agg_id) exchanged by parts and in order, with lod_key and lod_pos over the whole partition.

    The parts and the rows before each are counted first, so particles still move once. A part has a task, or
    shares it with its neighbours where there are very many small ones.
    """
    parts = split_oversize(df.withColumn("lod_key", key), counts, most).drop("lod_key")
    base, tasks = tasks_of_parts(cut(parts.groupBy("agg_id", "sub").agg(F.count("*").alias("rows_")), "sizes"))
    base = cut(base, "parts")  # a row for each part
    moved = parts.drop("parts").join(base, ["agg_id", "sub"]).repartitionById(max(1, tasks), F.col("task")).withColumn("lod_key", key)
    own = Window.partitionBy("agg_id", "task").orderBy("lod_key", "particle_key")
    return moved.withColumn("lod_pos", (F.row_number().over(own) - 1 + F.col("base")).cast("long")).drop("sub", "task", "base")
