"""Streams: timesteps as they arrive, counts in windows, extents over time, replays, levels."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.expressions import AXES, bounds
from ..functions.model import Domain
from ..operators import grid, lod
from ..operators.writer import LayoutConfig


def with_time(df: DataFrame, ts: str = "ts", late: str = "1 day") -> DataFrame:
    """A watermark needs a zoned timestamp; the session's zone is UTC."""
    return df.withColumn("at", F.col(ts).cast("timestamp")).withWatermark("at", late)


def counts(df: DataFrame, domain: Domain, cfg: LayoutConfig, window: str = "1 day", slide: str | None = None) -> DataFrame:
    """Rows of each partition in tumbling or sliding windows of a stream that has `at`."""
    df = grid.assign_aligned(grid.assign_patch(df, domain, cfg.decomp), cfg.decomp, cfg.factor)
    return df.groupBy(F.window("at", window, slide or window).alias("w"), "agg_id").agg(F.count("*").alias("n"))


def session_counts(df: DataFrame, domain: Domain, cfg: LayoutConfig, gap: str = "6 hours") -> DataFrame:
    df = grid.assign_aligned(grid.assign_patch(df, domain, cfg.decomp), cfg.decomp, cfg.factor)
    return df.groupBy("agg_id", F.session_window("at", gap).alias("w")).agg(F.count("*").alias("n"))


def running_extents(df: DataFrame, domain: Domain, cfg: LayoutConfig) -> DataFrame:
    """Extents and counts of patches so far, for grids that adapt over time (update or complete mode)."""
    return grid.assign_patch(df, domain, cfg.decomp).groupBy("patch_id", "ix", "iy", "iz").agg(*bounds(), F.count("*").alias("n"))


def without_replays(df: DataFrame) -> DataFrame:
    return df.dropDuplicatesWithinWatermark(["particle_key"])


def layout_writer(df: DataFrame, domain: Domain, path: str, checkpoint: str, cfg: LayoutConfig, step: str = "1 day"):
    """Writes every micro batch by (timestep, batch, partition); a batch that runs again replaces its own files.

    Late rows within the watermark land in the sub-file of their batch; the index of a timestep is
    the union of the index rows of its batches.
    """

    def write(batch: DataFrame, number: int) -> None:
        batch = batch.withColumn("timestep", F.date_trunc(step.split()[1], "at").cast("date"))
        batch = grid.assign_aligned(grid.assign_patch(batch, domain, cfg.decomp), cfg.decomp, cfg.factor)
        batch = batch.withColumn("file_key", F.concat_ws("/", F.col("timestep").cast("string"), F.col("agg_id").cast("string")))
        done = lod.reorder(batch.repartition("file_key"), by="file_key", seed=cfg.seed).drop("ix", "iy", "iz", "patch_id", "file_key", "at")
        done.write.mode("overwrite").partitionBy("timestep", "agg_id").parquet(f"{path}/data/batch={number}")
        written = batch.sparkSession.read.parquet(f"{path}/data/batch={number}")
        index = written.groupBy("timestep", "agg_id").agg(*bounds(AXES), F.count("*").alias("n"))
        index.coalesce(1).write.mode("overwrite").parquet(f"{path}/index/batch={number}")

    return df.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def levels_as_stream(spark, path: str, schema):
    """A layout stored by level, one file a trigger: progressive refinement as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)
