"""Writing a layout: route, exchange, reorder, write, index, publish."""

from __future__ import annotations

import json
from contextlib import contextmanager
from dataclasses import asdict, dataclass

from py4j.protocol import Py4JJavaError
from pyspark.errors import PySparkException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.expressions import lod_key
from ..functions.model import Decomposition, Domain, PartitionFactor, cells_for, file_count
from ..sources.stage import cut, passing_shuffles, settings
from . import adaptive, exchange, grid, lod, metadata


@dataclass(frozen=True)
class LayoutConfig:
    decomp: Decomposition = Decomposition(8, 8, 8)
    factor: PartitionFactor = PartitionFactor(2, 2, 2)
    seed: int = 42
    attrs: tuple[str, ...] = ()
    row_group_bytes: int = 8 << 20
    #: Rows that one task sorts and writes, about; larger partitions become several files of key ranges.
    split_rows: int = 8_000_000


def routed(df: DataFrame, cfg: LayoutConfig, domain: Domain | None = None) -> tuple[DataFrame, Domain]:
    """Particles with patch and partition; a given domain spares a scan."""
    domain = domain or grid.domain_of(df)
    return grid.assign_aligned(grid.assign_patch(df, domain, cfg.decomp), cfg.decomp, cfg.factor), domain


def logical_layout(df: DataFrame, cfg: LayoutConfig, domain: Domain | None = None) -> DataFrame:
    """The rows of the files with their places, not written: one exchange, one local sort."""
    df, _ = routed(df, cfg, domain)
    files = file_count(cfg.decomp, cfg.factor)
    return lod.reorder(exchange.exchange(df, files), seed=cfg.seed)


def placed(df: DataFrame, files: int, cfg: LayoutConfig, counts: DataFrame | None = None) -> DataFrame:
    """Rows (agg_id) exchanged and in order, with lod_key and lod_pos.

    Each partition goes to one task, several small ones together; those of over cfg.split_rows rows go
    to several by ranges of the order key, very many small ranges together. Without counts (agg_id, n), only a table with that many
    rows is counted by partition.
    """
    rows = df.count() if counts is None else counts.agg(F.sum("n")).first()[0] or 0
    if rows > cfg.split_rows:
        counts = df.groupBy("agg_id").agg(F.count("*").alias("n")) if counts is None else counts
        if counts.where(F.col("n") > cfg.split_rows).limit(1).count():
            return exchange.reorder_in_parts(df, counts, cfg.split_rows, lod_key(cfg.seed))
    tasks = max(1, min(files, max(2 * df.sparkSession.sparkContext.defaultParallelism, rows // exchange.TASK_ROWS)))
    return exchange.reorder_in_runs(df, files, tasks, lod_key(cfg.seed), rows)


ROUTING = ("ix", "iy", "iz", "patch_id")


def write_partitions(df: DataFrame, path: str, files: int, cfg: LayoutConfig, more: dict | None = None, counts: DataFrame | None = None) -> None:
    """Rows that have agg_id (0 to files - 1) as data files by partition, their index, then the marker that publishes both.

    Aggregators are spread over all ranks by the number of files there are, so that partitions
    that were dropped leave no rank idle. The window sorts a partition in its task and the writer
    keeps that order, so a file's rows stand by lod_pos and row groups carry its ranges.
    """
    done = placed(df, files, cfg, counts).drop(*ROUTING)
    with passing_shuffles(df.sparkSession):
        done.write.partitionBy("agg_id").option("parquet.block.size", cfg.row_group_bytes).option("compression", "zstd").parquet(f"{path}/data")
    write_index(df.sparkSession, path, files, cfg)
    publish(df.sparkSession, path, {"config": asdict(cfg), "files": files} | (more or {}))


def write_layout(df: DataFrame, path: str, cfg: LayoutConfig, domain: Domain | None = None) -> None:
    """A layout by the aligned static grid."""
    df, domain = routed(df, cfg, domain)
    write_partitions(df, path, file_count(cfg.decomp, cfg.factor), cfg, {"domain": asdict(domain)})


def write_aligned(patches: DataFrame, path: str, cfg: LayoutConfig) -> None:
    """A layout of input that is stored by patch (patch_id): partitions follow from the patch, so no coordinate is read to route."""
    write_partitions(exchange.merge_aligned(patches, cfg.decomp, cfg.factor), path, file_count(cfg.decomp, cfg.factor), cfg)


def write_by_edges(df: DataFrame, path: str, edges: list[list[float]], cfg: LayoutConfig) -> None:
    """A layout by a grid of any edges, aligned with patches or not; partitions without rows get no file."""
    df = grid.assign_by_position(df.drop("agg_id"), edges)
    counts = df.groupBy("agg_id").agg(F.count("*").alias("n"))
    write_numbered(df, path, counts, cfg, {"edges": edges})


def write_by_patches(df: DataFrame, path: str, plan: DataFrame, cfg: LayoutConfig, more: dict | None = None) -> None:
    """A layout by a plan (patch_id, agg_id, n) over occupied patches; df has patch_id."""
    counts = plan.groupBy("agg_id").agg(F.sum("n").alias("n"))
    write_numbered(df.drop("agg_id").join(plan.select("patch_id", "agg_id"), "patch_id"), path, counts, cfg, more)


def write_numbered(df: DataFrame, path: str, counts: DataFrame, cfg: LayoutConfig, more: dict | None = None) -> None:
    """Partitions with rows get numbers without gaps in order of their own, and only they get files."""
    kept = cut(adaptive.drop_empty(counts).select("agg_id", "new_id", "n"), "partitions")
    df = df.join(kept.drop("n"), "agg_id").drop("agg_id").withColumnRenamed("new_id", "agg_id")
    write_partitions(df, path, kept.count(), cfg, more, kept.select(F.col("new_id").alias("agg_id"), "n"))


SCHEMES = ("static", "keep_factor", "keep_count", "regions", "balanced")


def write_adaptive(df: DataFrame, path: str, cfg: LayoutConfig, scheme: str = "keep_factor", domain: Domain | None = None) -> None:
    """A layout whose grid follows the occupied patches.

    static drops empty partitions of the whole grid, keep_factor and keep_count lay partitions of the
    same size, or as many, over the occupied region, regions lays a grid over each connected group
    of patches, balanced splits patches by rows into as many partitions as the static grid has.
    What is exchanged to agree on the grid is a row for each occupied patch.
    """
    if scheme not in SCHEMES:
        raise ValueError(f"unknown scheme {scheme}")
    domain = domain or grid.domain_of(df)
    df = grid.assign_patch(df, domain, cfg.decomp)
    patch = cut(adaptive.patch_summary(df), "patches")
    if scheme in ("keep_factor", "keep_count"):
        lo, hi = adaptive.occupied(patch)
        if scheme == "keep_count":
            write_by_edges(df, path, adaptive.region_edges(domain, cfg.decomp, lo, hi, cells_for(cfg.decomp, cfg.factor)), cfg)
            return
        plan = adaptive.assign_keep_factor(patch, lo, hi, cfg.factor)
    elif scheme == "static":
        plan = grid.assign_aligned(patch, cfg.decomp, cfg.factor)
    elif scheme == "regions":
        plan = adaptive.assign_by_region(patch, cfg.factor)
    else:
        leaves = adaptive.balanced(patch, file_count(cfg.decomp, cfg.factor))
        plan = leaves.select("patch_id", F.col("leaf").alias("agg_id"), "n")
    write_by_patches(df, path, plan, cfg, {"domain": asdict(domain), "scheme": scheme})


def write_timesteps(df: DataFrame, step: str, path: str, cfg: LayoutConfig) -> None:
    """One layout for all timesteps: files by (timestep, partition), places within each file, an index of both, a marker."""
    df, domain = routed(df, cfg)
    key = F.concat_ws("/", F.col(step).cast("string"), F.col("agg_id").cast("string"))
    df = df.withColumn("file_key", key)
    done = lod.reorder(df.repartition("file_key"), by="file_key", seed=cfg.seed).drop(*ROUTING, "file_key")
    done.write.partitionBy(step, "agg_id").parquet(f"{path}/data")
    files = file_count(cfg.decomp, cfg.factor)
    write_index(df.sparkSession, path, files, cfg, (step, "agg_id"))
    publish(df.sparkSession, path, {"config": asdict(cfg), "domain": asdict(domain), "files": files, "step": step})


@contextmanager
def footers_answer(spark: SparkSession):
    """While it lasts, least and largest values and counts by partition columns come from the footers of Parquet files.

    A task lists many folders and reads many footers, as thousands of tasks take longer than what they do.
    """
    tasks = 4 * spark.sparkContext.defaultParallelism
    names = {
        "spark.sql.sources.useV1SourceList": "",
        "spark.sql.parquet.aggregatePushdown": "true",
        "spark.sql.sources.parallelPartitionDiscovery.parallelism": str(tasks),
        "spark.sql.files.minPartitionNum": str(tasks),
        "spark.sql.files.maxPartitionBytes": "1g",
        "spark.sql.files.openCostInBytes": "1m",
    }
    with settings(spark, names):
        yield


def write_index(spark: SparkSession, path: str, files: int, cfg: LayoutConfig, by: tuple[str, ...] = ("agg_id",)) -> None:
    """The index of the files that were written, from their footers; from their rows where a column has no statistics (NaN)."""
    build = lambda: metadata.build(spark.read.parquet(f"{path}/data"), cfg.decomp.ranks, files, cfg.attrs, by)
    out = f"{path}/index"
    try:
        with footers_answer(spark):
            build().coalesce(1).write.parquet(out)
    except (PySparkException, Py4JJavaError):  # no statistics; whatever else fails, fails again
        build().coalesce(1).write.mode("overwrite").parquet(out)


def publish(spark: SparkSession, path: str, marker: dict) -> None:
    spark.range(1, numPartitions=1).select(F.lit(json.dumps(marker)).alias("value")).write.text(f"{path}/published")


def published(spark: SparkSession, path: str) -> dict:
    """What the marker says; reading fails for a layout that was never published."""
    return json.loads(spark.read.text(f"{path}/published").first()[0])
