"""Level-of-detail order, stored once, and the quotas that readers take of it."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.expressions import AXES, cell_index, flat_index, level_of, lod_key
from ..functions.model import Domain, LodSpec, level_bounds


def reorder(df: DataFrame, by: str = "agg_id", seed: int = 42, key: Column | None = None) -> DataFrame:
    """Adds lod_key and lod_pos, a random order of each file whose prefixes are samples."""
    df = df.withColumn("lod_key", lod_key(seed) if key is None else key)
    return df.withColumn("lod_pos", F.row_number().over(Window.partitionBy(by).orderBy("lod_key", "particle_key")).cast("long") - 1)


def reorder_stratified(df: DataFrame, domain: Domain, bins: int = 16, by: str = "agg_id", seed: int = 42) -> DataFrame:
    """Order by density: the k-th particle of every micro cell of a file before any (k+1)-th."""
    cell = flat_index([cell_index(F.col(a), lo, hi, bins) for a, lo, hi in zip(AXES, domain.lo, domain.hi, strict=True)], (bins, bins, bins))
    df = df.withColumn("lod_key", lod_key(seed)).withColumn("micro", cell)
    df = df.withColumn("turn", F.row_number().over(Window.partitionBy(by, "micro").orderBy("lod_key", "particle_key")))
    order = Window.partitionBy(by).orderBy("turn", "lod_key", "particle_key")
    return df.withColumn("lod_pos", F.row_number().over(order).cast("long") - 1).drop("micro", "turn")


def quotas(index: DataFrame, total: int, spec: LodSpec, level: int) -> DataFrame:
    """Adds quota to each file's row: its proportional share of the cumulative size of the level."""
    c = cumulative(total, spec, level)
    return index.withColumn("quota", F.floor(F.lit(c) * F.col("n") / F.lit(max(total, 1))).cast("long"))


def cumulative(total: int, spec: LodSpec, level: int) -> int:
    got = level_bounds(total, spec)
    return 0 if level < 0 or not got else got[min(level, len(got) - 1)]


def with_level(df: DataFrame, total: int, spec: LodSpec, pos: str = "lod_pos") -> DataFrame:
    return df.withColumn("level", level_of(F.col(pos), level_bounds(total, spec)))


def read_proportional(layout: DataFrame, index: DataFrame, total: int, spec: LodSpec, level: int, after: int = -1) -> DataFrame:
    """Prefix of every file up to its quota at the level, without what was taken up to level `after`."""
    q = quotas(index, total, spec, level).select("agg_id", "quota")
    p = quotas(index, total, spec, after).select("agg_id", F.col("quota").alias("had")) if after >= 0 else q.select("agg_id", F.lit(0).cast("long").alias("had"))
    # the index has one row a file; beyond the broadcast threshold Spark joins it otherwise
    return layout.join(q.join(p, "agg_id"), "agg_id").where("lod_pos < quota and lod_pos >= had").drop("quota", "had")


def read_quotas(layout: DataFrame, quotas: DataFrame) -> DataFrame:
    """Prefix of every file up to the quota of its row (agg_id, quota)."""
    return layout.join(quotas.select("agg_id", "quota"), "agg_id").where("lod_pos < quota").drop("quota")


#: Up to so many rows the least keys are taken by a top-k; beyond by a bound on the key.
TOP = 100_000


def read_global(layout: DataFrame, total: int, spec: LodSpec, level: int, top: int = TOP) -> DataFrame:
    """The particles with the least order keys over all files, exactly the cumulative size: a union of prefixes.

    A large prefix is a range of keys, which scans push down, plus a top-k of the one key bin where
    it ends; bins are counted first (65 536 of them at most).
    """
    c = cumulative(total, spec, level)
    if c <= top:
        return layout.orderBy("lod_key", "particle_key").limit(c)
    bins = layout.groupBy(F.substring("lod_key", 1, 4).alias("bin")).count().orderBy("bin").collect()
    before = 0
    for r in bins:
        if before + r["count"] >= c:
            last = layout.where(F.col("lod_key").startswith(r["bin"])).orderBy("lod_key", "particle_key").limit(c - before)
            return layout.where(F.col("lod_key") < r["bin"]).unionByName(last)
        before += r["count"]
    return layout


#: Rows that a task ranks, about, where ranks run over all files.
RANKED = 1_000_000


def ranked_by_ranges(df: DataFrame, span: Column, *order: str) -> DataFrame:
    """Adds rank_ from 0 over all rows by `order`, of which span is an ascending coarse form: ranks within spans, and their offsets."""
    df = df.withColumn("span", span)
    size = df.groupBy("span").agg(F.count("*").alias("rows_"))
    # a row for each span: their number follows that of rows / RANKED
    base = size.withColumn("base", F.coalesce(F.sum("rows_").over(Window.orderBy("span").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("rows_")
    own = F.row_number().over(Window.partitionBy("span").orderBy(*order)) - 1
    return df.withColumn("rank_", own).join(base, "span").withColumn("rank_", F.col("rank_") + F.col("base")).drop("span", "base")


def places(data: DataFrame, total: int | None = None) -> DataFrame:
    """Adds place, the rank in the order over all files; keys are spread evenly, so ranges of their first digits are even too."""
    total = data.count() if total is None else total
    digits = max(1, math.ceil(math.log(max(1, total / RANKED), 16)) + 1)
    span = F.conv(F.substring("lod_key", 1, digits), 16, 10).cast("long")
    return ranked_by_ranges(data, span, "lod_key", "particle_key").withColumnRenamed("rank_", "place")


def read_per_reader(layout: DataFrame, readers: DataFrame, spec: LodSpec, level: int) -> DataFrame:
    """Each reader takes first * scale^l a level of its own files (agg_id, reader_id), in turn by place in the file."""
    quota = sum(spec.first * spec.scale**i for i in range(level + 1))
    own = Window.partitionBy("reader_id").orderBy("lod_pos", "agg_id")
    # a reader never needs more of a file than its whole quota: the bound is pushed to the scan
    df = layout.where(F.col("lod_pos") < quota).join(readers.select("agg_id", "reader_id"), "agg_id")
    return df.withColumn("turn", F.row_number().over(own)).where(F.col("turn") <= quota).drop("turn")
