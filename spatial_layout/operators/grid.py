"""Domain, patches of the writers, aligned and free aggregation grids."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.expressions import AXES, bounds, cell_index, edge_index, flat_index
from ..functions.model import Decomposition, Domain, PartitionFactor, cells_for


def domain_of(df: DataFrame) -> Domain:
    """Global bounds: one scan of three columns, six numbers to the driver."""
    r = df.select(*(F.col(a).cast("double").alias(a) for a in AXES)).agg(*bounds()).first()
    return Domain(tuple(r[f"lo_{a}"] for a in AXES), tuple(r[f"hi_{a}"] for a in AXES))


def assign_patch(df: DataFrame, domain: Domain, decomp: Decomposition) -> DataFrame:
    """Adds ix, iy, iz and patch_id (the writer's rank); narrow."""
    for a, lo, hi, n in zip(AXES, domain.lo, domain.hi, decomp.n, strict=True):
        df = df.withColumn(f"i{a}", cell_index(F.col(a), lo, hi, n))
    return df.withColumn("patch_id", flat_index([F.col(f"i{a}") for a in AXES], decomp.n))


def patch_extents(df: DataFrame) -> DataFrame:
    """Tight box and count of every patch that has particles."""
    return df.groupBy("patch_id").agg(*bounds(), F.count("*").alias("n"))


def aligned_id(decomp: Decomposition, factor: PartitionFactor) -> Column:
    """Partition of a patch from its index alone; no coordinates are read."""
    n = cells_for(decomp, factor)
    return flat_index([F.floor(F.col(f"i{a}") / p) for a, p in zip(AXES, factor.p, strict=True)], n)


def assign_aligned(df: DataFrame, decomp: Decomposition, factor: PartitionFactor) -> DataFrame:
    return df.withColumn("agg_id", aligned_id(decomp, factor))


def assign_by_position(df: DataFrame, edges: list[list[float]]) -> DataFrame:
    """Partition of every particle by its position between arbitrary edges."""
    n = tuple(len(e) - 1 for e in edges)
    return df.withColumn("agg_id", flat_index([edge_index(F.col(a), e) for a, e in zip(AXES, edges, strict=True)], n))


def uniform_edges(domain: Domain, n: tuple[int, int, int], shift: float = 0.0) -> list[list[float]]:
    """Edges of equal cells; inner edges may be shifted by a share of a cell, the outer ones stay."""
    out = []
    for lo, hi, k in zip(domain.lo, domain.hi, n, strict=True):
        step = (hi - lo) / k
        out.append([lo, *(lo + step * (i + shift) for i in range(1, k)), hi])
    return out


def agg_grid(spark: SparkSession, domain: Domain, decomp: Decomposition, factor: PartitionFactor) -> DataFrame:
    """Boxes of the aligned grid, one row for each partition; generated, not collected."""
    n = cells_for(decomp, factor)
    df = spark.range(n[0] * n[1] * n[2]).select(F.col("id").cast("int").alias("agg_id"))
    at = {"x": F.col("agg_id") % n[0], "y": F.floor(F.col("agg_id") / n[0]) % n[1], "z": F.floor(F.col("agg_id") / (n[0] * n[1]))}
    for a, lo, hi, k, p in zip(AXES, domain.lo, domain.hi, decomp.n, factor.p, strict=True):
        step = (hi - lo) / k
        df = df.withColumn(f"j{a}", at[a].cast("int"))
        df = df.withColumn(f"lo_{a}", F.lit(lo) + F.col(f"j{a}") * F.lit(p * step))
        df = df.withColumn(f"hi_{a}", F.lit(lo) + F.least((F.col(f"j{a}") + 1) * p, F.lit(k)) * F.lit(step))
    return df


def intersections(patches: DataFrame, edges: list[list[float]]) -> DataFrame:
    """(patch_id, agg_id) of every partition that a patch's box meets: index ranges, exploded, so no range join is needed."""
    n = tuple(len(e) - 1 for e in edges)
    for a, e in zip(AXES, edges, strict=True):
        patches = patches.withColumn(f"j{a}", F.explode(F.sequence(edge_index(F.col(f"lo_{a}"), e), edge_index(F.col(f"hi_{a}"), e))))
    return patches.select("patch_id", flat_index([F.col(f"j{a}") for a in AXES], n).alias("agg_id"))
