"""Aggregation grids that follow where particles are."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.expressions import AXES, bounds, flat_index, morton
from ..functions.model import Decomposition, Domain, PartitionFactor
from ..sources.stage import cut


def patch_summary(df: DataFrame) -> DataFrame:
    """Extents and count of every occupied patch with its index: one aggregate stands for the all-to-all exchange."""
    return df.groupBy("patch_id", "ix", "iy", "iz").agg(*bounds(), F.count("*").alias("n"))


def occupied_region(summary: DataFrame) -> DataFrame:
    """Index box of the occupied patches, one row."""
    return summary.agg(*(f(f"i{a}").alias(f"{n}_i{a}") for a in AXES for n, f in (("lo", F.min), ("hi", F.max))))


def occupied(summary: DataFrame) -> tuple[tuple[int, int, int], tuple[int, int, int]]:
    r = occupied_region(summary).first()
    return tuple(r[f"lo_i{a}"] for a in AXES), tuple(r[f"hi_i{a}"] for a in AXES)


def assign_keep_factor(df: DataFrame, lo: tuple, hi: tuple, factor: PartitionFactor) -> DataFrame:
    """Partitions of the same size, laid over the occupied region only."""
    n = tuple(-(-(b - a + 1) // p) for a, b, p in zip(lo, hi, factor.p, strict=True))
    parts = [F.floor((F.col(f"i{a}") - F.lit(o)) / p) for a, o, p in zip(AXES, lo, factor.p, strict=True)]
    return df.withColumn("agg_id", flat_index(parts, n))


def region_edges(domain: Domain, decomp: Decomposition, lo: tuple, hi: tuple, n: tuple[int, int, int]) -> list[list[float]]:
    """Edges of n cells over the patches lo..hi."""
    out = []
    for d_lo, d_hi, k, a, b, cells in zip(domain.lo, domain.hi, decomp.n, lo, hi, n, strict=True):
        step = (d_hi - d_lo) / k
        start, stop = d_lo + step * a, d_lo + step * (b + 1)
        out.append([start + (stop - start) * i / cells for i in range(cells + 1)])
    return out


def drop_empty(counts: DataFrame) -> DataFrame:
    """Partitions with rows, numbered densely in new_id: over the list of partitions, not over particles."""
    kept = counts.where("n > 0")
    return kept.withColumn("new_id", (F.row_number().over(Window.orderBy("agg_id")) - 1).cast("int"))


def regions(summary: DataFrame) -> DataFrame:
    """patch_id, region_id: connected groups of occupied patches (6 neighbours), named by their smallest patch.

    Labels spread along neighbours and jump to their label's label, so rounds follow the logarithm
    of the diameter in most shapes; only patches take part, never particles.
    """
    at = summary.select("patch_id", "ix", "iy", "iz")
    steps = F.explode(F.array(*(F.struct(*(F.lit(d if a == b else 0).alias(f"d{b}") for b in AXES)) for a in AXES for d in (-1, 1))))
    near = at.select("patch_id", *(f"i{a}" for a in AXES), steps.alias("s")).select(F.col("patch_id").alias("other"), *((F.col(f"i{a}") + F.col(f"s.d{a}")).alias(f"i{a}") for a in AXES))
    edge = cut(near.join(at, ["ix", "iy", "iz"]).select("patch_id", "other"), "edges")
    label = cut(at.select("patch_id", F.col("patch_id").alias("region_id")), "labels")
    while True:
        low = edge.join(label.withColumnRenamed("patch_id", "other"), "other").groupBy("patch_id").agg(F.min("region_id").alias("seen"))
        new = label.join(low, "patch_id", "left").select("patch_id", F.col("region_id").alias("old"), F.least("region_id", F.coalesce("seen", "region_id")).alias("to"))
        jump = new.select(F.col("patch_id").alias("to"), F.col("to").alias("jump"))
        new = cut(new.join(jump, "to").select("patch_id", "old", F.least("to", "jump").alias("region_id")), "labels")
        moved = new.where("region_id <> old").limit(1).count()
        label = new.select("patch_id", "region_id")
        if not moved:
            return label


def assign_by_region(summary: DataFrame, factor: PartitionFactor) -> DataFrame:
    """Adds agg_id: a grid of the factor over the box of each connected region, regions in order of their numbers."""
    df = summary.join(regions(summary), "patch_id")
    box = df.groupBy("region_id").agg(*(f(f"i{a}").alias(f"{n}_i{a}") for a in AXES for n, f in (("lo", F.min), ("hi", F.max))))
    for a, p in zip(AXES, factor.p, strict=True):
        box = box.withColumn(f"n_{a}", F.ceil((F.col(f"hi_i{a}") - F.col(f"lo_i{a}") + 1) / p).cast("int"))
    # a row for each region
    base = F.coalesce(F.sum(F.col("n_x") * F.col("n_y") * F.col("n_z")).over(Window.orderBy("region_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    df = df.join(box.withColumn("base", base), "region_id")
    x, y, z = (F.floor((F.col(f"i{a}") - F.col(f"lo_i{a}")) / p) for a, p in zip(AXES, factor.p, strict=True))
    return df.withColumn("agg_id", (F.col("base") + x + F.col("n_x") * (y + F.col("n_y") * z)).cast("int")).select(*summary.columns, "agg_id")


def merge_sparse(counts: DataFrame, least: int, bits: int = 4) -> DataFrame:
    """agg_id, group_id: neighbours along the Morton order share a group until it holds `least` rows (jx, jy, jz, n needed)."""
    code = morton(*(F.col(f"j{a}") for a in AXES), bits)
    order = Window.orderBy("code").rowsBetween(Window.unboundedPreceding, -1)
    df = counts.withColumn("code", code).withColumn("before", F.coalesce(F.sum("n").over(order), F.lit(0)))
    return df.select("agg_id", "n", F.floor(F.col("before") / least).cast("int").alias("group_id"))


def balanced(summary: DataFrame, leaves: int) -> DataFrame:
    """patch_id, leaf: recursive weighted median splits of the patch histogram; log2(leaves) rounds over patches.

    Each round cuts every leaf across its longest axis where half of its rows are on either side.
    """
    df = summary.select("patch_id", *(f"i{a}" for a in AXES), "n").withColumn("leaf", F.lit(0))
    rounds = max(0, (leaves - 1).bit_length())
    for _ in range(rounds):
        own = Window.partitionBy("leaf")
        span = {a: F.max(f"i{a}").over(own) - F.min(f"i{a}").over(own) for a in AXES}
        df = df.select("*", *(span[a].alias(f"s{a}") for a in AXES))
        longest = F.when((F.col("sx") >= F.col("sy")) & (F.col("sx") >= F.col("sz")), F.col("ix")).when(F.col("sy") >= F.col("sz"), F.col("iy")).otherwise(F.col("iz"))
        df = df.withColumn("cutting", longest)
        slab = Window.partitionBy("leaf").orderBy("cutting").rangeBetween(Window.unboundedPreceding, 0)
        low = Window.partitionBy("leaf")
        df = df.withColumn("upto", F.sum("n").over(slab)).withColumn("all_", F.sum("n").over(low))
        df = df.withColumn("mid", F.min(F.when(F.col("upto") * 2 >= F.col("all_"), F.col("cutting"))).over(low)).withColumn("last", F.max("cutting").over(low))
        df = df.withColumn("mid", F.when(F.col("mid") == F.col("last"), F.col("mid") - 1).otherwise(F.col("mid")))
        df = cut(df.select("patch_id", "ix", "iy", "iz", "n", (F.col("leaf") * 2 + F.when(F.col("cutting") > F.col("mid"), 1).otherwise(0)).alias("leaf")), "leaves")
    return df
