"""Region-based operators over layouts: neighbours, stencils, densities, paths, regions, images."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.expressions import AXES, cell_index, flat_index
from ..functions.model import Box, Domain
from . import reader
from .adaptive import regions


def distance2(scale: tuple[float, float, float], a: str = "", b: str = "q"):
    return sum((F.col(f"{a}{x}") - F.col(f"{b}{x}")) * (F.col(f"{a}{x}") - F.col(f"{b}{x}")) / F.lit(s * s) for x, s in zip(AXES, scale, strict=True))


def knn(layout: reader.Layout, points: list[tuple], k: int, scale: tuple[float, float, float], start: float = 0.05) -> DataFrame:
    """query_id, particle_key, distance, rank: the k nearest in axes divided by scale.

    Boxes around the open points double until the k-th distance fits inside; few rounds, each
    reading only files that meet a box.
    """
    spark, width, open_, out = layout.data.sparkSession, start, list(points), None
    while open_:
        box = [Box(tuple(p - width * s for p, s in zip(q[1:], scale, strict=True)), tuple(p + width * s for p, s in zip(q[1:], scale, strict=True))) for q in open_]
        at = spark.createDataFrame([(i, *q) for i, q in enumerate(open_)], "reader_id int, query_id long, qx double, qy double, qz double")
        near = reader.read_boxes(layout, reader.boxes_table(spark, box)).join(F.broadcast(at), "reader_id")
        near = near.withColumn("distance", F.sqrt(distance2(scale)))
        best = near.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("distance", "particle_key"))).where(F.col("rank") <= k)
        best = best.select("query_id", "particle_key", "distance", "rank")
        far = {r[0]: (r[1], r[2]) for r in best.groupBy("query_id").agg(F.count("*"), F.max("distance")).collect()}
        done = [q for q in open_ if far.get(q[0], (0, 0.0))[0] == k and far[q[0]][1] <= width or width > 2]
        part = best.where(F.col("query_id").isin([q[0] for q in done])) if done else None
        out = part if out is None else out if part is None else out.unionByName(part)
        open_, width = [q for q in open_ if q not in done], width * 2
    return out


def radius_join(a: DataFrame, b: DataFrame, r: float, scale: tuple[float, float, float]) -> DataFrame:
    """Pairs (a_key, b_key, distance) within r in scaled axes: cells of size r, an equi join with the 27 around."""
    cell = {x: F.floor(F.col(x) / F.lit(r * s)).cast("long") for x, s in zip(AXES, scale, strict=True)}
    left = a.select(F.col("particle_key").alias("a_key"), *AXES, *(cell[x].alias(f"c{x}") for x in AXES))
    right = b.select(F.col("particle_key").alias("b_key"), *(F.col(x).alias(f"q{x}") for x in AXES), *(cell[x].alias(f"c{x}") for x in AXES))
    for x in AXES:
        right = right.withColumn(f"c{x}", F.explode(F.sequence(F.col(f"c{x}") - 1, F.col(f"c{x}") + 1)))
    near = left.join(right, [f"c{x}" for x in AXES]).withColumn("distance", F.sqrt(distance2(scale)))
    return near.where((F.col("distance") <= r) & (F.col("a_key") != F.col("b_key"))).select("a_key", "b_key", "distance")


def density(df: DataFrame, domain: Domain, bins: tuple[int, int, int]) -> DataFrame:
    """ix, iy, iz, n of the occupied cells."""
    cells = [cell_index(F.col(a), lo, hi, n).alias(f"i{a}") for a, lo, hi, n in zip(AXES, domain.lo, domain.hi, bins, strict=True)]
    return df.groupBy(*cells).agg(F.count("*").alias("n"))


def render(df: DataFrame, domain: Domain, plane: tuple[str, str] = ("x", "z"), bins: tuple[int, int] = (32, 32), weight: float = 1.0) -> DataFrame:
    """px, py, n: the projection on a plane, each particle standing for `weight` ones."""
    side = [cell_index(F.col(a), domain.lo[AXES.index(a)], domain.hi[AXES.index(a)], b) for a, b in zip(plane, bins, strict=True)]
    return df.groupBy(side[0].alias("px"), side[1].alias("py")).agg((F.count("*") * F.lit(weight)).alias("n"))


def stencil(cells: DataFrame, weights: dict[tuple[int, int, int], float], n: tuple[int, int, int]) -> DataFrame:
    """Weighted sum over neighbours of every cell that gets a share; offsets explode, then one aggregate."""
    offset = F.explode(F.array(*(F.struct(*(F.lit(-d).alias(f"d{a}") for a, d in zip(AXES, o, strict=True)), F.lit(float(w)).alias("w")) for o, w in sorted(weights.items()))))
    df = cells.select("*", offset.alias("o")).select(*((F.col(f"i{a}") + F.col(f"o.d{a}")).alias(f"i{a}") for a in AXES), (F.col("n") * F.col("o.w")).alias("part"))
    inside = F.lit(True)
    for a, k in zip(AXES, n, strict=True):
        inside = inside & F.col(f"i{a}").between(0, k - 1)
    return df.where(inside).groupBy("ix", "iy", "iz").agg(F.sum("part").alias("value"))


def convolve(image: DataFrame, kernel: dict[tuple[int, int], float], bins: tuple[int, int]) -> DataFrame:
    """A 2-D filter on the projected image."""
    cells = image.select(F.col("px").alias("ix"), F.col("py").alias("iy"), F.lit(0).alias("iz"), "n")
    out = stencil(cells, {(a, b, 0): w for (a, b), w in kernel.items()}, (*bins, 1))
    return out.select(F.col("ix").alias("px"), F.col("iy").alias("py"), "value")


def advect(seeds: DataFrame, field: DataFrame, domain: Domain, bins: tuple[int, int, int], dt: float, steps: int = 1) -> DataFrame:
    """Seeds moved through a sampled field (ix, iy, iz, vx, vy, vz): an equi join on the cell a step; no value is no motion."""
    for _ in range(steps):
        for a, lo, hi, n in zip(AXES, domain.lo, domain.hi, bins, strict=True):
            seeds = seeds.withColumn(f"i{a}", cell_index(F.col(a), lo, hi, n))
        seeds = seeds.join(field, ["ix", "iy", "iz"], "left")
        for a in AXES:
            seeds = seeds.withColumn(a, F.col(a) + F.lit(dt) * F.coalesce(F.col(f"v{a}"), F.lit(0.0)))
        seeds = seeds.drop("ix", "iy", "iz", "vx", "vy", "vz")
    return seeds


def dense_regions(cells: DataFrame, least: int, n: tuple[int, int, int]) -> DataFrame:
    """cell_id, region_id of connected cells with at least `least` particles."""
    dense = cells.where(F.col("n") >= least).withColumn("patch_id", flat_index([F.col(f"i{a}") for a in AXES], n))
    return regions(dense).withColumnRenamed("patch_id", "cell_id")
