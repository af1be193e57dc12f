"""The table of the files' bounding boxes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.expressions import AXES, bounds, cell_index
from .aggregators import uniform_rank


def file_name(rank: Column) -> Column:
    return F.concat(F.lit("part-"), F.lpad(rank.cast("string"), 6, "0"), F.lit(".parquet"))


def build(layout: DataFrame, ranks: int, partitions: int, attrs: tuple[str, ...] = (), by: tuple[str, ...] = ("agg_id",)) -> DataFrame:
    """One row a partition (and timestep): aggregator, file name, tight box, count, ranges of attributes."""
    more = [f(a).alias(f"{n}_{a}") for a in attrs for n, f in (("lo", F.min), ("hi", F.max))]
    df = layout.groupBy(*by).agg(*bounds(), F.count("*").alias("n"), *more)
    # footers write the least zero as -0.0
    kinds = dict(df.dtypes)
    zero = {c: F.col(c) + F.lit(0.0) for c in df.columns if c.startswith(("lo_", "hi_")) and kinds[c] in ("double", "float")}
    df = df.withColumns({c: v.cast(kinds[c]) for c, v in zero.items()})
    df = df.withColumn("aggregator_rank", uniform_rank(F.col("agg_id"), ranks, partitions))
    return df.withColumn("file_name", file_name(F.col("aggregator_rank")))


def overlaps(index: DataFrame) -> DataFrame:
    """Pairs of files whose boxes overlap; no rows for a right layout. Meets by x slabs, so it isn't a cross join."""
    lo, hi = (index.agg(f(c)).first()[0] for f, c in ((F.min, "lo_x"), (F.max, "hi_x")))
    n = max(1, int(index.count() ** 0.5))
    ends = [cell_index(F.col(c), lo or 0.0, hi or 0.0, n) for c in ("lo_x", "hi_x")]
    slab = index.withColumn("slab", F.explode(F.sequence(*ends))).select("slab", "agg_id", *(f"{e}_{a}" for a in AXES for e in ("lo", "hi")))
    a, b = slab.alias("a"), slab.alias("b")
    meet = " and ".join(f"a.lo_{x} <= b.hi_{x} and b.lo_{x} <= a.hi_{x}" for x in AXES)
    return a.join(b, F.expr(f"a.slab = b.slab and a.agg_id < b.agg_id and {meet}")).select(F.col("a.agg_id").alias("a"), F.col("b.agg_id").alias("b")).distinct()
