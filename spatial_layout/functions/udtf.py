"""Table functions for SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="level int, size bigint, cumulative bigint")
class LevelBounds:
    """level_bounds(total, readers, first, scale): the levels that hold `total` particles."""

    def eval(self, total: int, readers: int, first: int, scale: int):
        level, size, done = 0, readers * first, 0
        while done < total:
            now = min(size, total - done)
            done += now
            yield level, now, done
            level, size = level + 1, size * scale


@udtf(returnType="reader_id int, qlo_x double, qhi_x double, qlo_y double, qhi_y double, qlo_z double, qhi_z double")
class SplitDomain:
    """split_domain(lo_x, hi_x, lo_y, hi_y, lo_z, hi_z, n): n equal boxes, axes halved in turn (n a power of two)."""

    def eval(self, lo_x: float, hi_x: float, lo_y: float, hi_y: float, lo_z: float, hi_z: float, n: int):
        parts = [1, 1, 1]
        for i in range(n.bit_length() - 1):
            parts[i % 3] *= 2
        ends = ((lo_x, hi_x), (lo_y, hi_y), (lo_z, hi_z))
        for r in range(n):
            at = (r % parts[0], r // parts[0] % parts[1], r // (parts[0] * parts[1]))
            row = [r]
            for (lo, hi), k, p in zip(ends, at, parts, strict=True):
                row += [lo + (hi - lo) * k / p, lo + (hi - lo) * (k + 1) / p]
            yield tuple(row)


def register(spark: SparkSession) -> None:
    spark.udtf.register("level_bounds", LevelBounds)
    spark.udtf.register("split_domain", SplitDomain)
