"""Column expressions: cells, edges, level order, boxes, Morton codes."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .model import Box, Domain

AXES = ("x", "y", "z")


def cell_index(value: Column, lo: float, hi: float, n: int) -> Column:
    """Cell of n equal ones, half open, the last one closed; an axis without width has cell 0."""
    if hi <= lo:
        return F.lit(0)
    return F.greatest(F.least(F.floor((value - F.lit(lo)) / F.lit(hi - lo) * F.lit(n)), F.lit(n - 1)), F.lit(0)).cast("int")


def edge_index(value: Column, edges: list[float]) -> Column:
    """Cell between ascending edges e0 < ... < en, as a balanced tree of comparisons."""

    def tree(a: int, b: int) -> Column:
        if b - a == 1:
            return F.lit(a)
        m = (a + b) // 2
        return F.when(value < F.lit(edges[m]), tree(a, m)).otherwise(tree(m, b))

    return tree(0, len(edges) - 1)


def flat_index(indices: list[Column], n: tuple[int, int, int]) -> Column:
    """One number for a cell, x fastest."""
    return (indices[0] + indices[1] * n[0] + indices[2] * (n[0] * n[1])).cast("int")


def lod_key(seed: int = 42) -> Column:
    """Order of the level-of-detail shuffle, the same in every engine; xxhash64 is the quicker choice where no twin is needed."""
    return F.md5(F.concat(F.lit(f"{seed}|"), F.col("particle_key")))


def in_box(box: Box) -> Column:
    out = F.lit(True)
    for a, lo, hi in zip(AXES, box.lo, box.hi, strict=True):
        out = out & F.col(a).between(F.lit(lo), F.lit(hi))
    return out


def meets(box: Box) -> Column:
    """Whether the bounding box lo_*, hi_* of a row meets the box."""
    out = F.lit(True)
    for a, lo, hi in zip(AXES, box.lo, box.hi, strict=True):
        out = out & (F.col(f"lo_{a}") <= F.lit(hi)) & (F.col(f"hi_{a}") >= F.lit(lo))
    return out


def bounds(columns=AXES) -> list[Column]:
    return [f(a).alias(f"{n}_{a}") for a in columns for n, f in (("lo", F.min), ("hi", F.max))]


def level_of(pos: Column, bounds: list[int]) -> Column:
    """Level of a position, by the cumulative sizes: a comparison tree, so boundaries are exact."""
    return edge_index(pos, [0.0, *bounds]) if len(bounds) > 1 else F.lit(0)


def morton(ix: Column, iy: Column, iz: Column, bits: int) -> Column:
    out = F.lit(0).cast("long")
    for b in range(bits):
        for k, c in enumerate((ix, iy, iz)):
            out = out.bitwiseOR(F.shiftleft(F.shiftright(c.cast("long"), b).bitwiseAND(F.lit(1).cast("long")), 3 * b + k))
    return out


def domain_literal(domain: Domain, fraction_lo: tuple, fraction_hi: tuple) -> Box:
    """Box at fractions of the domain."""
    at = lambda f: tuple(lo + (hi - lo) * g for lo, hi, g in zip(domain.lo, domain.hi, f, strict=True))
    return Box(at(fraction_lo), at(fraction_hi))
