"""Plain values that describe domains, decompositions, level laws and boxes."""

from __future__ import annotations

import math
from dataclasses import dataclass


@dataclass(frozen=True)
class Domain:
    lo: tuple[float, float, float]
    hi: tuple[float, float, float]


UNIT = Domain((0.0, 0.0, 0.0), (1.0, 1.0, 1.0))


@dataclass(frozen=True)
class Decomposition:
    """Uniform patches of the writers; ranks run along x first."""

    nx: int
    ny: int
    nz: int

    @property
    def n(self) -> tuple[int, int, int]:
        return self.nx, self.ny, self.nz

    @property
    def ranks(self) -> int:
        return self.nx * self.ny * self.nz


@dataclass(frozen=True)
class PartitionFactor:
    """Partition size in patches for each axis."""

    px: int
    py: int
    pz: int

    @property
    def p(self) -> tuple[int, int, int]:
        return self.px, self.py, self.pz

    @classmethod
    def per_patch(cls) -> PartitionFactor:
        return cls(1, 1, 1)

    @classmethod
    def all_to_one(cls, d: Decomposition) -> PartitionFactor:
        return cls(*d.n)


def cells_for(d: Decomposition, f: PartitionFactor) -> tuple[int, int, int]:
    """Partitions along each axis; where a factor doesn't divide, the last partition is smaller."""
    return tuple(-(-n // p) for n, p in zip(d.n, f.p, strict=True))


def file_count(d: Decomposition, f: PartitionFactor) -> int:
    return math.prod(cells_for(d, f))


def factor_for_target(d: Decomposition, rows: int, row_bytes: int, target: int = 512 << 20) -> PartitionFactor:
    """Smallest factor, doubled along z, y, x in turn, whose files reach the target size."""
    p = [1, 1, 1]
    while math.prod(p) < d.ranks and rows * row_bytes / file_count(d, PartitionFactor(*p)) < target:
        axis = min((a for a in (2, 1, 0) if p[a] < d.n[a]), key=lambda a: p[a])
        p[axis] = min(2 * p[axis], d.n[axis])
    return PartitionFactor(*p)


@dataclass(frozen=True)
class LodSpec:
    """Level l holds at most readers * first * scale^l particles."""

    readers: int = 1
    first: int = 32
    scale: int = 2


def level_bounds(total: int, spec: LodSpec) -> list[int]:
    """Cumulative sizes of the levels, the last one cut at the total."""
    out, size, done = [], spec.readers * spec.first, 0
    while done < total:
        done = min(done + size, total)
        out.append(done)
        size *= spec.scale
    return out


def level_sizes(total: int, spec: LodSpec) -> list[int]:
    bounds = level_bounds(total, spec)
    return [b - a for a, b in zip([0, *bounds], bounds, strict=False)]


def level_for_budget(total: int, spec: LodSpec, row_bytes: int, budget: int) -> int:
    """Largest level whose cumulative rows fit the budget, -1 if none does."""
    return sum(b * row_bytes <= budget for b in level_bounds(total, spec)) - 1


@dataclass(frozen=True)
class Box:
    lo: tuple[float, float, float]
    hi: tuple[float, float, float]

    def grown(self, h: tuple[float, float, float]) -> Box:
        return Box(tuple(a - b for a, b in zip(self.lo, h, strict=True)), tuple(a + b for a, b in zip(self.hi, h, strict=True)))


def split_domain(domain: Domain, n: int) -> list[Box]:
    """n equal boxes, one for each reader: the axes are halved in turn, z last; n is a power of two, else slabs along x."""
    parts = [1, 1, 1]
    if n & (n - 1) == 0:
        for i in range(n.bit_length() - 1):
            parts[i % 3] *= 2
    else:
        parts[0] = n
    edge = [[lo + (hi - lo) * k / p for k in range(p)] + [hi] for lo, hi, p in zip(domain.lo, domain.hi, parts, strict=True)]
    return [
        Box((edge[0][i], edge[1][j], edge[2][k]), (edge[0][i + 1], edge[1][j + 1], edge[2][k + 1]))
        for k in range(parts[2])
        for j in range(parts[1])
        for i in range(parts[0])
    ]
