from hypothesis import given
from hypothesis import strategies as st
from spatial_layout.functions.model import UNIT, Decomposition, Domain, LodSpec, PartitionFactor, factor_for_target, file_count, level_bounds, level_for_budget, level_sizes, split_domain


def test_worked_examples():
    assert level_sizes(100, LodSpec(1, 32, 2)) == [32, 64, 4]
    assert file_count(Decomposition(4, 4, 1), PartitionFactor(2, 2, 1)) == 4
    assert 65536 // 512 == 128 and file_count(Decomposition(64, 32, 32), PartitionFactor(2, 2, 2)) // 512 == 16
    assert file_count(Decomposition(16, 16, 16), PartitionFactor(2, 4, 4)) == 128
    assert len(level_bounds(1 << 31, LodSpec(64, 32, 2))) == 21


def test_known_level_counts():
    sizes = level_sizes(60_000, LodSpec(1)), level_sizes(60_000, LodSpec(4)), level_sizes(600_000, LodSpec(4)), level_sizes(600_000, LodSpec(64))
    assert [(len(s), s[-1]) for s in sizes] == [(11, 27_264), (9, 27_360), (13, 75_840), (9, 77_760)]


@given(st.integers(0, 10**7), st.integers(1, 64), st.integers(1, 64), st.integers(1, 4))
def test_levels_cover_everything(total, n, p, s):
    if total > 5000 * n * p:
        total = 5000 * n * p
    sizes = level_sizes(total, LodSpec(n, p, s))
    assert sum(sizes) == total and all(0 < x <= n * p * s**i for i, x in enumerate(sizes))


def test_extremes_and_ragged_grids():
    d = Decomposition(8, 8, 8)
    assert file_count(d, PartitionFactor.per_patch()) == 512
    assert file_count(d, PartitionFactor.all_to_one(d)) == 1
    assert file_count(d, PartitionFactor(3, 3, 3)) == 27


def test_budget_and_target():
    assert level_for_budget(60_000, LodSpec(4), 124, 128 * 124) == 0
    assert level_for_budget(60_000, LodSpec(4), 124, 10) == -1
    f = factor_for_target(Decomposition(16, 16, 16), 10**9, 124)
    assert 10**9 * 124 / file_count(Decomposition(16, 16, 16), f) >= 512 << 20


def test_split_domain_tiles_the_domain():
    for n in (1, 2, 8, 3):
        boxes = split_domain(Domain((0.0, 0.0, 0.0), (1.0, 2.0, 3.0)), n)
        volume = sum((b.hi[0] - b.lo[0]) * (b.hi[1] - b.lo[1]) * (b.hi[2] - b.lo[2]) for b in boxes)
        assert len(boxes) == n and abs(volume - 6) < 1e-9
    assert split_domain(UNIT, 1)[0].hi == (1.0, 1.0, 1.0)
