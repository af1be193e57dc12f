import numpy as np
from spatial_layout.llm import embedding_dedup as dedup
from tests.conftest import rows


def plain(vectors, t):
    good = [v is not None and len(v) > 0 and all(x is not None and np.isfinite(x) for x in v) and any(v) for _, v in vectors]
    up = list(range(len(vectors)))

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    links = [0] * len(vectors)
    for i, (_, a) in enumerate(vectors):
        for j, (_, b) in enumerate(vectors[:i]):
            if good[i] and good[j] and len(a) == len(b):
                x, y = np.array(a, float), np.array(b, float)
                if x @ y / np.sqrt(x @ x) / np.sqrt(y @ y) >= t:
                    links[i] += 1
                    links[j] += 1
                    up[top(i)] = top(j)
    low = {}
    for i, (d, _) in enumerate(vectors):
        if d is not None:
            low[top(i)] = min(d, low.get(top(i), d))
    out = [(d, links[i], low[top(i)] if d is not None else None, d is not None and low[top(i)] == d) for i, (d, _) in enumerate(vectors)]
    return sorted(out, key=lambda t: [(x is not None, str(type(x)), x) for x in t])


def clustered(seed, n, dim):
    r = np.random.default_rng(seed)
    centre = r.normal(size=(n, dim))
    out = []
    for i in range(n):
        for c in range(r.integers(1, 5)):
            out.append((i * 10 + c, (centre[i] + r.normal(size=dim) * 0.25 * c).astype(np.float32).astype(float).tolist()))
    return out


def table(spark, vectors):
    return spark.createDataFrame([(i, v, 1, 2, 3) for i, v in vectors], "vec_id long, embedding array<double>, sid long, w long, cell long")


def test_equals_all_pairs_in_one_cell(spark):
    v = clustered(1, 60, 16)
    assert rows(dedup.near_duplicate_vectors(table(spark, v))) == plain(v, 0.9)


def test_exact_margin_over_cells_and_blocks(spark, monkeypatch):
    monkeypatch.setattr(dedup, "CELL", 20)
    monkeypatch.setattr(dedup, "BLOCK", 16)
    v = clustered(2, 80, 12)
    assert rows(dedup.near_duplicate_vectors(table(spark, v), margin=1.0)) == plain(v, 0.9)


def test_recall_of_the_default_margin(spark, monkeypatch):
    monkeypatch.setattr(dedup, "CELL", 20)
    v = clustered(3, 120, 64)
    want, got = plain(v, 0.9), rows(dedup.near_duplicate_vectors(table(spark, v)))
    assert sum(r[1] for r in got) >= 0.97 * sum(r[1] for r in want) > 0
    assert all(g[1] <= w[1] for g, w in zip(got, want, strict=True))


def test_odd_vectors(spark):
    nan, inf = float("nan"), float("inf")
    v = [(1, None), (2, []), (3, [0.0, 0.0]), (4, [nan, 1.0]), (5, [inf, 1.0]), (6, [None, 1.0]), (7, [1.0, 0.0]), (8, [2.0, 0.0]), (8, [2.0, 0.0]), (9, [1e-200, 0.0]), (10, [1.0, 0.0, 0.0]), (None, [1.0, 0.0]), (11, [-0.0, 3.0])]
    same, apart = [(7, 4), (8, 4), (8, 4), (9, 4), (None, 4)], [1, 2, 3, 4, 5, 6, 10, 11]  # (9, tiny) points as (7, 1 0) does
    assert sorted(((r[0], r[1]) for r in rows(dedup.near_duplicate_vectors(table(spark, v)))), key=str) == sorted([*same, *((i, 0) for i in apart)], key=str)
    got = {r[0]: r[1:] for r in rows(dedup.near_duplicate_vectors(table(spark, v)))}
    assert [got[i][0] for i in (1, 2, 3, 4, 5, 6, 10, 11)] == [0] * 8
    assert got[7] == (4, 7, True) and got[8] == (4, 7, False) and got[9] == (4, 7, False) and got[None] == (4, None, False)


def test_no_vectors(spark):
    assert dedup.near_duplicate_vectors(table(spark, [])).count() == 0


def test_large_group_of_copies(spark, monkeypatch):
    monkeypatch.setattr(dedup, "BLOCK", 32)
    r = np.random.default_rng(4)
    base = r.normal(size=24)
    v = [(i, (base + r.normal(size=24) * 0.02).tolist()) for i in range(150)] + [(1000 + i, base.tolist()) for i in range(50)]
    got = rows(dedup.near_duplicate_vectors(table(spark, v)))
    assert {x[1] for x in got} == {199} and {x[2] for x in got} == {0}


def test_every_link_of_vectors_of_low_rank(spark, monkeypatch):
    monkeypatch.setattr(dedup, "CELL", 20)
    monkeypatch.setattr(dedup, "BLOCK", 100)
    r = np.random.default_rng(5)
    for spread in (np.r_[np.ones(4), np.zeros(60)], 1 / np.arange(1.0, 65)):
        x = r.normal(size=(300, 64)) * spread
        v = [(i, a.tolist()) for i, a in enumerate(np.concatenate([x, x + r.normal(size=x.shape) * spread * 0.3]))]
        want = plain(v, 0.9)
        assert rows(dedup.near_duplicate_vectors(table(spark, v))) == want and sum(w[1] for w in want) > 600
