"""Parts of the SQL twins: particles, domain, patches, partitions, level order."""

from __future__ import annotations

from math import prod

P1 = """SELECT md5(concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(round(l_extendedprice * 100) AS BIGINT))) AS particle_key,
  l_quantity AS x, l_extendedprice AS y, CAST(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) AS DOUBLE) AS z,
  l_discount AS discount, l_tax AS tax, l_returnflag AS returnflag, l_orderkey AS orderkey, l_suppkey AS suppkey FROM lineitem"""
P2 = """SELECT md5(CAST(event_id AS VARCHAR)) AS particle_key, CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS DOUBLE) AS x,
  CAST(user_id AS DOUBLE) AS y, value AS z, event_type, event_id, ts FROM events"""
P3 = "SELECT md5(CAST(vec_id AS VARCHAR)) AS particle_key, CAST(embedding[1] AS DOUBLE) AS x, CAST(embedding[2] AS DOUBLE) AS y, CAST(embedding[3] AS DOUBLE) AS z, label FROM embeddings"
P4 = """SELECT md5(CAST(o_orderkey AS VARCHAR)) AS particle_key, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS DOUBLE) AS x,
  o_totalprice AS y, CAST(o_custkey AS DOUBLE) AS z, o_orderkey AS orderkey, o_orderstatus AS status FROM orders"""
DOMAIN = "SELECT min(x) AS dlx, max(x) AS dhx, min(y) AS dly, max(y) AS dhy, min(z) AS dlz, max(z) AS dhz FROM p"
BOUNDS = "min(x) AS lo_x, max(x) AS hi_x, min(y) AS lo_y, max(y) AS hi_y, min(z) AS lo_z, max(z) AS hi_z"


def cell(axis: str, n: int) -> str:
    return f"CASE WHEN dh{axis} <= dl{axis} THEN 0 ELSE CAST(least(floor(({axis} - dl{axis}) / (dh{axis} - dl{axis}) * {n}), {n - 1}) AS INTEGER) END"


def grid(p: str = P1, n: tuple[int, int, int] = (8, 8, 8), factor: tuple[int, int, int] = (2, 2, 2)) -> str:
    """CTEs p, d, c (ix, iy, iz, patch_id), g (agg_id), l (lod_key, lod_pos), i (index of files)."""
    f = tuple(-(-a // b) for a, b in zip(n, factor, strict=True))
    return f"""p AS ({p}), d AS ({DOMAIN}),
c AS (SELECT *, CAST(ix + {n[0]} * iy + {n[0] * n[1]} * iz AS INTEGER) AS patch_id FROM (SELECT p.*, {cell('x', n[0])} AS ix, {cell('y', n[1])} AS iy, {cell('z', n[2])} AS iz FROM p, d)),
g AS (SELECT *, CAST(ix // {factor[0]} + {f[0]} * (iy // {factor[1]}) + {f[0] * f[1]} * (iz // {factor[2]}) AS INTEGER) AS agg_id FROM c),
l AS (SELECT *, row_number() OVER (PARTITION BY agg_id ORDER BY lod_key, particle_key) - 1 AS lod_pos FROM (SELECT *, md5('42|' || particle_key) AS lod_key FROM g)),
i AS (SELECT agg_id, {BOUNDS}, count(*) AS n, CAST(agg_id * {prod(n)} // {prod(f)} AS INTEGER) AS aggregator_rank FROM g GROUP BY agg_id)"""


def levels(total: str, readers: int, first: int, scale: int, most: int = 40) -> str:
    """Table expression: level, size, cumulative of a total given as an SQL expression."""
    return f"""(WITH RECURSIVE v(level, upto, step) AS (
  SELECT 0, least(CAST({readers * first} AS BIGINT), t), CAST({readers * first} AS BIGINT) FROM (SELECT CAST({total} AS BIGINT) AS t)
  UNION ALL SELECT level + 1, least(upto + step * {scale}, CAST({total} AS BIGINT)), step * {scale} FROM v WHERE upto < CAST({total} AS BIGINT) AND level < {most})
SELECT level, upto - coalesce(lag(upto) OVER (ORDER BY level), 0) AS size, upto AS cumulative FROM v)"""


def between(lo: tuple, hi: tuple) -> str:
    return " AND ".join(f"{a} BETWEEN CAST({u!r} AS DOUBLE) AND CAST({v!r} AS DOUBLE)" for a, u, v in zip("xyz", lo, hi, strict=True))


def meets(lo: tuple, hi: tuple) -> str:
    return " AND ".join(f"lo_{a} <= CAST({v!r} AS DOUBLE) AND hi_{a} >= CAST({u!r} AS DOUBLE)" for a, u, v in zip("xyz", lo, hi, strict=True))
