"""Queries of the writing side: grid, aggregation, order, files, adaptive grids."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.expressions import bounds, lod_key
from ..functions.model import UNIT, Decomposition, PartitionFactor, cells_for, file_count
from ..operators import adaptive, aggregators, baselines, cost, exchange, grid, lod, metadata, reader, writer
from ..sources import particles
from ..sources.particles import SHRINK
from ..sources.stage import fresh_path
from . import held, twins
from .held import D8, F2
from .registry import query

FACTORS = [(1, 1, 1), (1, 1, 2), (1, 2, 2), (2, 2, 2), (2, 2, 4), (2, 4, 4), (4, 4, 4), (3, 3, 3), (8, 8, 8)]
G = twins.grid()
COLS = "lo_x, hi_x, lo_y, hi_y, lo_z, hi_z"


@query(f"WITH p AS ({twins.P1}) SELECT {twins.BOUNDS}, count(*) AS n FROM p")
def q_domain_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return particles.particles_lineitem(spark, sf_dir).agg(*bounds(), F.count("*").alias("n"))


@query(f"WITH {G} SELECT particle_key, ix, iy, iz, patch_id FROM c")
def q_patch_assign(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held.routed(spark, sf_dir).select("particle_key", "ix", "iy", "iz", "patch_id")


@query(f"WITH {G} SELECT patch_id, {twins.BOUNDS}, count(*) AS n FROM c GROUP BY patch_id")
def q_patch_extents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grid.patch_extents(held.routed(spark, sf_dir))


@query(f"WITH {G} SELECT particle_key, agg_id FROM g")
def q_agg_assign_aligned(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held.routed(spark, sf_dir).select("particle_key", "agg_id")


def _free(axis: str) -> str:
    """Cell between the edges of 4 cells whose inner ones are shifted by half a cell."""
    step = f"(dh{axis} - dl{axis}) / 4"
    return "(" + " + ".join(f"CASE WHEN {axis} >= dl{axis} + {step} * {i + 0.5} THEN 1 ELSE 0 END" for i in (1, 2, 3)) + ")"


FREE = f"f AS (SELECT c.*, CAST({_free('x')} + 4 * {_free('y')} + 16 * {_free('z')} AS INTEGER) AS agg_id FROM c, d)"


def free_edges(spark: SparkSession, sf_dir: str):
    return grid.uniform_edges(held.domain(spark, sf_dir), (4, 4, 4), 0.5)


@query(f"WITH {G}, {FREE} SELECT particle_key, agg_id FROM f")
def q_agg_assign_nonaligned(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grid.assign_by_position(held.routed(spark, sf_dir).drop("agg_id"), free_edges(spark, sf_dir)).select("particle_key", "agg_id")


def _span(axis: str, end: str) -> str:
    return _free(axis).replace(f"WHEN {axis} >=", f"WHEN {end}_{axis} >=")


@query(
    f"""WITH {G}, e AS (SELECT patch_id, {twins.BOUNDS} FROM c GROUP BY patch_id), k AS (SELECT CAST(range AS INTEGER) AS j FROM range(4))
SELECT patch_id, CAST(a.j + 4 * b.j + 16 * t.j AS INTEGER) AS agg_id FROM e, d, k a, k b, k t
WHERE a.j BETWEEN {_span('x', 'lo')} AND {_span('x', 'hi')} AND b.j BETWEEN {_span('y', 'lo')} AND {_span('y', 'hi')} AND t.j BETWEEN {_span('z', 'lo')} AND {_span('z', 'hi')}"""
)
def q_patch_partition_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grid.intersections(grid.patch_extents(held.routed(spark, sf_dir)), free_edges(spark, sf_dir))


def _by_factor(sql: str) -> str:
    """Union over the factors; {px}, {py}, {pz}, {law}, {agg} are filled in."""
    parts = []
    for p in FACTORS:
        n = cells_for(D8, PartitionFactor(*p))
        agg = f"(ix // {p[0]} + {n[0]} * (iy // {p[1]}) + {n[0] * n[1]} * (iz // {p[2]}))"
        parts.append(sql.format(px=p[0], py=p[1], pz=p[2], law=n[0] * n[1] * n[2], agg=agg, group=p[0] * p[1] * p[2]))
    return f"WITH {G} " + " UNION ALL ".join(parts)


def by_factor(spark: SparkSession, sf_dir: str, measure) -> DataFrame:
    """measure(counts, factor) for all factors; counts (rank, agg_id, n) come from one pass over particles."""
    patch = held.routed(spark, sf_dir).groupBy("patch_id", "ix", "iy", "iz").agg(F.count("*").alias("n"))
    out = None
    for p in FACTORS:
        f = PartitionFactor(*p)
        part = measure(grid.assign_aligned(patch, D8, f).withColumnRenamed("patch_id", "rank"), f)
        part = part.select(F.lit(p[0]).alias("px"), F.lit(p[1]).alias("py"), F.lit(p[2]).alias("pz"), "*")
        out = part if out is None else out.unionByName(part)
    return out


@query(_by_factor("SELECT {px} AS px, {py} AS py, {pz} AS pz, {law} AS files_law, count(*) AS files_found, min(n) AS rows_min, max(n) AS rows_max FROM (SELECT count(*) AS n FROM c GROUP BY {agg})"))
def q_file_count_by_factor(spark: SparkSession, sf_dir: str) -> DataFrame:
    def measure(counts, f):
        size = counts.groupBy("agg_id").agg(F.sum("n").alias("n"))
        return size.agg(F.lit(file_count(D8, f)).alias("files_law"), F.count("*").alias("files_found"), F.min("n").alias("rows_min"), F.max("n").alias("rows_max"))

    return by_factor(spark, sf_dir, measure)


@query(_by_factor("SELECT {px} AS px, {py} AS py, {pz} AS pz, CAST({agg} AS INTEGER) AS agg_id, count(*) AS n FROM c GROUP BY {agg}"))
def q_factor_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    return by_factor(spark, sf_dir, lambda counts, f: counts.groupBy("agg_id").agg(F.sum("n").alias("n")))


@query(f"WITH {G} SELECT DISTINCT agg_id, CAST(agg_id * 512 // 64 AS INTEGER) AS aggregator_rank FROM g")
def q_aggregator_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Uniform placement of the partitions that the table's particles fall into."""
    every = aggregators.place_uniform(spark, D8.ranks, file_count(D8, F2))
    return every.join(held.routed(spark, sf_dir).select("agg_id").distinct(), "agg_id").select("agg_id", "aggregator_rank")


@query(f"WITH {G} SELECT agg_id, min(patch_id) AS aggregator_rank FROM g GROUP BY agg_id")
def q_aggregator_local(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregators.place_local(held.routed(spark, sf_dir))


COUNTS = "m AS (SELECT patch_id AS rank, agg_id, count(*) AS n FROM g GROUP BY patch_id, agg_id)"


@query(f"WITH {G}, {COUNTS} SELECT rank, agg_id, n FROM m")
def q_count_exchange(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exchange.count_messages(held.routed(spark, sf_dir))


@query(f"WITH {G}, {COUNTS} SELECT rank, agg_id, n, CAST(coalesce(sum(n) OVER (PARTITION BY agg_id ORDER BY rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS row_offset FROM m")
def q_buffer_offsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exchange.buffer_plan(exchange.count_messages(held.routed(spark, sf_dir)))


@query(f"WITH {G} SELECT agg_id, count(*) AS n, count(DISTINCT patch_id) AS senders, min(particle_key) AS first_key, max(particle_key) AS last_key, 1 AS tasks FROM g GROUP BY agg_id")
def q_exchange_result(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = exchange.exchange(held.routed(spark, sf_dir), file_count(D8, F2)).withColumn("task", F.spark_partition_id())
    return df.groupBy("agg_id").agg(
        F.count("*").alias("n"), F.countDistinct("patch_id").alias("senders"), F.min("particle_key").alias("first_key"), F.max("particle_key").alias("last_key"), F.countDistinct("task").cast("int").alias("tasks")
    )


@query(f"WITH {G} SELECT particle_key, agg_id, lod_pos FROM l")
def q_lod_positions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held.ordered(spark, sf_dir).select("particle_key", "agg_id", "lod_pos")


@query(f"WITH {G} SELECT particle_key, agg_id, lod_pos FROM l")
def q_lod_positions_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same places where partitions of over 300 rows are dealt to several tasks."""
    df = held.routed(spark, sf_dir).withColumn("lod_key", lod_key())
    parts = exchange.split_oversize(df, exchange.count_messages(df), 300)
    return exchange.position_in_parts(parts).select("particle_key", "agg_id", "lod_pos")


@query(
    f"""WITH {G}, s AS (SELECT l.*, {twins.cell('x', 16)} + 16 * {twins.cell('y', 16)} + 256 * {twins.cell('z', 16)} AS micro FROM l, d),
t AS (SELECT *, row_number() OVER (PARTITION BY agg_id, micro ORDER BY lod_key, particle_key) AS turn FROM s)
SELECT particle_key, agg_id, row_number() OVER (PARTITION BY agg_id ORDER BY turn, lod_key, particle_key) - 1 AS lod_pos FROM t"""
)
def q_lod_stratified(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, domain = writer.routed(particles.particles_lineitem(spark, sf_dir), held.CFG)
    return lod.reorder_stratified(df, domain).select("particle_key", "agg_id", "lod_pos")


@query(f"WITH {G} SELECT particle_key, x, y, z, discount, tax, returnflag, agg_id, lod_pos FROM l")
def q_layout_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held.layout(spark, sf_dir).data.select("particle_key", "x", "y", "z", "discount", "tax", "returnflag", "agg_id", "lod_pos")


@query(f"WITH {G} SELECT agg_id, aggregator_rank, 'part-' || lpad(CAST(aggregator_rank AS VARCHAR), 6, '0') || '.parquet' AS file_name, {COLS}, n FROM i")
def q_spatial_metadata(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held.layout(spark, sf_dir).index.select("agg_id", "aggregator_rank", "file_name", *COLS.split(", "), "n")


@query("SELECT CAST(0 AS BIGINT) AS overlaps")
def q_metadata_overlaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metadata.overlaps(held.layout(spark, sf_dir).index).agg(F.count("*").alias("overlaps"))


@query(f"WITH {G} SELECT agg_id, 'discount' AS attr, min(discount) AS lo, max(discount) AS hi FROM g GROUP BY agg_id UNION ALL SELECT agg_id, 'tax', min(tax), max(tax) FROM g GROUP BY agg_id")
def q_attribute_ranges(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = held.index(spark, sf_dir)
    parts = [index.select("agg_id", F.lit(a).alias("attr"), F.col(f"lo_{a}").alias("lo"), F.col(f"hi_{a}").alias("hi")) for a in ("discount", "tax")]
    return parts[0].unionByName(parts[1])


STEP = f"""{twins.grid(twins.P2)}, t AS (SELECT *, CAST(x AS INTEGER) // 10 AS timestep FROM g),
u AS (SELECT *, row_number() OVER (PARTITION BY timestep, agg_id ORDER BY md5('42|' || particle_key), particle_key) - 1 AS lod_pos FROM t)"""


def timesteps(spark: SparkSession, sf_dir: str) -> reader.Layout:
    """Events laid out by periods of ten days."""
    path = fresh_path(spark, "timesteps")
    df = particles.particles_events(spark, sf_dir).withColumn("timestep", F.floor(F.col("x") / 10).cast("int"))
    writer.write_timesteps(df, "timestep", path, held.FACTOR2)
    return reader.Layout(spark, path)


@query(f"WITH {STEP} SELECT timestep, agg_id, particle_key, lod_pos FROM u")
def q_timestep_layout(spark: SparkSession, sf_dir: str) -> DataFrame:
    return timesteps(spark, sf_dir).data.select("timestep", "agg_id", "particle_key", "lod_pos")


@query(f"WITH {STEP} SELECT timestep, agg_id, {twins.BOUNDS}, count(*) AS n, CAST(agg_id * 512 // 64 AS INTEGER) AS aggregator_rank FROM u GROUP BY timestep, agg_id")
def q_timestep_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return timesteps(spark, sf_dir).index.select("timestep", "agg_id", *COLS.split(", "), "n", "aggregator_rank")


# ---- adaptive grids

E = twins.grid(twins.P2)
SUMMARY = f"s AS (SELECT patch_id, ix, iy, iz, {twins.BOUNDS}, count(*) AS n FROM c GROUP BY patch_id, ix, iy, iz), o AS (SELECT min(ix) AS lo_ix, max(ix) AS hi_ix, min(iy) AS lo_iy, max(iy) AS hi_iy, min(iz) AS lo_iz, max(iz) AS hi_iz FROM s)"


def events_routed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held.routed(spark, sf_dir, source=particles.particles_events)


@query(f"WITH {E}, {SUMMARY} SELECT patch_id, {COLS}, n FROM s")
def q_patch_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    return adaptive.patch_summary(events_routed(spark, sf_dir)).drop("ix", "iy", "iz")


def squeezed(spark: SparkSession, sf_dir: str, halvings: int) -> DataFrame:
    df = particles.particles_lineitem(spark, sf_dir)
    return particles.squeezed(df, grid.domain_of(df), halvings)


def squeezed_routed(spark: SparkSession, sf_dir: str, halvings: int, decomp: Decomposition = D8) -> DataFrame:
    return grid.assign_patch(squeezed(spark, sf_dir, halvings), UNIT, decomp)


def squeezed_sql(halvings: int, n: int = 8) -> str:
    """CTEs p, d, u, c, g of lineitem squeezed into 1 / 2^halvings of the unit box, over n patches an axis, two to a partition."""
    unit = ", ".join(f"({a} - dl{a}) / (dh{a} - dl{a}) * CAST({SHRINK ** ((halvings + 2 - i) // 3)!r} AS DOUBLE) AS {a}" for i, a in enumerate("xyz"))
    cell = ", ".join(f"CAST(least(floor({a} * {n}), {n - 1}) AS INTEGER) AS i{a}" for a in "xyz")
    return f"""p AS ({twins.P1}), d AS ({twins.DOMAIN}), u AS (SELECT particle_key, {unit} FROM p, d),
c AS (SELECT *, CAST(ix + {n} * iy + {n * n} * iz AS INTEGER) AS patch_id FROM (SELECT *, {cell} FROM u)),
g AS (SELECT *, CAST(ix // 2 + {n // 2} * (iy // 2) + {n * n // 4} * (iz // 2) AS INTEGER) AS agg_id FROM c), {SUMMARY}"""


@query(f"WITH {squeezed_sql(2)} SELECT * FROM o")
def q_occupied_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    return adaptive.occupied_region(adaptive.patch_summary(squeezed_routed(spark, sf_dir, 2)))


KEEP = "(ix - lo_ix) // 2 + ((hi_ix - lo_ix + 2) // 2) * ((iy - lo_iy) // 2) + ((hi_ix - lo_ix + 2) // 2) * ((hi_iy - lo_iy + 2) // 2) * ((iz - lo_iz) // 2)"


@query(f"WITH {squeezed_sql(2)} SELECT CAST({KEEP} AS INTEGER) AS agg_id, count(*) AS n FROM c, o GROUP BY 1")
def q_adaptive_factor(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = squeezed_routed(spark, sf_dir, 2)
    lo, hi = adaptive.occupied(adaptive.patch_summary(df))
    return adaptive.assign_keep_factor(df, lo, hi, F2).groupBy("agg_id").agg(F.count("*").alias("n"))


def _resized(a: str, n: int = 8) -> str:
    """Cell of n / 2 over the occupied ones of n patches of an axis of the unit box."""
    return "(" + " + ".join(f"CASE WHEN {a} >= CAST({1 / n} * lo_i{a} + ({1 / n} * (hi_i{a} + 1) - {1 / n} * lo_i{a}) * {i} / {n // 2} AS DOUBLE) THEN 1 ELSE 0 END" for i in range(1, n // 2)) + ")"


@query(f"WITH {squeezed_sql(2)} SELECT CAST({_resized('x')} + 4 * {_resized('y')} + 16 * {_resized('z')} AS INTEGER) AS agg_id, count(*) AS n FROM c, o GROUP BY 1")
def q_adaptive_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = squeezed_routed(spark, sf_dir, 2)
    lo, hi = adaptive.occupied(adaptive.patch_summary(df))
    edges = adaptive.region_edges(UNIT, D8, lo, hi, cells_for(D8, F2))
    return grid.assign_by_position(df, edges).groupBy("agg_id").agg(F.count("*").alias("n"))


def static_sql(n: int = 8) -> str:
    return f"SELECT CAST(range AS INTEGER) AS agg_id, coalesce(n, 0) AS n, CAST(range * {n**3} // {n**3 // 8} AS INTEGER) AS aggregator_rank FROM range({n**3 // 8}) LEFT JOIN (SELECT agg_id, count(*) AS n FROM g GROUP BY agg_id) t ON t.agg_id = range"


STATIC = static_sql()


def static(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.static_grid(spark, exchange.count_messages(events_routed(spark, sf_dir)), D8, F2)


@query(f"WITH {E} {STATIC}")
def q_static_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    return static(spark, sf_dir)


@query(f"WITH {E}, t AS ({STATIC}) SELECT agg_id, n, CAST(row_number() OVER (ORDER BY agg_id) - 1 AS INTEGER) AS new_id FROM t WHERE n > 0")
def q_adaptive_drop_empty(spark: SparkSession, sf_dir: str) -> DataFrame:
    return adaptive.drop_empty(static(spark, sf_dir).select("agg_id", "n"))


@query(f"WITH {E}, t AS ({STATIC}), k AS (SELECT agg_id, row_number() OVER (ORDER BY agg_id) - 1 AS new_id, count(*) OVER () AS f FROM t WHERE n > 0) SELECT agg_id, CAST(new_id * 512 // f AS INTEGER) AS aggregator_rank FROM k")
def q_adaptive_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = adaptive.drop_empty(static(spark, sf_dir).select("agg_id", "n"))
    return kept.select("agg_id", aggregators.uniform_rank(F.col("new_id"), D8.ranks, kept.count()).alias("aggregator_rank"))


@query(
    f"""WITH RECURSIVE {twins.grid(twins.P3)}, {SUMMARY},
e AS (SELECT a.patch_id AS a, b.patch_id AS b FROM s a JOIN s b ON abs(a.ix - b.ix) + abs(a.iy - b.iy) + abs(a.iz - b.iz) = 1),
r(a, b) AS (SELECT patch_id, patch_id FROM s UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a)
SELECT a AS patch_id, min(b) AS region_id FROM r GROUP BY a"""
)
def q_adaptive_regions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return adaptive.regions(adaptive.patch_summary(held.routed(spark, sf_dir, source=particles.particles_embeddings)))


def _morton(bits: int = 2) -> str:
    return " + ".join(f"((agg_id // {4 ** k}) % 4 // {1 << b} % 2) * {1 << (3 * b + k)}" for b in range(bits) for k in range(3))


@query(
    f"""WITH {E}, t AS ({STATIC}), k AS (SELECT *, {_morton()} AS code FROM t)
SELECT agg_id, n, CAST(coalesce(sum(n) OVER (ORDER BY code ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) // 500 AS INTEGER) AS group_id FROM k"""
)
def q_adaptive_merge_sparse(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = static(spark, sf_dir)
    for k, a in enumerate("xyz"):
        t = t.withColumn(f"j{a}", (F.floor(F.col("agg_id") / 4**k) % 4).cast("int"))
    return adaptive.merge_sparse(t, 500, bits=2)


def _balanced_sql(leaves: int) -> str:
    """Rounds of weighted median splits across the longest axis of each leaf, written out."""
    out = [f"WITH {E}, {SUMMARY}, b0 AS (SELECT patch_id, ix, iy, iz, n, 0 AS leaf FROM s)"]
    rounds = (leaves - 1).bit_length()
    span = lambda a: f"max(i{a}) OVER (PARTITION BY leaf) - min(i{a}) OVER (PARTITION BY leaf)"
    for k in range(rounds):
        out.append(
            f"""a{k} AS (SELECT *, {span('x')} AS sx, {span('y')} AS sy, {span('z')} AS sz FROM b{k}),
t{k} AS (SELECT *, CASE WHEN sx >= sy AND sx >= sz THEN ix WHEN sy >= sz THEN iy ELSE iz END AS cutting FROM a{k}),
h{k} AS (SELECT leaf, cutting, sum(sum(n)) OVER (PARTITION BY leaf ORDER BY cutting) AS upto, sum(sum(n)) OVER (PARTITION BY leaf) AS every, max(cutting) OVER (PARTITION BY leaf) AS last FROM t{k} GROUP BY leaf, cutting),
m{k} AS (SELECT leaf, min(cutting) FILTER (upto * 2 >= every) AS mid, any_value(last) AS last FROM h{k} GROUP BY leaf),
b{k + 1} AS (SELECT patch_id, ix, iy, iz, n, leaf * 2 + CASE WHEN cutting > CASE WHEN mid = last THEN mid - 1 ELSE mid END THEN 1 ELSE 0 END AS leaf FROM t{k} JOIN m{k} USING (leaf))"""
        )
    return ", ".join(out) + f" SELECT leaf, count(*) AS patches, CAST(sum(n) AS BIGINT) AS n FROM b{rounds} GROUP BY leaf"


@query(_balanced_sql(16))
def q_adaptive_balanced(spark: SparkSession, sf_dir: str) -> DataFrame:
    """leaf, patches, n of a grid of 16 leaves that follows the rows."""
    leaves = adaptive.balanced(adaptive.patch_summary(events_routed(spark, sf_dir)), 16)
    return leaves.groupBy("leaf").agg(F.count("*").alias("patches"), F.sum("n").alias("n"))


# ---- costs of writing


@query(_by_factor("SELECT {px} AS px, {py} AS py, {pz} AS pz, count(*) AS files, min(n) * 124 AS bytes_min, round(avg(n * 124), 6) AS bytes_avg, max(n) * 124 AS bytes_max FROM (SELECT count(*) AS n FROM c GROUP BY {agg})"))
def q_file_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return by_factor(spark, sf_dir, lambda counts, f: cost.file_sizes(counts))


COMM = "SELECT {px} AS px, {py} AS py, {pz} AS pz, {group} AS group_size, count(*) AS messages, CAST(sum(CASE WHEN patch_id = {agg} * 512 // {law} THEN 1 ELSE 0 END) AS BIGINT) AS self_messages, CAST(sum(CASE WHEN patch_id = {agg} * 512 // {law} THEN 0 ELSE n END) AS BIGINT) AS rows_moved FROM (SELECT patch_id, ix, iy, iz, count(*) AS n FROM c GROUP BY ALL)"


@query(_by_factor(COMM))
def q_comm_volume(spark: SparkSession, sf_dir: str) -> DataFrame:
    return by_factor(spark, sf_dir, lambda counts, f: cost.comm_volume(counts, D8, f))


@query(
    _by_factor(
        "SELECT {px} AS px, {py} AS py, {pz} AS pz, {law} AS files, CAST(sum(CASE WHEN patch_id = {agg} * 512 // {law} THEN 0 ELSE n END) AS BIGINT) AS rows_moved, round(sum(n) * 124.0 / {law}, 6) AS bytes_per_file FROM (SELECT patch_id, ix, iy, iz, count(*) AS n FROM c GROUP BY ALL)"
    )
)
def q_cost_profile_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What drives the two shares of a write: rows that move, and bytes that a file takes."""

    def measure(counts, f):
        moved, files = cost.comm_volume(counts, D8, f), file_count(D8, f)
        size = counts.agg(F.round(F.sum("n") * F.lit(124.0) / files, 6).alias("bytes_per_file"))
        return moved.join(size).select(F.lit(files).alias("files"), "rows_moved", "bytes_per_file")

    return by_factor(spark, sf_dir, measure)


@query(
    "WITH " + f"{E}, t AS ({STATIC})" + " SELECT 'static' AS scheme, count(*) AS aggregators, CAST(sum(CASE WHEN n = 0 THEN 1 ELSE 0 END) AS BIGINT) AS empty, max(n) AS rows_max, round(max(n) / avg(n), 6) AS imbalance FROM t"
    " UNION ALL SELECT 'occupied', count(*), 0, max(n), round(max(n) / avg(n), 6) FROM t WHERE n > 0"
)
def q_load_balance(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = static(spark, sf_dir)
    a, b = cost.load_balance(t), cost.load_balance(t.where("n > 0"))
    return a.select(F.lit("static").alias("scheme"), "*").unionByName(b.select(F.lit("occupied").alias("scheme"), "*"))


def occupancy(spark: SparkSession, sf_dir: str, decomp: Decomposition = D8, factor: PartitionFactor = F2) -> DataFrame:
    """share, scheme and balance of static and both adaptive grids as the occupied share falls."""
    out = None
    for h in range(4):
        df = squeezed_routed(spark, sf_dir, h, decomp)
        patch = adaptive.patch_summary(df)
        lo, hi = adaptive.occupied(patch)
        fixed = baselines.static_grid(spark, exchange.count_messages(grid.assign_aligned(df, decomp, factor)), decomp, factor)
        keep = adaptive.assign_keep_factor(patch, lo, hi, factor).groupBy("agg_id").agg(F.sum("n").alias("n"))
        edges = adaptive.region_edges(UNIT, decomp, lo, hi, cells_for(decomp, factor))
        same = grid.assign_by_position(df, edges).groupBy("agg_id").agg(F.count("*").alias("n"))
        for name, counts in (("static", fixed), ("keep_factor", keep), ("keep_count", same)):
            part = cost.load_balance(counts).select(F.lit(1 / 2**h).alias("share"), F.lit(name).alias("scheme"), "*")
            out = part if out is None else out.unionByName(part)
    return out


def _occupancy_sql(n: int = 8) -> str:
    balance = "count(*) AS aggregators, CAST(sum(CASE WHEN n = 0 THEN 1 ELSE 0 END) AS BIGINT) AS empty, CAST(max(n) AS BIGINT) AS rows_max, round(max(n) / avg(n), 6) AS imbalance"
    parts = []
    for h in range(4):
        w = squeezed_sql(h, n)
        count = f"CAST({_resized('x', n)} + {n // 2} * {_resized('y', n)} + {n * n // 4} * {_resized('z', n)} AS INTEGER)"
        for name, rows in (("static", static_sql(n)), ("keep_factor", f"SELECT {KEEP} AS agg_id, count(*) AS n FROM c, o GROUP BY 1"), ("keep_count", f"SELECT {count} AS agg_id, count(*) AS n FROM c, o GROUP BY 1")):
            parts.append(f"SELECT * FROM (WITH {w} SELECT CAST({1 / 2**h!r} AS DOUBLE) AS share, '{name}' AS scheme, {balance} FROM ({rows}) t0)")
    return " UNION ALL ".join(parts)


@query(_occupancy_sql())
def q_balance_by_occupancy(spark: SparkSession, sf_dir: str) -> DataFrame:
    return occupancy(spark, sf_dir)


D16 = Decomposition(16, 16, 16)


@query(_occupancy_sql(16))
def q_balance_by_occupancy_4096(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same over 4096 regions."""
    return occupancy(spark, sf_dir, D16)


# ---- layouts on disk by grids that aren't the static aligned one


def written(spark: SparkSession, write) -> reader.Layout:
    path = fresh_path(spark, "layout")
    write(path)
    return reader.Layout(spark, path)


def numbered_sql(rows: str) -> str:
    """CTEs k (rows with old), m (old, agg_id without gaps), a (rows with places), j (index of the files)."""
    return f"""k AS ({rows}), m AS (SELECT old, CAST(row_number() OVER (ORDER BY old) - 1 AS INTEGER) AS agg_id, count(*) OVER () AS files FROM (SELECT DISTINCT old FROM k)),
a AS (SELECT k.*, m.agg_id, m.files, row_number() OVER (PARTITION BY m.agg_id ORDER BY md5('42|' || particle_key), particle_key) - 1 AS lod_pos FROM k JOIN m USING (old)),
j AS (SELECT agg_id, {twins.BOUNDS}, count(*) AS n, CAST(agg_id * {{ranks}} // any_value(files) AS INTEGER) AS aggregator_rank FROM a GROUP BY agg_id)"""


KEPT = f"SELECT c.particle_key, x, y, z, CAST({KEEP} AS INTEGER) AS old FROM c, o"


@query(f"WITH {squeezed_sql(2)}, {numbered_sql(KEPT).format(ranks=512)} SELECT particle_key, x, y, z, agg_id, lod_pos FROM a")
def q_adaptive_layout(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Written over the occupied region with partitions of the same size, read back."""
    df = squeezed(spark, sf_dir, 2)
    return written(spark, lambda path: writer.write_adaptive(df, path, held.FACTOR2, "keep_factor", UNIT)).data.select("particle_key", "x", "y", "z", "agg_id", "lod_pos")


def _index_by_scheme_sql() -> str:
    count = f"CAST({_resized('x')} + 4 * {_resized('y')} + 16 * {_resized('z')} AS INTEGER)"
    rows = {"static": "SELECT particle_key, x, y, z, agg_id AS old FROM g", "keep_factor": KEPT, "keep_count": f"SELECT c.particle_key, x, y, z, {count} AS old FROM c, o"}
    return " UNION ALL ".join(f"SELECT * FROM (WITH {squeezed_sql(3)}, {numbered_sql(r).format(ranks=512)} SELECT '{k}' AS scheme, agg_id, aggregator_rank, {COLS}, n FROM j)" for k, r in rows.items())


@query(_index_by_scheme_sql())
def q_adaptive_layout_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Index of the files by scheme where an eighth of the domain is occupied: no empty file, aggregators over all ranks."""
    df, out = squeezed(spark, sf_dir, 3), None
    for scheme in ("static", "keep_factor", "keep_count"):
        index = written(spark, lambda path, s=scheme: writer.write_adaptive(df, path, held.FACTOR2, s, UNIT)).index
        part = index.select(F.lit(scheme).alias("scheme"), "agg_id", "aggregator_rank", *COLS.split(", "), "n")
        out = part if out is None else out.unionByName(part)
    return out


@query(
    f"""WITH RECURSIVE {twins.grid(twins.P3)}, {SUMMARY},
e AS (SELECT a.patch_id AS a, b.patch_id AS b FROM s a JOIN s b ON abs(a.ix - b.ix) + abs(a.iy - b.iy) + abs(a.iz - b.iz) = 1),
r(a, b) AS (SELECT patch_id, patch_id FROM s UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a),
h AS (SELECT a AS patch_id, min(b) AS region_id FROM r GROUP BY a),
x0 AS (SELECT region_id, {', '.join(f'min(i{a}) AS l{a}, (max(i{a}) - min(i{a}) + 2) // 2 AS n{a}' for a in 'xyz')} FROM s JOIN h USING (patch_id) GROUP BY region_id),
x1 AS (SELECT *, coalesce(sum(nx * ny * nz) OVER (ORDER BY region_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS base FROM x0),
{numbered_sql("SELECT c.particle_key, x, y, z, CAST(base + (ix - lx) // 2 + nx * ((iy - ly) // 2 + ny * ((iz - lz) // 2)) AS INTEGER) AS old FROM c JOIN h USING (patch_id) JOIN x1 USING (region_id)").format(ranks=512)}
SELECT particle_key, agg_id, lod_pos, aggregator_rank FROM a JOIN j USING (agg_id)"""
)
def q_region_layout(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A grid over each connected region of a blob with empty surroundings, written and read back with its index."""
    df = particles.particles_embeddings(spark, sf_dir)
    layout = written(spark, lambda path: writer.write_adaptive(df, path, held.FACTOR2, "regions"))
    return layout.data.join(layout.index, "agg_id").select("particle_key", "agg_id", "lod_pos", "aggregator_rank")


OFF_GRID = numbered_sql("SELECT particle_key, x, y, z, agg_id AS old FROM f").format(ranks=512)


@query(f"WITH {G}, {FREE}, {OFF_GRID} SELECT particle_key, x, y, z, agg_id, lod_pos FROM a")
def q_nonaligned_layout(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Written by a grid whose edges cut patches, read back."""
    return free_layout(spark, sf_dir).data.select("particle_key", "x", "y", "z", "agg_id", "lod_pos")


@query(f"WITH {G}, {FREE}, {OFF_GRID} SELECT agg_id, aggregator_rank, {COLS}, n FROM j")
def q_nonaligned_layout_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return free_layout(spark, sf_dir).index.select("agg_id", "aggregator_rank", *COLS.split(", "), "n")


def free_layout(spark: SparkSession, sf_dir: str) -> reader.Layout:
    df = particles.particles_lineitem(spark, sf_dir)
    return written(spark, lambda path: writer.write_by_edges(df, path, free_edges(spark, sf_dir), held.FACTOR2))


@query(f"WITH {G} SELECT particle_key, agg_id, lod_pos FROM l")
def q_layout_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A layout whose partitions of over 300 rows were sorted and written by several tasks."""
    df, cfg = particles.particles_lineitem(spark, sf_dir), writer.LayoutConfig(D8, F2, split_rows=300)
    return written(spark, lambda path: writer.write_layout(df, path, cfg)).data.select("particle_key", "agg_id", "lod_pos")


@query(f"WITH {G} SELECT particle_key, agg_id, lod_pos FROM l")
def q_layout_aligned_input(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A layout of input that is stored by patch, routed without reading a coordinate."""
    stored = fresh_path(spark, "patches")
    df = grid.assign_patch(particles.particles_lineitem(spark, sf_dir), held.domain(spark, sf_dir), D8).drop("ix", "iy", "iz")
    df.repartition("patch_id").write.partitionBy("patch_id").parquet(stored)
    return written(spark, lambda path: writer.write_aligned(spark.read.parquet(stored), path, held.FACTOR2)).data.select("particle_key", "agg_id", "lod_pos")


# ---- baselines of writing


@query(f"WITH {G} SELECT patch_id AS agg_id, count(*) AS n FROM c GROUP BY patch_id")
def q_base_file_per_process(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = particles.particles_lineitem(spark, sf_dir)
    return baselines.file_per_patch(df, grid.domain_of(df), D8).groupBy("agg_id").agg(F.count("*").alias("n"))


RANK_SQL = {"contiguous": "patch_id * 64 // 512", "strided": "patch_id % 64", "hashed": "CAST('0x' || substr(md5(CAST(patch_id AS VARCHAR)), 1, 8) AS BIGINT) % 64"}


@query(f"WITH {G} " + " UNION ALL ".join(f"SELECT '{k}' AS grouping_name, CAST({v} AS INTEGER) AS agg_id, {twins.BOUNDS}, count(*) AS n FROM c GROUP BY {v}" for k, v in RANK_SQL.items()))
def q_base_rank_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, out = held.routed(spark, sf_dir), None
    for how in RANK_SQL:
        part = grid.patch_extents(baselines.rank_groups(df, D8.ranks, 64, how).withColumn("patch_id", F.col("agg_id"))).withColumnRenamed("patch_id", "agg_id")
        part = part.select(F.lit(how).alias("grouping_name"), "*")
        out = part if out is None else out.unionByName(part)
    return out


def _written(kind: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        path, df = fresh_path(spark, kind), particles.particles_lineitem(spark, sf_dir)
        if kind == "raw":
            baselines.raw_per_writer(df, path, 64)
        elif kind == "shared":
            baselines.raw_shared(df, path)
        elif kind == "collective":
            baselines.collective(grid.assign_patch(df, grid.domain_of(df), D8).drop("ix", "iy", "iz"), path, 8)
            path = f"{path}/data"
        else:
            baselines.dump_then_convert(df, path, held.CFG)
            path = f"{path}/layout/data"
        return spark.read.parquet(path).select("particle_key", "x", "y", "z")

    return run


ALL = f"WITH p AS ({twins.P1}) SELECT particle_key, x, y, z FROM p"


@query(ALL)
def q_base_raw_per_writer(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _written("raw")(spark, sf_dir)


@query(ALL)
def q_base_raw_shared(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _written("shared")(spark, sf_dir)


@query(ALL)
def q_base_collective(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _written("collective")(spark, sf_dir)


@query(
    f"""WITH {G}, w AS (SELECT patch_id, count(*) AS n FROM c GROUP BY patch_id), v AS (SELECT *, coalesce(sum(n) OVER (ORDER BY patch_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS first_row, sum(n) OVER () AS every FROM w)
SELECT patch_id, n, CAST(first_row AS BIGINT) AS first_row, CAST(first_row * 8 // every AS INTEGER) AS gatherer FROM v"""
)
def q_base_collective_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where a collective write puts each writer's rows in the shared array, as it was written."""
    path = fresh_path(spark, "collective")
    baselines.collective(held.routed(spark, sf_dir).drop("ix", "iy", "iz", "agg_id"), path, 8)
    return spark.read.parquet(f"{path}/segments")


@query(ALL)
def q_base_dump_then_convert(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _written("convert")(spark, sf_dir)
