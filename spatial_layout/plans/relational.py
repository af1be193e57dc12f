"""Queries of region-based analysis and of the relational operators around the methods."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import udtf
from ..functions.expressions import in_box, lod_key, morton
from ..operators import analysis, grid, metadata, reader
from ..operators.aggregators import place_uniform
from ..sources import particles
from . import held, twins
from .held import BOX, BOX2, D8
from .reading import INBOX, MEETS
from .registry import query

G = twins.grid()
UNIT = (50.0, 105000.0, 2600.0)
POINTS = [(0, 10.0, 30000.0, 400.0), (1, 25.0, 50000.0, 1000.0), (2, 49.0, 90000.0, 2000.0)]
D2 = " + ".join(f"(p.{a} - q{a}) * (p.{a} - q{a}) / CAST({s * s!r} AS DOUBLE)" for a, s in zip("xyz", UNIT, strict=True))
QUERY_POINTS = "t AS (SELECT CAST(a AS BIGINT) AS query_id, CAST(b AS DOUBLE) AS qx, CAST(c AS DOUBLE) AS qy, CAST(e AS DOUBLE) AS qz FROM (VALUES " + ", ".join(map(str, POINTS)) + ") v(a, b, c, e))"


@query(f"WITH p AS ({twins.P1}), {QUERY_POINTS}, n AS (SELECT query_id, particle_key, sqrt({D2}) AS distance FROM p, t) SELECT query_id, particle_key, round(distance, 6) AS distance, CAST(row_number() OVER (PARTITION BY query_id ORDER BY distance, particle_key) AS INTEGER) AS rank FROM n QUALIFY rank <= 10")
def q_knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = analysis.knn(held.layout(spark, sf_dir), POINTS, 10, UNIT)
    return got.select("query_id", "particle_key", F.round("distance", 6).alias("distance"), "rank")


@query(
    f"""WITH p AS ({twins.P1}), a AS (SELECT * FROM p WHERE {INBOX}), b AS (SELECT particle_key, x AS qx, y AS qy, z AS qz FROM p)
SELECT p.particle_key AS a_key, b.particle_key AS b_key, round(sqrt({D2}), 6) AS distance FROM a p JOIN b ON p.particle_key <> b.particle_key AND abs(p.x - b.qx) <= 1 AND sqrt({D2}) <= CAST(0.02 AS DOUBLE)"""
)
def q_radius_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    near = BOX.grown(tuple(0.02 * s for s in UNIT))
    layout = held.layout(spark, sf_dir)
    got = analysis.radius_join(reader.read_box(layout, BOX), reader.read_box(layout, near), 0.02, UNIT)
    return got.select("a_key", "b_key", F.round("distance", 6).alias("distance"))


def cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held.routed(spark, sf_dir, source=particles.particles_events).groupBy("ix", "iy", "iz").agg(F.count("*").alias("n"))


CROSS = {(0, 0, 0): 2.0, (1, 0, 0): 1.0, (-1, 0, 0): 1.0, (0, 1, 0): 1.0, (0, -1, 0): 1.0, (0, 0, 1): 1.0, (0, 0, -1): 1.0}
CELLS = "k AS (SELECT ix, iy, iz, count(*) AS n FROM c GROUP BY ix, iy, iz)"


@query(
    f"""WITH {twins.grid(twins.P2)}, {CELLS}, o(dx, dy, dz, w) AS (VALUES {', '.join(f'({-a}, {-b}, {-c}, {w})' for (a, b, c), w in CROSS.items())})
SELECT CAST(ix + dx AS INTEGER) AS ix, CAST(iy + dy AS INTEGER) AS iy, CAST(iz + dz AS INTEGER) AS iz, CAST(sum(n * w) AS DOUBLE) AS value FROM k, o
WHERE ix + dx BETWEEN 0 AND 7 AND iy + dy BETWEEN 0 AND 7 AND iz + dz BETWEEN 0 AND 7 GROUP BY ix + dx, iy + dy, iz + dz"""
)
def q_stencil(spark: SparkSession, sf_dir: str) -> DataFrame:
    return analysis.stencil(cells(spark, sf_dir), CROSS, (8, 8, 8))


IMAGE = f"m AS (SELECT {twins.cell('x', 32)} AS px, {twins.cell('z', 32)} AS py, count(*) * CAST(1.0 AS DOUBLE) AS n FROM p, d GROUP BY 1, 2)"


@query(f"WITH {twins.grid(twins.P2)}, {IMAGE} SELECT px, py, n FROM m")
def q_render_density(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = particles.particles_events(spark, sf_dir)
    return analysis.render(df, grid.domain_of(df))


@query(f"WITH {twins.grid(twins.P2)}, l2 AS (SELECT * FROM (SELECT p.*, md5('42|' || particle_key) AS k FROM p) ORDER BY k, particle_key LIMIT (SELECT count(*) // 4 FROM p)) SELECT {twins.cell('x', 32)} AS px, {twins.cell('z', 32)} AS py, count(*) * CAST(4.0 AS DOUBLE) AS n FROM l2, d GROUP BY 1, 2")
def q_render_quarter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same picture from a quarter of the particles, each drawn for four."""
    df = particles.particles_events(spark, sf_dir)
    some = df.withColumn("lod_key", lod_key()).orderBy("lod_key", "particle_key").limit(df.count() // 4)
    return analysis.render(some, grid.domain_of(df), weight=4.0)


KERNEL = {(a, b): 1.0 for a in (-1, 0, 1) for b in (-1, 0, 1)}


@query(f"WITH {twins.grid(twins.P2)}, {IMAGE}, o(dx, dy) AS (VALUES {', '.join(f'({a}, {b})' for a, b in KERNEL)}) SELECT CAST(px + dx AS INTEGER) AS px, CAST(py + dy AS INTEGER) AS py, sum(n) AS value FROM m, o WHERE px + dx BETWEEN 0 AND 31 AND py + dy BETWEEN 0 AND 31 GROUP BY px + dx, py + dy")
def q_image_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = particles.particles_events(spark, sf_dir)
    return analysis.convolve(analysis.render(df, grid.domain_of(df)), KERNEL, (32, 32))


@query(
    f"""WITH {G}, v AS (SELECT ix, iy, iz, avg(discount) AS vx, CAST(count(*) AS DOUBLE) AS vy, max(tax) AS vz FROM c GROUP BY ix, iy, iz),
s AS (SELECT * FROM c WHERE {INBOX})
SELECT particle_key, round(x + CAST(0.5 AS DOUBLE) * vx, 6) AS x, round(y + CAST(0.5 AS DOUBLE) * vy, 6) AS y, round(z + CAST(0.5 AS DOUBLE) * vz, 6) AS z FROM s JOIN v USING (ix, iy, iz)"""
)
def q_advect_step(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = held.routed(spark, sf_dir)
    field = df.groupBy("ix", "iy", "iz").agg(F.avg("discount").alias("vx"), F.count("*").cast("double").alias("vy"), F.max("tax").alias("vz"))
    seeds = df.where(in_box(BOX)).select("particle_key", "x", "y", "z")
    moved = analysis.advect(seeds, field, held.domain(spark, sf_dir), D8.n, 0.5)
    return moved.select("particle_key", *(F.round(a, 6).alias(a) for a in "xyz"))


@query(
    f"""WITH RECURSIVE {twins.grid(twins.P2)}, s AS (SELECT ix + 8 * iy + 64 * iz AS id, ix, iy, iz FROM c GROUP BY ix, iy, iz HAVING count(*) >= 40),
e AS (SELECT a.id AS a, b.id AS b FROM s a JOIN s b ON abs(a.ix - b.ix) + abs(a.iy - b.iy) + abs(a.iz - b.iz) = 1),
r(a, b) AS (SELECT id, id FROM s UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a)
SELECT CAST(a AS INTEGER) AS cell_id, CAST(min(b) AS INTEGER) AS region_id FROM r GROUP BY a"""
)
def q_dense_regions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return analysis.dense_regions(cells(spark, sf_dir), 40, (8, 8, 8))


# ---- relational operators


@query(f"WITH p AS ({twins.P1}) SELECT particle_key, x, y, z FROM p WHERE {INBOX}")
def q_filter_box(spark: SparkSession, sf_dir: str) -> DataFrame:
    return particles.particles_lineitem(spark, sf_dir).where(in_box(BOX)).select("particle_key", "x", "y", "z")


BROKEN = "CASE WHEN l_linenumber = 1 THEN NULL WHEN l_linenumber = 2 THEN CAST('nan' AS DOUBLE) WHEN l_linenumber = 3 THEN CAST('infinity' AS DOUBLE) ELSE l_quantity END"


@query(f"SELECT CASE WHEN b IS NULL OR isnan(b) OR isinf(b) THEN 'rejected' ELSE 'kept' END AS state, count(*) AS n FROM (SELECT {BROKEN} AS b FROM lineitem) GROUP BY 1")
def q_reject_invalid(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = particles.table(spark, sf_dir, "lineitem")
    x = F.when(F.col("l_linenumber") == 1, F.lit(None)).when(F.col("l_linenumber") == 2, F.lit(float("nan"))).when(F.col("l_linenumber") == 3, F.lit(float("inf"))).otherwise(F.col("l_quantity"))
    kept, rejected = particles.split_invalid(li.select(x.alias("x"), F.col("l_tax").alias("y"), F.col("l_discount").alias("z")))
    return kept.agg(F.lit("kept").alias("state"), F.count("*").alias("n")).unionByName(rejected.agg(F.lit("rejected").alias("state"), F.count("*").alias("n")))


@query(f"WITH p AS ({twins.P1}) SELECT particle_key, o_custkey, o_totalprice FROM p JOIN orders ON o_orderkey = orderkey WHERE {INBOX}")
def q_box_join_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders are joined by sort and merge: both sides may be large."""
    box = reader.read_box(held.layout(spark, sf_dir), BOX)
    orders = particles.table(spark, sf_dir, "orders").hint("merge")
    return box.join(orders, box.orderkey == orders.o_orderkey).select("particle_key", "o_custkey", "o_totalprice")


@query(f"WITH p AS ({twins.P1}) SELECT n_name, count(*) AS n FROM p JOIN supplier ON s_suppkey = suppkey JOIN nation ON n_nationkey = s_nationkey WHERE {INBOX} GROUP BY n_name")
def q_box_join_dims(spark: SparkSession, sf_dir: str) -> DataFrame:
    box = reader.read_box(held.layout(spark, sf_dir), BOX)
    supplier, nation = (particles.table(spark, sf_dir, t) for t in ("supplier", "nation"))
    return box.join(supplier, box.suppkey == supplier.s_suppkey).join(nation, supplier.s_nationkey == nation.n_nationkey).groupBy("n_name").agg(F.count("*").alias("n"))


@query("SELECT event_id, lag(event_id) OVER w AS before_id, CAST(date_diff('microsecond', lag(ts) OVER w, ts) AS BIGINT) AS gap_us FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def q_asof_event(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event of the same user just before each event."""
    e = particles.table(spark, sf_dir, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return e.select("event_id", F.lag("event_id").over(w).alias("before_id"), (F.col("us") - F.lag("us").over(w)).alias("gap_us"))


@query(f"WITH {G} SELECT agg_id FROM i WHERE NOT ({MEETS})")
def q_untouched_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = held.index(spark, sf_dir)
    return index.join(reader.files_for_box(index, BOX), "agg_id", "left_anti").select("agg_id")


@query(f"WITH {twins.grid(twins.P2)} SELECT CAST(range AS INTEGER) AS patch_id FROM range(512) WHERE range NOT IN (SELECT patch_id FROM c)")
def q_empty_patches(spark: SparkSession, sf_dir: str) -> DataFrame:
    every = spark.range(512).select(F.col("id").cast("int").alias("patch_id"))
    return every.join(held.routed(spark, sf_dir, source=particles.particles_events), "patch_id", "left_anti")


@query(f"WITH {twins.grid(twins.P2)} SELECT CAST(range AS INTEGER) AS patch_id, count(patch_id) AS n FROM range(512) LEFT JOIN c ON patch_id = range GROUP BY range")
def q_dense_cell_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    every = spark.range(512).select(F.col("id").cast("int").alias("patch_id"))
    n = held.routed(spark, sf_dir, source=particles.particles_events).groupBy("patch_id").agg(F.count("*").alias("n"))
    return every.join(n, "patch_id", "left").select("patch_id", F.coalesce("n", F.lit(0)).alias("n"))


@query(f"WITH {G} SELECT patch_id, count(*) AS n, round(sum(discount), 6) AS total, round(avg(x), 6) AS mean_x, round(stddev_samp(x), 6) AS dev_x, min(z) AS lo_z, max(z) AS hi_z, count(DISTINCT returnflag) AS flags, arg_max(particle_key, particle_key) AS last_key FROM c GROUP BY patch_id")
def q_cell_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held.routed(spark, sf_dir).groupBy("patch_id").agg(
        F.count("*").alias("n"), F.round(F.sum("discount"), 6).alias("total"), F.round(F.avg("x"), 6).alias("mean_x"), F.round(F.stddev_samp("x"), 6).alias("dev_x"),
        F.min("z").alias("lo_z"), F.max("z").alias("hi_z"), F.countDistinct("returnflag").alias("flags"), F.max_by("particle_key", "particle_key").alias("last_key"),
    )


COARSE = "SELECT CAST(iz // 4 AS INTEGER) AS jz, CAST(iy // 4 AS INTEGER) AS jy, CAST(ix // 4 AS INTEGER) AS jx, returnflag FROM c"


def coarse(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held.routed(spark, sf_dir).select(*(F.floor(F.col(f"i{a}") / 4).cast("int").alias(f"j{a}") for a in "zyx"), "returnflag")


@query(f"WITH {G}, t AS ({COARSE}) SELECT jz, jy, jx, count(*) AS n FROM t GROUP BY ROLLUP (jz, jy, jx)")
def q_density_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return coarse(spark, sf_dir).rollup("jz", "jy", "jx").agg(F.count("*").alias("n"))


@query(f"WITH {G}, t AS ({COARSE}) SELECT returnflag, jx, count(*) AS n FROM t GROUP BY CUBE (returnflag, jx)")
def q_density_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return coarse(spark, sf_dir).cube("returnflag", "jx").agg(F.count("*").alias("n"))


@query(f"WITH {G}, t AS ({COARSE}) SELECT jx, jy, jz, count(*) AS n FROM t GROUP BY GROUPING SETS ((jx, jy), (jz), ())")
def q_density_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = coarse(spark, sf_dir)
    return df.groupingSets([[df.jx, df.jy], [df.jz], []], df.jx, df.jy, df.jz).agg(F.count("*").alias("n")).select("jx", "jy", "jz", "n")


@query(f"WITH {G} SELECT agg_id, count(*) FILTER (returnflag = 'A') AS a, count(*) FILTER (returnflag = 'N') AS n, count(*) FILTER (returnflag = 'R') AS r FROM g GROUP BY agg_id")
def q_factor_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = held.routed(spark, sf_dir).groupBy("agg_id").pivot("returnflag", ["A", "N", "R"]).count()
    return got.select("agg_id", *(F.coalesce(F.col(c), F.lit(0)).alias(c.lower()) for c in "ANR"))


@query(f"WITH {G} SELECT agg_id, name, value FROM (SELECT agg_id, lo_x, hi_x, lo_z FROM i) UNPIVOT (value FOR name IN (lo_x, hi_x, lo_z))")
def q_index_unpivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held.index(spark, sf_dir).unpivot("agg_id", ["lo_x", "hi_x", "lo_z"], "name", "value")


RANKS = "row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, lag(n) OVER w AS before_n, lead(n) OVER w AS after_n, first_value(n) OVER w AS most"


@query(f"WITH {G}, t AS (SELECT agg_id, patch_id, count(*) AS n FROM g GROUP BY agg_id, patch_id) SELECT agg_id, patch_id, {RANKS} FROM t WINDOW w AS (PARTITION BY agg_id ORDER BY n DESC, patch_id)".replace("row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS quarter", "CAST(row_number() OVER w AS INTEGER) AS rn, CAST(rank() OVER w AS INTEGER) AS rk, CAST(dense_rank() OVER w AS INTEGER) AS dr, CAST(ntile(4) OVER w AS INTEGER) AS quarter"))
def q_window_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = held.routed(spark, sf_dir).groupBy("agg_id", "patch_id").agg(F.count("*").alias("n"))
    w = Window.partitionBy("agg_id").orderBy(F.desc("n"), "patch_id")
    return t.select(
        "agg_id", "patch_id", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w).alias("quarter"),
        F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"), F.lag("n").over(w).alias("before_n"), F.lead("n").over(w).alias("after_n"), F.first("n").over(w).alias("most"),
    )


@query(
    f"""WITH {G}, t AS (SELECT agg_id, patch_id, count(*) AS n FROM g GROUP BY agg_id, patch_id)
SELECT agg_id, patch_id, CAST(sum(n) OVER (PARTITION BY agg_id ORDER BY patch_id ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING) AS BIGINT) AS around,
  CAST(sum(n) OVER (PARTITION BY agg_id ORDER BY patch_id RANGE BETWEEN 8 PRECEDING AND CURRENT ROW) AS BIGINT) AS behind FROM t"""
)
def q_window_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = held.routed(spark, sf_dir).groupBy("agg_id", "patch_id").agg(F.count("*").alias("n"))
    w = Window.partitionBy("agg_id").orderBy("patch_id")
    return t.select("agg_id", "patch_id", F.sum("n").over(w.rowsBetween(-1, 1)).alias("around"), F.sum("n").over(w.rangeBetween(-8, 0)).alias("behind"))


@query(f"WITH {G} SELECT patch_id, count(*) AS n FROM c GROUP BY patch_id ORDER BY n DESC, patch_id LIMIT 20")
def q_top_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held.routed(spark, sf_dir).groupBy("patch_id").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "patch_id").limit(20)


@query(f"WITH {G} SELECT agg_id, particle_key, y FROM g QUALIFY row_number() OVER (PARTITION BY agg_id ORDER BY y DESC, particle_key) <= 3")
def q_topk_per_cell(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("agg_id").orderBy(F.desc("y"), "particle_key")
    return held.routed(spark, sf_dir).withColumn("rn", F.row_number().over(w)).where("rn <= 3").select("agg_id", "particle_key", "y")


INBOX2 = twins.between(BOX2.lo, BOX2.hi)


@query(f"WITH p AS ({twins.P1}) SELECT particle_key FROM p WHERE {INBOX} AND {INBOX2}")
def q_box_intersect(spark: SparkSession, sf_dir: str) -> DataFrame:
    layout = held.layout(spark, sf_dir)
    return reader.read_box(layout, BOX).select("particle_key").intersectAll(reader.read_box(layout, BOX2).select("particle_key"))


@query(f"WITH p AS ({twins.P1}) SELECT particle_key FROM p WHERE {INBOX} AND NOT ({INBOX2})")
def q_box_except(spark: SparkSession, sf_dir: str) -> DataFrame:
    layout = held.layout(spark, sf_dir)
    return reader.read_box(layout, BOX).select("particle_key").exceptAll(reader.read_box(layout, BOX2).select("particle_key"))


@query(f"WITH p AS ({twins.P1}) SELECT particle_key FROM p WHERE md5('42|' || particle_key) < '1999'")
def q_hash_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A tenth by hash, the same rows in every run and engine."""
    return particles.particles_lineitem(spark, sf_dir).where(lod_key() < "1999").select("particle_key")


def _interleave() -> str:
    return " + ".join(f"((i{a} >> {b}) & 1) * {1 << (3 * b + k)}" for b in range(3) for k, a in enumerate("xyz"))


@query(f"WITH {G} SELECT DISTINCT patch_id, CAST({_interleave()} AS BIGINT) AS code FROM c")
def q_morton_code(spark: SparkSession, sf_dir: str) -> DataFrame:
    return held.routed(spark, sf_dir).select("patch_id", morton(F.col("ix"), F.col("iy"), F.col("iz"), 3).alias("code")).distinct()


@query(f"WITH {G} SELECT DISTINCT agg_id, 'part-' || lpad(CAST(agg_id * 8 AS VARCHAR), 6, '0') || '.parquet' AS file_name FROM g")
def q_file_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Names of the files of the partitions that the table's particles fall into."""
    every = place_uniform(spark, 512, 64).join(held.routed(spark, sf_dir).select("agg_id").distinct(), "agg_id")
    return every.select("agg_id", metadata.file_name(F.col("aggregator_rank")).alias("file_name"))


@query(f"WITH p AS ({twins.P4}) SELECT x AS day, count(*) AS n, round(min(y), 2) AS lo FROM p GROUP BY x")
def q_date_axis(spark: SparkSession, sf_dir: str) -> DataFrame:
    return particles.particles_orders(spark, sf_dir).groupBy(F.col("x").alias("day")).agg(F.count("*").alias("n"), F.round(F.min("y"), 2).alias("lo"))


@query("SELECT vec_id, CAST(embedding[1] AS DOUBLE) AS x, round(list_sum(list_transform(embedding, lambda v: CAST(v AS DOUBLE) * CAST(v AS DOUBLE))), 4) AS size, len(embedding) AS dims FROM embeddings".replace("len(embedding)", "CAST(len(embedding) AS INTEGER)"))
def q_embedding_axes(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = particles.table(spark, sf_dir, "embeddings")
    square = F.aggregate(F.transform("embedding", lambda v: v.cast("double") * v.cast("double")), F.lit(0.0), lambda a, b: a + b)
    return e.select("vec_id", F.get("embedding", F.lit(0)).cast("double").alias("x"), F.round(square, 4).alias("size"), F.size("embedding").alias("dims"))


@query("SELECT event_type, CAST(props->>'$.k' AS INTEGER) AS k, count(*) AS n FROM events GROUP BY 1, 2")
def q_props_json(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = particles.table(spark, sf_dir, "events")
    return e.groupBy("event_type", F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count("*").alias("n"))


@query(
    f"""WITH RECURSIVE {G}, v(agg_id, n, level, upto, step) AS (SELECT agg_id, n, 0, least(CAST(32 AS BIGINT), n), CAST(32 AS BIGINT) FROM i
UNION ALL SELECT agg_id, n, level + 1, least(upto + step * 2, n), step * 2 FROM v WHERE upto < n)
SELECT agg_id, level, upto - coalesce(lag(upto) OVER (PARTITION BY agg_id ORDER BY level), 0) AS size, upto AS cumulative FROM v"""
)
def q_udtf_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Levels of each file of the table, by the table function."""
    udtf.register(spark)
    counts = held.routed(spark, sf_dir).groupBy("agg_id").agg(F.count("*").alias("n"))
    return spark.sql("SELECT agg_id, level, size, cumulative FROM {counts} AS t, LATERAL level_bounds(t.n, 1, 32, 2)", counts=counts)


@query(f"WITH p AS ({twins.P1}) SELECT particle_key, x FROM p WHERE {INBOX}")
def q_sql_box_read(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The box read in SQL: the index picks files, the join prunes them."""
    layout = held.layout(spark, sf_dir)
    args = {f"{e}{a}": v for e, side in (("lo", BOX.lo), ("hi", BOX.hi)) for a, v in zip("xyz", side, strict=True)}
    where = " AND ".join(f"{a} BETWEEN :lo{a} AND :hi{a}" for a in "xyz")
    meets = " AND ".join(f"lo_{a} <= :hi{a} AND hi_{a} >= :lo{a}" for a in "xyz")
    return spark.sql(f"SELECT particle_key, x FROM {{data}} WHERE agg_id IN (SELECT agg_id FROM {{files}} WHERE {meets}) AND {where}", args=args, data=layout.data, files=layout.index)


# ---- batch twins of the streams

EC = f"{twins.grid(twins.P2)}"


@query(f"WITH {EC} SELECT date_trunc('day', ts) AS window_start, agg_id, count(*) AS n FROM g GROUP BY 1, 2")
def q_tumbling_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = held.routed(spark, sf_dir, source=particles.particles_events).withColumn("at", F.col("ts").cast("timestamp"))
    return df.groupBy(F.window("at", "1 day").alias("w"), "agg_id").agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), "agg_id", "n")


@query(f"WITH {EC} SELECT date_trunc('day', ts) - to_days(CAST(k.range AS INTEGER)) AS window_start, count(*) AS n FROM g, range(2) k GROUP BY 1")
def q_sliding_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = held.routed(spark, sf_dir, source=particles.particles_events).withColumn("at", F.col("ts").cast("timestamp"))
    return df.groupBy(F.window("at", "2 days", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), "n")


@query(
    f"""WITH {EC}, t AS (SELECT agg_id, ts, CASE WHEN lag(ts) OVER w IS NULL OR ts >= lag(ts) OVER w + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS opens FROM g WINDOW w AS (PARTITION BY agg_id ORDER BY ts)),
u AS (SELECT *, sum(opens) OVER (PARTITION BY agg_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM t)
SELECT agg_id, min(ts) AS session_start, count(*) AS n FROM u GROUP BY agg_id, session"""
)
def q_session_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = held.routed(spark, sf_dir, source=particles.particles_events).withColumn("at", F.col("ts").cast("timestamp"))
    return df.groupBy("agg_id", F.session_window("at", "6 hours").alias("w")).agg(F.count("*").alias("n")).select("agg_id", F.col("w.start").cast("timestamp_ntz").alias("session_start"), "n")
