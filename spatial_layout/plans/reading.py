"""Queries of the reading side: boxes, levels, readers, baselines, measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.expressions import in_box
from ..functions.model import Box, Decomposition, LodSpec, PartitionFactor, level_bounds, level_for_budget, split_domain
from ..operators import baselines, cost, grid, lod, reader
from ..sources import particles
from ..sources.stage import fresh_path
from . import held, twins
from .held import BOX, SPEC
from .registry import query
from .writing import STEP, timesteps

G = twins.grid()
INBOX, MEETS = twins.between(BOX.lo, BOX.hi), twins.meets(BOX.lo, BOX.hi)
TOTAL = "(SELECT count(*) FROM lineitem)"
LEVELS = twins.levels(TOTAL, 4, 32, 2)


def upto(level: int, spec: LodSpec = SPEC) -> str:
    """Cumulative size of a level, cut at the total."""
    return f"least({sum(spec.readers * spec.first * spec.scale**i for i in range(level + 1))}, {TOTAL})"


@query(f"WITH {G} SELECT agg_id FROM i WHERE {MEETS}")
def q_files_for_box(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reader.files_for_box(held.layout(spark, sf_dir).index, BOX)


@query(f"WITH {G} SELECT particle_key, x, y, z, agg_id FROM g WHERE {INBOX}")
def q_box_read(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reader.read_box(held.layout(spark, sf_dir), BOX).select("particle_key", "x", "y", "z", "agg_id")


def render_sql(n: int = 8) -> str:
    """CTE q: reader_id and box of n readers (2 halves an axis)."""
    side = lambda a, k: f"dl{a} + (dh{a} - dl{a}) * {k} / 2"
    hi = lambda a, k: f"CASE WHEN {k} = 1 THEN dh{a} ELSE {side(a, f'({k} + 1)')} END"
    part = {"x": "range % 2", "y": "range // 2 % 2", "z": "range // 4"}
    return f"q AS (SELECT CAST(range AS INTEGER) AS reader_id, {', '.join(f'{side(a, f"({k})")} AS qlo_{a}, {hi(a, f"({k})")} AS qhi_{a}' for a, k in part.items())} FROM range({n}), d)"


QIN = " AND ".join(f"{a} BETWEEN qlo_{a} AND qhi_{a}" for a in "xyz")
QMEETS = " AND ".join(f"lo_{a} <= qhi_{a} AND hi_{a} >= qlo_{a}" for a in "xyz")


def boxes(spark: SparkSession, sf_dir: str, n: int = 8) -> DataFrame:
    return reader.render_boxes(spark, held.domain(spark, sf_dir), n)


@query(f"WITH {G}, q AS (SELECT * FROM (VALUES (0, 5.0, 15.0, 20000.0, 40000.0, 100.0, 500.0), (1, 10.0, 25.0, 30000.0, 60000.0, 300.0, 900.0)) v(reader_id, qlo_x, qhi_x, qlo_y, qhi_y, qlo_z, qhi_z)) SELECT reader_id, particle_key FROM g, q WHERE {QIN}")
def q_multi_box_read(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reader.read_boxes(held.layout(spark, sf_dir), reader.boxes_table(spark, [BOX, held.BOX2])).select("reader_id", "particle_key")


@query(f"WITH {G}, {render_sql()} SELECT reader_id, particle_key FROM g, q WHERE {QIN}")
def q_render_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reader.read_boxes(held.layout(spark, sf_dir), boxes(spark, sf_dir)).select("reader_id", "particle_key")


ASSIGN = "a AS (SELECT *, row_number() OVER (ORDER BY agg_id) - 1 AS place, count(*) OVER () AS files FROM i)"


@query(
    f"WITH {G}, {ASSIGN} SELECT 'contiguous' AS how, CAST(place * 16 // files AS INTEGER) AS reader_id, count(*) AS files, CAST(sum(n) AS BIGINT) AS rows FROM a GROUP BY place * 16 // files"
    " UNION ALL SELECT 'in_turn', CAST(place % 16 AS INTEGER), count(*), CAST(sum(n) AS BIGINT) FROM a GROUP BY place % 16"
)
def q_reader_assignment(spark: SparkSession, sf_dir: str) -> DataFrame:
    index, out = held.index(spark, sf_dir), None
    for how in ("contiguous", "in_turn"):
        part = reader.assign_files(index, 16, how).groupBy("reader_id").agg(F.count("*").alias("files"), F.sum("n").alias("rows")).select(F.lit(how).alias("how"), "*")
        out = part if out is None else out.unionByName(part)
    return out


@query(f"WITH {G}, {ASSIGN} SELECT CAST(place * 16 // files AS INTEGER) AS reader_id, count(*) AS rows, min(particle_key) AS first_key, max(particle_key) AS last_key FROM g JOIN a USING (agg_id) GROUP BY place * 16 // files")
def q_full_read(spark: SparkSession, sf_dir: str) -> DataFrame:
    layout = held.layout(spark, sf_dir)
    df = layout.data.join(reader.assign_files(layout.index, 16).select("agg_id", "reader_id"), "agg_id")
    return df.groupBy("reader_id").agg(F.count("*").alias("rows"), F.min("particle_key").alias("first_key"), F.max("particle_key").alias("last_key"))


SPECS = [(1, 32, 2), (4, 32, 2), (64, 32, 2), (4, 32, 1), (4, 16, 3), (2, 8, 4)]


@query(
    " UNION ALL ".join(f"SELECT {n} AS n_readers, {p} AS first_size, {s} AS scale, level, size, cumulative FROM {twins.levels(TOTAL, n, p, s, 10**6)} v{k}" for k, (n, p, s) in enumerate(SPECS))
)
def q_lod_level_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    total, out = particles.table(spark, sf_dir, "lineitem").count(), None
    for n, p, s in SPECS:
        part = reader.levels_table(spark, [(total, LodSpec(n, p, s))]).select("n_readers", F.lit(p).alias("first_size"), F.lit(s).alias("scale"), "level", "size", "cumulative")
        out = part if out is None else out.unionByName(part)
    return out


@query(f"WITH {G} SELECT particle_key, CAST(length(bin(lod_pos // 128 + 1)) - 1 AS INTEGER) AS level FROM (SELECT particle_key, row_number() OVER (ORDER BY lod_key, particle_key) - 1 AS lod_pos FROM l)")
def q_lod_level_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Level of every particle in the order over all files."""
    layout = held.layout(spark, sf_dir)
    df = lod.places(layout.data)
    return lod.with_level(df, layout.total(), SPEC, "place").select("particle_key", "level")


@query(f"SELECT 1 AS n_readers, count(*) AS levels FROM {twins.levels(TOTAL, 1, 32, 2)} UNION ALL SELECT 4, count(*) FROM {LEVELS} UNION ALL SELECT 64, count(*) FROM {twins.levels('2147483648', 64, 32, 2)}")
def q_lod_level_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Levels that hold all: of the table for 1 and 4 readers, of 2^31 particles for 64."""
    total = particles.table(spark, sf_dir, "lineitem").count()
    parts = [reader.levels_table(spark, [(t, LodSpec(n))]).groupBy("n_readers").agg(F.count("*").alias("levels")) for t, n in ((total, 1), (total, 4), (1 << 31, 64))]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


@query(
    f"""WITH {G}, {ASSIGN}, r AS (SELECT l.*, CAST(place * 4 // files AS INTEGER) AS reader_id FROM l JOIN a USING (agg_id)),
t AS (SELECT *, row_number() OVER (PARTITION BY reader_id ORDER BY lod_pos, agg_id) AS turn FROM r)
SELECT reader_id, particle_key, agg_id, lod_pos FROM t WHERE turn <= {32 * 15}"""
)
def q_lod_read_per_reader(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reader.read_lod(held.layout(spark, sf_dir), SPEC, 3, "per_reader").select("reader_id", "particle_key", "agg_id", "lod_pos")


@query(f"WITH {G} SELECT particle_key, agg_id, lod_pos FROM l JOIN i USING (agg_id) WHERE lod_pos < {upto(4)} * n // {TOTAL}")
def q_lod_read_proportional(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reader.read_lod(held.layout(spark, sf_dir), SPEC, 4).select("particle_key", "agg_id", "lod_pos")


@query(f"WITH {G} SELECT particle_key, agg_id, lod_pos FROM l ORDER BY lod_key, particle_key LIMIT {sum(128 * 2**i for i in range(4))}")
def q_lod_read_global(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reader.read_lod(held.layout(spark, sf_dir), SPEC, 3, "global").select("particle_key", "agg_id", "lod_pos")


@query(f"WITH {G} SELECT particle_key, agg_id, lod_pos FROM l ORDER BY lod_key, particle_key LIMIT {sum(128 * 2**i for i in range(6))}")
def q_lod_read_global_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same read by a bound on the key, as large prefixes take it."""
    layout = held.layout(spark, sf_dir)
    return lod.read_global(layout.data, layout.total(), SPEC, 5, top=100).select("particle_key", "agg_id", "lod_pos")


@query(f"SELECT CAST(b AS BIGINT) AS budget, CAST((SELECT count(*) FROM {LEVELS} v WHERE cumulative * 124 <= b) - 1 AS INTEGER) AS level FROM (VALUES (10000), (100000), (1000000), (10000000)) t(b)")
def q_lod_budget_level(spark: SparkSession, sf_dir: str) -> DataFrame:
    total = particles.table(spark, sf_dir, "lineitem").count()
    rows = [(b, level_for_budget(total, SPEC, 124, b)) for b in (10**4, 10**5, 10**6, 10**7)]
    return spark.createDataFrame(rows, "budget long, level int")


QUALITY = f"""k AS (SELECT level, patch_id, count(*) AS n FROM v GROUP BY ALL), w AS (SELECT level, sum(count(*)) OVER (ORDER BY level) AS rows FROM v GROUP BY level),
f AS (SELECT patch_id, count(*) AS total_n FROM v GROUP BY patch_id),
s AS (SELECT w.level, w.rows, f.total_n, coalesce((SELECT sum(n) FROM k WHERE k.patch_id = f.patch_id AND k.level <= w.level), 0) AS shown FROM w, f)
SELECT order_name, level, CAST(rows AS BIGINT) AS rows, count(*) FILTER (shown > 0) AS cells_seen,
  round(sqrt(sum((shown / rows - total_n / (SELECT count(*) FROM v)) ** 2) / 512), 6) AS rmse, round(sum(abs(shown / rows - total_n / (SELECT count(*) FROM v))), 6) AS l1
FROM s, (SELECT {{name}} AS order_name) GROUP BY order_name, level, rows"""
ETOTAL = "(SELECT count(*) FROM events)"


def event_levels(place: str) -> str:
    """CTE v: events with their cell and the level of their place."""
    return f"v AS (SELECT patch_id, CAST(length(bin(({place}) // 128 + 1)) - 1 AS INTEGER) AS level FROM l)"


HASHED, ARRIVED = "row_number() OVER (ORDER BY lod_key, particle_key) - 1", "row_number() OVER (ORDER BY event_id) - 1"


def quality(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    df = held.ordered(spark, sf_dir, source=particles.particles_events)
    total = particles.table(spark, sf_dir, "events").count()
    df = lod.places(df) if name == "hash" else baselines.prefix_unshuffled(df.drop("lod_pos"), "event_id").withColumnRenamed("lod_pos", "place")
    got = reader.rmse_by_level(lod.with_level(df, total, SPEC, "place"), "patch_id", total, 512)
    return got.select(F.lit(name).alias("order_name"), "level", F.col("rows").cast("long").alias("rows"), "cells_seen", F.round("rmse", 6).alias("rmse"), F.round("l1", 6).alias("l1"))


def _quality_sql(name: str, place: str) -> str:
    return f"SELECT * FROM (WITH {twins.grid(twins.P2)}, {event_levels(place)}, {QUALITY.format(name=repr(name))})"


@query(_quality_sql("hash", HASHED))
def q_lod_rmse_by_level(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality(spark, sf_dir, "hash")


@query(_quality_sql("hash", HASHED) + " UNION ALL " + _quality_sql("arrival", ARRIVED))
def q_lod_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Prefixes of the shuffled order against prefixes of arrival."""
    return quality(spark, sf_dir, "hash").unionByName(quality(spark, sf_dir, "arrival"))


@query(f"WITH {twins.grid(twins.P2)} SELECT particle_key, CAST(row_number() OVER (ORDER BY event_id) - 1 AS BIGINT) AS lod_pos FROM p")
def q_base_lod_unshuffled(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.prefix_unshuffled(particles.particles_events(spark, sf_dir), "event_id").select("particle_key", F.col("lod_pos").cast("long").alias("lod_pos"))


EYE, SCALE = (60.0, 50000.0, 1200.0), (50.0, 105000.0, 2600.0)


def _view_sql() -> str:
    c = {a: f"(lo_{a} + hi_{a}) / 2 / CAST({s!r} AS DOUBLE)" for a, s in zip("xyz", SCALE, strict=True)}
    side = {a: f"((hi_{a} - lo_{a}) / CAST({s!r} AS DOUBLE))" for a, s in zip("xyz", SCALE, strict=True)}
    dist = " + ".join(f"({c[a]} - CAST({e / s!r} AS DOUBLE)) ** 2" for a, e, s in zip("xyz", EYE, SCALE, strict=True))
    face = f"greatest({side['x']} * {side['y']}, {side['y']} * {side['z']}, {side['x']} * {side['z']})"
    last = f"(SELECT max(level) FROM {LEVELS})"
    return f"SELECT agg_id, n, CAST(greatest(least(floor(log2(greatest(CAST(1.0 AS DOUBLE) * {face} / greatest({dist}, 1e-9), 1e-9))) + {last}, {last}), 0) AS INTEGER) AS level FROM i"


@query(f"WITH {G} SELECT agg_id, level FROM ({_view_sql()})")
def q_lod_view_level(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The level of each file, of as many as the table has."""
    index = held.index(spark, sf_dir)
    total = index.agg(F.sum("n")).first()[0] or 0
    return reader.level_for_view(index, EYE, SCALE, 1.0, max(1, len(level_bounds(total, SPEC)))).select("agg_id", "level")


@query(f"WITH {G}, w AS ({_view_sql()}) SELECT particle_key, agg_id, lod_pos FROM l JOIN w USING (agg_id) JOIN {LEVELS} v USING (level) WHERE lod_pos < cumulative * n // {TOTAL}")
def q_read_for_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A read that stops in each file where its projected area says."""
    return reader.read_for_view(held.layout(spark, sf_dir), SPEC, EYE, SCALE, 1.0).select("particle_key", "agg_id", "lod_pos")


ERROR = 0.0012


@query(
    f"""WITH {G}, {event_levels(HASHED)}, q AS (WITH {QUALITY.format(name="'hash'")}), stop AS (SELECT min(level) AS level FROM q WHERE rmse <= {ERROR})
SELECT particle_key, agg_id, lod_pos FROM (SELECT *, {HASHED} AS place FROM l) WHERE place < (SELECT cumulative FROM {LEVELS} v JOIN stop USING (level))"""
)
def q_read_to_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A read that stops at the first level whose density is near enough to the whole."""
    return reader.read_to_error(held.layout(spark, sf_dir), SPEC, ERROR).select("particle_key", "agg_id", "lod_pos")


@query(f"WITH {G} SELECT particle_key, agg_id, lod_pos FROM l JOIN i USING (agg_id) WHERE lod_pos < {upto(5)} * n // {TOTAL} AND lod_pos >= {upto(4)} * n // {TOTAL}")
def q_lod_increment(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reader.refine(held.layout(spark, sf_dir), SPEC, 5).select("particle_key", "agg_id", "lod_pos")


@query(f"SELECT {TOTAL} AS rows, CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS extra")
def q_lod_union_complete(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All increments together against the table."""
    layout, path = held.layout(spark, sf_dir), fresh_path(spark, "increments")
    for level in range(max(1, len(level_bounds(layout.total(), SPEC)))):
        reader.refine(layout, SPEC, level).select("particle_key").write.mode("append").parquet(path)
    out = spark.read.parquet(path)
    whole = particles.particles_lineitem(spark, sf_dir).select("particle_key")
    missing, extra = whole.exceptAll(out).agg(F.count("*").alias("missing")), out.exceptAll(whole).agg(F.count("*").alias("extra"))
    return out.agg(F.count("*").alias("rows")).join(missing).join(extra)


@query(f"WITH {G} SELECT particle_key, x, y, z, agg_id, lod_pos FROM l JOIN i USING (agg_id) WHERE lod_pos < {upto(6)} * n // {TOTAL} AND {INBOX}")
def q_box_lod_read(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reader.read_box_lod(held.layout(spark, sf_dir), BOX, SPEC, 6).select("particle_key", "x", "y", "z", "agg_id", "lod_pos")


@query(f"WITH {G} SELECT particle_key, discount, agg_id FROM g WHERE discount BETWEEN CAST(0.02 AS DOUBLE) AND CAST(0.03 AS DOUBLE)")
def q_attribute_range_read(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reader.read_range(held.layout(spark, sf_dir), "discount", 0.02, 0.03).select("particle_key", "discount", "agg_id")


@query(f"SELECT level, round(power({TOTAL} / cumulative, 1 / CAST(3 AS DOUBLE)), 6) AS radius FROM {LEVELS}")
def q_lod_radius(spark: SparkSession, sf_dir: str) -> DataFrame:
    total = particles.table(spark, sf_dir, "lineitem").count()
    return reader.levels_table(spark, [(total, SPEC)]).select("level", F.round(F.pow(F.lit(total) / F.col("cumulative"), F.lit(1 / 3)), 6).alias("radius"))


@query(f"WITH {STEP} SELECT timestep, particle_key FROM u WHERE timestep = 1 AND x BETWEEN 12 AND 16 AND z BETWEEN 10 AND 200")
def q_timestep_box(spark: SparkSession, sf_dir: str) -> DataFrame:
    every = float("inf")
    return reader.read_step_box(timesteps(spark, sf_dir), 1, Box((12.0, -every, 10.0), (16.0, every, 200.0))).select("timestep", "particle_key")


@query(f"WITH {G}, {render_sql()}, q2 AS (SELECT reader_id, " + ", ".join(f"qlo_{a} - {h} AS glo_{a}, qhi_{a} + {h} AS ghi_{a}, qlo_{a}, qhi_{a}" for a, h in zip("xyz", (1.0, 500.0, 10.0), strict=True)) + f" FROM q) SELECT reader_id, particle_key, NOT ({QIN}) AS is_ghost FROM g, q2 WHERE " + " AND ".join(f"{a} BETWEEN glo_{a} AND ghi_{a}" for a in "xyz"))
def q_halo_read(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = split_domain(held.domain(spark, sf_dir), 8)
    return reader.read_halo(held.layout(spark, sf_dir), spark, own, (1.0, 500.0, 10.0)).select("reader_id", "particle_key", "is_ghost")


# ---- baselines and measures of reading


@query(f"WITH {G}, {render_sql()} SELECT reader_id, particle_key, x, y, z, agg_id FROM g, q WHERE {QIN}")
def q_base_read_no_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.read_no_index(held.layout(spark, sf_dir), boxes(spark, sf_dir)).select("reader_id", "particle_key", "x", "y", "z", "agg_id")


@query(f"WITH {twins.grid(factor=(1, 1, 1))} SELECT particle_key, x, y, z, agg_id FROM g WHERE {INBOX}")
def q_base_read_fpp_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return reader.read_box(held.layout(spark, sf_dir, held.FPP), BOX).select("particle_key", "x", "y", "z", "agg_id")


@query(
    "WITH " + f"p AS ({twins.P1}), d AS ({twins.DOMAIN}) " + " UNION ALL ".join(
        f"SELECT {k} AS level, CAST({twins.cell('x', b)} + {b} * {twins.cell('y', b)} + {b * b} * {twins.cell('z', b)} AS INTEGER) AS voxel, round(avg(x), 6) AS x, round(avg(y) + 1e-9, 4) AS y, round(avg(z), 6) AS z, count(*) AS stands_for FROM p, d GROUP BY 2"
        for k, b in enumerate((2, 4, 8))
    )
)
def q_base_lod_representatives(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = particles.particles_lineitem(spark, sf_dir)
    out = baselines.representative_levels(df, grid.domain_of(df), [2, 4, 8])
    return out.select("level", "voxel", F.round("x", 6).alias("x"), F.round(F.col("y") + 1e-9, 4).alias("y"), F.round("z", 6).alias("z"), "stands_for")


OPENED = f"SELECT reader_id, count(*) AS files, CAST(sum(n) AS BIGINT) AS rows FROM i, q WHERE {QMEETS} GROUP BY reader_id"


@query(f"WITH {G}, {render_sql()} {OPENED}")
def q_files_opened(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cost.files_opened(held.layout(spark, sf_dir).index, boxes(spark, sf_dir))


def _amplification_sql() -> str:
    out = []
    for name, factor in (("factor_2_2_2", (2, 2, 2)), ("per_process", (1, 1, 1)), ("no_index", (2, 2, 2))):
        seen = f"(SELECT count(*) AS files, sum(n) AS rows FROM i, q {'WHERE ' + QMEETS if name != 'no_index' else ''})"
        out.append(f"SELECT * FROM (WITH {twins.grid(factor=factor)}, {render_sql()} SELECT '{name}' AS layout, 8 AS n_readers, (SELECT files FROM {seen}) AS files_opened, CAST((SELECT rows FROM {seen}) AS BIGINT) AS rows_read, (SELECT count(*) FROM g, q WHERE {QIN}) AS rows_wanted)")
    return " UNION ALL ".join(out)


@query(_amplification_sql())
def q_read_amplification(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that eight render boxes read and want, by layout."""
    q, df, out = boxes(spark, sf_dir), particles.particles_lineitem(spark, sf_dir), None
    for name, cfg in (("factor_2_2_2", held.CFG), ("per_process", held.FPP), ("no_index", held.CFG)):
        index = held.layout(spark, sf_dir, cfg).index
        part = cost.read_amplification(index, q, df)
        if name == "no_index":
            whole = index.agg((F.count("*") * 8).alias("files_opened"), (F.sum("n") * 8).alias("rows_read"))
            part = whole.join(part.select("rows_wanted"))
        part = part.select(F.lit(name).alias("layout"), F.lit(8).alias("n_readers"), "files_opened", "rows_read", "rows_wanted")
        out = part if out is None else out.unionByName(part)
    return out


READERS = (1, 2, 4, 8, 16, 64)


@query(
    " UNION ALL ".join(
        f"SELECT * FROM (WITH {twins.grid(factor=f)}, {ASSIGN}, b AS (SELECT place * {n} // files AS r, count(*) AS k, sum(n) AS m FROM a GROUP BY 1) SELECT '{name}' AS layout, {n} AS n_readers, max(k) AS files_most, CAST(max(m) AS BIGINT) AS rows_most FROM b)"
        for name, f in (("factor_2_2_2", (2, 2, 2)), ("per_process", (1, 1, 1)))
        for n in READERS
    )
)
def q_read_scaling_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Files and rows of the busiest reader as readers are added."""
    out = None
    for name, cfg in (("factor_2_2_2", held.CFG), ("per_process", held.FPP)):
        index = held.layout(spark, sf_dir, cfg).index
        for n in READERS:
            part = reader.assign_files(index, n).groupBy("reader_id").agg(F.count("*").alias("k"), F.sum("n").alias("m"))
            part = part.agg(F.max("k").alias("files_most"), F.max("m").alias("rows_most")).select(F.lit(name).alias("layout"), F.lit(n).alias("n_readers"), "*")
            out = part if out is None else out.unionByName(part)
    return out


@query(f"SELECT CAST(0 AS BIGINT) AS extra_rows, {TOTAL} AS rows")
def q_lod_storage_overhead(spark: SparkSession, sf_dir: str) -> DataFrame:
    layout, total = held.layout(spark, sf_dir), particles.table(spark, sf_dir, "lineitem").count()
    return layout.data.agg((F.count("*") - total).alias("extra_rows"), F.count("*").alias("rows"))


ILLUSTRATED = {"aware": "ix // 3 + 2 * (iy // 3)", "contiguous": "patch_id * 4 // 36", "strided": "patch_id % 4"}


def _locality_sql() -> str:
    flat = twins.P1.replace("CAST(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) AS DOUBLE) AS z", "CAST(0 AS DOUBLE) AS z")
    base = twins.grid(flat, (6, 6, 1), (3, 3, 1))
    quad = "h AS (SELECT CAST(range AS INTEGER) AS render_box, range % 2 * 3 AS qx, range // 2 * 3 AS qy FROM range(4))"
    parts = [f"SELECT '{k}' AS grouping_name, render_box, count(DISTINCT {v}) AS files FROM c, h WHERE ix BETWEEN qx AND qx + 2 AND iy BETWEEN qy AND qy + 2 GROUP BY render_box" for k, v in ILLUSTRATED.items()]
    return f"WITH {base}, {quad} " + " UNION ALL ".join(parts)


@query(_locality_sql())
def q_locality_compare(spark: SparkSession, sf_dir: str) -> DataFrame:
    """36 writers, 4 groups, a quadrant for each of 4 render boxes: files that hold a box's particles."""
    df = particles.flat(particles.particles_lineitem(spark, sf_dir))
    d = Decomposition(6, 6, 1)
    df = grid.assign_aligned(grid.assign_patch(df, grid.domain_of(df), d), d, PartitionFactor(3, 3, 1))
    quadrant = (F.floor(F.col("ix") / 3) + 2 * F.floor(F.col("iy") / 3)).cast("int").alias("render_box")
    out = None
    for name in ILLUSTRATED:
        part = df if name == "aware" else baselines.rank_groups(df, 36, 4, name)
        part = part.groupBy(quadrant).agg(F.countDistinct("agg_id").alias("files")).select(F.lit(name).alias("grouping_name"), "*")
        out = part if out is None else out.unionByName(part)
    return out


GROUPED = {"aware": "ix // 2 + 4 * (iy // 2) + 16 * (iz // 2)", "contiguous": "patch_id * 64 // 512", "strided": "patch_id % 64"}


def _volumes_sql() -> str:
    side = lambda lo, hi: " * ".join(f"(({hi.format(a=a)}) - ({lo.format(a=a)})) / (dh{a} - dl{a})" for a in "xyz")
    parts = []
    for name, group in GROUPED.items():
        e = f"(SELECT {group} AS k, {twins.BOUNDS} FROM c GROUP BY 1)"
        met = " AND ".join(f"s.lo_{a} <= t.hi_{a} AND t.lo_{a} <= s.hi_{a}" for a in "xyz")
        parts.append(
            f"SELECT '{name}' AS grouping_name, (SELECT round(sum({side('lo_{a}', 'hi_{a}')}), 6) FROM {e}, d) AS volume,"
            f" (SELECT round(coalesce(sum({side('greatest(s.lo_{a}, t.lo_{a})', 'least(s.hi_{a}, t.hi_{a})')}), 0), 6) FROM {e} s JOIN {e} t ON s.k < t.k AND {met}, d) AS overlap"
        )
    return f"WITH {G} " + " UNION ALL ".join(parts)


@query(_volumes_sql())
def q_locality_volumes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Volume of the files' boxes and of their overlaps, grouped with and without regard to space."""
    df, domain, out = held.routed(spark, sf_dir), held.domain(spark, sf_dir), None
    for name in GROUPED:
        part = df if name == "aware" else baselines.rank_groups(df, 512, 64, name)
        index = grid.patch_extents(part.withColumn("patch_id", F.col("agg_id"))).withColumnRenamed("patch_id", "agg_id")
        part = cost.locality(index, domain).select(F.lit(name).alias("grouping_name"), F.round("volume", 6).alias("volume"), F.round("overlap", 6).alias("overlap"))
        out = part if out is None else out.unionByName(part)
    return out
