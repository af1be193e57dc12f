"""The experiment workloads on the given tables: result tables, and timed forms."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from contextlib import contextmanager
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.model import UNIT, Decomposition, LodSpec, PartitionFactor, cells_for, file_count, split_domain
from ..operators import adaptive, aggregators, analysis, baselines, cost, exchange, grid, lod, reader, writer
from ..sources import particles
from ..sources.stage import cut, discard, fresh_path, passing_shuffles
from . import held, twins, writing
from .held import D8, F2, SPEC
from .registry import query

FACTORS = [(1, 1, 1), (1, 1, 2), (1, 2, 2), (2, 2, 2), (2, 2, 4), (2, 4, 4), (4, 4, 4)]
#: Decompositions of the weak-scaling series.
SERIES = [Decomposition(4, 4, 4), D8, Decomposition(16, 16, 16)]


def together(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def timed_write(spark: SparkSession, name: str, config: str, rows: int, write: Callable[[str], None]) -> DataFrame:
    """A timed write to a path of its own; what it wrote is deleted after it, untimed, as nothing reads it."""
    path = fresh_path(spark, "timed")
    out = cost.timed(spark, name, config, rows, lambda: write(path))
    discard(spark, path)
    return out


@contextmanager
def spread(df: DataFrame) -> Iterator[DataFrame]:
    """The rows as a stage table of even parts, deleted at the end: a table of one row group is else read, and its keys made, by one task in each timed write."""
    spark = df.sparkSession
    path = fresh_path(spark, "particles")
    try:
        with passing_shuffles(spark):
            df.repartition(4 * spark.sparkContext.defaultParallelism).write.parquet(path)
        yield spark.read.schema(df.schema).parquet(path)
    finally:
        discard(spark, path)


def e1_weak_scaling(spark: SparkSession, particle: DataFrame, decomp: Decomposition = D8, factors=FACTORS, loads=(1, 2)) -> DataFrame:
    """Timed writes by factor and load, beside plain files per writer, a shared file and a collective."""
    out = []
    for load in loads:
        df = particles.doubled(particle) if load == 2 else particle
        rows, domain = df.count(), grid.domain_of(df)
        for p in factors:
            cfg = writer.LayoutConfig(decomp, PartitionFactor(*p))
            out.append(timed_write(spark, "layout", f"{p} load {load}", rows, lambda path, df=df, cfg=cfg, domain=domain: writer.write_layout(df, path, cfg, domain)))
        out.append(timed_write(spark, "file_per_writer", f"load {load}", rows, lambda path, df=df: baselines.raw_per_writer(df, path, decomp.ranks)))
        out.append(timed_write(spark, "shared_file", f"load {load}", rows, lambda path, df=df: baselines.raw_shared(df, path)))
        patched = grid.assign_patch(df, domain, decomp).drop("ix", "iy", "iz")
        out.append(timed_write(spark, "collective", f"load {load}", rows, lambda path, df=patched: baselines.collective(df, path, 8)))
    return together(out)


def e2_breakdown(spark: SparkSession, sf_dir: str, factors=FACTORS) -> DataFrame:
    """Time of the exchange with its order, and of the whole write, by factor."""
    df, out = particles.particles_lineitem(spark, sf_dir), []
    rows, domain = df.count(), grid.domain_of(df)
    for p in factors:
        cfg = writer.LayoutConfig(D8, PartitionFactor(*p))
        out.append(cost.timed(spark, "exchange", str(p), rows, lambda cfg=cfg: cost.to_nowhere(writer.logical_layout(df, cfg, domain))))
        out.append(timed_write(spark, "write", str(p), rows, lambda path, cfg=cfg: writer.write_layout(df, path, cfg, domain)))
    return together(out)


LAW = Decomposition(16, 16, 16)


def _burst_sql() -> str:
    parts = []
    for p in FACTORS:
        n = cells_for(LAW, PartitionFactor(*p))
        agg = f"ix // {p[0]} + {n[0]} * (iy // {p[1]}) + {n[0] * n[1]} * (iz // {p[2]})"
        parts.append(f"SELECT {p[0]} AS px, {p[1]} AS py, {p[2]} AS pz, CAST(count(DISTINCT {agg}) AS INTEGER) AS files, CAST(count(*) * {cost.ROW_BYTES} AS DOUBLE) / 1000000 / count(DISTINCT {agg}) AS mb_per_file FROM c")
    return f"WITH {twins.grid(n=LAW.n)} " + " UNION ALL ".join(parts)


@query(_burst_sql())
def q_e3_burst_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The table's particles from 4096 writers: files and their mean size by factor."""
    df, out = particles.particles_lineitem(spark, sf_dir), []
    patch = cut(grid.assign_patch(df, grid.domain_of(df), LAW).groupBy("patch_id", "ix", "iy", "iz").agg(F.count("*").alias("n")), "patches")
    for p in FACTORS:
        size = grid.assign_aligned(patch, LAW, PartitionFactor(*p)).agg(F.countDistinct("agg_id").cast("int").alias("files"), (F.sum("n") * cost.ROW_BYTES).cast("double").alias("bytes"))
        out.append(size.select(*(F.lit(v).alias(k) for k, v in zip(("px", "py", "pz"), p, strict=True)), "files", (F.col("bytes") / 1000000 / F.col("files")).alias("mb_per_file")))
    return together(out)


def e4_read_scaling(spark: SparkSession, sf_dir: str, readers=(1, 2, 4, 8, 16, 64)) -> DataFrame:
    """Timed reads of the whole domain by n independent readers: indexed, indexed with a file per patch, without index."""
    domain, out = held.domain(spark, sf_dir), []
    for n in readers:
        boxes = split_domain(domain, n)
        for name, cfg, indexed in (("factor_2_2_2", held.CFG, True), ("per_process", held.FPP, True), ("no_index", held.CFG, False)):
            layout = held.layout(spark, sf_dir, cfg)
            out.append(cost.timed(spark, name, str(n), layout.total(), lambda layout=layout, boxes=boxes, indexed=indexed: cost.to_nowhere(reader.read_apart(layout, boxes, indexed))))
    return together(out)


def e5_level_reads(spark: SparkSession, sf_dir: str, spec: LodSpec = SPEC) -> DataFrame:
    """Timed reads up to each level."""
    layout = held.layout(spark, sf_dir)
    levels = len(lod.level_bounds(layout.total(), spec))
    return together([cost.timed(spark, "levels", str(k), lod.cumulative(layout.total(), spec, k), lambda k=k: cost.to_nowhere(reader.read_lod(layout, spec, k))) for k in range(levels)])


IMG = f"SELECT {twins.cell('x', 32)} AS px, {twins.cell('z', 32)} AS py, count(*) AS n FROM {{rows}}, d GROUP BY 1, 2"


def _picture_sql() -> str:
    share = lambda order, s: f"(SELECT * FROM (SELECT p.*, row_number() OVER (ORDER BY {order}) AS k FROM p) WHERE k <= (SELECT count(*) * {s} // 100 FROM p))"
    parts = []
    for name, order in (("hash", "md5('42|' || particle_key), particle_key"), ("arrival", "event_id")):
        for s in (25, 50, 75, 100):
            parts.append(
                f"SELECT '{name}' AS order_name, {s} AS share, (SELECT count(*) FROM ({IMG.format(rows=share(order, s))}) a) AS pixels,"
                f" (SELECT round(sum(abs(coalesce(a.n, 0) * 100.0 / {s} - f.n)) / (SELECT count(*) FROM p), 4) FROM ({IMG.format(rows='p')}) f LEFT JOIN ({IMG.format(rows=share(order, s))}) a USING (px, py)) AS error"
            )
    return f"WITH p AS ({twins.P2}), d AS ({twins.DOMAIN}) " + " UNION ALL ".join(parts)


@query(_picture_sql())
def q_e6_pictures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pixels drawn and error of the picture by the share of particles shown, shuffled and in order of arrival."""
    df = held.ordered(spark, sf_dir, source=particles.particles_events)
    domain, total = held.domain(spark, sf_dir, particles.particles_events), particles.table(spark, sf_dir, "events").count()
    full, out = analysis.render(df, domain), []
    for name in ("hash", "arrival"):
        placed = lod.places(df) if name == "hash" else baselines.prefix_unshuffled(df.drop("lod_pos"), "event_id").withColumnRenamed("lod_pos", "place")
        for s in (25, 50, 75, 100):
            image = analysis.render(placed.where(F.col("place") < total * s // 100), domain, weight=100.0 / s).withColumnRenamed("n", "shown")
            gap = full.join(image, ["px", "py"], "left").agg(
                F.count("shown").alias("pixels"), F.round(F.sum(F.abs(F.coalesce("shown", F.lit(0.0)) - F.col("n"))) / total, 4).alias("error")
            )
            out.append(gap.select(F.lit(name).alias("order_name"), F.lit(s).alias("share"), "pixels", "error"))
    return together(out)


def _weak_sql() -> str:
    parts = []
    for d in SERIES:
        for p in FACTORS:
            n = cells_for(d, PartitionFactor(*p))
            agg, law = f"(ix // {p[0]} + {n[0]} * (iy // {p[1]}) + {n[0] * n[1]} * (iz // {p[2]}))", n[0] * n[1] * n[2]
            for load in (1, 2):
                parts.append(
                    f"SELECT {d.ranks} AS ranks, {p[0]} AS px, {p[1]} AS py, {p[2]} AS pz, {load} AS load, {law} AS files_law, count(DISTINCT agg) AS files, CAST(sum(n) AS BIGINT) * {load} AS rows, CAST(max(m) AS BIGINT) * {load} AS rows_most,"
                    f" CAST(sum(CASE WHEN patch_id = agg * {d.ranks} // {law} THEN 0 ELSE n END) AS BIGINT) * {load} AS rows_moved, count(*) AS messages FROM (SELECT *, sum(n) OVER (PARTITION BY agg) AS m FROM (SELECT patch_id, {agg} AS agg, count(*) AS n FROM c{d.nx} GROUP BY ALL))"
                )
    ctes = [f"p AS ({twins.P1}), d AS ({twins.DOMAIN})"]
    for d in SERIES:
        n = d.nx
        ctes.append(f"c{n} AS (SELECT ix, iy, iz, CAST(ix + {n} * iy + {n * n} * iz AS INTEGER) AS patch_id FROM (SELECT {', '.join(f'{twins.cell(a, n)} AS i{a}' for a in 'xyz')} FROM p, d))")
    return f"WITH {', '.join(ctes)} " + " UNION ALL ".join(parts)


@query(_weak_sql())
def q_weak_scaling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a write takes by number of writers, factor and load: files, rows of the largest, rows and messages that move."""
    df, out = particles.particles_lineitem(spark, sf_dir), []
    domain = grid.domain_of(df)
    for d in SERIES:
        patch = cut(grid.assign_patch(df, domain, d).groupBy("patch_id", "ix", "iy", "iz").agg(F.count("*").alias("n")), "patches")
        for p in FACTORS:
            f = PartitionFactor(*p)
            counts = grid.assign_aligned(patch, d, f).withColumnRenamed("patch_id", "rank")
            moved = cost.comm_volume(counts, d, f).select("messages", "rows_moved")
            size = counts.groupBy("agg_id").agg(F.sum("n").alias("m")).agg(F.count("*").alias("files"), F.sum("m").alias("rows"), F.max("m").alias("rows_most"))
            for load in (1, 2):  # the second copy of each particle lies where the first does
                out.append(
                    size.join(moved).select(
                        F.lit(d.ranks).alias("ranks"), *(F.lit(v).alias(k) for k, v in zip(("px", "py", "pz"), p, strict=True)), F.lit(load).alias("load"), F.lit(file_count(d, f)).alias("files_law"), "files",
                        *((F.col(c) * load).alias(c) for c in ("rows", "rows_most", "rows_moved")), "messages",
                    )
                )
    return together(out)


def e7_occupancy(spark: SparkSession, sf_dir: str, decomp: Decomposition = LAW, factor: PartitionFactor = F2) -> DataFrame:
    """Timed writes over 4096 regions by the static grid and by both adaptive ones, as the occupied share falls."""
    out, cfg = [], writer.LayoutConfig(decomp, factor)
    for h in range(4):
        df = writing.squeezed(spark, sf_dir, h)
        rows, share = df.count(), str(1 / 2**h)
        out.append(timed_write(spark, "static", share, rows, lambda path, df=df: writer.write_layout(df, path, cfg, UNIT)))
        for scheme in ("keep_factor", "keep_count"):
            out.append(timed_write(spark, scheme, share, rows, lambda path, df=df, scheme=scheme: writer.write_adaptive(df, path, cfg, scheme, UNIT)))
    return together(out)


def _shapes_sql() -> str:
    parts = []
    for name, p in (("events", twins.P2), ("embeddings", twins.P3)):
        base = f"WITH {twins.grid(p)}, {writing.SUMMARY}"
        kept = f"SELECT {writing.KEEP} AS k, count(*) AS n FROM c, o GROUP BY 1"
        for scheme, rows, every in (("static", "SELECT agg_id AS k, count(*) AS n FROM g GROUP BY agg_id", "64"), ("keep_factor", kept, "count(*)")):
            parts.append(f"SELECT * FROM ({base}, t AS ({rows}) SELECT '{name}' AS shape, '{scheme}' AS scheme, CAST({every} AS BIGINT) AS partitions, count(*) AS occupied, round(max(n) / (sum(n) / {every}), 6) AS imbalance FROM t)")
    return " UNION ALL ".join(parts)


@query(_shapes_sql())
def q_e8_natural_shapes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Balance over natural shapes by the static grid and by the one over the occupied region."""
    out = []
    for name, source in (("events", particles.particles_events), ("embeddings", particles.particles_embeddings)):
        df = held.routed(spark, sf_dir, source=source)
        patch = cut(adaptive.patch_summary(df), "patches")
        kept = adaptive.assign_keep_factor(patch, *adaptive.occupied(patch), F2)
        for scheme, rows, every in (("static", grid.assign_aligned(patch, D8, F2), F.lit(64)), ("keep_factor", kept, F.count("*"))):
            n = rows.groupBy("agg_id").agg(F.sum("n").alias("n"))
            out.append(n.agg(F.lit(name).alias("shape"), F.lit(scheme).alias("scheme"), every.cast("long").alias("partitions"), F.count("*").alias("occupied"), F.round(F.max("n") / (F.sum("n") / every), 6).alias("imbalance")))
    return together(out)


@query(f"WITH {writing.G}, {writing.FREE} SELECT 'aligned' AS kind, CAST(0 AS BIGINT) AS rows_tested, (SELECT count(*) FROM (SELECT DISTINCT patch_id, agg_id FROM g)) AS messages UNION ALL SELECT 'free', (SELECT count(*) FROM f), (SELECT count(*) FROM (SELECT DISTINCT patch_id, agg_id FROM f))")
def q_e11_alignment(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Aligned partitions need no test of particles and one message a writer."""
    df = held.routed(spark, sf_dir)
    free = grid.assign_by_position(df.drop("agg_id"), writing.free_edges(spark, sf_dir))
    a = exchange.count_messages(df).agg(F.lit("aligned").alias("kind"), F.lit(0).cast("long").alias("rows_tested"), F.count("*").alias("messages"))
    b = exchange.count_messages(free).agg(F.lit("free").alias("kind"), F.sum("n").alias("rows_tested"), F.count("*").alias("messages"))
    return a.unionByName(b)


@query(
    f"""WITH {writing.G}, a AS (SELECT 'uniform' AS placement, CAST(range * 8 AS INTEGER) AS r FROM range(64) UNION ALL SELECT 'local', min(patch_id) FROM g GROUP BY agg_id)
SELECT placement, CAST(r // 64 AS INTEGER) AS slab, count(*) AS aggregators FROM a GROUP BY placement, r // 64"""
)
def q_e12_placement(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Aggregators in each eighth of the rank space, spread and local."""
    a = aggregators.place_uniform(spark, 512, 64).select(F.lit("uniform").alias("placement"), "aggregator_rank")
    b = aggregators.place_local(held.routed(spark, sf_dir)).select(F.lit("local").alias("placement"), "aggregator_rank")
    both = a.unionByName(b)
    return both.groupBy("placement", F.floor(F.col("aggregator_rank") / 64).cast("int").alias("slab")).agg(F.count("*").alias("aggregators"))


@query()
def q_run_metrics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Timed writes of all factors and both loads beside the plain baselines (throughput, rows only), by decomposition."""
    with spread(particles.particles_lineitem(spark, sf_dir)) as df:
        return together([e1_weak_scaling(spark, df, d).withColumn("config", F.concat("config", F.lit(f" ranks {d.ranks}"))) for d in SERIES])


@query()
def q_reorder_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Time to reorder 32K particles, a size that is part of the measure."""
    df = particles.particles_lineitem(spark, sf_dir).limit(32768).withColumn("agg_id", F.lit(0))
    return cost.timed(spark, "reorder", "32768", df.count(), lambda: cost.to_nowhere(lod.reorder(df)))


@query()
def q_breakdown_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Time of exchange and order against the whole write, by factor."""
    return e2_breakdown(spark, sf_dir)


@query()
def q_read_scaling_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Timed reads by 1 to 64 boxes: indexed, a file per patch, no index."""
    return e4_read_scaling(spark, sf_dir)


@query()
def q_level_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    return e5_level_reads(spark, sf_dir)


@query()
def q_occupancy_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    return e7_occupancy(spark, sf_dir)


@query()
def q_index_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of the index, bytes of its file and the time to read it."""
    path = fresh_path(spark, "index")
    held.index(spark, sf_dir).coalesce(1).write.parquet(path)  # as a layout of the table has it
    index = spark.read.parquet(path)
    rows = index.count()
    size = index.select("_metadata.file_path", "_metadata.file_size").distinct().agg(F.sum("file_size")).first()[0] or 0
    return cost.timed(spark, "index", f"{rows} rows", size, lambda: cost.to_nowhere(index), row_bytes=1)
