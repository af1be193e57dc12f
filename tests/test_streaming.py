from pyspark.sql import functions as F
from spatial_layout.plans import held
from spatial_layout.plans.relational import q_tumbling_cells
from spatial_layout.sources import particles
from spatial_layout.streaming import timesteps


def stream(spark, sf, tmp_path):
    """Events as particles, from a folder that a stream can watch."""
    src = str(tmp_path / "in")
    particles.particles_events(spark, sf).repartition(3).write.parquet(src)
    return spark.readStream.schema(spark.read.parquet(src).schema).option("maxFilesPerTrigger", 1).parquet(src)


def drained(df, spark, name, mode="complete"):
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def test_windowed_counts_equal_the_batch(spark, sf, tmp_path):
    domain = held.domain(spark, sf, particles.particles_events)
    live = timesteps.counts(timesteps.with_time(stream(spark, sf, tmp_path), late="40 days"), domain, held.CFG)
    got = drained(live, spark, "tumbling").select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), "agg_id", "n")
    want = q_tumbling_cells(spark, sf)
    assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0


def test_running_extents_equal_the_batch(spark, sf, tmp_path):
    domain = held.domain(spark, sf, particles.particles_events)
    got = drained(timesteps.running_extents(stream(spark, sf, tmp_path), domain, held.CFG), spark, "extents")
    from spatial_layout.operators.adaptive import patch_summary

    want = patch_summary(held.routed(spark, sf, source=particles.particles_events)).select(got.columns)
    assert got.exceptAll(want).count() == 0 and got.count() == want.count()


def test_layout_stream_writes_every_row_once(spark, sf, tmp_path):
    domain, out = held.domain(spark, sf, particles.particles_events), str(tmp_path / "out")
    df = timesteps.with_time(stream(spark, sf, tmp_path))
    for _ in range(2):  # the second run finds nothing new
        timesteps.layout_writer(df, domain, out, str(tmp_path / "check"), held.CFG).awaitTermination()
    data, index = spark.read.parquet(f"{out}/data"), spark.read.parquet(f"{out}/index")
    assert data.count() == 1000 and data.select("particle_key").distinct().count() == 1000
    assert index.agg(F.sum("n")).first()[0] == 1000


def test_replays_are_dropped(spark, sf, tmp_path):
    twice = stream(spark, sf, tmp_path)
    df = timesteps.without_replays(timesteps.with_time(twice.union(twice), late="60 days"))
    assert drained(df.select("particle_key"), spark, "replays", "append").count() == 1000


def test_levels_as_a_stream_add_up(spark, sf, tmp_path):
    layout, path = held.layout(spark, sf), str(tmp_path / "levels")
    from spatial_layout.operators import reader

    for level in range(6):
        reader.refine(layout, held.SPEC, level).select("particle_key", "lod_pos").coalesce(1).write.mode("append").parquet(path)
    live = timesteps.levels_as_stream(spark, path, spark.read.parquet(path).schema)
    got = drained(live.select("particle_key"), spark, "levels", "append")
    assert got.count() == got.distinct().count() == reader.read_lod(layout, held.SPEC, 5).count()


def test_late_rows_are_left_out_of_closed_windows(spark, sf, tmp_path):
    """Rows behind the watermark change no window that is closed; those within it still count."""
    from datetime import datetime, timedelta

    from spatial_layout.functions.model import Domain
    from spatial_layout.operators.writer import LayoutConfig

    src, day = tmp_path / "in", datetime(2024, 1, 1)
    rows = lambda *at: spark.createDataFrame([(str(t), 0.5, 0.5, 0.5, day + timedelta(days=t)) for t in at], "particle_key string, x double, y double, z double, ts timestamp_ntz")
    domain = Domain((0.0, 0.0, 0.0), (1.0, 1.0, 1.0))
    out, check = str(tmp_path / "out"), str(tmp_path / "check")
    for batch in ((1.0, 1.5, 2.0), (10.0,), (1.2, 9.5, 10.5), (30.0,), (31.0,)):  # 1.2 comes when its window is closed, 9.5 within a day
        rows(*batch).coalesce(1).write.mode("append").parquet(str(src))
        live = spark.readStream.schema(rows(1.0).schema).parquet(str(src))
        counted = timesteps.counts(timesteps.with_time(live, late="1 day"), domain, LayoutConfig()).select(F.col("w.start").alias("start"), "n")
        counted.writeStream.outputMode("append").option("checkpointLocation", check).format("parquet").option("path", out).trigger(availableNow=True).start().awaitTermination()
    got = {r.start.day: r.n for r in spark.read.parquet(out).collect()}
    assert got == {2: 2, 3: 1, 10: 1, 11: 2}
