import re

import pytest
from pyspark.sql import functions as F
from spatial_layout.functions.model import Box, Decomposition, LodSpec, PartitionFactor, split_domain
from spatial_layout.operators import adaptive, baselines, exchange, grid, metadata, reader, writer
from spatial_layout.plans import QUERIES, held, workloads, writing
from spatial_layout.sources import particles
from spatial_layout.sources.layout_source import register


def plan(df, mode="formatted"):
    return df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), mode)


@pytest.fixture(scope="module")
def laid(spark, sf):
    return held.layout(spark, sf)


def test_one_exchange_for_the_whole_write(spark, sf):
    df = writer.logical_layout(particles.particles_lineitem(spark, sf), held.CFG, held.domain(spark, sf))
    assert plan(df, "simple").count("Exchange") == 1


def test_one_file_a_partition_in_order(laid):
    files = laid.data.select("agg_id", F.col("_metadata.file_path").alias("f")).distinct().groupBy("agg_id").count().where("count <> 1")
    assert files.count() == 0
    seen = laid.data.where("agg_id = 0").select("lod_pos").collect()
    assert [r[0] for r in seen] == list(range(len(seen)))


def test_no_file_outside_the_box_is_planned(laid):
    df = reader.read_box(laid, held.BOX)
    text = plan(df)
    assert "PartitionFilters" in text and "agg_id" in text.split("PartitionFilters")[1].split("\n")[0]
    assert "GreaterThanOrEqual(x," in text.split("PushedFilters")[1].split("\n")[0]


def test_joined_index_reads_the_same(laid):
    few = reader.files_for_box(laid.index, held.BOX)
    named, joined = (reader.only_files(laid.data, few, named=n) for n in (100, 1))
    assert named.count() == joined.count()


def test_batch_of_boxes_opens_only_files_that_meet_one(spark, laid):
    boxes = reader.boxes_table(spark, [held.BOX, held.BOX2])
    df = reader.read_boxes(laid, boxes)
    want = {r[0] for b in (held.BOX, held.BOX2) for r in reader.files_for_box(laid.index, b).collect()}
    text = plan(df)
    listed = text.split("PartitionFilters")[1].split("\n")[0]
    assert {int(x) for x in re.findall(r"\b\d+\b", re.sub(r"#\d+", "", listed.split("IN", 1)[1]))} == want and len(want) < 64, listed
    assert text.count("Exchange") == text.count("BroadcastExchange")  # particles stay where they are
    joined = reader.read_boxes(laid, boxes, named=1)
    assert df.select("reader_id", "particle_key").exceptAll(joined.select("reader_id", "particle_key")).count() == 0 and df.count() == joined.count()


def test_independent_readers_read_the_same(spark, sf, laid):
    boxes = split_domain(held.domain(spark, sf), 8)
    want = reader.read_boxes(laid, reader.boxes_table(spark, boxes)).select("reader_id", "particle_key")
    for indexed in (True, False):
        got = reader.read_apart(laid, boxes, indexed).select("reader_id", "particle_key")
        assert got.exceptAll(want).count() == 0 and got.count() == want.count()
    text = plan(reader.read_apart(laid, boxes, False))
    assert text.count("PushedFilters: [IsNotNull") + text.count("PushedFilters: []") == text.count("PushedFilters") and "GreaterThan" not in text


def test_batch_of_boxes_without_rows(spark, laid):
    away = Box((-9.0, -9.0, -9.0), (-8.0, -8.0, -8.0))
    assert reader.read_boxes(laid, reader.boxes_table(spark, [away])).count() == 0


def test_prefix_bound_is_pushed(laid):
    text = plan(laid.data.where("lod_pos < 10"))
    assert "LessThan(lod_pos,10)" in text


def test_aligned_input_needs_no_exchange(spark, sf, tmp_path):
    df = grid.assign_patch(particles.particles_lineitem(spark, sf), held.domain(spark, sf), held.D8)
    df.repartition("patch_id").write.partitionBy("patch_id").parquet(str(tmp_path / "patches"))
    merged = exchange.merge_aligned(spark.read.parquet(str(tmp_path / "patches")), held.D8, held.F2)
    assert "Exchange" not in plan(merged, "simple")
    want = held.routed(spark, sf).select("particle_key", "agg_id")
    assert merged.select("particle_key", "agg_id").exceptAll(want).count() == 0


def test_boxes_are_disjoint_and_everything_is_there_once(spark, sf, laid):
    assert metadata.overlaps(laid.index).count() == 0
    whole = particles.particles_lineitem(spark, sf)
    assert laid.data.select("particle_key").exceptAll(whole.select("particle_key")).count() == 0 and laid.total() == whole.count()


def test_marker_says_what_was_written(spark, sf, tmp_path):
    path = str(tmp_path / "layout")
    writer.write_layout(particles.particles_orders(spark, sf), path, writer.LayoutConfig())
    assert writer.published(spark, path)["files"] == 64


def test_invalid_and_edge_coordinates(spark):
    nan, inf = float("nan"), float("inf")
    df = spark.createDataFrame([("a", 0.0, 0.0, 5.0), ("b", 1.0, 1.0, 5.0), ("c", None, 0.0, 5.0), ("d", nan, 0.0, 5.0), ("e", 0.0, inf, 5.0), ("f", 0.5, 0.5, 5.0)], "particle_key string, x double, y double, z double")
    kept, rejected = particles.split_invalid(df)
    assert {r[0] for r in rejected.collect()} == {"c", "d", "e"}
    d = Decomposition(2, 2, 2)
    got = {r.particle_key: (r.ix, r.iy, r.iz) for r in grid.assign_patch(kept, grid.domain_of(kept), d).collect()}
    assert got == {"a": (0, 0, 0), "b": (1, 1, 0), "f": (1, 1, 0)}


def test_empty_box_and_empty_table(spark, sf, laid):
    assert reader.read_box(laid, Box((-9.0, -9.0, -9.0), (-8.0, -8.0, -8.0))).count() == 0
    none = particles.particles_lineitem(spark, sf).limit(0)
    assert writer.logical_layout(none, held.CFG, held.domain(spark, sf)).count() == 0


def test_levels_nest_and_complete(laid):
    total, before = laid.total(), None
    for level in range(7):
        now = {r[0] for r in reader.read_lod(laid, LodSpec(4), level).select("particle_key").collect()}
        assert before is None or before <= now
        before = now
    assert len(before) == total


def test_adaptive_partitions_follow_the_occupied_region(spark, sf):
    rows = {(r.share, r.scheme): r for r in writing.occupancy(spark, sf).collect()}
    for share in (0.5, 0.25, 0.125):
        assert rows[share, "static"].empty > 0 and rows[share, "keep_factor"].empty == 0 and rows[share, "keep_count"].empty == 0
        assert rows[share, "keep_factor"].imbalance < rows[share, "static"].imbalance


def test_balanced_leaves_cover_all_patches(spark, sf):
    summary = adaptive.patch_summary(writing.events_routed(spark, sf))
    leaves = adaptive.balanced(summary, 8)
    assert leaves.select("patch_id").distinct().count() == summary.count() == leaves.count()
    n = [r[0] for r in leaves.groupBy("leaf").agg(F.sum("n")).select("sum(n)").collect()]
    assert len(n) == 8 and max(n) < 3 * sum(n) / 8


def test_shared_file_is_refused_when_large(spark, sf, tmp_path):
    with pytest.raises(ValueError):
        baselines.raw_shared(particles.particles_lineitem(spark, sf), str(tmp_path / "one"), most=10)


def test_shared_file_has_no_limit_of_its_own(spark, tmp_path):
    path = str(tmp_path / "one")
    baselines.raw_shared(spark.range(5_000_001), path)
    assert spark.read.parquet(path).count() == 5_000_001 and len(list((tmp_path / "one").glob("part-*"))) == 1


def test_increments_are_complete_on_more_levels(spark, tmp_path):
    spark.read.parquet("/root/testdata/sf0.1/lineitem.parquet").limit(70_000).write.parquet(str(tmp_path / "lineitem.parquet"))
    assert tuple(QUERIES["q_lod_union_complete"](spark, str(tmp_path)).first()) == (70_000, 0, 0)


def test_connector_reads_only_what_it_must(spark, sf, tmp_path):
    path = str(tmp_path / "layout")
    cfg = writer.LayoutConfig(Decomposition(4, 4, 4), PartitionFactor(2, 2, 2))
    writer.write_layout(particles.particles_lineitem(spark, sf), path, cfg)
    register(spark)
    df = spark.read.format("spatial_layout").option("path", path).load()
    want = spark.read.parquet(f"{path}/data").where("x >= 0.5 and x < 5").select("particle_key")
    got = df.where("x >= 0.5 and x < 5")
    assert got.rdd.getNumPartitions() == 4  # of 8 files
    assert got.select("particle_key").exceptAll(want).count() == 0 and got.count() == want.count()
    level = spark.read.format("spatial_layout").option("path", path).option("level", "3").load()
    assert 400 < level.count() <= 480


def test_connector_publishes_what_the_writer_does(spark, sf, laid, tmp_path):
    register(spark)
    path, whole = str(tmp_path / "layout"), particles.particles_lineitem(spark, sf)
    rows = writer.logical_layout(whole, held.CFG).drop(*writer.ROUTING)
    rows.write.format("spatial_layout").option("path", path).option("ranks", 512).option("files", 64).option("attrs", "discount,tax").mode("append").save()
    got = reader.Layout(spark, path)
    for a, b in ((got.index, laid.index.select(got.index.columns)), (got.data, laid.data.select(got.data.columns))):
        assert a.exceptAll(b).count() == 0 and a.count() == b.count()
    assert not list((tmp_path / "layout").glob("_aside*"))
    seen = got.data.where("agg_id = 5").select("lod_pos").collect()
    assert [r[0] for r in seen] == list(range(len(seen)))
    with pytest.raises(Exception, match="isn't overwritten"):
        rows.write.format("spatial_layout").option("path", path).option("ranks", 512).option("files", 64).mode("overwrite").save()


def test_failed_connector_write_publishes_nothing(spark, tmp_path):
    register(spark)
    path = str(tmp_path / "layout")
    rows = spark.range(100, numPartitions=4).selectExpr("cast(id % 4 as int) as agg_id", "id + 0.5 as x", "1.0 as y", "if(id = 77, raise_error('lost'), 2.0) as z")
    with pytest.raises(Exception, match="lost"):
        rows.write.format("spatial_layout").option("path", path).option("ranks", 4).option("files", 4).mode("append").save()
    assert not (tmp_path / "layout" / "published").exists() and not (tmp_path / "layout" / "data").exists()


@pytest.mark.parametrize("scheme", writer.SCHEMES)
def test_adaptive_layouts_hold_everything_once(spark, sf, tmp_path, scheme):
    whole, path = particles.particles_embeddings(spark, sf), str(tmp_path / "layout")
    writer.write_adaptive(whole, path, held.FACTOR2, scheme)
    layout = reader.Layout(spark, path)
    index = layout.index.orderBy("agg_id").collect()
    assert [r.agg_id for r in index] == list(range(len(index))) and min(r.n for r in index) > 0 and layout.marker["files"] == len(index)
    assert index[0].aggregator_rank == 0 and len({r.aggregator_rank for r in index}) == len(index) and index[-1].aggregator_rank >= 512 - -(-512 // len(index))
    assert layout.data.select("particle_key", "x").exceptAll(whole.select("particle_key", "x")).count() == 0 and layout.total() == whole.count()
    box = Box((-0.1, -0.1, -0.1), (0.1, 0.1, 0.1))
    assert reader.read_box(layout, box).count() == baselines.brute_box(whole, box).count()
    levels = reader.read_lod(layout, LodSpec(2), 2).count()
    assert 0 < levels <= 2 * 32 * 7


def test_unknown_scheme_is_refused(spark, sf, tmp_path):
    with pytest.raises(ValueError):
        writer.write_adaptive(particles.particles_embeddings(spark, sf), str(tmp_path / "x"), held.FACTOR2, "other")


def test_oversize_partition_is_written_by_several_tasks(spark, tmp_path):
    """Nine tenths of all rows in one cell: its files are ranges of one order, each sorted."""
    path = str(tmp_path / "layout")
    df = spark.range(4000, numPartitions=4).selectExpr("cast(id as string) as particle_key", "cast(if(id % 10 < 9, 0.01, id / 4000.0) as double) as x", "cast(if(id % 10 < 9, 0.01, 0.9) as double) as y", "cast(0.5 as double) as z")
    cfg = writer.LayoutConfig(Decomposition(4, 4, 4), PartitionFactor(2, 2, 2), split_rows=500)
    writer.write_layout(df, path, cfg)
    layout = reader.Layout(spark, path)
    big = layout.index.orderBy(F.desc("n")).first()
    files = layout.data.where(F.col("agg_id") == big.agg_id).groupBy(F.col("_metadata.file_path").alias("f")).agg(F.count("*").alias("n"), F.min("lod_pos").alias("lo"), F.max("lod_pos").alias("hi")).orderBy("lo").collect()
    assert len(files) >= 6 and max(r.n for r in files) < 1000 and all(r.hi - r.lo + 1 == r.n for r in files)
    assert [r.lo for r in files] == [0, *(r.hi + 1 for r in files[:-1])] and files[-1].hi + 1 == big.n
    assert layout.total() == 4000


def test_very_many_parts_share_tasks(spark, sf, tmp_path, monkeypatch):
    """Thousands of parts are as many ranges of one order, but not as many tasks and files."""
    monkeypatch.setattr(exchange, "PARTS", 100)
    path, df = str(tmp_path / "layout"), particles.particles_lineitem(spark, sf)
    writer.write_layout(df, path, writer.LayoutConfig(split_rows=5))
    layout = reader.Layout(spark, path)
    files = layout.data.groupBy("agg_id", F.col("_metadata.file_path").alias("f")).agg(F.count("*").alias("n"), F.min("lod_pos").alias("lo"), F.max("lod_pos").alias("hi"))
    got = files.agg(F.count("*"), F.countDistinct("agg_id"), F.max("n"), F.sum((F.col("hi") - F.col("lo") + 1 - F.col("n")))).first()
    assert 100 <= got[0] < 200 and got[1] == 64 and got[2] < 150 and got[3] == 0
    want = writer.logical_layout(df, held.CFG).select("particle_key", "agg_id", "lod_pos")
    assert layout.data.select("particle_key", "agg_id", "lod_pos").exceptAll(want).count() == 0 and layout.total() == want.count()


def test_timed_writes_leave_nothing_behind(spark, sf, monkeypatch, tmp_path):
    """What a timed workload writes is deleted before the next write, its shuffles with it."""
    monkeypatch.setattr(workloads, "fresh_path", lambda spark, name: f"{tmp_path}/{name}-{len(seen)}")
    held_, seen = spark.sparkContext._jsc.sc().env().blockManager().diskBlockManager(), []
    shuffles = lambda: set(re.findall(r"shuffle_(\d+)_", held_.getAllFiles().mkString("\n")))
    df = particles.particles_lineitem(spark, sf)
    domain, before = held.domain(spark, sf), shuffles()

    def write(path):
        writer.write_layout(df, path, held.FACTOR2, domain)
        seen.append(reader.Layout(spark, path).data.count())

    got = workloads.timed_write(spark, "layout", "x", 6000, write).collect()
    assert seen == [df.count()] and got[0].secs > 0 and list(tmp_path.iterdir()) == []
    assert len(shuffles() - before) <= 4  # of counts, not of particles


def test_index_takes_no_row(spark, laid, tmp_path):
    """The index is answered by footers; a column with NaN has no statistics and is read."""
    with writer.footers_answer(spark):
        text = plan(metadata.build(spark.read.parquet(laid.data.inputFiles()[0].rsplit("/agg_id", 1)[0]), 512, 64, ("discount",)))
    assert "PushedAggregation: [MIN(" in text
    path = str(tmp_path / "layout")
    df = spark.createDataFrame([(str(i), i / 10, 0.5, 0.5, float("nan") if i % 3 else 1.0) for i in range(50)], "particle_key string, x double, y double, z double, w double")
    writer.write_layout(df, path, writer.LayoutConfig(Decomposition(2, 2, 2), PartitionFactor(1, 1, 1), attrs=("w",)))
    assert reader.Layout(spark, path).total() == 50


def test_reads_stop_where_they_should(spark, laid):
    spec = held.SPEC
    counts = [reader.read_to_error(laid, spec, eps).count() for eps in (1.0, 0.002, 0.0005, 0.0)]
    assert counts[0] == 128 and counts == sorted(counts) and counts[-1] == laid.total()
    near, far = (reader.read_for_view(laid, spec, (25.0, 50000.0, z), (50.0, 105000.0, 2600.0), 1.0).count() for z in (1200.0, 90000.0))
    assert far < near < laid.total()


def test_timestep_box_opens_only_its_files(spark, sf):
    layout = writing.timesteps(spark, sf)
    box = Box((12.0, -1e9, 10.0), (16.0, 1e9, 200.0))
    text = plan(reader.read_step_box(layout, 1, box))
    listed = text.split("PartitionFilters")[1].split("\n")[0]
    assert "timestep" in listed and "agg_id" in listed
    assert reader.read_step_box(layout, 99, box).count() == 0


def test_boxes_of_the_grid_hold_their_files(spark, sf, laid):
    """Generated boxes of the aligned grid against the tight boxes of what was written."""
    boxes = grid.agg_grid(spark, held.domain(spark, sf), held.D8, held.F2).select("agg_id", *(F.col(f"{e}_{a}").alias(f"g{e}_{a}") for a in "xyz" for e in ("lo", "hi")))
    outside = " or ".join(f"lo_{a} < glo_{a} - 1e-9 * abs(glo_{a}) or hi_{a} > ghi_{a} + 1e-9 * abs(ghi_{a})" for a in "xyz")
    met = laid.index.join(boxes, "agg_id")
    assert met.count() == 64 and met.where(outside).count() == 0


def test_results_in_other_formats(spark, laid, tmp_path):
    from spatial_layout.sources import sinks

    df = reader.read_box(laid, held.BOX).select("particle_key", "x", "agg_id")
    for fmt in sinks.FORMATS:
        sinks.write_results(df, str(tmp_path / fmt), fmt)
        back = sinks.read_results(spark, str(tmp_path / fmt), df.schema, fmt)
        assert back.exceptAll(df).count() == 0 and back.count() == df.count()
    with pytest.raises(ValueError):
        sinks.write_results(df, str(tmp_path / "x"), "xml")


def test_unpublished_layout_is_refused(spark, sf, tmp_path):
    from pyspark.errors import AnalysisException

    path = str(tmp_path / "half")
    particles.particles_orders(spark, sf).write.parquet(f"{path}/data")
    with pytest.raises(AnalysisException):
        reader.Layout(spark, path)


def test_timed_workloads_leave_nothing_out(spark, sf, monkeypatch):
    monkeypatch.setattr(workloads.cost, "timed", lambda spark, name, config, *_: spark.createDataFrame([(name, config)], "workload string, config string"))
    assert {c for w, c in map(tuple, QUERIES["q_run_metrics"](spark, sf).collect()) if w == "layout"} == {f"{p} load {k} ranks {n}" for p in workloads.FACTORS for k in (1, 2) for n in (64, 512, 4096)}
    assert {r.config for r in QUERIES["q_breakdown_time"](spark, sf).collect()} == {str(p) for p in workloads.FACTORS}
    assert {r.config for r in QUERIES["q_read_scaling_time"](spark, sf).collect()} == {"1", "2", "4", "8", "16", "64"}


def test_many_files_take_few_tasks(spark, sf, tmp_path):
    """Files of many writers and the index of many files: every file and row is there, and tasks follow the cores."""
    from tests.test_twins import stages

    store, most = spark.sparkContext._jsc.sc().statusStore(), 4 * spark.sparkContext.defaultParallelism
    df = particles.particles_lineitem(spark, sf)

    def tasks(work):
        first = max((s.stageId() for s in stages(spark, store)), default=-1)
        work()
        return max(s.numTasks() for s in stages(spark, store) if s.stageId() > first)

    raw, laid = str(tmp_path / "raw"), str(tmp_path / "laid")
    assert tasks(lambda: workloads.baselines.raw_per_writer(df, raw, 100)) <= most
    assert len(list((tmp_path / "raw").rglob("*.parquet"))) == 100
    back = spark.read.parquet(raw).select(df.columns)
    assert back.count() == df.count() and back.exceptAll(df).count() == 0
    cfg = writer.LayoutConfig(Decomposition(5, 5, 5), PartitionFactor(1, 1, 1))
    assert tasks(lambda: writer.write_layout(df, laid, cfg)) <= most
    assert len(list((tmp_path / "laid" / "data").rglob("*.parquet"))) == reader.Layout(spark, laid).index.count() > 100
    assert reader.Layout(spark, laid).total() == df.count()


def test_few_large_files_are_sorted_by_number_first(spark, sf, monkeypatch):
    """The order stays that of the keys as text, ties of the number and partitions beyond its bits too; small tasks sort once."""
    df = particles.particles_lineitem(spark, sf)
    domain = grid.domain_of(df)
    for factor in (PartitionFactor(8, 8, 8), PartitionFactor(4, 8, 8)):
        cfg = writer.LayoutConfig(factor=factor)
        r, _ = writer.routed(df, cfg, domain)
        r = r.withColumn("particle_key", F.concat(F.substring("particle_key", 1, 2), F.lit("|"), "particle_key"))
        files = 512 // (factor.px * factor.py * factor.pz)
        plain = writer.placed(r, files, cfg)
        monkeypatch.setattr(exchange, "PRESORTED", 100)
        got = writer.placed(r, files, cfg)
        monkeypatch.undo()
        assert plan(plain, "simple").count("Sort [") == 1 and plan(got, "simple").count("Sort [") == 2
        same = ("agg_id", "particle_key", "lod_key", "lod_pos")
        assert got.select(*same).collect() == plain.select(*same).collect()
    tied = spark.range(1000).select(F.pmod("id", F.lit(3)).cast("int").alias("agg_id"), F.md5(F.col("id").cast("string")).alias("particle_key"))
    tied = tied.withColumn("agg_id", F.col("agg_id") + (1 << 30))
    key = F.concat(F.lit("00000000000"), F.substring("particle_key", 1, 1))
    monkeypatch.setattr(exchange, "PRESORTED", 0)
    got = exchange.reorder_in_runs(tied, (1 << 30) + 3, 1, key, 1000).select("agg_id", "particle_key", "lod_pos").collect()
    monkeypatch.undo()
    assert got == exchange.reorder_in_runs(tied, (1 << 30) + 3, 1, key).select("agg_id", "particle_key", "lod_pos").collect()


def test_timed_writes_start_from_even_parts(spark, sf, tmp_path, monkeypatch):
    """The rows that the timed writes read are the table's, in parts for all cores, and gone afterwards."""
    monkeypatch.setattr(workloads, "fresh_path", lambda spark, name: f"file://{tmp_path}/{name}")
    df = particles.particles_lineitem(spark, sf)
    with workloads.spread(df) as even:
        parts = [r["count"] for r in even.groupBy("_metadata.file_path").count().collect()]
        assert len(parts) >= spark.sparkContext.defaultParallelism and max(parts) < 2 * min(parts)
        assert even.exceptAll(df).count() == 0 and even.count() == df.count() and even.dtypes == df.dtypes
    assert list(tmp_path.iterdir()) == []
