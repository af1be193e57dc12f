"""Every query with a SQL twin against DuckDB on the smallest tables; the others must give rows."""

import duckdb
import pytest
from spatial_layout.plans import ORACLES, QUERIES, held, workloads

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def db(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, sf, db, tmp_path, name, monkeypatch):
    if name == "q_run_metrics":  # here with the smallest decomposition; test_layout holds what the query registers
        monkeypatch.setattr(workloads, "SERIES", workloads.SERIES[:1])
    df = QUERIES[name](spark, sf)
    if name not in ORACLES:
        assert df.count() > 0
        return
    df.write.parquet(str(tmp_path / "out"))
    columns = ", ".join(f'"{c}"' for c in sorted(df.columns))
    ours, theirs = f"SELECT {columns} FROM '{tmp_path}/out/*.parquet'", f"SELECT {columns} FROM ({ORACLES[name]})"
    assert db.sql(f"({ours}) EXCEPT ALL ({theirs})").fetchall() == []
    assert db.sql(f"({theirs}) EXCEPT ALL ({ours})").fetchall() == []


READ = "aggregator_ranks attribute_ranges e3_burst_sizes file_names index_cost index_unpivot lod_view_level reader_assignment udtf_levels untouched_files".split()


@pytest.mark.parametrize("name", READ)
def test_reads_its_table(spark, sf, name):
    """Tasks read the given table in every run, also after a layout of it has been written in the session."""
    held.layout(spark, sf)
    tracker = spark.sparkContext._jsc.sc().statusStore()
    first = max((s.stageId() for s in stages(spark, tracker)), default=-1)
    QUERIES[f"q_{name}"](spark, sf).collect()
    assert sum(s.inputRecords() for s in stages(spark, tracker) if s.stageId() > first) >= 2 * 6000  # for the domain, and for the rows


def stages(spark, store):
    gateway = spark.sparkContext._gateway
    got = store.stageList(None, False, False, gateway.new_array(gateway.jvm.double, 0), gateway.jvm.java.util.ArrayList())
    return [got.apply(i) for i in range(got.size())]
