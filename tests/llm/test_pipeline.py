import corpus_pipeline
import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F
from spatial_layout.llm import packing, quality, secrets
from spatial_layout.llm.common import cut
from spatial_layout.llm.decontaminate import contaminated
from spatial_layout.llm.queries import ORACLE_SQL, QUERIES

from tests.llm.test_ngram_join import plain as plain_components
from tests.llm.test_storage import plain_contained


@pytest.fixture(scope="module")
def stages(spark, sf, tmp_path_factory):
    docs, out = spark.read.parquet(f"{sf}/documents.parquet"), [spark.read.parquet(f"{sf}/documents.parquet")]
    for name, f in corpus_pipeline.STAGES:
        at = str(tmp_path_factory.mktemp("stage") / name)
        f(spark, docs, sf).write.parquet(at)
        docs = spark.read.parquet(at)
        out.append(docs)
    return out


def test_stages_take_effect(spark, sf, stages):
    docs, good, single, clean, masked, packed = stages
    assert [s.columns for s in stages[:5]] == [docs.columns] * 5
    labels = spark.read.parquet(f"{sf}/labels.parquet").join(docs, "doc_id")
    kept = labels.where("quality = 1").join(good, "doc_id", "left_semi").count() / labels.where("quality = 1").count()
    assert kept > 0.95
    assert single.join(good, "doc_id", "left_anti").count() == 0 and single.groupBy("text").count().where("count > 1").count() == 0
    bad = contaminated(single, spark.read.parquet(f"{sf}/benchmark.parquet")).select("doc_id").distinct()
    assert clean.count() == single.count() - bad.count() and clean.join(bad, "doc_id").count() == 0
    assert masked.count() == clean.count() and masked.where(F.col("text").rlike("[0-9a-f]{16}")).count() == 0
    assert masked.join(clean, ["doc_id", "text"], "left_semi").count() > 0.9 * clean.count()
    assert packed.select("doc_id").distinct().count() == masked.count()


def plain_run(docs, labels_fit, items, grammar):
    """(doc_id, text) rows after each of the first four stages, one document at a time and pair by pair."""
    known = quality.Tokens()
    good = [(i, t) for i, t in docs if labels_fit.score(quality.features(t, known)) >= 0.3]
    distinct = list(dict.fromkeys(r for r in good if r[0] is not None))
    part = {}
    for n, (_, _, c) in enumerate(plain_components([(n, t) for n, (_, t) in enumerate(distinct)], 5, 80)):
        part.setdefault(c, []).append(n)
    single = [min((distinct[n] for n in group), key=lambda r: r[0]) for group in part.values()] + [r for r in good if r[0] is None]
    held = {d for d, *_ in plain_contained([(n, t) for n, (_, t) in enumerate(single)], items, 5, 80)}
    clean = [r for n, r in enumerate(single) if n not in held]

    def masked(t):
        base, more = secrets.find(t or "", grammar)
        gone = np.zeros(len(t or "") + 1, int)
        for _, a, b in [*base, *more]:
            gone[a:b] = 1
        return t if not gone.any() else "".join("" if gone[i] and gone[i - 1] and i else "[SECRET]" if gone[i] else c for i, c in enumerate(t))

    return good, single, clean, [(i, masked(t)) for i, t in clean]


def held_against_plain(spark, sf, docs, pairs):
    """Every stage over docs against the plain version over the same rows."""
    model = quality.fit(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    items = [tuple(r) for r in spark.read.parquet(f"{sf}/benchmark.parquet").select("item_id", "text").collect()]
    out, now = [], docs
    for name, f in corpus_pipeline.STAGES:
        now = cut(f(spark, now, sf), name)
        out.append(now)
    grammar = secrets.fit(out[2])
    key = lambda r: (str(r[0]), r[1] or "", r[1] is None)
    for got, want in zip(out, plain_run(pairs, model, items, grammar)):
        assert got.columns == docs.columns
        assert sorted((tuple(r) for r in got.select("doc_id", "text").collect()), key=key) == sorted(want, key=key)
    known = packing.public_tokenizer()
    last = out[3].select("doc_id", "text").collect()
    assert out[4].agg(F.sum("length")).first()[0] == sum(len(known.ids(r.text)) + 1 for r in last)
    assert sorted(r[0] for r in out[4].where("piece = 0").select(F.coalesce("doc_id", F.lit(-1))).collect()) == sorted(-1 if r.doc_id is None else r.doc_id for r in last)
    return out


def test_stages_equal_a_plain_run(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    held_against_plain(spark, sf, docs, [tuple(r) for r in docs.select("doc_id", "text").collect()])


def test_awkward_documents_pass_all_stages(spark, sf, documents, awkward):
    copies = [(20, "a text of several words that comes twice, once under each of two numbers"), (21, "a text of several words that comes twice, once under each of two numbers")]
    out = held_against_plain(spark, sf, documents(awkward + copies), awkward + copies)
    assert out[0].count() == len(awkward) + 2  # without labels of these documents all have one score
    ids = [r.doc_id for r in out[1].select("doc_id").collect()]
    assert 20 in ids and 21 not in ids and ids.count(None) == 1 and ids.count(4) == 1


def test_empty_documents_pass_all_stages(spark, sf, documents):
    docs = documents([])
    for _, f in corpus_pipeline.STAGES:
        docs = f(spark, docs, sf)
    assert docs.count() == 0


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_sql_twins(spark, sf, tmp_path, name):
    c = duckdb.connect()
    for t in ("documents", "embeddings", "pages", "benchmark", "labels"):
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = QUERIES[name](spark, sf)
    df.write.parquet(str(tmp_path / "out"))
    columns = ", ".join(sorted(df.columns))
    ours, theirs = f"SELECT {columns} FROM '{tmp_path}/out/*.parquet'", f"SELECT {columns} FROM ({ORACLE_SQL[name]})"
    assert c.sql(f"({ours}) EXCEPT ALL ({theirs})").fetchall() == [] and c.sql(f"({theirs}) EXCEPT ALL ({ours})").fetchall() == []


def test_texts_that_share_an_id_are_decided_by_row(spark):
    long = " ".join(f"word{i}" for i in range(200))
    other, c, d = (" ".join(f"{x}{i}" for i in range(50)) for x in ("other", "left", "right"))
    docs = [(3, long), (5, long + " more"), (5, other), (5, other), (7, c), (7, d), (None, long)]
    got = corpus_pipeline.near_duplicates(spark, spark.createDataFrame(docs, "doc_id long, text string"), "")
    assert sorted(map(tuple, got.collect()), key=str) == sorted([(3, long), (5, other), (7, c), (7, d), (None, long)], key=str)
