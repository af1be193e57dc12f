"""Corpus pipeline: quality, near duplicates, benchmark passages, secrets, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spatial_layout.llm.common import cut, table_of
from spatial_layout.llm.decontaminate import clean
from spatial_layout.llm.ngram_join import similarity_components
from spatial_layout.llm.packing import pack
from spatial_layout.llm.quality import accepted, fit
from spatial_layout.llm.secrets import redact


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier accepts, empty texts by the score of the intercept; rows and columns stay as they are."""
    return accepted(docs, fit(docs, table_of(spark, sf_dir, "labels")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row, that with the smallest id, of each group linked by 5-word shingles at 0.8."""
    # an id can stand for several texts, so groups are decided by row; rows equal in id and text are one
    key = F.when(F.col("doc_id").isNotNull(), F.xxhash64("doc_id", "text"))
    rows = docs.select(key.alias("row"), F.struct(*(docs[c] for c in docs.columns)).alias("doc"))
    part = similarity_components(rows.select(F.col("row").alias("doc_id"), "doc.text"), k=5, percent=80)
    part = part.where("doc_id is not null").select(F.col("doc_id").alias("row"), F.col("component_id").alias("part")).distinct()
    best = part.join(rows.select("row", "doc.doc_id"), "row").groupBy("part").agg(F.min(F.struct("doc_id", "row")).alias("best"))
    kept = rows.join(best.select("best.row"), "row", "left_semi").dropDuplicates(["row"]).select("doc.*")
    return kept.union(docs.where(F.col("doc_id").isNull()))  # rows without an id have no group and stay


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item; documents without words, of any id, hold none and stay."""
    return clean(docs, table_of(spark, sf_dir, "benchmark"))


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents with their secrets masked; null and empty texts stay as they are."""
    done = redact(docs)
    return done.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else done


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces with their places in sequences; a null text is empty and has its end token only."""
    return pack(docs, capacity=2048)


STAGES = [
    ("quality", quality),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("secrets", secret_scan),
    ("packing", packing),
]

#: No twin: scores, automata and token ids aren't SQL; tests hold the stages against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written and read again."""
    docs = table_of(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = cut(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
