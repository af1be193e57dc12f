"""The queries of the corpus operators, each over its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .common import table_of
from .decontaminate import contaminated
from .embedding_dedup import near_duplicate_vectors
from .license_scan import scan
from .ngram_join import similarity_components
from .packing import pack
from .pii import personal_data
from .quality import classify
from .secrets import secret_spans
from .sql import ORACLE_SQL
from .suffix_dedup import remove_repeats
from .warc import round_trip


def op1_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similarity_components(table_of(spark, sf_dir, "documents"), k=4, percent=85)


def op2_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicate_vectors(table_of(spark, sf_dir, "embeddings"), threshold=0.9)


def op3_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(table_of(spark, sf_dir, "documents"), table_of(spark, sf_dir, "labels"))


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(table_of(spark, sf_dir, "pages"))


def op5_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return personal_data(table_of(spark, sf_dir, "documents"))


def op6_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_spans(table_of(spark, sf_dir, "documents"))


def op7_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table_of(spark, sf_dir, "documents"), window=50).drop("kept")


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(table_of(spark, sf_dir, "documents"), table_of(spark, sf_dir, "benchmark"))


def op9_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table_of(spark, sf_dir, "documents"), capacity=2048)


def op10_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table_of(spark, sf_dir, "documents"))


QUERIES = {
    f.__name__: f
    for f in (
        op1_ngram_join,
        op2_embedding_near_dedup,
        op3_quality_classifier,
        op4_warc,
        op5_pii,
        op6_secret_scan,
        op7_suffix_array_dedup,
        op8_decontamination,
        op9_best_fit_packing,
        op10_license_scan,
    )
}
