"""Where results go: files of other formats, views and tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "orc", "json", "csv")


def write_results(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Rows as files of a format; CSV gets a header."""
    if fmt not in FORMATS:
        raise ValueError(f"format {fmt!r} is none of {', '.join(FORMATS)}")
    df.write.format(fmt).options(**({"header": "true"} if fmt == "csv" else {})).save(path)


def read_results(spark: SparkSession, path: str, schema, fmt: str = "parquet") -> DataFrame:
    """Rows back with an explicit schema; nothing is inferred."""
    return spark.read.format(fmt).schema(schema).options(**({"header": "true"} if fmt == "csv" else {})).load(path)


def as_views(spark: SparkSession, path: str, name: str) -> None:
    """<name> and <name>_index as views of a published layout."""
    spark.read.parquet(f"{path}/data").createOrReplaceTempView(name)
    spark.read.parquet(f"{path}/index").createOrReplaceTempView(f"{name}_index")


def bucketed(df: DataFrame, table: str, buckets: int, key: str = "agg_id") -> None:
    """A table bucketed by partition, so that joins on it need no exchange."""
    df.write.bucketBy(buckets, key).sortBy(key, "lod_pos").mode("overwrite").saveAsTable(table)
