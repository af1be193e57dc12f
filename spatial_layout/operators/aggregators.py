"""Which rank receives a partition."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def uniform_rank(agg_id: Column, ranks: int, partitions: int) -> Column:
    """The k-th of f partitions goes to rank floor(k n / f)."""
    return F.floor(agg_id.cast("long") * ranks / partitions).cast("int")


def place_uniform(spark: SparkSession, ranks: int, partitions: int) -> DataFrame:
    df = spark.range(partitions).select(F.col("id").cast("int").alias("agg_id"))
    return df.withColumn("aggregator_rank", uniform_rank(F.col("agg_id"), ranks, partitions))


def place_local(patches: DataFrame) -> DataFrame:
    """Lowest rank inside each partition, from rows (patch_id, agg_id)."""
    return patches.groupBy("agg_id").agg(F.min("patch_id").alias("aggregator_rank"))
