"""Given tables as particles: particle_key, x, y, z and attributes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

DAY0 = "1995-01-01"


#: Schemas of the tables that particles come from; reading them needs no look at a footer on the driver.
SCHEMAS = {
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "events": "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string",
    "embeddings": "vec_id long, embedding array<float>, label int",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    reader = spark.read.schema(SCHEMAS[name]) if name in SCHEMAS else spark.read
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def days(ts, since: str = DAY0):
    return F.datediff(F.to_date(ts), F.lit(since).cast("date")).cast("double")


def particles_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Uniform dump: quantity, price and ship day."""
    key = F.concat_ws("|", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.round(F.col("l_extendedprice") * 100).cast("long"))
    return table(spark, sf_dir, "lineitem").select(
        F.md5(key).alias("particle_key"),
        F.col("l_quantity").alias("x"),
        F.col("l_extendedprice").alias("y"),
        days("l_shipdate").alias("z"),
        F.col("l_discount").alias("discount"),
        F.col("l_tax").alias("tax"),
        F.col("l_returnflag").alias("returnflag"),
        F.col("l_orderkey").alias("orderkey"),
        F.col("l_suppkey").alias("suppkey"),
    )


def particles_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Skewed dump, in order of time: day, user, value."""
    return table(spark, sf_dir, "events").select(
        F.md5(F.col("event_id").cast("string")).alias("particle_key"),
        days("ts", "2024-01-01").alias("x"),
        F.col("user_id").cast("double").alias("y"),
        F.col("value").alias("z"),
        "event_type",
        "event_id",
        "ts",
    )


def particles_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Blob with empty surroundings: the first three parts of a vector."""
    axis = [F.get("embedding", F.lit(i)).cast("double").alias(a) for i, a in enumerate("xyz")]
    return table(spark, sf_dir, "embeddings").select(F.md5(F.col("vec_id").cast("string")).alias("particle_key"), *axis, "label")


def particles_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Second uniform dump: order day, total price, customer."""
    return table(spark, sf_dir, "orders").select(
        F.md5(F.col("o_orderkey").cast("string")).alias("particle_key"),
        days("o_orderdate").alias("x"),
        F.col("o_totalprice").alias("y"),
        F.col("o_custkey").cast("double").alias("z"),
        F.col("o_orderkey").alias("orderkey"),
        F.col("o_orderstatus").alias("status"),
    )


def flat(df: DataFrame) -> DataFrame:
    """2-D variant: z is 0."""
    return df.withColumn("z", F.lit(0.0))


#: Halvings of an axis keep the largest row off the upper face of the halved box.
SHRINK = 0.5 * (1 - 1e-9)


def squeezed(df: DataFrame, domain, halvings: int) -> DataFrame:
    """Unit coordinates squeezed into 1 / 2^halvings of the unit box, x first; the row count stays."""
    for i, axis in enumerate("xyz"):
        lo, hi = domain.lo[i], domain.hi[i]
        times = (halvings + 2 - i) // 3
        df = df.withColumn(axis, (F.col(axis) - F.lit(lo)) / F.lit(hi - lo) * F.lit(SHRINK**times))
    return df


def doubled(df: DataFrame) -> DataFrame:
    """The doubled load: every particle twice, the second with a key of its own."""
    return df.union(df.withColumn("particle_key", F.concat("particle_key", F.lit("|2"))))


def split_invalid(df: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Rows that can belong to a partition, and the rejected ones (null, NaN or infinite coordinates)."""
    bad = F.lit(False)
    for a in "xyz":
        c = F.col(a)
        bad = bad | c.isNull() | F.isnan(c) | F.coalesce(F.abs(c) == F.lit(float("inf")), F.lit(False))
    return df.where(~bad), df.where(bad)
