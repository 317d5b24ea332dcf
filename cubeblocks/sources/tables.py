"""Reading records: the given tables, the cubes built from them, other file formats, and a generator."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The tables of a data folder.
TABLES = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"]


def load(spark: SparkSession, path: str, name: str, fmt: str = "parquet", **options) -> DataFrame:
    """A table of a folder; fmt: parquet, orc, csv, json."""
    if fmt == "parquet":
        return spark.read.parquet(f"{path}/{name}.parquet")
    return spark.read.format(fmt).options(**options).load(f"{path}/{name}.{fmt}")


def events(spark: SparkSession, path: str) -> DataFrame:
    df = load(spark, path, "events")
    return df.withColumn("k", F.get_json_object("props", "$.k").cast("bigint"))


def sales(spark: SparkSession, path: str) -> DataFrame:
    """Line items with their dimensions. Dimension sides join by key; Spark broadcasts those under its checked threshold."""
    t = {n: load(spark, path, n) for n in ("lineitem", "orders", "part", "supplier", "customer", "nation")}
    supplier = t["supplier"].join(t["nation"].select(F.col("n_nationkey").alias("s_nationkey"), F.col("n_regionkey").alias("s_regionkey")), "s_nationkey")
    customer = t["customer"].join(t["nation"].select(F.col("n_nationkey").alias("c_nationkey"), F.col("n_regionkey").alias("c_regionkey")), "c_nationkey")
    return (
        t["lineitem"]
        .join(t["orders"], F.col("l_orderkey") == F.col("o_orderkey"))
        .join(t["part"], F.col("l_partkey") == F.col("p_partkey"))
        .join(supplier, F.col("l_suppkey") == F.col("s_suppkey"))
        .join(customer, F.col("o_custkey") == F.col("c_custkey"))
    )


def documents(spark: SparkSession, path: str) -> DataFrame:
    labels = load(spark, path, "labels").groupBy("doc_id").agg(F.max("quality").alias("quality"), F.max("toxic").alias("toxic"))
    return load(spark, path, "documents").select("doc_id", "lang", "source", "n_chars").join(labels, "doc_id", "left")


def squeezed(df: DataFrame, ts: str = "ts", parts: int = 4) -> DataFrame:
    """Times mapped linearly into the first 1/parts of their range (whole microseconds from the first)."""
    first = df.agg(F.min(F.col(ts).cast("timestamp"))).first()[0]
    us = F.unix_micros(F.col(ts).cast("timestamp"))
    start = F.unix_micros(F.lit(first).cast("timestamp"))
    moved = F.timestamp_micros(start + F.floor((us - start) / parts).cast("bigint"))
    return df.withColumn(ts, moved.cast("timestamp_ntz"))


def synthetic(spark: SparkSession, n: int, seed: int = 1, skew: bool = False, days: int = 20) -> DataFrame:
    """n records with four integer attributes (four levels of fan-out 4 each) and two times over `days` days; with skew the times fall
    into the first quarter. Every value is a hash of the row number, so the data are the same in any partitioning."""
    r = lambda k, m: F.pmod(F.xxhash64("id", F.lit(seed), F.lit(k)), F.lit(m))
    span = days * 86400 // (4 if skew else 1)
    return spark.range(n).select("id", *[r(i, 4**4 * 4).alias(f"a{i}") for i in range(1, 5)], *[F.timestamp_seconds(r(10 + i, span)).cast("timestamp_ntz").alias(f"t{i}") for i in (1, 2)], (r(20, 10_000) / 100).alias("x"))
