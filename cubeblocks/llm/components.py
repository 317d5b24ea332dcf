"""Connected components by alternating large-star and small-star steps on a distributed edge table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop, materialise


def connected(edges: DataFrame) -> DataFrame:
    """(id, comp) for every id of `edges` (a, b): comp is the smallest id of its component. Every step is a grouped minimum
    and a join; the edge table shrinks to stars, written to the shared folder after each round."""
    low, high = F.least("a", "b"), F.greatest("a", "b")
    e = materialise(edges.select(low.alias("b"), high.alias("a")).where("a <> b").distinct(), "cc-edges")
    mark = None
    while True:
        # large star: every larger neighbour of u is tied to u's smallest neighbour (or u)
        both = e.select("a", "b").union(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy(F.col("a").alias("u")).agg(F.min("b").alias("_m")).select("u", F.least("u", "_m").alias("m"))
        large = both.where("b > a").join(least, F.col("a") == F.col("u")).select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = large.where("a <> b").distinct()
        # small star: u and its smaller neighbours are tied to the smallest of them
        least2 = large.groupBy(F.col("a").alias("u")).agg(F.min("b").alias("m"))
        joined = large.join(least2, F.col("a") == F.col("u"))
        small = joined.select(F.col("b").alias("a"), F.col("m").alias("b")).union(joined.select(F.col("a"), F.col("m").alias("b"))).where("a <> b").distinct()
        last, e = e, materialise(small, "cc-edges")
        drop(e.sparkSession, last)
        now = e.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")), F.lit(0))).first()
        if tuple(now) == mark:
            break
        mark = tuple(now)
    return e.select(F.col("a").alias("id"), F.col("b").alias("comp")).union(e.select(F.col("b").alias("id"), F.col("b").alias("comp"))).distinct()
