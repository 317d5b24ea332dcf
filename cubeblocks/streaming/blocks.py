"""Measures over event streams: windows with watermarks, and whole graphs block by block once a block's records are complete."""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..engine import run
from ..graph import MeasureGraph
from ..keys import minimal_key


def windowed(events: DataFrame, ts: str, by: list[str], aggs: dict, width: str, slide: str | None = None, late: str = "10 minutes", session: bool = False) -> DataFrame:
    """Tumbling, sliding or session windows; rows later than the watermark are dropped."""
    stream = events.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, late)
    w = F.session_window(ts, width) if session else F.window(ts, width, slide) if slide else F.window(ts, width)
    return stream.groupBy(w.alias("w"), *by).agg(*[a.alias(n) for n, a in aggs.items()]).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *by, *aggs)


def _ranged_hours(graph: MeasureGraph):
    """The minimal key, its ranged attribute and that one's range in hours."""
    key = minimal_key(graph)
    (attribute, o) = next(iter(key.ranges))
    if key.grain.level(attribute) != "hour":
        raise ValueError("the ranged attribute's key level must be the hour")
    return key, attribute, o


def _hour(ts: str):
    return F.expr(f"cast(floor(unix_micros(cast({ts} as timestamp)) / 3600000000) as bigint)")


def _closed_before(spark: SparkSession, store: str, epoch: int) -> int | None:
    """The bound that earlier batches wrote: blocks below it are answered."""
    try:
        return spark.read.schema("upto long, epoch long").parquet(f"{store}/closed").where(F.col("epoch") < epoch).agg(F.max("upto")).first()[0]
    except AnalysisException as e:
        if "PATH_NOT_FOUND" in str(e):
            return None
        raise


def _answer(spark: SparkSession, graph: MeasureGraph, store: str, out: str, epoch: int, start: int, upto: int, cf: int) -> None:
    """Blocks start..upto-1, in a folder of the batch's own, and the new bound after it. A batch that is run again writes the same folders."""
    key, attribute, o = _ranged_hours(graph)
    lo, hi = start * cf, upto * cf - 1
    rows = spark.read.parquet(f"{store}/records").where(F.col("_hour").between(lo + o.lo, hi + o.hi))
    run(rows, graph, key=key, cf=cf, bounds={attribute: (lo, hi)}).tall().write.mode("overwrite").parquet(f"{out}/epoch={epoch}")
    spark.createDataFrame([(upto,)], "upto long").write.mode("overwrite").parquet(f"{store}/closed/epoch={epoch}")


def measures_by_batch(events: DataFrame, graph: MeasureGraph, ts: str, store: str, out: str, checkpoint: str, late_hours: int = 1, cf: int = 24):
    """Write a graph's measures for every block as soon as it is closed, each block once, also over restarts.

    A block of `cf` hours closes when the latest event is `late_hours` past the end of the last hour it reads. Records wait in `store`, in folders by batch
    and hour, so a batch reads only the hours its closing blocks need; the bound of closed blocks is kept there too. Answers lie in `out` by
    batch (column epoch). Records that come after a block that reads them has closed are also written to `store`/late; blocks still open are answered
    by `close`. Returns the started query (available-now trigger).
    """
    _, _, o = _ranged_hours(graph)

    def step(batch: DataFrame, epoch: int) -> None:
        spark = batch.sparkSession
        done = _closed_before(spark, store, epoch)
        placed = batch.withColumn("_hour", _hour(ts))
        placed.write.mode("overwrite").partitionBy("_hour").parquet(f"{store}/records/_epoch={epoch}")
        if done is not None:
            kept = spark.read.parquet(f"{store}/records").where(F.col("_epoch") == epoch)
            kept.where(F.floor((F.col("_hour") - o.hi) / cf) < done).write.mode("overwrite").parquet(f"{store}/late/_epoch={epoch}")
        first, last = spark.read.parquet(f"{store}/records").agg(F.min("_hour"), F.max("_hour")).first()
        if first is None:
            return
        upto = (last - late_hours - o.hi) // cf  # blocks below are closed
        start = done if done is not None else first // cf
        if upto > start:
            _answer(spark, graph, store, out, epoch, start, upto, cf)

    return events.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def close(spark: SparkSession, graph: MeasureGraph, store: str, out: str, cf: int = 24) -> None:
    """Answer the blocks that are still open once the stream has ended."""
    records = spark.read.parquet(f"{store}/records")
    first, last, epoch = records.agg(F.min("_hour"), F.max("_hour"), F.max("_epoch")).first()
    if first is not None:
        done = _closed_before(spark, store, epoch + 1)
        start, upto = first // cf if done is None else done, last // cf + 1
        if upto > start:
            _answer(spark, graph, store, out, epoch + 1, start, upto, cf)
