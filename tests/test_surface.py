"""Sources, sinks, functions and operators around measures."""

import pytest
from pyspark.sql import functions as F

from cubeblocks import engine
from cubeblocks.functions import sql, udf
from cubeblocks.keys import BlockKey
from cubeblocks.operators import regions
from cubeblocks.sources import tables
from cubeblocks.workloads import graphs


def test_functions_and_table_function(spark):
    sql.register(spark)
    udf.register_udtf(spark)
    assert spark.sql("select block_of(-1, 5), block_of(104, 5), level_hour(timestamp'1969-12-31 23:30:00')").first() == (-1, 20, -1)
    native = spark.sql("select blocks_reading(10, -2, 3, 4)").first()[0]
    assert native == [r["b"] for r in spark.sql("select block as b from emit_blocks(10, -2, 3, 4) order by b").collect()] == [1, 2, 3]


def test_arrow_functions(spark):
    df = spark.createDataFrame([(1, float(x)) for x in range(10)] + [(2, 100.0)], "k long, x double")
    ratio = udf.arrow_formula(lambda a, b: a / b)
    assert df.where("k = 2").select(ratio("x", F.col("k").cast("double"))).first()[0] == 50.0
    assert {r["k"]: r["m"] for r in df.groupBy("k").agg(udf.trimmed_mean(0.1)("x").alias("m")).collect()} == {1: 4.5, 2: 100.0}


@pytest.mark.parametrize("fmt", ["parquet", "json", "orc", "csv"])
def test_write_and_load(spark, sf, tmp_path, fmt):
    m = engine.run(tables.events(spark, sf), graphs.q5(), cf=8).measure("q5_n")
    regions.write_measures({f"n.{fmt}": m}, str(tmp_path), fmt)
    back = spark.read.schema(m.schema).format(fmt).load(f"{tmp_path}/n.{fmt}")
    assert back.exceptAll(m).count() == 0 and back.count() == m.count()


def test_slice_keeps_context(spark, sf):
    ev = tables.events(spark, sf)
    g, key = graphs.running_example(), BlockKey.of({"T": (0, 1)}, E="type", T="hour")
    hour = F.expr("cast(floor(unix_micros(cast(ts as timestamp)) / 3600000000) as bigint)")
    lo = ev.agg(F.min(hour)).first()[0] + 50
    part = regions.sliced_records(ev, hour, lo, lo + 30, key, "T")
    inside = (F.floor(F.col("T_minute") / 60) >= lo) & (F.floor(F.col("T_minute") / 60) <= lo + 30)
    a, b = (engine.run(x, g, cf=5).measure("m4").where(inside).withColumn("value", F.round("value", 6)) for x in (part, ev))
    assert a.count() == b.count() > 0 and a.exceptAll(b).count() == 0


def test_full_windows(spark):
    df = spark.range(6).select(F.col("id").alias("d"), F.lit(1).alias("value"))
    assert [r["d"] for r in regions.full_windows(df, "d", 0, 2, 0, 5).collect()] == [0, 1, 2, 3]


def test_synthetic_and_squeezed(spark, sf):
    a, b = tables.synthetic(spark, 500), tables.synthetic(spark, 500).repartition(3)
    assert a.exceptAll(b).count() == 0
    assert engine.run(a, graphs.synth_window(), cf=8).measure("sw_top").count() > 0
    ev = tables.events(spark, sf)
    span = lambda df: df.agg((F.unix_micros(F.max("ts").cast("timestamp")) - F.unix_micros(F.min("ts").cast("timestamp")))).first()[0]
    assert span(tables.squeezed(ev)) == pytest.approx(span(ev) / 4, abs=2)


def test_registered_queries_have_oracles():
    import __spark_entry__ as e

    missing = set(e.queries()) - set(e.oracle_sql())
    assert not set(e.oracle_sql()) - set(e.queries())
    assert all(n.startswith(("skew_", "op1_", "op3_", "op5_", "op6_", "op7_", "op8_", "op9_")) or n == "pipeline" for n in missing), missing
