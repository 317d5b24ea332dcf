"""Plans against the relational definition, in all their variants."""

import re

import duckdb
import pytest
from pyspark.sql import functions as F

from cubeblocks import engine, metrics
from cubeblocks.keys import BlockKey
from cubeblocks.plans import baselines, optimizer
from cubeblocks.plans.blocks import assign_blocks, home_only, level_columns, replication
from cubeblocks.schema import Grain, Offset
from cubeblocks.sources import tables
from cubeblocks.workloads import graphs
from cubeblocks.workloads.cubes import EV

E_HOUR = BlockKey.of({"T": (0, 1)}, E="type", T="hour")


@pytest.fixture(scope="module")
def events(spark, sf):
    return tables.events(spark, sf).cache()


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in tables.TABLES:
        con.sql(f"create view {t} as select * from read_parquet('{sf}/{t}.parquet')")
    return con


def bag(rows):
    return sorted(tuple(round(float(v), 6) + 0.0 if isinstance(v, float) else v for v in r) for r in rows)


def close(a, b):
    a, b = bag(a), bag(b)
    assert len(a) == len(b)
    for x, y in zip(a, b, strict=True):
        assert x[:-1] == y[:-1] and (x[-1] == y[-1] or x[-1] == pytest.approx(y[-1], rel=1e-7, abs=2e-6))


@pytest.mark.parametrize("options", [{}, {"cf": 7}, {"cf": 50, "m": 3}, {"key": BlockKey.of(E="type")}, {"key": BlockKey.of({"T": (0, 1)}, T="hour"), "cf": 24}, {"key": BlockKey.of({"T": (-1, 2)}, E="type", T="hour"), "cf": 5}, {"mode": "scan", "cf": 24}, {"home_filter": "late", "cf": 3}, {"key": BlockKey.of()}])
def test_plans_agree(events, duck, options):
    g = graphs.running_example()
    close(engine.run(events, g, **options).measure("m4").collect(), duck.sql(g.to_sql("m4")).fetchall())


def test_hand_written_oracle(events, duck):
    want = duck.sql("""
      with e as (select *, epoch_us(ts) // 60000000 as mi, epoch_us(ts) // 3600000000 as ho, cast(json_extract_string(props, '$.k') as bigint) as k from events),
      m1 as (select event_type, mi, min(ho) as ho, median(value) as v from e group by all having count(*) > 0),
      a as (select event_type, mi, ho, median(value) as v from e group by all), b as (select event_type, ho, median(k) as v from e group by all),
      m3 as (select a.event_type, mi, a.v / nullif(b.v, 0) as v from a join b on a.event_type = b.event_type and a.ho = b.ho)
      select event_type, mi, avg(v) over (partition by event_type order by mi range between current row and 9 following) from m3""").fetchall()
    close(engine.run(events, graphs.running_example(), cf=10).measure("m4").collect(), want)


def test_infeasible_key_is_refused_and_would_be_wrong(events):
    g, bad = graphs.running_example(), BlockKey.of(E="type", T="hour")
    with pytest.raises(ValueError, match="feasible"):
        engine.run(events, g, key=bad)
    right = bag(engine.run(events, g).measure("m4").collect())
    wrong = bag(engine.run(events, g, key=bad, check=False).measure("m4").collect())
    assert right != wrong and len(right) == len(wrong)


def test_missing_home_filter_repeats_answers(events):
    g = graphs.running_example()
    assert engine.run(events, g, home_filter="off").measure("m4").count() > engine.run(events, g).measure("m4").count()


def test_one_exchange(spark, sf):
    # a frame of its own: where the input is cached, Spark does not recognise equal exchanges
    events = tables.load(spark, sf, "events").withColumn("k", F.expr("cast(get_json_object(props, '$.k') as bigint) + 0"))
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    spark.conf.set("spark.sql.adaptive.autoBroadcastJoinThreshold", "-1")
    try:
        for make in (graphs.running_example, graphs.q6):
            answer = engine.run(events, make(), cf=10, m=4)
            seen = metrics.exchanges(answer.measure(make().topo()[-1].name))
            assert seen["real"] == 1 and seen["cartesian"] == 0, seen
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.conf.unset("spark.sql.adaptive.autoBroadcastJoinThreshold")


def test_early_aggregation(events, duck):
    g = graphs.q6()
    close(engine.run(events, g, cf=24, early=True).measure("q6_top").collect(), duck.sql(g.to_sql("q6_top")).fetchall())
    with pytest.raises(ValueError, match="early"):
        engine.run(events, graphs.running_example(), early=True)


def test_early_states_of_all_kinds(events):
    g = graphs.MeasureGraph(EV)
    for a in ("count", "sum", "avg", "min", "max", "variance", "stddev"):
        g.basic(f"x_{a}", Grain.of(E="type"), a, "value")
    one, two = engine.run(events, g).wide[Grain.of(E="type")], engine.run(events, g, early=True).wide[Grain.of(E="type")]
    for a in g.measures:
        close(engine.Answer(g, BlockKey.of(E="type"), 1, {Grain.of(E="type"): one}).measure(a).collect(), engine.Answer(g, BlockKey.of(E="type"), 1, {Grain.of(E="type"): two}).measure(a).collect())


def test_block_of_a_record(spark):
    df = spark.createDataFrame([(t,) for t in [-7, -1, 0, 99, 100, 104, 105]], "b_x long")
    from cubeblocks.plans.blocks import floor_div

    assert [r[0] for r in df.select(floor_div(F.col("b_x"), 5)).collect()] == [-2, -1, 0, 19, 20, 20, 21]


def test_replication_and_home(events):
    g = graphs.running_example()
    rows = level_columns(events, g, E_HOUR)
    n = events.count()
    assert replication(rows, E_HOUR, 1) == 2.0
    assert replication(rows, E_HOUR, 4) == pytest.approx(1.25, rel=0.03)
    for cf in (1, 4, 24):
        assert home_only(assign_blocks(rows, E_HOUR, cf), E_HOUR, cf).count() == n


def test_ghost_blocks(events, duck):
    g = graphs.running_example()
    lo, hi = events.agg(F.min(F.expr(EV["T"]["hour"].spark)), F.max(F.expr(EV["T"]["hour"].spark))).first()
    bounds = {"T": (lo, hi)}
    close(engine.run(events, g, cf=5, bounds=bounds).measure("m4").collect(), duck.sql(g.to_sql("m4")).fetchall())
    rows = level_columns(events, g, E_HOUR)
    assert assign_blocks(rows, E_HOUR, 1, bounds).count() < assign_blocks(rows, E_HOUR, 1).count()


def test_simulation_is_exact(events):
    g = graphs.running_example()
    plan = optimizer.BlockPlan(E_HOUR, 4, 8, 0.0, 0.0)
    assert max(optimizer.simulate_dispatch(events, g, [plan])[0]) == metrics.peak_load(events, g, E_HOUR, 4, 8)


def test_policies_and_store(spark, events, tmp_path):
    g = graphs.running_example()
    stats = optimizer.collect_stats(events, g)
    p = optimizer.choose_plan(g, stats, 8, policy="sampling", df=events, fraction=1.0)
    assert p.policy == "sampling"
    store = optimizer.KeyStore(str(tmp_path / "keys"))
    assert store.suggest(spark, "ev", g) is None
    store.remember(spark, "ev", p)
    store.remember(spark, "ev", optimizer.BlockPlan(BlockKey.of(E="type", T="minute"), 1, 8, 1.0, 1.0))
    assert store.suggest(spark, "ev", g).key == p.key


def test_baselines(events, duck):
    g = graphs.running_example()
    close(baselines.per_measure(events, g, "m4").collect(), duck.sql(g.to_sql("m4")).fetchall())
    small = events.limit(150)
    assert baselines.single_task(small, g).count() == engine.run(small, g).tall().count()


def test_hostile_records(spark):
    """Nulls in every attribute, repeated rows, times before 1970, zero divisors, one record, none."""
    import datetime as dt

    base = [(dt.datetime(1969, 12, 31, 23, 59, 58), "a", 1, 1.0, '{"k":"0"}'), (None, "a", 1, 2.0, None), (dt.datetime(2024, 2, 29, 0, 0), None, None, None, '{"k":"3"}')]
    schema = "ts timestamp_ntz, event_type string, user_id long, value double, props string"
    for data in (base * 2, base[:1], []):
        raw = spark.createDataFrame(data, schema)
        df = raw.withColumn("k", F.get_json_object("props", "$.k").cast("long"))
        con = duckdb.connect()
        pdf = raw.toPandas()
        con.execute("create table events (ts timestamp, event_type varchar, user_id bigint, value double, props varchar)")
        for row in data:
            con.execute("insert into events values (?, ?, ?, ?, ?)", row)
        assert len(pdf) == len(data)
        for make, name in ((graphs.running_example, "m4"), (graphs.q5, "q5_prev"), (graphs.q6, "q6_top")):
            g = make()
            key = lambda r: tuple(str(v) for v in r)
            got = sorted(engine.run(df, g, cf=3).measure(name).collect(), key=key)
            want = sorted(con.sql(g.to_sql(name, digits=None)).fetchall(), key=key)
            assert [tuple(r) for r in got] == [tuple(r) for r in want]


def test_streaming_blocks(spark, sf, events, tmp_path):
    from cubeblocks.streaming import blocks

    g = graphs.running_example()
    schema = spark.read.parquet(f"{sf}/events.parquet").schema
    stream = spark.readStream.schema(schema).parquet(f"{sf}/events.parquet*").withColumn("k", F.get_json_object("props", "$.k").cast("long"))
    q = blocks.measures_by_batch(stream, g, "ts", str(tmp_path / "store"), str(tmp_path / "out"), str(tmp_path / "cp"))
    q.awaitTermination()
    got = spark.read.parquet(str(tmp_path / "out"))
    want = engine.run(events, g, cf=24).tall()
    assert got.count() > 0.9 * want.count() and got.select("measure", F.to_json("region"), "value").exceptAll(want.select("measure", F.to_json("region"), "value")).where("value is null").count() == 0
    assert got.select("measure", F.to_json("region")).distinct().count() == got.count()


def test_streaming_restart_answers_each_block_once(spark, sf, events, tmp_path):
    """Records in three runs of the same stream, some of them late; the open blocks are closed at the end."""
    from cubeblocks.streaming import blocks

    g, cf = graphs.running_example(), 24
    raw = spark.read.parquet(f"{sf}/events.parquet")
    days = [r[0] for r in raw.select(F.to_date("ts").alias("d")).distinct().orderBy("d").collect()]
    cuts = [days[0], days[10], days[20], days[-1]]
    paths = {n: str(tmp_path / n) for n in ("in", "store", "out", "cp")}
    for i, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False)):
        part = raw.where(F.to_date("ts").between(a, b) if i == 2 else (F.to_date("ts") >= a) & (F.to_date("ts") < b))
        part.coalesce(1).write.mode("append").parquet(paths["in"])
        stream = spark.readStream.schema(raw.schema).parquet(paths["in"]).withColumn("k", F.get_json_object("props", "$.k").cast("long"))
        blocks.measures_by_batch(stream, g, "ts", paths["store"], paths["out"], paths["cp"], cf=cf).awaitTermination()
    blocks.close(spark, g, paths["store"], paths["out"], cf)
    flat = lambda df: sorted((r[0], r[1], None if r[2] is None else round(r[2], 6)) for r in df.select("measure", F.to_json("region"), "value").collect())
    assert flat(spark.read.parquet(paths["out"])) == flat(engine.run(events, g, cf=cf).tall())
    late = raw.limit(3)
    late.coalesce(1).write.mode("append").parquet(paths["in"])
    stream = spark.readStream.schema(raw.schema).parquet(paths["in"]).withColumn("k", F.get_json_object("props", "$.k").cast("long"))
    blocks.measures_by_batch(stream, g, "ts", paths["store"], paths["out"], paths["cp"], cf=cf).awaitTermination()
    assert spark.read.parquet(f"{paths['store']}/late").count() == 3


def test_windowed_stream(spark, sf, tmp_path):
    from cubeblocks.streaming import blocks

    schema = spark.read.parquet(f"{sf}/events.parquet").schema
    stream = spark.readStream.schema(schema).parquet(f"{sf}/events.parquet*")
    out = blocks.windowed(stream, "ts", ["event_type"], {"n": F.count(F.lit(1))}, "1 hour")
    q = out.writeStream.format("memory").queryName("hours").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("hours").agg(F.sum("n")).first()[0] == spark.read.parquet(f"{sf}/events.parquet").count()


def test_no_llm_import():
    """Nothing outside the llm folder imports it."""
    from pathlib import Path

    root = Path(__file__).parent.parent / "cubeblocks"
    for p in root.rglob("*.py"):
        if "llm" not in p.parts:
            assert not re.search(r"(from|import) [\w.]*llm", p.read_text()), p


def test_offset_rejects_empty():
    with pytest.raises(ValueError, match="empty"):
        Offset(1, 0)
