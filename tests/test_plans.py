"""The scan's memory and results, the plans that the optimizer chooses, and exact block numbers."""

import pandas as pd
import pytest
from pyspark.sql import functions as F

from cubeblocks import engine, metrics
from cubeblocks.keys import BlockKey, minimal_key
from cubeblocks.plans import baselines, optimizer, scan
from cubeblocks.plans.blocks import assign_blocks, block_columns, floor_div, level_columns
from cubeblocks.sources import tables
from cubeblocks.workloads import graphs

E_HOUR = BlockKey.of({"T": (0, 1)}, E="type", T="hour")


@pytest.fixture(scope="module")
def events(spark, sf):
    return tables.events(spark, sf).cache()


def bag(df):
    return sorted(tuple(round(float(v), 6) + 0.0 if isinstance(v, float) else v for v in r) for r in df.collect())


@pytest.mark.parametrize("make", [graphs.running_example, graphs.q6, graphs.q5, graphs.apart, graphs.ds_events])
@pytest.mark.parametrize("coarse", [False, True])
def test_scan_answers_each_region_once_and_holds_little(events, monkeypatch, make, coarse):
    """The whole table as a few blocks, scanned in small batches, against all rows at once."""
    monkeypatch.setattr(scan, "STRETCH", 150)
    graph = make()
    key = BlockKey.of(E="type") if coarse and make is not graphs.apart else minimal_key(graph)
    bcols, how = block_columns(key), scan.choose_scan(graph, key)
    rows = assign_blocks(level_columns(events, graph, key), key, 24).toPandas().sort_values([*bcols, *scan.choose_scan_order(graph, key)], kind="stable", ignore_index=True)
    held, found = [], []
    for wide in scan.scanned((rows.iloc[i : i + 40].copy() for i in range(0, len(rows), 40)), graph, key, how, bcols, held.append):
        found.append(wide)
    whole = scan.evaluate_rows(rows, graph, key, bcols)
    assert len(found) > 3
    for g, want in whole.items():
        ids = [*bcols, *graph.columns_of(g, key.grain)]
        got = pd.concat([w[g] for w in found], ignore_index=True)
        assert not ids or not got.duplicated(ids).any()
        got, want = (x.sort_values(ids, ignore_index=True) if ids else x for x in (got, want))
        # windows that reach over a block's edge are another block's to answer
        home = pd.Series(True, index=want.index)
        for a, x in key.grain.levels:
            if key.range(a):
                home &= want[f"{a}_{x}"] // 24 == want[f"b_{a}"]
        pd.testing.assert_frame_equal(got[home], want[home], check_dtype=False, rtol=1e-9)
    if how.along and how.hi - how.lo < 3:
        assert max(held) < len(rows) / 2


def test_scan_refuses_what_it_cannot_compute(events):
    graph = graphs.parse_graph("a @ E:type = sum(value)\nb = case when a > 1 then 1 end of a\n", graphs.EV)
    with pytest.raises(ValueError, match="native"):
        engine.run(events, graph, mode="scan")


def test_floor_division_is_exact(spark):
    values = [6000000000000000005, -6000000000000000005, 1704067200000000001, -1, 0]
    df = spark.createDataFrame([(v,) for v in values], "x long")
    for n in (7, 60_000_000, 3_600_000_000_000):
        assert [r[0] for r in df.select(floor_div(F.col("x"), n)).collect()] == [v // n for v in values]


@pytest.mark.parametrize("options", [{"plan": "model"}, {"plan": "min_blocks", "x": 4}, {"plan": "sampling", "fraction": 1.0}, {"plan": "model", "mode": "scan"}])
def test_chosen_plans_agree(events, options):
    graph = graphs.q6()
    answer = engine.run(events, graph, m=4, **options)
    assert answer.plan.key == answer.key and str(answer.key) in answer.explain()
    assert bag(answer.measure("q6_top")) == bag(engine.run(events, graph, cf=3).measure("q6_top"))


def test_key_store_is_used_and_filled(spark, events, tmp_path):
    graph, store = graphs.running_example(), optimizer.KeyStore(str(tmp_path / "keys"))
    first = engine.run(events, graph, m=4, plan=store, fraction=1.0, dataset="ev")
    assert first.plan.policy == "sampling"
    again = engine.run(events, graph, m=4, plan=store, dataset="ev")
    assert again.plan.policy == "stored" and (again.key, again.cf) == (first.key, first.cf)
    assert bag(again.measure("m4")) == bag(engine.run(events, graph).measure("m4"))


def test_one_scan_dispatch_is_exact(events):
    graph = graphs.running_example()
    plans = [optimizer.BlockPlan(k, cf, 8, 0.0, 0.0) for k, cf in ((E_HOUR, 1), (E_HOUR, 10), (BlockKey.of(E="type"), 1), (BlockKey.of({"T": (0, 1)}, T="hour"), 24), (BlockKey.of(), 1))]
    loads = optimizer.simulate_dispatch(events, graph, plans)
    for p, load in zip(plans, loads, strict=True):
        assert sum(load) == metrics.shipped_rows(events, graph, p.key, p.cf)
        if p.key.grain.levels:
            assert max(load) == metrics.peak_load(events, graph, p.key, p.cf, 8)


def test_parts_run_apart(events):
    graph = graphs.apart()
    answer = engine.run_split(events, graph, m=4)
    whole = engine.run(events, graph)
    for name in graph.measures:
        assert bag(answer.measure(name)) == bag(whole.measure(name))
    assert answer.tall().count() == whole.tall().count()


def test_baseline_uses_windows(spark, sf):
    plan = baselines.per_measure(tables.events(spark, sf), graphs.q5(), "q5_prev")._jdf.queryExecution().executedPlan().toString()
    assert "Window" in plan and "Join" not in plan


def test_early_variance_far_from_zero(spark):
    """Values around 1e9 with a spread of 1: the difference of large squares would lose all digits."""
    graph = graphs.MeasureGraph(graphs.EV)
    for a in ("variance", "stddev"):
        graph.basic(f"x_{a}", graphs.Grain.of(E="type"), a, "value")
    df = spark.range(4000).select(F.lit("2024-01-01").cast("timestamp_ntz").alias("ts"), F.concat(F.lit("t"), F.col("id") % 3).alias("event_type"), F.col("id").alias("user_id"), (F.lit(1e9) + F.col("id") % 7).alias("value"), F.lit(1).cast("long").alias("k")).repartition(5)
    want = bag(engine.run(df, graph).measure("x_variance"))
    for size in (10, 10_000):  # several batches a task are merged there, the tasks' states in the blocks
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", size)
        try:
            got = bag(engine.run(df, graph, early=True).measure("x_variance"))
        finally:
            spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
        assert [g[0] for g in got] == [w[0] for w in want] and [g[1] for g in got] == pytest.approx([w[1] for w in want], rel=1e-6)


def test_gain_of_early_aggregation(events):
    from cubeblocks.plans.early import early_gain

    gain = {}
    for level in ("day", "second"):
        graph = graphs.parse_graph(f"a @ E:type,T:{level} = count(1)", graphs.EV)
        rows = level_columns(events, graph, minimal_key(graph))
        gain[level] = early_gain(rows, 0.5)
        per_task = rows.groupBy(F.spark_partition_id(), *rows.columns[:-1]).count().count()
        assert gain[level] == pytest.approx(1 - per_task / rows.count(), abs=0.15)
    assert gain["day"] > 0.5 > gain["second"]


@pytest.mark.parametrize("mode", ["carry", "scan", "native"])
def test_everything_before(spark, mode):
    """Totals over all earlier ordinals, with null ordinals, gaps, repeated rows and groups of one."""
    import datetime as dt

    data = [(dt.datetime(2024, 1, 1 + d, h), e, 1, float(v), v) for d, h, e, v in [(0, 0, "a", 3), (0, 0, "a", 3), (0, 5, "a", 9), (9, 1, "a", 1), (2, 2, "b", 7)]] + [(None, "a", 1, 2.0, 5), (dt.datetime(1969, 12, 31, 23), "a", 2, 1.0, 4)]
    df = spark.createDataFrame(data, "ts timestamp_ntz, event_type string, user_id long, value double, k long")
    graph = graphs.all_before()
    answer = engine.run(df, graph, mode=mode)
    hours = {}
    for ts, e, _, _, k in data:
        hours.setdefault((e, None if ts is None else int(ts.replace(tzinfo=dt.timezone.utc).timestamp() // 3600)), []).append(k)
    for name, of in (("ab_total", lambda xs: float(sum(len(x) for x in xs)) if xs else None), ("ab_hours", len), ("ab_peak", lambda xs: max(max(x) for x in xs) if xs else None)):
        got = {(r[0], r[1]): r[2] for r in answer.measure(name).collect()}
        want = {(e, h): of([x for (f, g), x in hours.items() if f == e and None not in (g, h) and g < h]) for e, h in hours}
        assert got == want, name


def test_shared_roll_up_reads_records_once(events):
    graph = graphs.shared()
    shared, plain = engine.run(events, graph, share=True), engine.run(events, graph)
    for name in graph.measures:
        assert bag(shared.measure(name)) == bag(plain.measure(name))
    rolled = shared.measure("sh_hour_n")._jdf.queryExecution().optimizedPlan().toString()
    assert rolled.count("Aggregate") > plain.measure("sh_hour_n")._jdf.queryExecution().optimizedPlan().toString().count("Aggregate")


def test_combine_takes_siblings(events):
    graph = graphs.mixed_siblings()
    assert "mx_top__mx_n" in graph.measures
    with pytest.raises(ValueError, match="offsets"):
        graph.combine("x", graph.measures["mx_n"].grain, "mx_n", [("siblings", "mx_n")])


def test_more_aggregates_in_blocks(events):
    """Those without one common answer in SQL, against brute force."""
    graph = graphs.parse_graph("m_mode @ E:type = mode(k)\nm_near @ E:type = approx_distinct(user_id)\nm_mid @ E:type = approx_median(value)\nm_all @ E:type = values(k)\n", graphs.EV)
    answer, data = engine.run(events, graph), {}
    for r in events.collect():
        data.setdefault(r["event_type"], []).append(r)
    got = {n: {r[0]: r[1] for r in answer.measure(n).collect()} for n in graph.measures}
    for e, own in data.items():
        ks = [r["k"] for r in own if r["k"] is not None]
        assert got["m_mode"][e] == min(set(ks), key=lambda k: (-ks.count(k), k))
        users, values = {r["user_id"] for r in own}, sorted(r["value"] for r in own)
        assert abs(got["m_near"][e] - len(users)) <= 0.15 * len(users) + 1
        assert values[int(0.45 * len(values))] <= got["m_mid"][e] <= values[int(0.55 * len(values))]
        assert got["m_all"][e] == sorted(set(ks))


def test_siblings_joins_and_windows(spark):
    from cubeblocks.operators import regions

    data = [("a", 1, 5.0), ("a", 2, 7.0), ("a", 9, 1.0), ("b", 9, 2.0), (None, 3, 4.0), (None, 4, 4.0), ("a", None, 3.0)]
    m = spark.createDataFrame(data, "g string, x long, value double")
    rest = [r for r in data if not any(s is not r and s[0] == r[0] and None not in (s[1], r[1]) and -1 <= s[1] - r[1] <= 2 for s in data)]
    key = lambda r: tuple(map(str, r))
    assert sorted(map(tuple, regions.without_siblings(m, "x", -1, 2).collect()), key=key) == sorted(rest, key=key)
    assert sorted(map(tuple, regions.with_siblings(m, "x", -1, 2).collect()), key=key) == sorted((r for r in data if r not in rest), key=key)
    got = {(r["g"], r["x"]): r for r in regions.region_windows(m.where("x is not null"), ["g"], "x").collect()}
    assert (got["a", 2]["previous"], got["a", 2]["next"], got["a", 2]["rank"], got[None, 3]["rank"], got[None, 4]["dense_rank"]) == (5.0, 1.0, 1, 1, 1)
