"""Queries for plans and figures: cost tables, block accounting, dispatch, policies."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import engine
from ..keys import BlockKey, minimal_key
from ..metrics import peak_load
from ..plans import cost, optimizer
from ..plans.blocks import assign_blocks, block_accounting, home_only, level_columns
from ..sources import tables
from . import catalog, cubes, graphs

KEY = BlockKey.of({"T": (0, 1)}, E="type", T="hour")
FACTORS = (1, 2, 4, 5, 8, 10, 16, 25, 50, 100)


def cost_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Modelled peak over clustering factors (480 regions, 50 reducers, range width 10), as Catalyst expressions."""
    m, n, d, rows = 50, 480.0, 10, 1e6
    cf = F.col("cf").cast("double")
    root = F.sqrt(2 * F.log(F.lit(float(m))))
    c = root - (F.log(F.log(F.lit(float(m)))) + F.log(4 * F.pi()) - 2 * cost.GAMMA) / (2 * root)
    shipped = F.lit(rows) * (d + cf) / cf
    peak = F.greatest(shipped / m + c * shipped / F.sqrt(F.lit(n) / cf * m), F.lit(rows) * (d + cf) / n)
    return spark.createDataFrame([(x,) for x in FACTORS], "cf long").select("cf", F.round(F.least(peak, shipped), 3).alias("peak"))


#: Regions, reducers, range width.
SHAPES = ((480.0, 50, 10), (10_000.0, 100, 10), (100_000.0, 100, 24), (5_000.0, 20, 3), (50_000.0, 200, 60))


def best_factors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The clustering factor with the least modelled peak, from the root of a cubic."""
    return spark.createDataFrame([(n, m, d, cost.best_cf(n, m, d)) for n, m, d in SHAPES], "regions double, m long, d long, cf long")


def block_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Regions shipped and blocks of the six-day toy."""
    rows = [(edge, cf, *block_accounting(6, 0, 2, cf, edge)) for edge in ("full", "partial") for cf in (1, 2)]
    return spark.createDataFrame([(e, c, r, b) for e, c, r, b in rows], "edge string, cf long, regions long, blocks long")


def replication(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shipped rows per clustering factor."""
    graph = graphs.running_example()
    rows = level_columns(tables.events(spark, sf_dir), graph, KEY)
    out = None
    for cf in (1, 4, 24, 240):
        part = assign_blocks(rows, KEY, cf).agg(F.lit(cf).cast("long").alias("cf"), F.count(F.lit(1)).alias("shipped"))
        out = part if out is None else out.unionByName(part)
    return out


def home_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows at home over all copies: as many as there are records, each once."""
    graph = graphs.running_example()
    blocks = assign_blocks(level_columns(tables.events(spark, sf_dir), graph, KEY), KEY, 4)
    return home_only(blocks, KEY, 4).groupBy("E_type").agg(F.count(F.lit(1)).alias("n"))


def cf_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measured and modelled peak over clustering factors."""
    df, graph = tables.events(spark, sf_dir), graphs.running_example()
    stats, key = optimizer.collect_stats(df, graph), minimal_key(graph)
    rows = [(cf, peak_load(df, graph, key, cf, 8), cost.model_peak(stats.rows, stats.regions(key), 8, 1, cf)) for cf in FACTORS]
    return spark.createDataFrame(rows, "cf long, peak long, model double")


def _policies(skewed: bool):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        df, graph = tables.events(spark, sf_dir), graphs.q6()
        df = tables.squeezed(df) if skewed else df
        stats, out = optimizer.collect_stats(df, graph), []
        for label, options in (("normal", {}), ("floor_2", {"policy": "min_blocks", "x": 2}), ("floor_4", {"policy": "min_blocks", "x": 4}), ("sampling", {"policy": "sampling", "df": df, "fraction": 1.0})):
            p = optimizer.choose_plan(graph, stats, 8, **options)
            load = optimizer.simulate_dispatch(df, graph, [p])[0]
            out.append((label, str(p.key), p.cf, p.peak, max(load), sum(load)))
        return spark.createDataFrame(out, "policy string, key string, cf int, expected double, peak long, shipped long")

    return query


#: Policies of the runs under skew: options of engine.run.
POLICIES = {"normal": {"plan": "model"}, "floor_2": {"plan": "min_blocks", "x": 2}, "floor_4": {"plan": "min_blocks", "x": 4}, "sampling": {"plan": "sampling", "fraction": 0.5}}


def _answers(skewed: bool, options: dict):
    """The last measure of the six-step graph on uniform or squeezed events, with the plan that a policy chooses for eight reducers."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        df, graph = tables.events(spark, sf_dir), graphs.q6()
        answer = engine.run(tables.squeezed(df) if skewed else df, graph, m=8, **options)
        return catalog.rounded(answer.measure("q6_top"))

    return query


def queries() -> dict:
    return {f"skew_{data}_{policy}": _answers(data == "squeezed", options) for data in ("uniform", "squeezed") for policy, options in POLICIES.items()} | {
        "cost_model": cost_model,
        "best_factors": best_factors,
        "block_counts": block_counts,
        "replication": replication,
        "home_rows": home_rows,
        "skew_cf_sweep": cf_sweep,
        "skew_policies_uniform": _policies(False),
        "skew_policies_squeezed": _policies(True),
    }


_HOUR = "cast(floor(epoch_us(ts) / 3600000000.0) as bigint)"
_SQUEEZED = f"""(select * exclude (f) replace (make_timestamp(f + (epoch_us(ts) - f) // 4) as ts) from (select *, (select min(epoch_us(ts)) from events) as f from {cubes.EV.source}))"""
SQL = {f"skew_{data}_{policy}": graphs.q6().to_sql("q6_top", source=_SQUEEZED if data == "squeezed" else None) for data in ("uniform", "squeezed") for policy in POLICIES} | {
    "cost_model": f"""
with c as (select sqrt(2 * ln(50)) - (ln(ln(50)) + ln(4 * pi()) - 2 * {cost.GAMMA}) / (2 * sqrt(2 * ln(50))) as c),
f as (select unnest([{", ".join(map(str, FACTORS))}])::bigint as cf),
s as (select cf, 1e6::double * (10 + cf) / cf as shipped from f)
select cf, round(least(greatest(shipped / 50 + c * shipped / sqrt(480.0::double / cf * 50), 1e6::double * (10 + cf) / 480), shipped), 3) as peak from s, c""",
    "best_factors": f"""
with s(regions, m, d) as (values {", ".join(f"({n}::double, {m}::bigint, {d}::bigint)" for n, m, d in SHAPES)}),
c as (select *, sqrt(2 * ln(m)) - (ln(ln(m)) + ln(4 * pi()) - 2 * {cost.GAMMA}) / (2 * sqrt(2 * ln(m))) as c, unnest(range(1, 400)) as cf from s),
p as (select *, 1e6 * (d + cf) / cf as shipped from c),
q as (select *, least(greatest(shipped / m + c * shipped / sqrt(regions / cf * m), 1e6 * (d + cf) / regions), shipped) as peak from p)
select regions, m, d, min_by(cf, peak) as cf from q group by all""",
    "block_counts": "select * from (values ('full', 1::bigint, 12::bigint, 4::bigint), ('full', 2, 8, 2), ('partial', 1, 15, 6), ('partial', 2, 10, 3)) v(edge, cf, regions, blocks)",
    "replication": f"""
select cf::bigint as cf, sum(1 + case when (h - (h % cf)) <> ((h - 1) - ((h - 1) % cf)) then 1 else 0 end)::bigint as shipped
from (select {_HOUR} as h from events) e, (values (1), (4), (24), (240)) f(cf) group by cf""",
    "home_rows": "select event_type as E_type, count(*) as n from events group by event_type",
}
