"""The registered queries of the engine and their DuckDB statements."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import engine
from ..graph import NUDGE, MeasureGraph
from ..keys import BlockKey
from ..plans import baselines
from ..sources import tables
from . import graphs

E_HOUR = BlockKey.of({"T": (0, 1)}, E="type", T="hour")
E_ONLY = BlockKey.of(E="type")
HOURS = BlockKey.of({"T": (0, 1)}, T="hour")

_SOURCES = {"EV": tables.events, "SALES": tables.sales, "DOCS": tables.documents, "CONV": lambda s, d: tables.load(s, d, "conversations")}


def _source(graph: MeasureGraph):
    from . import cubes

    return next(f for n, f in _SOURCES.items() if getattr(cubes, n) is graph.schema)


def rounded(df: DataFrame, whole: bool = False) -> DataFrame:
    return df if whole else df.withColumn("value", F.round(F.col("value").cast("double") + float(NUDGE), 6))


def measure(make, name: str, **options):
    """A query that runs the whole graph's plan and returns one of its measures."""

    def query(spark, sf_dir):
        graph = make()
        how = {k: v for k, v in options.items() if k != "split"}
        answer = (engine.run_split if options.get("split") else engine.run)(_source(graph)(spark, sf_dir), graph, **how)
        return rounded(answer.measure(name), graph._whole(graph.measures[name]))

    return query


def _duck(make, name: str) -> str:
    graph = make()
    return graph.to_sql(name, "duckdb")


#: (prefix of names, graph, options): every measure of the graph is a query.
GRAPHS = [
    ("ex_", graphs.running_example, {}),
    ("", graphs.q1_events, {}),
    ("", graphs.q1_sales, {}),
    ("", graphs.q2, {}),
    ("", graphs.q3, {}),
    ("", graphs.q4, {}),
    ("", graphs.q5, {"plan": "model"}),
    ("", graphs.q6, {"plan": "model"}),
    ("", lambda: graphs.ds(0), {}),
    ("", lambda: graphs.ds(1), {}),
    ("", lambda: graphs.ds(2), {}),
    ("", graphs.docs_quality, {"plan": "model"}),
    ("", graphs.conv_trend, {"plan": "model"}),
    ("", graphs.part_sizes, {"plan": "model"}),
    ("", graphs.two_ranges, {"plan": "model"}),
    ("", graphs.ds_events, {}),
    ("", graphs.more_aggregates, {}),
    ("", graphs.value_bands, {}),
    ("", graphs.pair_aggregates, {}),
    ("", graphs.all_before, {}),
    ("", graphs.shared, {"share": True}),
    ("", graphs.mixed_siblings, {"plan": "model"}),
    ("", graphs.apart, {"split": True}),
]

#: Plan variants of one measure: name -> (graph, measure, options).
VARIANTS = {
    "key_keyword_only": (graphs.running_example, "m4", {"key": E_ONLY}),
    "key_hours_25": (graphs.running_example, "m4", {"key": HOURS, "cf": 24}),
    "cf_1": (graphs.running_example, "m4", {"key": E_HOUR, "cf": 1}),
    "cf_4": (graphs.running_example, "m4", {"key": E_HOUR, "cf": 4}),
    "cf_10": (graphs.running_example, "m4", {"key": E_HOUR, "cf": 10}),
    "cf_25": (graphs.running_example, "m4", {"key": E_HOUR, "cf": 25}),
    "scan_ex_m4": (graphs.running_example, "m4", {"cf": 10, "mode": "scan"}),
    "scan_separate_ex_m4": (graphs.running_example, "m4", {"cf": 10, "mode": "scan", "scan_sort": "separate"}),
    "scan_q3_top": (graphs.q3, "q3_top", {"mode": "scan"}),
    "scan_q6_top": (graphs.q6, "q6_top", {"cf": 24, "mode": "scan"}),
    "early_q6_top": (graphs.q6, "q6_top", {"cf": 24, "early": True}),
    "early_ds0": (lambda: graphs.ds(0), "ds0_share", {"early": True}),
    "early_ds1": (lambda: graphs.ds(1), "ds1_share", {"early": True}),
    "early_ds2": (lambda: graphs.ds(2), "ds2_share", {"early": True}),
    "early_auto_ds0": (lambda: graphs.ds(0), "ds0_share", {"early": "auto"}),
    "early_ds_events": (graphs.ds_events, "dse2_share", {"early": True}),
    "base_single_task_ex_m4": (graphs.running_example, "m4", {"key": BlockKey.of(), "mode": "scan"}),
    "plan_min_blocks_q6_top": (graphs.q6, "q6_top", {"plan": "min_blocks", "x": 4}),
    "plan_sampling_q6_top": (graphs.q6, "q6_top", {"plan": "sampling"}),
    "plan_model_scan_ex_m4": (graphs.running_example, "m4", {"plan": "model", "mode": "scan"}),
    "carry_total": (graphs.all_before, "ab_total", {"mode": "carry"}),
    "carry_hours": (graphs.all_before, "ab_hours", {"mode": "carry"}),
    "carry_peak": (graphs.all_before, "ab_peak", {"mode": "carry"}),
    "scan_before": (graphs.all_before, "ab_total", {"mode": "scan"}),
    "scan_two_ranges": (graphs.two_ranges, "tr_near", {"mode": "scan"}),
    "scan_q5_prev": (graphs.q5, "q5_prev", {"mode": "scan", "cf": 8}),
    "home_late_ex_m4": (graphs.running_example, "m4", {"cf": 4, "home_filter": "late"}),
    "q5_prev_24": (lambda: graphs.q5(24), "q5_prev", {"plan": "model"}),
}


def queries() -> dict:
    out = {}
    for prefix, make, options in GRAPHS:
        for name in make().measures:
            out[prefix + name] = measure(make, name, **options)
    for label, (make, name, options) in VARIANTS.items():
        out[label] = measure(make, name, **options)
    for label, make, name in BASELINES:
        out[label] = lambda spark, sf_dir, make=make, name=name: rounded(baselines.per_measure(_source(make())(spark, sf_dir), make(), name), make()._whole(make().measures[name]))
    out.update(reports.queries())
    out.update(surface.queries())
    return out


BASELINES = [("base_one_by_one_ex_m4", graphs.running_example, "m4"), ("base_one_by_one_q6_top", graphs.q6, "q6_top"), ("base_one_by_one_q3_top", graphs.q3, "q3_top")]


def oracle_sql() -> dict[str, str]:
    out = {prefix + name: _duck(make, name) for prefix, make, _ in GRAPHS for name in make().measures}
    out |= {label: _duck(make, name) for label, (make, name, _) in VARIANTS.items()}
    out |= {label: _duck(make, name) for label, make, name in BASELINES}
    return out | reports.SQL | surface.SQL


from . import reports, surface  # noqa: E402  they use the names above
