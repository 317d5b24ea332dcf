"""Run a measure graph: derive or check the key, redistribute once, evaluate inside the blocks, answer home regions only."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .graph import MeasureGraph
from .keys import BlockKey, is_feasible, minimal_key
from .plans import native, scan
from .plans.blocks import assign_blocks, block_columns, home_only, level_columns, redistribute, restore, session_conf
from .plans.early import early_gain, eligible, partial_states
from .plans.optimizer import BlockPlan, KeyStore, explain_plan, plan_for, split_components
from .operators.regions import carried
from .schema import Grain


@dataclass
class Answer:
    """Lazy results: wide tables by grain (region columns and measures), single measures, or all as one tall table."""

    graph: MeasureGraph
    key: BlockKey
    cf: int
    wide: dict[Grain, DataFrame]
    plan: BlockPlan | None = None
    bounds: dict | None = None

    def explain(self) -> str:
        """The plan in words."""
        return explain_plan(self.graph, self.plan or BlockPlan(self.key, self.cf, 0, 0.0, 0.0, "given"))

    def measure(self, name: str) -> DataFrame:
        m = self.graph.measures[name]
        table = self.wide[m.grain]
        return table.select(*restore(table, self.graph, m.grain), F.col(name).alias("value"))

    def tall(self, names: list[str] | None = None) -> DataFrame:
        """(measure, region as map of text, value): a plain union, nothing to remove."""
        out = None
        for n in names or list(self.graph.measures):
            df = self.measure(n)
            region = F.create_map(*[x for c in df.columns[:-1] for x in (F.lit(c), F.col(c).cast("string"))]) if len(df.columns) > 1 else F.create_map().cast("map<string,string>")
            part = df.select(F.lit(n).alias("measure"), region.alias("region"), F.col("value").cast("double").alias("value"))
            out = part if out is None else out.unionByName(part)
        return out


#: Ordinals of a stretch of carried totals.
STRETCH = 64


class CarriedAnswer:
    """An answer whose measures over all earlier siblings are added by carried totals."""

    def __init__(self, graph: MeasureGraph, inner: Answer):
        self.graph, self.inner = graph, inner

    def measure(self, name: str) -> DataFrame:
        m = self.graph.measures[name]
        if m.kind != "before":
            return self.inner.measure(name)
        a = m.offsets[0][0]
        ordinal = f"{a}_{m.grain.level(a)}"
        return carried(self.inner.measure(m.sources[0]), [c for c in self.graph.identity_of(m.grain) if c != ordinal], ordinal, m.agg, STRETCH)


def _carried(df: DataFrame, graph: MeasureGraph, **options) -> CarriedAnswer:
    last = [m.name for m in graph.topo() if m.kind == "before"]
    if any(s in last for m in graph.topo() for s in m.sources):
        raise ValueError("carried measures must be the last ones of their graph")
    rest = graph.restricted([n for n in graph.measures if n not in last])
    return CarriedAnswer(graph, run(df, rest, **options))


class SplitAnswer:
    """The answers of unconnected parts of a graph, each with a plan of its own."""

    def __init__(self, graph: MeasureGraph, parts: list[Answer]):
        self.graph, self.parts = graph, parts

    def measure(self, name: str) -> DataFrame:
        return next(p for p in self.parts if name in p.graph.measures).measure(name)

    def tall(self, names: list[str] | None = None) -> DataFrame:
        out = None
        for p in self.parts:
            own = [n for n in names or self.graph.measures if n in p.graph.measures]
            if own:
                out = p.tall(own) if out is None else out.unionByName(p.tall(own))
        return out

    def explain(self) -> str:
        return "\n".join(p.explain() for p in self.parts)


def run_split(df: DataFrame, graph: MeasureGraph, *, m: int | None = None, **options) -> SplitAnswer:
    """Run unconnected parts of the graph apart, where their own plans ship less to the fullest reducer than one plan for all; else as one."""
    from .plans.optimizer import collect_stats

    reducers = m or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    parts = split_components(graph, collect_stats(df, graph, *[graph.restricted(names) for names in graph.components()]), reducers)
    return SplitAnswer(graph, [run(df, p, m=m, plan="model", **options) for p in parts])


def run(df: DataFrame, graph: MeasureGraph, *, plan: str | KeyStore | None = None, x: int = 2, fraction: float = 0.1, dataset: str = "default", key: BlockKey | None = None, cf: int = 1, m: int | None = None, mode: str = "native", early: bool | str = False, scan_sort: str = "merged", home_filter: str = "early", share: bool = False, check: bool = True, bounds: dict[str, tuple[int, int]] | None = None) -> Answer:
    """Evaluate all measures of the graph over the records df with one redistribution.

    plan: "model", "min_blocks" (at least x blocks per reducer), "sampling" (a share `fraction` of the rows) or a KeyStore choose key, clustering factor
    and the blocks that own no region (one job for statistics); without it key and cf hold.
    key: by default the minimal one; an infeasible key is refused unless check is off. m: number of reducers (default: the session's).
    mode: "native" (Catalyst operators), "scan" (sort and scan in Arrow batches) or "carry" (as native, but measures over all earlier siblings get
    their totals from stretch to stretch, so that the attribute stays cut into blocks). share: roll coarse basic measures up from finer ones. early: ship partial states (True, False, "auto" by a sample).
    home_filter: "early"; "late" keeps copies from all blocks and removes them by a second shuffle; "off" keeps them (for tests).
    """
    graph.validate()
    if mode == "carry":
        return _carried(df, graph, plan=plan, x=x, fraction=fraction, dataset=dataset, key=key, cf=cf, m=m, early=early, home_filter=home_filter, share=share, check=check, bounds=bounds)
    session_conf(df.sparkSession)
    chosen = None
    if plan is not None:
        m = m or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        chosen, stats = plan_for(df, graph, plan, m, x=x, fraction=fraction, dataset=dataset)
        key, cf, bounds = chosen.key, chosen.cf, bounds or stats.bounds(chosen.key)
    if key is None:
        key = minimal_key(graph)
    elif check and not is_feasible(key, graph):
        raise ValueError(f"key {key} is not feasible; the minimal key is {minimal_key(graph)}")
    rows = level_columns(df, graph, key)
    states = early is True or early == "auto" and eligible(graph) and early_gain(rows) > 0.5
    if states:
        if not eligible(graph) or mode != "native":
            raise ValueError("early aggregation needs distributive or algebraic basic measures and native mode")
        rows = partial_states(rows, graph)
    blocks = redistribute(assign_blocks(rows, key, cf, bounds), key, m)
    grains = list(dict.fromkeys(x.grain for x in graph.topo()))
    if mode == "scan":
        found = scan.evaluate(blocks, graph, key, cf, scan_sort)
        wide = {g: found.where(F.col("_grain") == i) for i, g in enumerate(grains)}
        return Answer(graph, key, cf, wide, chosen, bounds)
    wide = native.evaluate(blocks, graph, key, states, share and not states)
    for g in grains:
        if home_filter == "early":
            wide[g] = home_only(wide[g], key, cf)
        elif home_filter == "late":
            owned = [f"b_{a}" for a, _ in key.ranges]
            flagged = wide[g].withColumn("_home", F.lit(True))
            homes = home_only(flagged, key, cf).select(*block_columns(key), *graph.identity_of(g), "_home")
            on = [*block_columns(key), *graph.identity_of(g)]
            wide[g] = wide[g].repartition(*(graph.identity_of(g) or [F.lit(0)])).join(homes, on, "left_semi") if owned else wide[g]
    return Answer(graph, key, cf, wide, chosen, bounds)
