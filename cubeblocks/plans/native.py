"""Evaluation inside blocks with Catalyst operators only.

Each grain has one wide table (block columns, region columns, one column per measure). Basic measures of a grain are one aggregate;
same-region measures are projections, ranges over one attribute are window frames, the other relations joins within the block. All of
them are grouped by the block columns first, so after the one redistribution nothing moves again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..graph import AGGREGATES, Measure, MeasureGraph, aggregate_sql
from ..keys import BlockKey
from ..schema import Grain
from .blocks import NULL_NUMBER, block_columns, shipped_value
from .early import merged_sql


def same_columns(df: DataFrame) -> DataFrame:
    """Keep all columns in every branch that reads df: branches then ask for the same exchange, and it runs once. The condition always
    holds; it is not deterministic, so it neither moves below the exchange nor folds away."""
    return df.where((F.rand(1) + F.pmod(F.hash(*df.columns), F.lit(2))) >= 0.0)


#: How a finer region's result enters a coarser one's, for measures of the same value.
_ROLLED = {"count": "sum", "sum": "sum", "min": "min", "max": "max", "bool_or": "bool_or", "bool_and": "bool_and", "bit_and": "bit_and", "bit_or": "bit_or", "bit_xor": "bit_xor", "count_if": "sum"}


def finer_twins(graph: MeasureGraph, grain: Grain, basics: dict[Grain, list[Measure]]) -> tuple[Grain, dict[str, str]] | None:
    """A finer grain whose basic measures have the same aggregates and values as all of this grain's, and which stands for which."""
    for g, others in basics.items():
        if g == grain or not graph.schema.is_coarser(grain, g) or not others:
            continue
        found = {m.name: next((o.name for o in others if (o.agg, o.value) == (m.agg, m.value)), None) for m in basics[grain]}
        if all(found.values()) and all(m.agg in _ROLLED for m in basics[grain]):
            return g, found
    return None


def evaluate(blocks: DataFrame, graph: MeasureGraph, key: BlockKey, states: bool = False, share: bool = False) -> dict[Grain, DataFrame]:
    """The wide table of every grain of the graph, context rows included. share: coarse basic measures are rolled up from finer ones of the same
    value, where there are, so records are aggregated once."""
    bcols = block_columns(key)
    grains = list(dict.fromkeys(m.grain for m in graph.topo()))
    basics: dict[Grain, list[Measure]] = {g: [m for m in graph.topo() if m.kind == "basic" and m.grain == g] for g in grains}
    if len(grains) > 1:
        blocks = same_columns(blocks)
    cols = {g: bcols + graph.columns_of(g, key.grain) for g in grains}
    wide: dict[Grain, DataFrame] = {}
    twins = {g: finer_twins(graph, g, basics) for g in grains if share and basics[g]}
    for g in sorted(grains, key=lambda g: twins.get(g) is not None):
        if twins.get(g) and twins[g][0] in wide:
            finer, same = twins[g]
            out = [F.expr(f"{_ROLLED[m.agg]}({same[m.name]})") for m in basics[g]]
            out = [F.coalesce(v, F.lit(0).cast("long")) if m.agg in ("count", "count_if") else v for m, v in zip(basics[g], out, strict=True)]
            wide[g] = wide[finer].groupBy(*cols[g]).agg(*[v.alias(m.name) for m, v in zip(basics[g], out, strict=True)])
        elif basics[g]:
            wide[g] = blocks.groupBy(*cols[g]).agg(*[F.expr(merged_sql(m) if states else aggregate_sql(m.agg, shipped_value(m.name, m.agg), "spark")).alias(m.name) for m in basics[g]])
    for g in grains:
        if g not in wide:  # its regions, from the smallest finer table there is
            finer = [w for w in wide if graph.schema.is_coarser(g, w)]
            wide[g] = (wide[finer[0]] if finer else blocks).select(*cols[g]).distinct()
    for m in graph.topo():
        if m.kind != "basic":
            wide[m.grain] = _add(wide, m, graph, bcols, cols)
    return wide


def _joined(base: DataFrame, other: DataFrame, on: list[str], value: str) -> DataFrame:
    if not on:
        return base.crossJoin(F.broadcast(other.select(value)))  # both sides are the one region of everything
    right = other.select(*[F.col(c).alias(f"_j_{c}") for c in on], value)
    cond = [F.col(c) == F.col(f"_j_{c}") for c in on]
    return base.join(right, cond, "left").drop(*[f"_j_{c}" for c in on])


def _add(wide: dict[Grain, DataFrame], m: Measure, graph: MeasureGraph, bcols: list[str], cols: dict[Grain, list[str]]) -> DataFrame:
    base = wide[m.grain]
    if m.kind == "siblings":
        return _siblings(base, m, bcols, cols[m.grain])
    if m.kind == "before":
        c = f"{m.offsets[0][0]}_{m.grain.level(m.offsets[0][0])}"
        w = W.partitionBy(*bcols, *[x for x in graph.identity_of(m.grain) if x != c]).orderBy(c).rangeBetween(W.unboundedPreceding, -1)
        known = base.withColumn("_known", F.when(F.col(c) != NULL_NUMBER, F.col(m.sources[0])))
        value = F.expr(f"{m.agg}(_known)").over(w)
        empty = F.lit(0).cast("long") if m.agg == "count" else F.lit(None)
        return known.withColumn(m.name, F.when(F.col(c) == NULL_NUMBER, empty).otherwise(value.cast("double") if m.agg == "sum" else value)).drop("_known")
    temporary, names = [], {}
    for i, (relation, s) in enumerate(m.inputs):
        if relation == "same":
            names[s] = s
            continue
        g, t = graph.measures[s].grain, f"_s{i}_{s}"
        if relation == "children":
            rolled = wide[g].groupBy(*cols[m.grain]).agg(F.expr(aggregate_sql(m.agg, s, "spark")).alias(t))
            base = _joined(base, rolled, bcols + graph.identity_of(m.grain), t)
        else:
            base = _joined(base, wide[g].withColumnRenamed(s, t), bcols + graph.identity_of(g), t)
        temporary.append(t)
        names[s] = t
    if m.expr is None:
        return base.withColumnRenamed(temporary[0], m.name)
    inner = base.select("*", *[F.col(t).alias(s) for s, t in names.items() if s != t]) if any(s != t for s, t in names.items()) else base
    out = inner.withColumn(m.name, F.expr(m.expr))
    return out.drop(*temporary, *[s for s, t in names.items() if s != t])


def _siblings(base: DataFrame, m: Measure, bcols: list[str], cols: list[str]) -> DataFrame:
    s = m.sources[0]
    ranged = {f"{a}_{m.grain.level(a)}": o for a, o in m.offsets}
    rest = bcols + [f"{a}_{x}" for a, x in m.grain.levels if f"{a}_{x}" not in ranged]
    (c, o) = next(iter(ranged.items()))
    empty = F.lit(0).cast("long") if m.agg in ("count", "count_distinct") else F.lit(None)
    if len(ranged) == 1 and o.include_self and m.agg in ("count", "sum", "avg", "min", "max", "stddev", "variance"):
        framed = F.expr(AGGREGATES[m.agg][0].format(x=s))
        w = W.partitionBy(*rest).orderBy(c).rangeBetween(o.lo, o.hi)
        return base.withColumn(m.name, F.when(F.col(c) == NULL_NUMBER, empty).otherwise(framed.over(w) if m.agg in ("count", "min", "max") else framed.over(w).cast("double")))
    # several ranges, or the region itself left out: a band join inside the block
    near = base.select(*[F.col(x).alias(f"_n_{x}") for x in [*rest, *ranged]], F.col(s).alias("_nv"))
    cond = [F.col(x) == F.col(f"_n_{x}") for x in rest]
    for x, r in ranged.items():
        cond += [F.col(f"_n_{x}").between(F.col(x) + r.lo, F.col(x) + r.hi), F.col(x) != NULL_NUMBER]
    if any(not r.include_self for r in ranged.values()):
        self_ = F.lit(True)
        for x in ranged:
            self_ = self_ & (F.col(x) == F.col(f"_n_{x}"))
        cond.append(~self_)
    ids = [*rest, *ranged]
    found = base.select(*ids).join(near, cond).groupBy(*ids).agg(F.expr(aggregate_sql(m.agg, "_nv", "spark")).alias("_found"))
    out = _joined(base, found, ids, "_found")
    return out.withColumn(m.name, F.coalesce(F.col("_found"), empty)).drop("_found")
