"""Measure graphs: dependent measures on regions, and their relational definition as SQL.

The regions of a grain are those with at least one record; every measure of the grain has a row for each (its value may be null).
Formulas and aggregates are SQL text valid in both dialects; a formula names its sources.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from .schema import ALL, CubeSchema, Grain, Offset

#: Aggregate name -> (Spark SQL, DuckDB SQL) over {x}.
AGGREGATES: dict[str, tuple[str, str]] = {
    "count": ("count({x})", "count({x})"),
    "sum": ("sum({x})", "sum({x})"),
    "avg": ("avg({x})", "avg({x})"),
    "min": ("min({x})", "min({x})"),
    "max": ("max({x})", "max({x})"),
    "median": ("median({x})", "median({x})"),
    "p90": ("percentile({x}, 0.9)", "quantile_cont({x}, 0.9)"),
    "stddev": ("stddev_samp({x})", "stddev_samp({x})"),
    "variance": ("var_samp({x})", "var_samp({x})"),
    "count_distinct": ("count(distinct {x})", "count(distinct {x})"),
    "bool_or": ("bool_or({x})", "bool_or({x})"),
    "bool_and": ("bool_and({x})", "bool_and({x})"),
    "count_if": ("count(case when {x} then 1 end)", "count(case when {x} then 1 end)"),
    "p10": ("percentile({x}, 0.1)", "quantile_cont({x}, 0.1)"),
    "p99": ("percentile({x}, 0.99)", "quantile_cont({x}, 0.99)"),
    "stddev_pop": ("stddev_pop({x})", "stddev_pop({x})"),
    "variance_pop": ("var_pop({x})", "var_pop({x})"),
    # the other engine's own skewness is the sample's, Spark's the population's
    "skewness": ("skewness({x})", "(avg({x} ** 3) - 3 * avg({x}) * avg({x} ** 2) + 2 * avg({x}) ** 3) / nullif(var_pop({x}), 0) ** 1.5"),
    "kurtosis_pop": ("kurtosis({x})", "kurtosis_pop({x})"),
    "geo_mean": ("exp(avg(ln({x})))", "exp(avg(ln({x})))"),
    "bit_and": ("bit_and({x})", "bit_and({x})"),
    "bit_or": ("bit_or({x})", "bit_or({x})"),
    "bit_xor": ("bit_xor({x})", "bit_xor({x})"),
    "mode": ("mode({x}, true)", "mode({x})"),
    "approx_distinct": ("approx_count_distinct({x})", "approx_count_distinct({x})"),
    "approx_median": ("approx_percentile({x}, 0.5)", "approx_quantile({x}, 0.5)"),
    "values": ("sort_array(collect_set({x}))", "list_sort(list_distinct(list({x})))"),
    # of two values: what both sides of "a, b" give
    "corr": ("corr({x})", "corr({x})"),
    "covar_pop": ("covar_pop({x})", "covar_pop({x})"),
    "covar_samp": ("covar_samp({x})", "covar_samp({x})"),
    "slope": ("regr_slope({x})", "regr_slope({x})"),
    "first_by": ("min_by({x})", "min_by({x})"),
    "last_by": ("max_by({x})", "max_by({x})"),
}
#: Aggregates of two values; a measure's value is then "a, b".
PAIRS = {"corr", "covar_pop", "covar_samp", "slope", "first_by", "last_by"}
#: Aggregates whose results are doubles.
REAL = {"corr", "covar_pop", "covar_samp", "slope", "sum", "avg", "median", "p10", "p90", "p99", "stddev", "variance", "stddev_pop", "variance_pop", "skewness", "kurtosis_pop", "geo_mean"}
#: Added before rounding, so that exact halves fall to one side in every engine.
NUDGE = "1e-9"
#: Aggregates that Spark has over a window of ordinals.
WINDOWED = {"count", "sum", "avg", "min", "max", "stddev", "variance", "stddev_pop", "variance_pop"}
DISTRIBUTIVE = {"count", "sum", "min", "max", "bool_or", "bool_and"}
ALGEBRAIC = {"avg", "stddev", "variance"}


def aggregate_sql(name: str, x: str, dialect: str) -> str:
    out = AGGREGATES[name][dialect == "duckdb"].format(x=x)
    return f"cast({out} as double)" if name in REAL else out


@dataclass(frozen=True)
class Measure:
    """kind: basic | same | children | parent | siblings | before | combine. inputs: (relation, source name). before: over all siblings with a
    smaller ordinal along the one attribute in offsets."""

    name: str
    grain: Grain
    kind: str
    agg: str | None = None
    value: str | None = None
    expr: str | None = None
    inputs: tuple[tuple[str, str], ...] = ()
    offsets: tuple[tuple[str, Offset], ...] = ()

    @property
    def sources(self) -> list[str]:
        return [s for _, s in self.inputs]


@dataclass
class MeasureGraph:
    schema: CubeSchema
    measures: dict[str, Measure] = field(default_factory=dict)

    # ---- building ----

    def _add(self, m: Measure) -> MeasureGraph:
        if m.name in self.measures:
            raise ValueError(f"measure {m.name} exists")
        for relation, s in m.inputs:
            if s not in self.measures:
                raise ValueError(f"{m.name}: unknown source {s}")
            g = self.measures[s].grain
            ok = {
                "same": g == m.grain,
                "siblings": g == m.grain,
                "before": g == m.grain,
                "children": self.schema.is_coarser(m.grain, g) and g != m.grain,
                "parent": self.schema.is_coarser(g, m.grain) and g != m.grain,
            }[relation]
            if not ok:
                raise ValueError(f"{m.name}: {s} at {g} is no {relation} source of {m.grain}")
        for a, _ in m.offsets:
            at = m.grain.level(a)
            if at == ALL or not self.schema[a][at].numeric:
                raise ValueError(f"{m.name}: attribute {a} has no numeric level for a range")
        self.measures[m.name] = m
        return self

    def basic(self, name: str, grain: Grain, agg: str, value: str = "1") -> MeasureGraph:
        if agg not in AGGREGATES:
            raise ValueError(f"unknown aggregate {agg}")
        return self._add(Measure(name, grain, "basic", agg=agg, value=value))

    def same(self, name: str, expr: str, sources: list[str]) -> MeasureGraph:
        return self._add(Measure(name, self.measures[sources[0]].grain, "same", expr=expr, inputs=tuple(("same", s) for s in sources)))

    def from_children(self, name: str, grain: Grain, agg: str, source: str) -> MeasureGraph:
        return self._add(Measure(name, grain, "children", agg=agg, inputs=(("children", source),)))

    def from_parent(self, name: str, grain: Grain, parent: str) -> MeasureGraph:
        return self._add(Measure(name, grain, "parent", inputs=(("parent", parent),)))

    def from_siblings(self, name: str, agg: str, source: str, offsets: dict[str, Offset]) -> MeasureGraph:
        return self._add(Measure(name, self.measures[source].grain, "siblings", agg=agg, inputs=(("siblings", source),), offsets=tuple(sorted(offsets.items()))))

    def from_before(self, name: str, agg: str, source: str, attribute: str) -> MeasureGraph:
        """Over all earlier siblings along the attribute, the region itself left out: a range without a lower end."""
        if agg not in ("sum", "count", "min", "max"):
            raise ValueError("all earlier siblings: count, sum, min or max")
        return self._add(Measure(name, self.measures[source].grain, "before", agg=agg, inputs=(("before", source),), offsets=((attribute, Offset()),)))

    def combine(self, name: str, grain: Grain, expr: str, inputs: list[tuple[str, str]], agg: str = "max", offsets: dict[str, dict[str, Offset]] | None = None) -> MeasureGraph:
        """A formula over sources in several relations; children and siblings sources enter as agg of them. offsets: the ranges of each siblings
        source, which becomes a measure of its own, <name>__<source>."""
        for i, (relation, s) in enumerate(inputs):
            if relation == "siblings":
                if s not in (offsets or {}):
                    raise ValueError(f"{name}: siblings source {s} needs its offsets")
                own = f"{name}__{s}"
                self.from_siblings(own, agg, s, offsets[s])
                inputs = [*inputs[:i], ("same", own), *inputs[i + 1 :]]
                expr = re.sub(rf"\b{s}\b", own, expr)
        return self._add(Measure(name, grain, "combine", agg=agg, expr=expr, inputs=tuple(inputs)))

    # ---- structure ----

    def topo(self) -> list[Measure]:
        """Sources before targets (the order of building)."""
        return list(self.measures.values())

    def validate(self) -> None:
        if not self.measures:
            raise ValueError("no measures")
        if not any(m.kind == "basic" for m in self.measures.values()):
            raise ValueError("no basic measure")

    def components(self) -> list[list[str]]:
        """Measures connected by sources."""
        group = {n: n for n in self.measures}

        def root(n):
            while group[n] != n:
                n = group[n]
            return n

        for m in self.topo():
            for s in m.sources:
                a, b = root(s), root(m.name)
                group[b] = a
        out: dict[str, list[str]] = {}
        for n in self.measures:
            out.setdefault(root(n), []).append(n)
        return list(out.values())

    def restricted(self, names: list[str]) -> MeasureGraph:
        """The graph of these measures and all they depend on."""
        need, todo = set(), list(names)
        while todo:
            n = todo.pop()
            if n not in need:
                need.add(n)
                todo += self.measures[n].sources
        return MeasureGraph(self.schema, {n: m for n, m in self.measures.items() if n in need})

    def used_levels(self, extra: Grain | None = None) -> dict[str, list[str]]:
        """Per attribute the levels that grains (and a key's grain) use, fine to coarse."""
        grains = [m.grain for m in self.topo()] + ([extra] if extra else [])
        return {h.name: [x.name for x in h.levels if any(g.level(h.name) == x.name for g in grains)] for h in self.schema.hierarchies}

    def columns_of(self, grain: Grain, extra: Grain | None = None) -> list[str]:
        """Column names of a grain's regions: its levels and the used levels above them."""
        used = self.used_levels(extra)
        return [f"{a}_{x}" for a, own in grain.levels for x in used[a] if x in self.schema[a].above(own)]

    def identity_of(self, grain: Grain) -> list[str]:
        return [f"{a}_{x}" for a, x in grain.levels]

    # ---- relational definition ----

    def to_sql(self, name: str, dialect: str = "duckdb", source: str | None = None, digits: int | None = 6) -> str:
        """One statement that defines the measure's rows: its regions' columns and `value`."""
        part = self.restricted([name])
        used = part.used_levels()
        levels = [f"{(x.duck if dialect == 'duckdb' else x.spark)} as {h.name}_{x.name}" for h in self.schema.hierarchies for x in h.levels if x.name in used[h.name]]
        ctes = [f"r as (select *, {', '.join(levels) or '1 as one'} from {source or self.schema.source} as facts)"]
        for m in part.topo():
            ctes.append(f"{m.name} as ({part._select(m, dialect)})")
        m = self.measures[name]
        keys = self.identity_of(m.grain)
        value = f"round(cast(value as double) + {NUDGE}, {digits})" if digits is not None and not self._whole(m) else "value"
        return f"with {', '.join(ctes)} select {', '.join([*keys, f'{value} as value'])} from {name}"

    def _whole(self, m: Measure) -> bool:
        return m.kind == "basic" and m.agg in ("count", "count_distinct", "count_if", "bool_or", "bool_and", "bit_and", "bit_or", "bit_xor")

    def _select(self, m: Measure, dialect: str) -> str:
        cols = self.columns_of(m.grain)
        ids = self.identity_of(m.grain)
        listed = ", ".join(cols)
        group = f" group by {listed}" if cols else ""
        lead = f"{listed}, " if cols else ""
        same = lambda a, b, on: " and ".join(f"{a}.{c} is not distinct from {b}.{c}" for c in on) or "true"
        if m.kind == "basic":
            return f"select {lead}{aggregate_sql(m.agg, m.value, dialect)} as value from r{group}"
        if m.kind == "children":
            return f"select {lead}{aggregate_sql(m.agg, 'value', dialect)} as value from {m.sources[0]}{group}"
        if m.kind == "before":
            a = m.offsets[0][0]
            x = f"{a}_{m.grain.level(a)}"
            on = [c for c in ids if c != x]
            over = f"over ({f'partition by {chr(44).join(on)} ' if on else ''}order by {x} range between unbounded preceding and 1 preceding)"
            value = aggregate_sql(m.agg, "value", dialect).removeprefix("cast(").removesuffix(" as double)")
            framed = f"case when {x} is null then {'0' if m.agg == 'count' else 'null'} else {value} {over} end"
            # a null ordinal has no place in the order, so it is nobody's earlier sibling
            known = f"(select {lead}case when {x} is null then null else value end as value from {m.sources[0]}) w"
            return f"select {lead}{f'cast({framed} as double)' if m.agg in REAL else framed} as value from {known}"
        if m.kind == "siblings":
            on = [c for c in ids if c not in {f"{a}_{m.grain.level(a)}" for a, _ in m.offsets}]
            between = " and ".join(f"s.{a}_{m.grain.level(a)} between x.{a}_{m.grain.level(a)} + ({o.lo}) and x.{a}_{m.grain.level(a)} + ({o.hi})" for a, o in m.offsets)
            if any(not o.include_self for _, o in m.offsets):
                between += " and not (" + " and ".join(f"s.{a}_{m.grain.level(a)} = x.{a}_{m.grain.level(a)}" for a, _ in m.offsets) + ")"
            x = ", ".join(f"x.{c}" for c in cols)
            if dialect == "spark" and len(m.offsets) == 1 and m.offsets[0][1].include_self and m.agg in WINDOWED:
                return self._window(m, on, lead)
            return f"select {x}, {aggregate_sql(m.agg, 's.value', dialect)} as value from {m.sources[0]} x left join {m.sources[0]} s on {same('x', 's', on)} and {between} group by {x}"
        # same, parent, combine: regions of the grain, joined with each source
        text = f"(select distinct {listed or '1 as one'} from r) g"
        values = []
        for i, (relation, s) in enumerate(m.inputs):
            g = self.measures[s].grain
            if relation == "children":
                inner = f"(select {lead}{aggregate_sql(m.agg, 'value', dialect)} as value from {s}{group})"
                on = ids
            else:
                inner, on = s, self.identity_of(g)
            text += f" left join {inner} j{i} on {same('g', f'j{i}', on)}"
            values.append(f"j{i}.value as {s}")
        expr = m.expr or m.sources[0]
        g = ", ".join(f"g.{c}" for c in cols)
        return f"select {lead}{expr} as value from (select {g + ', ' if cols else ''}{', '.join(values)} from {text})"

    def _window(self, m: Measure, on: list[str], lead: str) -> str:
        """Siblings along one attribute as a window, which is dealt out by the other attributes, where a self-join would compare all pairs of them."""
        (a, o), x = m.offsets[0], f"{m.offsets[0][0]}_{m.grain.level(m.offsets[0][0])}"
        end = lambda n: "current row" if n == 0 else f"{abs(n)} {'preceding' if n < 0 else 'following'}"
        part = f"partition by {', '.join(on)} " if on else ""
        framed = aggregate_sql(m.agg, "value", "spark").removeprefix("cast(").removesuffix(" as double)")
        over = f"{framed} over ({part}order by {x} range between {end(o.lo)} and {end(o.hi)})"
        empty = "0" if m.agg == "count" else "null"
        value = f"case when {x} is null then {empty} else {over} end"
        return f"select {lead}{f'cast({value} as double)' if m.agg in REAL else value} as value from {m.sources[0]}"

    def to_dot(self) -> str:
        """Graphviz text of the graph."""
        nodes = [f'  {m.name} [label="{m.name}\\n{m.grain}\\n{m.agg or m.expr or m.kind}"];' for m in self.topo()]
        edges = [f'  {s} -> {m.name} [label="{r}"];' for m in self.topo() for r, s in m.inputs]
        return "digraph measures {\n" + "\n".join(nodes + edges) + "\n}"
