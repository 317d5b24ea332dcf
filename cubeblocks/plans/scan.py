"""Evaluation by one sort and one scan: rows sorted by block and then along the scan, regions answered as soon as the scan has left what they read.

The graph's own minimal key says what a region reads: rows of equal outer levels, within a range of one ordinal, the scan's. Rows are sorted by
block, outer levels, ordinal. The scan keeps the rows from the first ordinal that an open region still reads; with every stretch of new rows it evaluates
the regions that have become complete, all at once, and drops what no open region reads. So memory depends on the widest range and on the stretch, not on
blocks. One shuffle, one sort, no further Spark operator. sort="merged": Spark sorts by block and scan order at once; "separate": by block only, and
each block is gathered and sorted again in the evaluator (the ablation).
"""

from __future__ import annotations

import ast
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from ..graph import Measure, MeasureGraph
from ..keys import BlockKey, minimal_key
from .blocks import NULL_NUMBER, block_columns

#: Rows that are gathered before complete regions are evaluated; window rows expanded at a time.
STRETCH = 50_000
EXPANDED = 2_000_000
_PANDAS = {"count": "count", "avg": "mean", "min": "min", "max": "max", "median": "median", "stddev": "std", "variance": "var", "count_distinct": "nunique", "bool_or": "any", "bool_and": "all", "first": "first", "last": "last"}


@dataclass(frozen=True)
class Scan:
    """outer: level columns that are equal in all that a region reads; along: the ordinal's column and its range, or None where a region reads its
    outer group as a whole."""

    outer: tuple[str, ...]
    along: str | None
    lo: int
    hi: int


def choose_scan(graph: MeasureGraph, key: BlockKey) -> Scan:
    """The outer levels and the ordinal of the scan. Of several ranged attributes the one with the narrowest range is scanned, the others lie inside."""
    local, used = minimal_key(graph), graph.used_levels(key.grain)
    column = {a: f"{a}_{x}" for a, x in local.grain.levels if x in used[a]}
    ranged = sorted((o.hi - o.lo, a, o) for a, o in local.ranges if a in column)
    outer = tuple(c for a, c in column.items() if a not in dict(local.ranges))
    if not ranged:
        return Scan(outer, None, 0, 0)
    _, a, o = ranged[0]
    return Scan(outer, column[a], min(o.lo, 0), max(o.hi, 0))


def choose_scan_order(graph: MeasureGraph, key: BlockKey) -> list[str]:
    """The sort order inside a block: outer levels, the scan's ordinal."""
    s = choose_scan(graph, key)
    return [*s.outer, *([s.along] if s.along else [])]


# ---- formulas ---------------------------------------------------------------------------------------------------

_FUNCTIONS: dict[str, Callable] = {
    "nullif": lambda a, b: a.where(a != b),
    "coalesce": lambda a, *bs: _first_known(a, bs),
    "abs": abs,
    "ln": np.log,
    "log10": np.log10,
    "exp": np.exp,
    "sqrt": np.sqrt,
    "power": np.power,
    "floor": np.floor,
    "ceil": np.ceil,
    "sign": np.sign,
    "least": lambda *xs: pd.concat([pd.Series(x) for x in xs], axis=1).min(axis=1),
    "greatest": lambda *xs: pd.concat([pd.Series(x) for x in xs], axis=1).max(axis=1),
}


def _first_known(a: pd.Series, others) -> pd.Series:
    for b in others:
        a = a.fillna(b)
    return a


def check_formula(expr: str) -> None:
    """Refuse before the run what the scan cannot compute: anything but arithmetic on sources and the functions above."""
    allowed = (ast.Expression, ast.BinOp, ast.UnaryOp, ast.Call, ast.Name, ast.Constant, ast.Load, ast.Add, ast.Sub, ast.Mult, ast.Div, ast.Mod, ast.USub, ast.UAdd)
    try:
        tree = ast.parse(expr, mode="eval")
    except SyntaxError as e:
        raise ValueError(f"the scan has no formula {expr!r}; use native mode") from e
    for node in ast.walk(tree):
        if not isinstance(node, allowed) or isinstance(node, ast.Call) and (not isinstance(node.func, ast.Name) or node.func.id not in _FUNCTIONS):
            raise ValueError(f"the scan has no formula {expr!r}; use native mode")


def _formula(expr: str, values: dict[str, pd.Series]) -> pd.Series:
    with np.errstate(all="ignore"):
        return pd.Series(eval(expr, {"__builtins__": {}}, {**_FUNCTIONS, **values}))  # noqa: S307  checked by check_formula


# ---- evaluation of complete regions -------------------------------------------------------------------------------


def _aggregate(groups, agg: str) -> pd.Series:
    if agg == "p90":
        return groups.quantile(0.9)
    if agg == "sum":
        return groups.sum(min_count=1)
    if agg not in _PANDAS:
        raise ValueError(f"the scan has no aggregate {agg}; use native mode")
    return getattr(groups, _PANDAS[agg])()


def _by(cols: list[str], n: int):
    return cols if cols else np.zeros(n, np.int8)


def evaluate_rows(rows: pd.DataFrame, graph: MeasureGraph, key: BlockKey, bcols: list[str]) -> dict:
    """Wide tables by grain over rows of any number of blocks."""
    wide: dict = {}
    for g in dict.fromkeys(m.grain for m in graph.topo()):
        cols = [*bcols, *graph.columns_of(g, key.grain)]
        by = rows.groupby(_by(cols, len(rows)), sort=True)
        table = by.size().rename("_n").reset_index()[cols] if cols else pd.DataFrame(index=[0])
        for m in graph.topo():
            if m.kind == "basic" and m.grain == g:
                table[m.name] = _aggregate(by[f"v_{m.name}"], m.agg).to_numpy()
        wide[g] = table
    for m in graph.topo():
        if m.kind == "siblings":
            wide[m.grain][m.name] = _siblings(wide[m.grain], m, bcols)
        elif m.kind == "before":
            wide[m.grain][m.name] = _before(wide[m.grain], m, graph, bcols)
        elif m.kind != "basic":
            _add(wide, m, graph, bcols)
    return wide


def _add(wide: dict, m: Measure, graph: MeasureGraph, bcols: list[str]) -> None:
    base, values = wide[m.grain], {}
    for relation, s in m.inputs:
        g = graph.measures[s].grain
        if relation == "same":
            values[s] = base[s]
            continue
        on = [*bcols, *graph.identity_of(m.grain if relation == "children" else g)]
        if relation == "children":
            found = _aggregate(wide[g].groupby(_by(on, len(wide[g])))[s], m.agg).rename("_v")
            part = found.reset_index() if on else pd.DataFrame({"_v": found.to_numpy()})
        else:
            part = wide[g][[*on, s]].rename(columns={s: "_v"})
        values[s] = base[on].merge(part, on=on, how="left")["_v"].set_axis(base.index) if on else pd.Series(np.repeat(part["_v"].to_numpy(), len(base)), index=base.index)
    base[m.name] = (_formula(m.expr, values) if m.expr else values[m.sources[0]]).to_numpy()


def _siblings(base: pd.DataFrame, m: Measure, bcols: list[str]) -> np.ndarray:
    """Windows over one sorted pass: each region's neighbours along the first ranged attribute are a slice; slices are expanded some at a time and the
    other ranges filter them."""
    ranged = {f"{a}_{m.grain.level(a)}": o for a, o in m.offsets}
    rest = [*bcols, *[f"{a}_{x}" for a, x in m.grain.levels if f"{a}_{x}" not in ranged]]
    counts = m.agg in ("count", "count_distinct")
    out = np.full(len(base), 0.0 if counts else np.nan)
    if not len(base):
        return out
    group = base.groupby(rest, sort=False).ngroup().to_numpy() if rest else np.zeros(len(base), np.int64)
    (first, o), x = next(iter(ranged.items())), {c: base[c].to_numpy() for c in ranged}
    order = np.lexsort((x[first], group))
    v, g, t = base[m.sources[0]].to_numpy(dtype="float64", na_value=np.nan)[order], group[order], x[first][order]
    known = np.ones(len(base), bool)
    for c in ranged:
        known &= x[c][order] != NULL_NUMBER
    # one ascending key over all groups: places of distinct ordinals, far apart between groups
    steps, place = np.unique(t, return_inverse=True)
    lo_place, hi_place = np.searchsorted(steps, t + o.lo, "left"), np.searchsorted(steps, t + o.hi, "right")
    width = len(steps) + 1
    key = g * width + place
    lo, hi = np.searchsorted(key, g * width + lo_place, "left"), np.searchsorted(key, g * width + hi_place, "left")
    n = np.where(known, np.maximum(hi - lo, 0), 0)
    ends = np.cumsum(n)
    i = 0
    while i < len(n):
        j = max(i + 1, int(np.searchsorted(ends, (ends[i - 1] if i else 0) + EXPANDED, side="right")))
        k = n[i:j]
        of = np.repeat(np.arange(i, j), k)
        near = np.arange(int(k.sum())) - np.repeat(np.cumsum(k) - k, k) + np.repeat(lo[i:j], k)
        keep = np.ones(len(of), bool)
        for c, r in list(ranged.items())[1:]:
            y = x[c][order]
            keep &= (y[near] >= y[of] + r.lo) & (y[near] <= y[of] + r.hi)
        if any(not r.include_self for r in ranged.values()):
            keep &= near != of
        of, near = of[keep], near[keep]
        if len(of):
            found = _aggregate(pd.Series(v[near]).groupby(of), m.agg)
            out[order[found.index.to_numpy()]] = found.to_numpy(dtype="float64", na_value=np.nan)
        i = j
    return out


def _before(base: pd.DataFrame, m: Measure, graph: MeasureGraph, bcols: list[str]) -> np.ndarray:
    """Running aggregate over the earlier ordinals of each group."""
    c = f"{m.offsets[0][0]}_{m.grain.level(m.offsets[0][0])}"
    rest = [*bcols, *[x for x in graph.identity_of(m.grain) if x != c]]
    known = base[c] != NULL_NUMBER
    t = base.assign(_v=base[m.sources[0]].astype("float64").where(known), _g=0)[[*rest, c, "_v", "_g"]].sort_values([*rest, c], kind="stable")
    by = t.groupby(rest or ["_g"], sort=False)["_v"]
    if m.agg == "count":
        out = t["_v"].notna().groupby([t[x] for x in rest or ["_g"]], sort=False).cumsum() - t["_v"].notna()
    else:
        run = {"sum": lambda: by.cumsum(), "min": lambda: by.cummin(), "max": lambda: by.cummax()}[m.agg]()
        out = run.groupby([t[x] for x in rest or ["_g"]], sort=False).ffill().groupby([t[x] for x in rest or ["_g"]], sort=False).shift(1)
    return out.reindex(base.index).where(known, 0 if m.agg == "count" else np.nan).to_numpy(dtype="float64")


# ---- the scan ---------------------------------------------------------------------------------------------------------


def scanned(batches: Iterator[pd.DataFrame], graph: MeasureGraph, key: BlockKey, scan: Scan, bcols: list[str], watch: Callable[[int], None] = lambda n: None) -> Iterator[dict]:
    """Wide tables by grain of the regions that became complete, each region once. Batches are sorted by bcols and the scan. watch gets the number
    of rows held."""
    groups, held, size, kept = [*bcols, *scan.outer], [], 0, 0
    open_group, done = None, None  # the group that the scan is in, and the last ordinal answered in it

    def answered(last: bool) -> Iterator[dict]:
        nonlocal held, size, kept, open_group, done
        rows = pd.concat(held, ignore_index=True)
        now = tuple(rows[c].iloc[-1] for c in groups)
        upto = None if last or not scan.along else rows[scan.along].iloc[-1] - scan.hi - 1

        def complete(table: pd.DataFrame) -> np.ndarray:
            is_now, was = np.ones(len(table), bool), np.ones(len(table), bool)
            for i, c in enumerate(groups):
                is_now &= table[c].to_numpy() == now[i]
                was &= table[c].to_numpy() == open_group[i] if open_group is not None else False
            ok = np.ones(len(table), bool) if last else ~is_now | (table[scan.along].to_numpy() <= upto if scan.along else False)
            if open_group is not None and done is not None:
                ok &= ~was | (table[scan.along].to_numpy() > done)
            return ok

        yield {g: t[complete(t)] for g, t in evaluate_rows(rows, graph, key, bcols).items()}
        if last:
            held, size, kept, open_group, done = [], 0, 0, None, None
            return
        stay = np.ones(len(rows), bool)
        for i, c in enumerate(groups):
            stay &= rows[c].to_numpy() == now[i]
        if scan.along:
            stay &= rows[scan.along].to_numpy() > upto + scan.lo
        held = [rows[stay]]
        size = kept = int(stay.sum())
        open_group, done = now, upto

    for batch in batches:
        if not len(batch):
            continue
        held.append(batch)
        size += len(batch)
        watch(size)
        # evaluated again only when the new rows outnumber those kept for what is open
        if size - kept >= max(STRETCH, kept):
            yield from answered(False)
    if held:
        yield from answered(True)


def evaluate(blocks: DataFrame, graph: MeasureGraph, key: BlockKey, cf: int, sort: str = "merged") -> DataFrame:
    """Rows (_grain, all region columns, all measures), home regions only."""
    for m in graph.topo():
        if m.expr:
            check_formula(m.expr)
    bcols, scan = block_columns(key), choose_scan(graph, key)
    order = choose_scan_order(graph, key)
    by = [*bcols, *order] if sort == "merged" else bcols
    ordered = blocks.sortWithinPartitions(*by) if by else blocks
    grains = list(dict.fromkeys(m.grain for m in graph.topo()))
    ids = list(dict.fromkeys(c for g in grains for c in graph.identity_of(g)))
    names = [m.name for m in graph.topo()]
    kinds = {f.name: f.dataType.simpleString() for f in blocks.schema.fields}
    homes = [(f"{a}_{x}", f"b_{a}") for a, x in key.grain.levels if key.range(a)]

    def sorted_blocks(batches):
        """The separate sort: whole blocks, sorted here."""
        held: list[pd.DataFrame] = []
        for batch in batches:
            change = np.zeros(len(batch), bool)
            for b in bcols:
                x = batch[b].to_numpy()
                change[1:] |= x[1:] != x[:-1]
            starts = [0, *np.flatnonzero(change).tolist(), len(batch)]
            for a, b in zip(starts, starts[1:], strict=False):
                part = batch.iloc[a:b]
                if held and len(part) and any(held[-1][c].iloc[-1] != part[c].iloc[0] for c in bcols):
                    yield pd.concat(held, ignore_index=True).sort_values(order, kind="stable", ignore_index=True) if order else pd.concat(held, ignore_index=True)
                    held = []
                if len(part):
                    held.append(part)
        if held:
            yield pd.concat(held, ignore_index=True).sort_values(order, kind="stable", ignore_index=True) if order else pd.concat(held, ignore_index=True)

    def numbers(batches):
        for batch in batches:
            for v in [c for c in batch.columns if c.startswith("v_")]:
                if batch[v].dtype == object:
                    batch[v] = pd.to_numeric(batch[v], errors="coerce")
            yield batch

    def run(batches):
        batches = numbers(batches)
        for wide in scanned(sorted_blocks(batches) if sort == "separate" else batches, graph, key, scan, bcols):
            for i, (g, table) in enumerate(wide.items()):
                keep = np.ones(len(table), bool)
                for c, b in homes:
                    keep &= table[c].to_numpy() // cf == table[b].to_numpy()
                table = table[keep]
                if len(table):
                    own = {c: table[c] if c in graph.identity_of(g) else None for c in ids}
                    yield pd.DataFrame({"_grain": np.full(len(table), i, np.int32), **{c: v if v is not None else pd.Series([None] * len(table), index=table.index, dtype="object") for c, v in own.items()}, **{n: table[n].astype("float64") if n in table else np.full(len(table), np.nan) for n in names}})

    schema = ", ".join(["_grain int", *[f"{c} {kinds[c]}" for c in ids], *[f"{n} double" for n in names]])
    return ordered.mapInPandas(run, schema)
