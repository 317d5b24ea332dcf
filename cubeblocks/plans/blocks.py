"""Redistribution into blocks: level columns, block emission with overlap and clustering, home filter."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph import PAIRS, MeasureGraph
from ..keys import BlockKey
from ..schema import Grain

#: Stands for null in regions while a plan runs, so that plain equality joins keep the blocks' partitioning.
NULL_NUMBER = -(1 << 62)
NULL_TEXT = "\u0000null"


def session_conf(spark: SparkSession) -> None:
    """Let joins and aggregates on more columns than the block's use the blocks' partitioning. A runtime setting."""
    if spark.conf.get("spark.sql.requireAllClusterKeysForCoPartition", "true") != "false":
        spark.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")


def floor_div(x: Column, n: int) -> Column:
    """Whole-number division towards minus infinity, exact for longs (`/` would divide doubles)."""
    if n == 1:
        return x
    by = F.lit(n).cast("long")
    return F.call_function("div", x - F.pmod(x, by), by)


def level_columns(df: DataFrame, graph: MeasureGraph, *keys: BlockKey) -> DataFrame:
    """The levels that the graph and the keys use as columns (attribute_level, nulls replaced) and each basic measure's value as v_<measure>; nothing
    else is shipped."""
    used = {f"{a}_{x}" for k in keys for a, xs in graph.used_levels(k.grain).items() for x in xs}
    named = {f"{h.name}_{x.name}": F.expr(x.spark) for h in graph.schema.hierarchies for x in h.levels if f"{h.name}_{x.name}" in used}
    kinds = dict(df.select(*[c.alias(n) for n, c in named.items()]).dtypes)
    out = []
    for n, c in named.items():
        whole = kinds[n] in ("tinyint", "smallint", "int", "bigint")
        out.append((F.coalesce(c.cast("long"), F.lit(NULL_NUMBER)) if whole else F.coalesce(c.cast("string"), F.lit(NULL_TEXT))).alias(n))
    values = []
    for m in graph.topo():
        if m.kind == "basic" and m.agg in PAIRS:
            first, second = split_pair(m.value)
            values += [F.expr(first).alias(f"v_{m.name}"), F.expr(second).alias(f"v_{m.name}__2")]
        elif m.kind == "basic":
            values.append(F.expr(m.value).alias(f"v_{m.name}"))
    return df.select(*out, *values)


def split_pair(value: str) -> tuple[str, str]:
    """The two values of "a, b", at the first comma outside brackets."""
    depth = 0
    for i, c in enumerate(value):
        depth += (c == "(") - (c == ")")
        if c == "," and not depth:
            return value[:i].strip(), value[i + 1 :].strip()
    raise ValueError(f"two values are needed: {value}")


def shipped_value(name: str, agg: str) -> str:
    """The shipped column or columns of a basic measure, as an aggregate's argument."""
    return f"v_{name}, v_{name}__2" if agg in PAIRS else f"v_{name}"


def block_columns(key: BlockKey) -> list[str]:
    return [f"b_{a}" for a, _ in key.grain.levels]


def readers(key: BlockKey, attribute: str, level: str, cf: int, bounds: dict[str, tuple[int, int]] | None = None) -> Column:
    """The ordinals of the blocks that read a row, for an attribute with a range."""
    t, o = F.col(f"{attribute}_{level}"), key.range(attribute)
    first, last = floor_div(t - o.hi, cf), floor_div(t - o.lo, cf)
    if not bounds or attribute not in bounds:
        return F.sequence(first, last)
    lo, hi = (b // cf for b in bounds[attribute])
    own = t == NULL_NUMBER
    first, last = F.when(own, first).otherwise(F.greatest(first, F.lit(lo))), F.when(own, last).otherwise(F.least(last, F.lit(hi)))
    return F.when(first <= last, F.sequence(first, last)).otherwise(F.array().cast("array<bigint>"))


def assign_blocks(rows: DataFrame, key: BlockKey, cf: int = 1, bounds: dict[str, tuple[int, int]] | None = None) -> DataFrame:
    """Every row once per block that reads it. cf neighbouring regions of an attribute with a range share a block.

    bounds: the attribute's smallest and largest home ordinal; blocks that own no region (beyond either end) are then not made.
    """
    out = rows
    for a, x in key.grain.levels:
        out = out.withColumn(f"b_{a}", F.explode(readers(key, a, x, cf, bounds)) if key.range(a) else F.col(f"{a}_{x}"))
    return out


def destinations(key: BlockKey, cf: int, m: int, bounds: dict[str, tuple[int, int]] | None = None) -> Column:
    """The reducers (of m) to which a row with level columns goes, one per block that reads it: the shuffle's own placement."""

    def over(levels: list[tuple[str, str]], chosen: list[Column]) -> Column:
        if not levels:
            return F.array(F.pmod(F.hash(*chosen), F.lit(m)) if chosen else F.lit(0))
        (a, x), rest = levels[0], levels[1:]
        if not key.range(a):
            return over(rest, [*chosen, F.col(f"{a}_{x}")])
        return F.flatten(F.transform(readers(key, a, x, cf, bounds), lambda b: over(rest, [*chosen, b])))

    return over(list(key.grain.levels), [])


def home_only(df: DataFrame, key: BlockKey, cf: int = 1) -> DataFrame:
    """Rows whose region the block owns; without a range every row is at home."""
    for a, x in key.grain.levels:
        if key.range(a):
            df = df.where(floor_div(F.col(f"{a}_{x}"), cf) == F.col(f"b_{a}"))
    return df


def redistribute(blocks: DataFrame, key: BlockKey, m: int | None = None) -> DataFrame:
    """The one shuffle. An empty key is one block."""
    cols = block_columns(key)
    if not cols:
        return blocks.repartition(1)
    return blocks.repartition(m, *cols) if m else blocks.repartition(*cols)


def replication(rows: DataFrame, key: BlockKey, cf: int = 1) -> float:
    """Measured shipped rows per row."""
    n = rows.count()
    return assign_blocks(rows, key, cf).count() / n if n else 0.0


def restore(df: DataFrame, graph: MeasureGraph, grain: Grain) -> list[Column]:
    """A grain's identity columns with nulls back."""
    kinds = dict(df.dtypes)
    return [F.nullif(F.col(f"{a}_{x}"), F.lit(NULL_NUMBER if kinds[f"{a}_{x}"] == "bigint" else NULL_TEXT)).alias(f"{a}_{x}") for a, x in grain.levels]


def block_accounting(days: int, lo: int, hi: int, cf: int, edge: str = "full") -> tuple[int, int]:
    """(regions shipped, blocks) for `days` neighbouring regions and a range, driver arithmetic. edge="full": only regions whose whole range lies in
    the domain are answered; "partial": all are."""
    homes = [x for x in range(days) if edge != "full" or (x + lo >= 0 and x + hi < days)]
    blocks = sorted({x // cf for x in homes})
    shipped = 0
    for b in blocks:
        own = [x for x in homes if x // cf == b]
        shipped += sum(1 for t in range(days) if min(own) + lo <= t <= max(own) + hi)
    return shipped, len(blocks)
