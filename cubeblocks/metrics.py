"""Measured figures of runs: peak loads, exchanges, cost breakdown, sweeps."""

from __future__ import annotations

import re
import time

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from .engine import run
from .graph import MeasureGraph
from .keys import BlockKey, minimal_key
from .plans import cost
from .plans.blocks import assign_blocks, block_columns, level_columns, redistribute


def peak_load(df: DataFrame, graph: MeasureGraph, key: BlockKey, cf: int, m: int, bounds: dict | None = None) -> int:
    """Rows on the fullest reducer after the real shuffle."""
    blocks = redistribute(assign_blocks(level_columns(df, graph, key), key, cf, bounds), key, m)
    return blocks.groupBy(F.spark_partition_id()).count().agg(F.max("count")).first()[0] or 0


def shipped_rows(df: DataFrame, graph: MeasureGraph, key: BlockKey, cf: int) -> int:
    return assign_blocks(level_columns(df, graph, key), key, cf).count()


def exchanges(df: DataFrame) -> dict[str, int]:
    """Shuffles of the executed plan: real ones and reused ones."""
    query = df._jdf.queryExecution()
    query.toRdd().count()
    plan = query.executedPlan().toString().split("== Initial Plan ==")[0]
    nodes = [re.sub(r"^[\s:|+*-]*(\(\d+\) )?", "", line) for line in plan.splitlines()]
    return {"real": sum(x.startswith("Exchange ") for x in nodes), "reused": sum(x.startswith("ReusedExchange") for x in nodes), "cartesian": sum("CartesianProduct" in x for x in nodes)}


def timed(df: DataFrame) -> float:
    began = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - began


def rate(rows: int, seconds: float) -> float:
    """Processing rate: records a second."""
    return rows / seconds if seconds else 0.0


def profile_run(df: DataFrame, graph: MeasureGraph, *, m: int, **options) -> dict:
    """Figures of one run of the graph's last measure. Seconds: choosing the plan (of them for a sample), the whole, and its three parts by nested runs:
    reading and block emission, the transfer, the rest; records, copies shipped, regions answered (observed while they pass), the fullest reducer."""
    began = time.time()
    answer = run(df, graph, m=m, **options)
    planned = time.time() - began
    last, seen = answer.measure(graph.topo()[-1].name), Observation()
    began = time.time()
    last.observe(seen, F.count(F.lit(1)).alias("answered")).write.format("noop").mode("overwrite").save()
    total = time.time() - began
    bounds = answer.bounds
    emitted = assign_blocks(level_columns(df, graph, answer.key), answer.key, answer.cf, bounds)
    copies = Observation()
    fetch = timed(emitted.observe(copies, F.count(F.lit(1)).alias("shipped")))
    moved = timed(redistribute(emitted, answer.key, m))
    rows = df.count()
    return {
        "key": str(answer.key), "cf": answer.cf, "plan_seconds": planned, "sample_seconds": answer.plan.seconds if answer.plan else 0.0, "seconds": total, "fetch": fetch,
        "transfer": max(0.0, moved - fetch), "reduce": max(0.0, total - moved), "rows": rows, "rows_per_second": rate(rows, total), "shipped": copies.get["shipped"],
        "answered": seen.get["answered"], "peak": peak_load(df, graph, answer.key, answer.cf, m, bounds), "modelled_peak": answer.plan.peak if answer.plan else None,
    }


def breakdown(df: DataFrame, graph: MeasureGraph, cf: int, m: int) -> dict[str, float]:
    """Four nested runs: reading and block emission; and the shuffle with the group sort; and the sort inside groups; and the evaluation."""
    key = minimal_key(graph)
    emitted = assign_blocks(level_columns(df, graph, key), key, cf)
    moved = redistribute(emitted, key, m)
    cols = block_columns(key)
    inner = [c for c in moved.columns if not c.startswith(("v_", "b_"))]
    return {
        "map": timed(emitted),
        "shuffle": timed(moved.sortWithinPartitions(*cols)),
        "sort": timed(moved.sortWithinPartitions(*cols, *inner)),
        "evaluate": timed(run(df, graph, cf=cf, m=m, mode="scan").wide[graph.topo()[-1].grain]),
    }


def sweep_cf(df: DataFrame, graph: MeasureGraph, m: int, factors: list[int], n_regions: float) -> list[dict]:
    """Measured and modelled figures over clustering factors."""
    key, rows, out = minimal_key(graph), df.count(), []
    d = max((o.width for _, o in key.ranges), default=0)
    for cf in factors:
        out.append({"cf": cf, "seconds": timed(run(df, graph, cf=cf, m=m).measure(graph.topo()[-1].name)), "shipped": shipped_rows(df, graph, key, cf), "peak": peak_load(df, graph, key, cf, m), "model": cost.model_peak(rows, n_regions, m, d, cf)})
    return out
