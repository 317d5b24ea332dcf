"""The experiments on generated records: size and machine scaling, clustering factors against the model, where time goes, early aggregation, skew, and
the baseline. `python -m cubeblocks.workloads.experiments [--rows N] [NAME ...]` prints one JSON line per measurement."""

from __future__ import annotations

import argparse
import json
import os
import subprocess
import sys
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession

from .. import engine, metrics
from ..dsl import parse_graph
from ..graph import MeasureGraph
from ..keys import minimal_key
from ..plans import baselines, optimizer
from ..schema import Grain, Offset
from ..sources import tables
from .cubes import SYNTH

FACTORS = (1, 2, 5, 10, 25, 50)
POLICIES = {"normal": {"plan": "model"}, "floor_2": {"plan": "min_blocks", "x": 2}, "floor_4": {"plan": "min_blocks", "x": 4}, "sampling": {"plan": "sampling", "fraction": 0.1}}


def workload(i: int) -> MeasureGraph:
    """The six kinds of graphs on the generated schema: basics apart, one child level, two branches, same and children, earlier hours, all relations with
    a wide window on top."""
    hour = Grain.of(A1="l4", T1="hour")
    if i == 1:
        return parse_graph("a @ A1:l1,T1:hour = sum(x)\nb @ A1:l1,T1:day = count(1)\nc @ A1:l2,A2:l4,T1:hour = max(x)\n", SYNTH)
    if i == 2:
        return parse_graph("a @ A1:l1,T1:hour = sum(x)\nb @ A1:l1,T1:day = avg children a\n", SYNTH)
    if i == 3:
        return parse_graph("a @ A1:l1,T1:hour = sum(x)\nb @ A1:l1,T1:hour = count(1)\nc @ A1:l1,T1:day = max children a\nd @ A1:l1,T1:day = avg children b\ne @ A1:l3,T1:day = sum children c\nf @ A1:l3,T1:day = sum children d\ng = e / nullif(f, 0) of e, f\n", SYNTH)
    if i == 4:
        return parse_graph("a @ A2:l1,T1:day = avg(x)\nb @ A2:l1,T1:hour = sum(x)\nc @ A2:l1,T1:day = a / nullif(b, 0) using same:a, children:b\n", SYNTH)
    if i == 5:
        return parse_graph("a @ A1:l4,T1:hour = count(1)\n", SYNTH).from_siblings("b", "sum", "a", {"T1": Offset(-6, -1)})
    g = parse_graph("a @ A1:l4,T1:minute = count(1)\nb @ A1:l4,T1:minute = sum(x)\nc = b / nullif(a, 0) of b, a\nd @ A1:l4,T1:hour = max children c\ne @ A1:l4,T1:minute = c / nullif(d, 0) using same:c, parent:d\nf @ A1:l4,T1:hour = avg children e\n", SYNTH)
    assert g.measures["f"].grain == hour
    return g.from_siblings("top", "avg", "f", {"T1": Offset(-24, 0)})


def granularity(i: int) -> MeasureGraph:
    """One basic measure from coarse to fine and two on top, for early aggregation."""
    grain = (Grain.of(A1="l4", T1="day"), Grain.of(A1="l3", T1="hour"), Grain.of(A1="l1", T1="minute"))[i]
    top = Grain.of(A1="l4")
    return MeasureGraph(SYNTH).basic("a", grain, "sum", "x").from_children("b", top, "max", "a").from_parent("c", grain, "b").combine("d", grain, "a / nullif(c, 0)", [("same", "a"), ("same", "c")])


def seconds(df: DataFrame, graph: MeasureGraph, **options) -> float:
    return metrics.timed(engine.run(df, graph, **options).measure(graph.topo()[-1].name))


def size_scaling(spark: SparkSession, rows: int, m: int) -> Iterator[dict]:
    for n in (rows // 4, rows // 2, rows):
        df = tables.synthetic(spark, n)
        for i in range(1, 7):
            yield {"workload": i, "rows": n, "seconds": seconds(df, workload(i), plan="model", m=m)}


def machine_scaling(spark: SparkSession, rows: int, m: int) -> Iterator[dict]:
    """Each number of cores in a process of its own."""
    for cores in (1, 2, 4, 8):
        if cores <= (os.cpu_count() or 1):
            found = subprocess.run([sys.executable, "-m", f"{__package__}.experiments", "--rows", str(rows), "--cores", str(cores), "_rates"], capture_output=True, text=True, check=True).stdout
            yield from (json.loads(line) | {"cores": cores} for line in found.splitlines() if line.startswith("{"))


def rates(spark: SparkSession, rows: int, m: int) -> Iterator[dict]:
    df = tables.synthetic(spark, rows)
    for i in (1, 2, 6):
        seconds(tables.synthetic(spark, rows // 20), workload(i), plan="model", m=m)  # code is compiled once
        took = seconds(df, workload(i), plan="model", m=m)
        yield {"workload": i, "rows": rows, "seconds": took, "rows_per_second": metrics.rate(rows, took)}


def cf_sweep(spark: SparkSession, rows: int, m: int) -> Iterator[dict]:
    df, graph = tables.synthetic(spark, rows), workload(6)
    yield from metrics.sweep_cf(df, graph, m, list(FACTORS), optimizer.collect_stats(df, graph).regions(minimal_key(graph)))


def breakdown(spark: SparkSession, rows: int, m: int) -> Iterator[dict]:
    yield metrics.breakdown(tables.synthetic(spark, rows), workload(6), 10, m)
    for sort in ("merged", "separate"):
        yield {"scan_sort": sort, "seconds": seconds(tables.synthetic(spark, rows), workload(6), cf=10, m=m, mode="scan", scan_sort=sort)}


def early_aggregation(spark: SparkSession, rows: int, m: int) -> Iterator[dict]:
    df = tables.synthetic(spark, rows)
    for i in range(3):
        yield {"granularity": i, "plain": seconds(df, granularity(i), m=m), "early": seconds(df, granularity(i), m=m, early=True)}


def skew(spark: SparkSession, rows: int, m: int) -> Iterator[dict]:
    for skewed in (False, True):
        df = tables.synthetic(spark, rows, skew=skewed)
        for policy, options in POLICIES.items():
            yield {"skewed": skewed, "policy": policy} | metrics.profile_run(df, workload(6), m=m, **options)


def one_by_one(spark: SparkSession, rows: int, m: int) -> Iterator[dict]:
    df = tables.synthetic(spark, rows)
    for i in (3, 6):
        last = workload(i).topo()[-1].name
        yield {"workload": i, "one_redistribution": seconds(df, workload(i), plan="model", m=m), "one_by_one": metrics.timed(baselines.per_measure(df, workload(i), last))}


EXPERIMENTS = {"size_scaling": size_scaling, "machine_scaling": machine_scaling, "cf_sweep": cf_sweep, "breakdown": breakdown, "early_aggregation": early_aggregation, "skew": skew, "one_by_one": one_by_one}


def main() -> None:
    parser = argparse.ArgumentParser(description=__doc__)
    parser.add_argument("names", nargs="*", default=list(EXPERIMENTS))
    parser.add_argument("--rows", type=int, default=2_000_000)
    parser.add_argument("--cores", type=int, default=min(8, os.cpu_count() or 1))
    args = parser.parse_args()
    spark = SparkSession.builder.master(f"local[{args.cores}]").config("spark.sql.shuffle.partitions", str(2 * args.cores)).config("spark.driver.memory", "6g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    seconds(tables.synthetic(spark, 10_000), workload(6), m=4)  # code is compiled once
    for name in args.names:
        for row in (rates if name == "_rates" else EXPERIMENTS[name])(spark, args.rows, 16):
            print(json.dumps({"experiment": name} | {k: round(v, 3) if isinstance(v, float) else v for k, v in row.items()}), flush=True)


if __name__ == "__main__":
    main()
