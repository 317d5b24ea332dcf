"""Plans to compare with: measure by measure without a common redistribution, and a single task."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..engine import run
from ..graph import MeasureGraph
from ..keys import BlockKey


def per_measure(df: DataFrame, graph: MeasureGraph, name: str) -> DataFrame:
    """Each component on its own: one repartition of the raw data per basic measure, distributed joins and window for the rest."""
    df.createOrReplaceTempView("cubeblocks_facts")
    return df.sparkSession.sql(graph.to_sql(name, "spark", source="cubeblocks_facts", digits=None))


def single_task(df: DataFrame, graph: MeasureGraph) -> DataFrame:
    """The central sort and scan over everything in one task (tests and small data only)."""
    return run(df.coalesce(1), graph, key=BlockKey.of(), mode="scan").tall()
