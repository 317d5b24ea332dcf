"""Python functions where built-ins do not reach: block emission as a table function (ablation), Arrow formulas, holistic aggregates."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


class EmitBlocks:
    """(block) for every block that reads ordinal t."""

    def eval(self, t: int, lo: int, hi: int, cf: int):
        for b in range((t - hi) // cf, (t - lo) // cf + 1):
            yield (b,)


def register_udtf(spark: SparkSession) -> None:
    spark.udtf.register("emit_blocks", F.udtf(EmitBlocks, returnType="block: bigint"))


def arrow_formula(function, kind: str = "double"):
    """A measure formula over one or two pandas series as a column function (Arrow batches)."""
    if function.__code__.co_argcount == 1:

        def one(a: pd.Series) -> pd.Series:
            return function(a)

        return F.pandas_udf(one, kind)

    def two(a: pd.Series, b: pd.Series) -> pd.Series:
        return function(a, b)

    return F.pandas_udf(two, kind)


def trimmed_mean(share: float = 0.1):
    """Mean without the lowest and highest share of values: a holistic aggregate for groupBy().agg()."""

    def mean(values: pd.Series) -> float:
        x = values.dropna().sort_values()
        k = int(len(x) * share)
        return float(x.iloc[k : len(x) - k].mean()) if len(x) else float("nan")

    return F.pandas_udf(mean, "double")
