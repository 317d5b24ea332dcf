"""Operators around measures: cubes of grains, top regions, slices that keep their context, as-of values, sinks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..keys import BlockKey


def measure_cube(df: DataFrame, grains: list[list[str]], aggs: dict[str, Column]) -> DataFrame:
    """All grains (lists of columns) in one pass: rows are expanded to their regions before one aggregate. `grain` numbers the lists; a
    column that a grain leaves out is null."""
    cols = list(dict.fromkeys(c for g in grains for c in g))
    kinds = dict(df.dtypes)
    regions = [F.struct(F.lit(i).alias("grain"), *[(F.col(c) if c in g else F.lit(None).cast(kinds[c])).alias(c) for c in cols]) for i, g in enumerate(grains)]
    rest = [F.col(c) for c in df.columns if c not in cols]
    wide = df.select(*rest, F.explode(F.array(*regions)).alias("_r")).select(*rest, "_r.*")
    return wide.groupBy("grain", *cols).agg(*[a.alias(n) for n, a in aggs.items()])


def top_regions(measure: DataFrame, k: int, per: list[str] | None = None, value: str = "value") -> DataFrame:
    """The k regions with the largest values, overall (one ordered limit) or per group; ties by the region's columns."""
    ids = [c for c in measure.columns if c != value]
    order = [F.col(value).desc_nulls_last(), *ids]
    if not per:
        return measure.orderBy(*order).limit(k)
    return measure.withColumn("_rank", F.row_number().over(W.partitionBy(*per).orderBy(*order))).where(F.col("_rank") <= k).drop("_rank")


def full_windows(measure: DataFrame, ordinal: str, lo: int, hi: int, first: int, last: int) -> DataFrame:
    """Only the regions whose whole range [x + lo, x + hi] lies in the domain first..last."""
    return measure.where((F.col(ordinal) + lo >= first) & (F.col(ordinal) + hi <= last))


def having(measure: DataFrame, condition: str) -> DataFrame:
    return measure.where(F.expr(condition))


def sliced_records(df: DataFrame, ordinal: Column, lo: int, hi: int, key: BlockKey, attribute: str) -> DataFrame:
    """Records needed to answer the regions lo..hi (ordinals at the key's level): the slice widened by the key's range, as a filter that reaches
    the scan."""
    o = key.range(attribute)
    return df.where(ordinal.between(lo + o.lo, hi + o.hi))


def last_before(left: DataFrame, right: DataFrame, by: list[str], left_time: str, right_time: str, value: str) -> DataFrame:
    """As-of join: for each left row the latest right value at or before its time, by one union and one window; null where there is none."""
    kinds = dict(right.dtypes)
    ids = [c for c in left.columns if c not in by]
    a = left.select(*by, F.col(left_time).alias("_t"), F.lit(1).alias("_side"), F.struct(*ids).alias("_row"), F.lit(None).cast(kinds[value]).alias("_v"))
    b = right.select(*by, F.col(right_time).alias("_t"), F.lit(0).alias("_side"), F.lit(None).cast(a.schema["_row"].dataType).alias("_row"), F.col(value).alias("_v"))
    w = W.partitionBy(*by).orderBy("_t", "_side").rowsBetween(W.unboundedPreceding, 0)
    return a.unionByName(b).withColumn("_last", F.last("_v", ignorenulls=True).over(w)).where("_side = 1").select(*by, "_row.*", F.col("_last").alias(value))


def cumulative_by_carry(df: DataFrame, by: list[str], ordinal: str, value: str, width: int) -> DataFrame:
    """Running sum of all earlier ordinals without one task per group: ordinals are cut into stretches of `width`, stretch totals are summed up in a small
    window, and each stretch adds what came before it."""
    part = F.floor(F.col(ordinal) / width).cast("long")
    rows = df.withColumn("_part", part)
    totals = rows.groupBy(*by, "_part").agg(F.sum(value).alias("_total"))
    before = W.partitionBy(*by).orderBy("_part").rowsBetween(W.unboundedPreceding, -1)
    carried = totals.withColumn("_carry", F.sum("_total").over(before)).drop("_total")
    inner = W.partitionBy(*by, "_part").orderBy(ordinal).rangeBetween(W.unboundedPreceding, -1)
    out = rows.withColumn("_inner", F.sum(value).over(inner)).join(carried, [*by, "_part"])
    total = F.when(F.col("_inner").isNull() & F.col("_carry").isNull(), F.lit(None)).otherwise(F.coalesce("_inner", F.lit(0)) + F.coalesce("_carry", F.lit(0)))
    return out.withColumn("before", total).drop("_part", "_inner", "_carry")


def carried(measure: DataFrame, by: list[str], ordinal: str, agg: str, width: int, value: str = "value") -> DataFrame:
    """A measure's aggregate (count, sum, min, max) over all earlier ordinals of the group, in the measure's own form. Stretches of `width` ordinals are
    windows of their own; each takes over what the stretches before it come to."""
    known = F.when(F.col(ordinal).isNotNull(), F.col(value))
    rows = measure.withColumn("_known", known).withColumn("_part", F.floor(F.col(ordinal) / width).cast("long"))
    merge = "sum" if agg == "count" else agg
    totals = rows.where(F.col(ordinal).isNotNull()).groupBy(*by, "_part").agg(F.expr(f"{agg}(_known)").alias("_total"))
    earlier = W.partitionBy(*by).orderBy("_part").rowsBetween(W.unboundedPreceding, -1)
    totals = totals.withColumn("_carry", F.expr(f"{merge}(_total)").over(earlier))
    named = totals.select(*[F.col(c).alias(f"_c_{c}") for c in [*by, "_part"]], "_carry")
    on = [F.col(c).eqNullSafe(F.col(f"_c_{c}")) for c in [*by, "_part"]]
    inner = W.partitionBy(*by, "_part").orderBy(ordinal).rangeBetween(W.unboundedPreceding, -1)
    out = rows.withColumn("_inner", F.expr(f"{agg}(_known)").over(inner)).join(named, on, "left")
    parts = [F.col("_inner"), F.col("_carry")]
    none = parts[0].isNull() & parts[1].isNull()
    total = {"sum": F.coalesce(parts[0], F.lit(0)) + F.coalesce(parts[1], F.lit(0)), "count": F.coalesce(parts[0], F.lit(0)) + F.coalesce(parts[1], F.lit(0)), "min": F.least(*parts), "max": F.greatest(*parts)}[agg]
    result = F.when(F.col(ordinal).isNull() | none, F.lit(0).cast("long") if agg == "count" else F.lit(None)).otherwise(total)
    return out.select(*[c for c in measure.columns if c != value], (result.cast("double") if agg == "sum" else result).alias(value))


def without_siblings(measure: DataFrame, ordinal: str, lo: int, hi: int, value: str = "value") -> DataFrame:
    """The regions of a measure that have no other region at [x + lo, x + hi] along an ordinal (anti join, dealt out by equal keys)."""
    return _by_siblings(measure, ordinal, lo, hi, value, "left_anti")


def with_siblings(measure: DataFrame, ordinal: str, lo: int, hi: int, value: str = "value") -> DataFrame:
    """The regions that have one (semi join)."""
    return _by_siblings(measure, ordinal, lo, hi, value, "left_semi")


def _by_siblings(measure: DataFrame, ordinal: str, lo: int, hi: int, value: str, kind: str) -> DataFrame:
    rest = [c for c in measure.columns if c not in (ordinal, value)]
    steps = F.array(*[F.lit(i).cast("long") for i in range(lo, hi + 1) if i])
    # each region names the ordinals that have it as a sibling, so the join is on equal keys only
    named = measure.select(*[F.col(c).alias(f"_s_{c}") for c in rest], F.explode(F.transform(steps, lambda i: F.col(ordinal) - i)).alias("_s")).distinct()
    on = [F.col(c).eqNullSafe(F.col(f"_s_{c}")) for c in rest]
    return measure.join(named, [*on, F.col(ordinal) == F.col("_s")], kind)


def region_windows(measure: DataFrame, per: list[str], ordinal: str, value: str = "value", tiles: int = 4) -> DataFrame:
    """Per region: the neighbours' values (lag, lead) along the ordinal and, within the group, rank, dense rank, percent rank and tile by value (largest
    first, ties by ordinal for tiles)."""
    along, by_value = W.partitionBy(*per).orderBy(ordinal), W.partitionBy(*per).orderBy(F.col(value).desc_nulls_last())
    tiled = W.partitionBy(*per).orderBy(F.col(value).desc_nulls_last(), ordinal)
    return measure.select(
        "*", F.lag(value).over(along).alias("previous"), F.lead(value).over(along).alias("next"), F.rank().over(by_value).alias("rank"), F.dense_rank().over(by_value).alias("dense_rank"),
        F.round(F.percent_rank().over(by_value), 6).alias("percent_rank"), F.ntile(tiles).over(tiled).alias("tile"),
    )


def salted_sum(df: DataFrame, by: list[str], value: str, salts: int = 16) -> DataFrame:
    """Sum and count of a hot key in two steps: by key and salt, then by key."""
    first = df.withColumn("_salt", F.pmod(F.xxhash64(*df.columns), F.lit(salts))).groupBy(*by, "_salt").agg(F.sum(value).alias("_s"), F.count(value).alias("_n"))
    return first.groupBy(*by).agg(F.sum("_s").alias("total"), F.sum("_n").alias("n"))


def write_measures(measures: dict[str, DataFrame], path: str, fmt: str = "parquet", partition_by: list[str] | None = None) -> None:
    """One folder per measure."""
    for name, df in measures.items():
        writer = df.write.mode("overwrite").format(fmt)
        if partition_by:
            writer = writer.partitionBy(*[c for c in partition_by if c in df.columns])
        writer.save(f"{path}/{name}")
