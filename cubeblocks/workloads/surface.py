"""Queries for the operators around measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import engine
from ..functions import sql
from ..graph import NUDGE
from ..keys import minimal_key
from ..operators import regions
from ..sources import tables
from . import catalog, graphs


def cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = tables.load(spark, sf_dir, "lineitem").select("l_returnflag", "l_linestatus", F.year("l_shipdate").cast("long").alias("year"), "l_quantity")
    return regions.measure_cube(df, [["l_returnflag", "l_linestatus"], ["l_returnflag", "year"], []], {"n": F.count(F.lit(1)), "qty": F.sum("l_quantity")})


def _hours(spark, sf_dir):
    graph = graphs.q5()
    return engine.run(tables.events(spark, sf_dir), graph, cf=8)


def top(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three busiest hours of each event type."""
    return regions.top_regions(_hours(spark, sf_dir).measure("q5_n"), 3, ["E_type"])


def as_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For every purchase the user's last value at or before it among views."""
    e = tables.events(spark, sf_dir)
    left = e.where("event_type = 'purchase'").select("user_id", "event_id", "ts")
    right = e.where("event_type <> 'purchase'").groupBy("user_id", "ts").agg(F.max("value").alias("v"))
    return regions.last_before(left, right, ["user_id"], "ts", "ts", "v").select("event_id", "user_id", "v")


def carried(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of a type before each hour, by carried totals."""
    n = _hours(spark, sf_dir).measure("q5_n").withColumnRenamed("value", "n")
    return regions.cumulative_by_carry(n, ["E_type"], "T_hour", "n", 24)


def salted(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = tables.load(spark, sf_dir, "lineitem").select("l_returnflag", "l_orderkey", "l_linenumber", F.col("l_quantity").cast("long").alias("q"))
    return regions.salted_sum(df, ["l_returnflag"], "q")


def functions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Blocks of four hours through the registered SQL functions."""
    sql.register(spark, {"cubeblocks_events": tables.events(spark, sf_dir)})
    return spark.sql("select block_of(level_hour(cast(ts as timestamp)), 4) as b, count(*) as n from cubeblocks_events group by 1")


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages and markup length per host."""
    df = tables.load(spark, sf_dir, "pages").select(F.regexp_extract("url", r"^https?://([^/:?#]+)", 1).alias("host"), F.length("html").cast("long").alias("len"))
    return df.groupBy("host").agg(F.count(F.lit(1)).alias("n"), F.max("len").alias("longest"))


def norms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vectors and mean squared norm per label."""
    square = F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    return tables.load(spark, sf_dir, "embeddings").groupBy("label").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(square) + float(NUDGE), 4).alias("mean_square"))


def alone(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Minutes of a type without another in the ten before or after."""
    n = engine.run(tables.events(spark, sf_dir), graphs.running_example().restricted(["m1"])).measure("m1").select("E_type", "T_minute", F.lit(1).cast("long").alias("value"))
    return regions.without_siblings(n, "T_minute", -10, 10)


def accompanied(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = engine.run(tables.events(spark, sf_dir), graphs.running_example().restricted(["m1"])).measure("m1").select("E_type", "T_minute", F.lit(1).cast("long").alias("value"))
    return regions.with_siblings(n, "T_minute", -10, 10)


def region_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return regions.region_windows(_hours(spark, sf_dir).measure("q5_n"), ["E_type"], "T_hour")


def union(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Regions and total of every measure in the plain union of all answers."""
    tall = engine.run(tables.events(spark, sf_dir), graphs.q6(), plan="model").tall()
    return tall.groupBy("measure").agg(F.count(F.lit(1)).alias("regions"), F.round(F.sum("value") + float(NUDGE), 3).alias("total"))


#: Hours that the sliced query answers (the fourth to sixth day of the events).
SLICE = (473400, 473471)


def sliced(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A window measure for some hours only, from the records that those hours read."""
    graph = graphs.q5()
    events, key = tables.events(spark, sf_dir), minimal_key(graph)
    rows = regions.sliced_records(events, F.expr(graph.schema["T"]["hour"].spark), *SLICE, key, "T")
    return catalog.rounded(engine.run(rows, graph, key=key, cf=8).measure("q5_prev").where(F.col("T_hour").between(*SLICE)))


def whole_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hours whose whole window lies in the slice, with more than two events before."""
    n = engine.run(tables.events(spark, sf_dir), graphs.q5(), plan="model").measure("q5_prev").withColumn("value", F.col("value").cast("long"))
    return regions.having(regions.full_windows(n, "T_hour", -6, -1, *SLICE), "value > 2").where(F.col("T_hour").between(*SLICE))


def queries() -> dict:
    return {"op_union": union, "op_sliced": sliced, "op_whole_windows": whole_windows, "op_without_siblings": alone, "op_with_siblings": accompanied, "op_region_windows": region_windows, "op_cube": cube, "op_top_regions": top, "op_as_of": as_of, "op_carry": carried, "op_salted_sum": salted, "op_sql_functions": functions, "op_pages": pages, "op_norms": norms}


_HOUR = "cast(floor(epoch_us(ts) / 3600000000.0) as bigint)"
_N = f"(select event_type as E_type, {_HOUR} as T_hour, count(*) as n from events group by all)"
_MINUTES = "(select distinct event_type as E_type, cast(floor(epoch_us(ts) / 60000000.0) as bigint) as T_minute, 1::bigint as value from events)"
_NEAR = "exists (select 1 from m s where s.E_type is not distinct from x.E_type and s.T_minute between x.T_minute - 10 and x.T_minute + 10 and s.T_minute <> x.T_minute)"
SQL = {
    "op_union": " union all ".join(f"select '{n}' as measure, count(*) as regions, round(sum(value) + {NUDGE}, 3) as total from ({graphs.q6().to_sql(n, digits=None)})" for n in graphs.q6().measures),
    "op_sliced": f"select * from ({graphs.q5().to_sql('q5_prev')}) where T_hour between {SLICE[0]} and {SLICE[1]}",
    "op_whole_windows": f"select E_type, T_hour, value::bigint as value from ({graphs.q5().to_sql('q5_prev', digits=None)}) where T_hour - 6 >= {SLICE[0]} and T_hour - 1 <= {SLICE[1]} and T_hour <= {SLICE[1]} and value > 2",
    "op_without_siblings": f"with m as {_MINUTES} select * from m x where not {_NEAR}",
    "op_with_siblings": f"with m as {_MINUTES} select * from m x where {_NEAR}",
    "op_region_windows": f"""
select E_type, T_hour, n as value, lag(n) over a as previous, lead(n) over a as next, (rank() over v)::int as rank, (dense_rank() over v)::int as dense_rank,
  round(percent_rank() over v, 6) as percent_rank, (ntile(4) over (partition by E_type order by n desc nulls last, T_hour))::int as tile
from {_N} window a as (partition by E_type order by T_hour), v as (partition by E_type order by n desc nulls last)""",
    "op_cube": """
with d as (select l_returnflag, l_linestatus, year(l_shipdate)::bigint as year, l_quantity from lineitem)
select case when grouping(year) = 0 then 1 when grouping(l_returnflag) = 0 then 0 else 2 end as grain, l_returnflag, l_linestatus, year, count(*) as n, sum(l_quantity) as qty
from d group by grouping sets ((l_returnflag, l_linestatus), (l_returnflag, year), ())""",
    "op_top_regions": f"select E_type, T_hour, n as value from (select *, row_number() over (partition by E_type order by n desc, T_hour) as r from {_N}) where r <= 3",
    "op_as_of": """
select event_id, user_id, (select max_by(v, t) from (select ts as t, max(value) as v from events r where r.user_id = l.user_id and r.event_type <> 'purchase' and r.ts <= l.ts group by ts)) as v
from events l where event_type = 'purchase'""",
    "op_carry": f"select E_type, T_hour, n, sum(n) over (partition by E_type order by T_hour range between unbounded preceding and 1 preceding)::bigint as before from {_N}",
    "op_salted_sum": "select l_returnflag, sum(l_quantity::bigint)::bigint as total, count(l_quantity) as n from lineitem group by l_returnflag",
    "op_sql_functions": f"select ({_HOUR} - {_HOUR} % 4) // 4 as b, count(*) as n from events group by 1",
    "op_pages": "select regexp_extract(url, '^https?://([^/:?#]+)', 1) as host, count(*) as n, max(length(html))::bigint as longest from pages group by 1",
    "op_norms": f"select label, count(*) as n, round(avg(list_sum(list_transform(embedding, lambda x: x::double * x::double))) + {NUDGE}, 4) as mean_square from embeddings group by label",
}
