"""SQL functions of the block scheme, and registration of tables and functions in a session."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: Name -> definition.
FUNCTIONS = {
    "block_of": "(t BIGINT, cf BIGINT) RETURNS BIGINT RETURN (t - pmod(t, cf)) div cf",
    "blocks_reading": "(t BIGINT, lo BIGINT, hi BIGINT, cf BIGINT) RETURNS ARRAY<BIGINT> RETURN sequence((t - hi - pmod(t - hi, cf)) div cf, (t - lo - pmod(t - lo, cf)) div cf)",
    "level_minute": "(ts TIMESTAMP) RETURNS BIGINT RETURN (unix_micros(ts) - pmod(unix_micros(ts), 60000000)) div 60000000",
    "level_hour": "(ts TIMESTAMP) RETURNS BIGINT RETURN (unix_micros(ts) - pmod(unix_micros(ts), 3600000000)) div 3600000000",
    "level_day": "(ts TIMESTAMP) RETURNS BIGINT RETURN datediff(CAST(ts AS DATE), DATE'1970-01-01')",
    "level_month": "(ts TIMESTAMP) RETURNS BIGINT RETURN year(ts) * 12 + month(ts) - 1",
}


def register(spark: SparkSession, tables: dict[str, DataFrame] | None = None) -> None:
    for name, definition in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{definition}")
    for name, df in (tables or {}).items():
        df.createOrReplaceTempView(name)
