"""Telemetry in batch: windows, stale records, write logs and atoms made by semi-joins."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from layoutpilot.config import DEFAULT


def window_scans(scans: DataFrame, now: str, days: int = DEFAULT.window_days) -> DataFrame:
    """Scans of the trailing days up to ``now``; on a store partitioned by day the filter prunes partitions."""
    end = F.lit(now).cast("timestamp_ntz")
    return scans.where((F.col("scan_ts") > end - F.expr(f"INTERVAL {days} DAY")) & (F.col("scan_ts") <= end))


def drop_stale(scans: DataFrame, schema_events: DataFrame) -> DataFrame:
    """Scans later than their table's last schema event. Events are aggregated to one row a table before the join."""
    last = schema_events.groupBy("table_id").agg(F.max("event_ts").alias("last_event"))
    return scans.join(last, "table_id", "left").where(F.col("last_event").isNull() | (F.col("scan_ts") > F.col("last_event"))).drop("last_event")


def rolling_counts(scans: DataFrame, days: int = DEFAULT.window_days) -> DataFrame:
    """Scans of the last days for each table and day, from daily buckets."""
    daily = scans.groupBy("table_id", F.to_date("scan_ts").alias("day")).agg(F.count("*").alias("n"))
    since = F.datediff("day", F.lit("1970-01-01").cast("date"))
    order = Window.partitionBy("table_id").orderBy(since).rangeBetween(-(days - 1), 0)
    return daily.select("table_id", "day", F.sum("n").over(order).alias("n_30d"))


def write_log(events: DataFrame, row_bytes: int = 200) -> DataFrame:
    """Daily appends: rows of the day, at so many bytes each."""
    daily = events.groupBy((F.col("user_id") % 50).alias("table_id"), F.to_date("ts").alias("day")).agg(F.count("*").alias("rows_written"))
    return daily.withColumns({"bytes_written": F.col("rows_written") * row_bytes, "kind": F.lit("append")})


def dynamic_atoms(build: DataFrame, on: str, max_values: int) -> DataFrame:
    """The atom that a semi-join's build side puts on the other: its values while they are few, else their range."""
    few = build.select(on).distinct().limit(max_values + 1).agg(F.collect_list(on).alias("vals"))
    span = build.agg(F.min(on).alias("lo"), F.max(on).alias("hi"), F.countDistinct(on).alias("n"))
    small = F.col("n") <= max_values
    return span.crossJoin(few).select("lo", "hi", "n", F.when(small, "in_set").otherwise("range").alias("op"), F.when(small, F.array_sort("vals")).alias("values"), F.lit("dynamic_in").alias("origin"))
