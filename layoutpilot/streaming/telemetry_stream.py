"""Telemetry as a stream: daily buckets, deduplication, late rows, bursts and state per table."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor
from pyspark.sql.types import LongType, StructField, StructType

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, glob: str = "events.parquet", per_batch: int | None = None) -> DataFrame:
    """Events of a folder that holds other tables too; event time needs a zone, so the zone-free time counts as UTC."""
    reader = spark.readStream.schema(EVENTS).option("pathGlobFilter", glob)
    if per_batch:
        reader = reader.option("maxFilesPerTrigger", per_batch)
    return with_event_time(reader.parquet(folder))


def with_event_time(df: DataFrame) -> DataFrame:
    """scan_ts as an instant, the same in every session zone (``make_timestamp`` with the zone given)."""
    t = F.col("ts")
    at = F.make_timestamp(F.year(t), F.month(t), F.dayofmonth(t), F.hour(t), F.minute(t), F.extract(F.lit("SECOND"), t), F.lit("UTC"))
    return df.withColumn("scan_ts", at).withColumn("table_id", F.col("user_id") % 50)


def daily_buckets(stream: DataFrame, late: str = "1 day") -> DataFrame:
    """Scans per day and kind, closed once the watermark has passed: state is days times kinds. A 30-day window is the sum of
    thirty of these rows, not a sliding window that copies each scan thirty times."""
    w = F.window("scan_ts", "1 day")
    return stream.withWatermark("scan_ts", late).groupBy(w, "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("day"), "event_type", "n")


def once(stream: DataFrame, late: str = "1 day") -> DataFrame:
    return stream.withWatermark("scan_ts", late).dropDuplicatesWithinWatermark(["event_id"])


def bursts(stream: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    """Sessions of a user: short trials that deserve an advisor run at once."""
    s = F.session_window("scan_ts", gap)
    return stream.withWatermark("scan_ts", late).groupBy(s, "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


class TableState(StatefulProcessor):
    """Running count of scans and distinct kinds of change per table; the advisor's tick reads it."""

    def init(self, handle) -> None:
        self.count = handle.getValueState("count", StructType([StructField("n", LongType())]))

    def handleInputRows(self, key, rows, timer_values):
        n = self.count.get()[0] if self.count.exists() else 0
        n += sum(len(p) for p in rows)
        self.count.update((n,))
        yield pd.DataFrame({"table_id": [key[0]], "n": [n]})

    def close(self) -> None:
        pass


def with_state(stream: DataFrame) -> DataFrame:
    return stream.select("table_id", "event_id").groupBy("table_id").transformWithStateInPandas(TableState(), outputStructType="table_id long, n long", outputMode="Update", timeMode="None")


def drain(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run to the end of what is there. Rows that are appended go to files beside the checkpoint, as many as they are; states that are
    written anew (days, tables) into a memory table."""
    how = stream.writeStream.queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    if mode != "append":
        how.format("memory").start().awaitTermination()
        return stream.sparkSession.table(name)
    path = f"{checkpoint}-rows"
    how.format("parquet").start(path).awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(path)


def upsert_daily(stream: DataFrame, path: str, checkpoint: str) -> None:
    """Micro-batches of daily counts under their batch id: a replayed batch overwrites itself."""

    def put(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    w = F.window("scan_ts", "1 day")
    counts = stream.withWatermark("scan_ts", "1 day").groupBy(w, "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("day"), "event_type", "n")
    q = counts.writeStream.outputMode("update").foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
