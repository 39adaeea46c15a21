"""Structured Streaming for growing collections: every stream has a batch twin on the same rows."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def source(spark: SparkSession, folder: str, schema: str = EVENTS, files: int = 1) -> DataFrame:
    """New Parquet files of a folder, a few a batch, ts as a session-zone timestamp."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def batch(spark: SparkSession, folder: str, schema: str = EVENTS) -> DataFrame:
    return spark.read.schema(schema).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def run(df: DataFrame, out: str, mode: str = "append") -> StreamingQuery:
    """Everything that is there now, exactly once, into Parquet files."""
    q = df.writeStream.format("parquet").option("path", f"{out}/data").option("checkpointLocation", f"{out}/checkpoint").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def windows(events: DataFrame, size: str = "1 hour", slide: str | None = None, late: str = "0 seconds") -> DataFrame:
    """Works (events) of each kind in a tumbling or sliding window."""
    rows = events.withWatermark("ts", late) if events.isStreaming else events
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return rows.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "0 seconds") -> DataFrame:
    rows = events.withWatermark("ts", late) if events.isStreaming else events
    return rows.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def deduplicated(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Repeated imports of one event are dropped."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else events.dropDuplicates(["event_id"])


def scored(events: DataFrame, profiles: DataFrame) -> DataFrame:
    """Arriving events against frozen profiles (user_id, event_type, share): a rare kind for the user is suspect."""
    return events.join(profiles, ["user_id", "event_type"], "left").select("event_id", "user_id", "event_type", F.coalesce("share", F.lit(0.0)).alias("share"), (F.coalesce("share", F.lit(0.0)) < 0.1).alias("suspect"))


def frozen_profiles(events: DataFrame) -> DataFrame:
    n = events.groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    return n.join(n.groupBy("user_id").agg(F.sum("n").alias("all")), "user_id").select("user_id", "event_type", (F.col("n") / F.col("all")).alias("share"))


def pairs(left: DataFrame, right: DataFrame, within: str = "10 minutes") -> DataFrame:
    """Events of one user with a later one inside an interval; both sides carry watermarks."""
    a = left.select(F.col("event_id").alias("first"), "user_id", F.col("ts").alias("t1"))
    b = right.select(F.col("event_id").alias("second"), F.col("user_id").alias("u2"), F.col("ts").alias("t2"))
    a, b = (x.withWatermark(t, "1 day") if x.isStreaming else x for x, t in ((a, "t1"), (b, "t2")))
    return a.join(b, F.expr(f"user_id = u2 and t2 > t1 and t2 <= t1 + interval {within}")).select("first", "second", "user_id")


class Profile(StatefulProcessor):
    """Running number of works and last kind of each user, sent out with every batch."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("profile", "n long, total double")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer) -> Iterator[pd.DataFrame]:
        n, total = self.state.get() if self.state.exists() else (0, 0.0)
        for pdf in rows:
            n, total = n + len(pdf), total + float(pdf["value"].sum())
        self.state.update((n, total))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [total]})

    def close(self) -> None:
        pass


def _grown(key, rows: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    n, total = state.get if state.exists else (0, 0.0)
    for pdf in rows:
        n, total = n + len(pdf), total + float(pdf["value"].sum())
    state.update((n, total))
    yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [total]})


def profiles(events: DataFrame, stateful: str = "processor") -> DataFrame:
    """Incremental profiles by user: by a stateful processor (needs the RocksDB store) or by group state."""
    grouped = events.select("user_id", "value").groupBy("user_id")
    out = "user_id long, n long, total double"
    if stateful == "processor":
        return grouped.transformWithStateInPandas(Profile(), out, "Update", "None")
    return grouped.applyInPandasWithState(_grown, out, "n long, total double", "update", "NoTimeout")


def upsert(events: DataFrame, table: str, checkpoint: str) -> StreamingQuery:
    """Counts of each kind and day, refreshed by micro-batch: only touched days are overwritten."""

    def refresh(df: DataFrame, _: int) -> None:
        spark = df.sparkSession
        new = df.groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day"), "event_type").agg(F.count("*").alias("n"))
        try:
            old = spark.read.parquet(table)
            old = old.withColumn("day", F.col("day").cast("string")).join(new.select("day").distinct(), "day", "left_semi")
            new = old.select("day", "event_type", "n").unionByName(new).groupBy("day", "event_type").agg(F.sum("n").alias("n"))
        except Exception as e:  # the first batch finds no table
            if "PATH_NOT_FOUND" not in str(e):
                raise
        rows = new.checkpoint()
        rows.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("day").parquet(table)

    q = events.writeStream.foreachBatch(refresh).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def late_rows(q: StreamingQuery) -> int:
    """Rows that came after the watermark and were dropped, over all batches."""
    return sum(int(o.get("numRowsDroppedByWatermark", 0)) for p in q.recentProgress for o in p["stateOperators"])
