"""Record building on a stream of events; each query runs on all that is there and ends.

Results go to a Parquet sink in the shared folder, not through the driver. Aggregates with a
watermark are appended when their window closes; events far ahead (``closed_stream``) close all.
"""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..budget import Ledger
from ..work import new_dir

SESSION_GAP = "30 minutes"


def event_stream(spark: SparkSession, sf_dir: str, files: int = 4) -> DataFrame:
    """files: how many a micro-batch takes."""
    path = f"{sf_dir}/events.parquet"
    return spark.readStream.schema(spark.read.parquet(path).schema).option("maxFilesPerTrigger", files).option("pathGlobFilter", "*.parquet").parquet(path + "*").withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """The stream's result after all input: batches as files, in complete mode only the last one's."""
    spark = stream.sparkSession
    out, marks = new_dir(spark, "stream"), new_dir(spark, "stream-progress")
    if mode == "append":
        stream.writeStream.outputMode(mode).format("parquet").option("path", out).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(out)

    stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def closed_stream(spark: SparkSession, sf_dir: str, far: tuple[str, ...] = ("2100-01-01", "2100-01-02")) -> DataFrame:
    """The events as one micro-batch and then two events of no user far behind them: the first moves the watermark past every window, the second makes a batch that sends them on. For checks against the batch result; a live stream needs no such end."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    out = new_dir(spark, "closed-events")
    events.coalesce(1).write.parquet(f"{out}/events.parquet")
    for at in far:
        last = events.limit(1).select(*[F.lit(at).cast("timestamp").cast(f.dataType).alias(f.name) if f.name == "ts" else F.lit(-1).cast(f.dataType).alias(f.name) for f in events.schema.fields])
        last.coalesce(1).write.mode("append").parquet(f"{out}/events.parquet")
    return event_stream(spark, out, 1)


def daily_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of each user and day, in tumbling windows."""
    s = event_stream(spark, sf_dir).groupBy("user_id", F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drained(s.select("user_id", F.col("w.start").alias("day"), "n"), "complete")


def sliding_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events by type in windows of two days that start each day."""
    s = event_stream(spark, sf_dir).groupBy("event_type", F.window("ts", "2 days", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drained(s.select("event_type", F.col("w.start").alias("start"), "n"), "complete")


def deduplicated_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events by type, each id once; ids are forgotten a day behind the watermark, so state stays bounded."""
    s = event_stream(spark, sf_dir).withWatermark("ts", "3650 days").dropDuplicatesWithinWatermark(["event_id"]).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
    return drained(s, "complete")


def session_counts(spark: SparkSession, sf_dir: str, gap: str = SESSION_GAP) -> DataFrame:
    """Sessions of each user: events with gaps of less than ``gap``, sent on when the watermark has passed."""
    s = closed_stream(spark, sf_dir).withWatermark("ts", "3650 days").groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drained(s.select("user_id", F.col("w.start").alias("start"), "n")).where("user_id <> -1")  # not within the stream: the filter would go below the watermark


def with_customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events by market segment: the stream joined with the static customer table, user ids taken as customer keys."""
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    s = event_stream(spark, sf_dir).join(customers, "user_id").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))
    return drained(s, "complete")


def late_dropped(rows: DataFrame, late: DataFrame, delay: str) -> DataFrame:
    """(day, n) of (event_id, ts) rows, those of ``late`` arriving two files later: what is older than the watermark by then is dropped. Two rows far behind close all days."""
    spark = rows.sparkSession
    path = new_dir(spark, "late-events")
    far = [spark.range(1).select(F.lit(-1).cast("long").alias("event_id"), F.lit(at).cast("timestamp").alias("ts")) for at in ("2100-01-01", "2100-01-02")]
    for part in (rows, rows.limit(0), late, *far):
        part.coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema("event_id long, ts timestamp").option("maxFilesPerTrigger", 1).parquet(path)
    s = stream.withWatermark("ts", delay).groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drained(s.select(F.col("w.start").alias("day"), "n")).where("day < '2100-01-01'")


def session_graphs(spark: SparkSession, sf_dir: str, gap_s: int = 1800) -> DataFrame:
    """(user_id, start, labels, edges): a graph for each session, built by a stateful operator. Events that follow each other are joined by an edge; a session ends when its timeout passes."""

    def build(key, batches, state):
        def rows(events):
            labels = [x[1] for x in events]
            return pd.DataFrame([{"user_id": key[0], "start": pd.Timestamp(events[0][0], unit="us"), "labels": labels, "edges": [[k, k + 1] for k in range(len(labels) - 1)]}])

        events = sorted(zip(*state.get)) if state.exists else []
        if state.hasTimedOut:
            state.remove()
            yield rows(events)
            return
        for batch in batches:
            events += [(int(t.value // 1000), x, int(i)) for t, x, i in zip(batch["ts"], batch["event_type"], batch["event_id"])]
        events.sort(key=lambda e: (e[0], e[2]))
        cut = [0] + [k for k in range(1, len(events)) if events[k][0] - events[k - 1][0] > gap_s * 1_000_000] + [len(events)]
        for a, b in zip(cut[:-2], cut[1:-1]):
            yield rows(events[a:b])
        events = events[cut[-2] :]
        state.update(tuple(list(x) for x in zip(*events)))
        state.setTimeoutTimestamp(max(events[-1][0] // 1000 + gap_s * 1000, state.getCurrentWatermarkMs() + 1))

    stream = closed_stream(spark, sf_dir).withWatermark("ts", "3650 days").select("user_id", "ts", "event_type", "event_id")
    out = "user_id long, start timestamp, labels array<string>, edges array<array<int>>"
    s = stream.groupBy("user_id").applyInPandasWithState(build, out, "ts array<long>, event_type array<string>, event_id array<long>", "append", "EventTimeTimeout")
    return drained(s).where("user_id <> -1")


def released_batches(stream: DataFrame, release: Callable[[DataFrame, float], DataFrame], eps: float, ledger: Ledger, path: str, disjoint: bool) -> None:
    """Release each batch by foreachBatch. disjoint: every record lives in one batch (closed windows), so batches compose in parallel; else each spends anew and the ledger refuses what exceeds it."""

    def one(batch: DataFrame, number: int) -> None:
        ledger.spend(f"batch {number}", eps, "batches" if disjoint else "", str(number) if disjoint else "")
        release(batch, eps).write.mode("overwrite").parquet(f"{path}/batch={number}")

    marks = new_dir(stream.sparkSession, "release-progress")
    stream.writeStream.foreachBatch(one).option("checkpointLocation", marks).trigger(availableNow=True).start().awaitTermination()
