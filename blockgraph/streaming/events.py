"""Structured Streaming over the events table: windows, dedup, chains, incremental components."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from blockgraph.operators.star import star_components
from blockgraph.storage import drop_path, materialize, work_path

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, files_per_trigger: int | None = None) -> DataFrame:
    """A file stream of events; ``ts`` becomes a timestamp of the session's zone."""
    r = spark.readStream.schema(EVENTS)
    if files_per_trigger:
        r = r.option("maxFilesPerTrigger", files_per_trigger)
    return r.parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def windowed_counts(events: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Events per type and (tumbling or sliding) window; rows later than the watermark are dropped."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def session_sizes(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    s = F.session_window("ts", gap)
    return events.withWatermark("ts", late).groupBy(s.alias("s"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("s.start").alias("start"), "n")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def replies(events: DataFrame, gap: str = "1 hour") -> DataFrame:
    """Stream-stream join: a user's click and the purchase that follows within ``gap``."""
    a = events.where("event_type = 'click'").select("user_id", F.col("ts").alias("at"), F.col("event_id").alias("src")).withWatermark("at", gap)
    b = events.where("event_type = 'purchase'").select(F.col("user_id").alias("buyer"), F.col("ts").alias("then"), F.col("event_id").alias("dst")).withWatermark("then", gap)
    return a.join(b, F.expr(f"user_id = buyer and then >= at and then <= at + interval {gap}")).select("src", "dst")


def chain_edges(events: DataFrame, late: str = "1 hour", idle_days: int = 365) -> DataFrame:
    """(src, dst): each event after the last one of its user, kept in keyed state across batches.

    A user without events for ``idle_days`` of event time is forgotten.
    """

    def follow(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        none = pd.DataFrame({"src": pd.Series([], dtype="int64"), "dst": pd.Series([], dtype="int64")})
        if state.hasTimedOut:
            state.remove()
            yield none
            return
        last = state.get[0] if state.exists else None
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        ids = rows["event_id"].tolist()
        before = [last, *ids[:-1]]
        state.update((ids[-1],))
        until = int(rows["ts"].max().timestamp() * 1000) + idle_days * 86_400_000
        state.setTimeoutTimestamp(max(until, state.getCurrentWatermarkMs() + 1))
        pairs = [(a, b) for a, b in zip(before, ids, strict=True) if a is not None]
        yield pd.DataFrame({"src": pd.Series([p[0] for p in pairs], dtype="int64"), "dst": pd.Series([p[1] for p in pairs], dtype="int64")}) if pairs else none

    keyed = events.withWatermark("ts", late).select("user_id", "ts", "event_id").groupBy("user_id")
    return keyed.applyInPandasWithState(follow, "src long, dst long", "last long", "append", GroupStateTimeout.EventTimeTimeout)


class IncrementalComponents:
    """Components kept under a stream of edges, through ``foreachBatch``.

    Labels lie in ``folder`` as a log: a batch appends the labels it set or moved, under its own
    number, and the last entry of a vertex counts.  A batch's edges are mapped to the labels of their
    ends; the label pairs are closed among themselves, a graph no larger than the batch.  A restarted
    stream goes on from the folder, and a batch that runs again replaces what it wrote.  After
    ``compact_every`` batches the log is folded into one table.
    """

    def __init__(self, spark: SparkSession, folder: str | None = None, compact_every: int = 16) -> None:
        self.spark = spark
        self.folder = folder or work_path(spark, "labels")
        self.compact_every = compact_every

    def batches(self) -> list[tuple[int, bool]]:
        """(number, folded?) of the complete entries of the log, the oldest first."""
        root = self.spark._jvm.org.apache.hadoop.fs.Path(self.folder)
        system = root.getFileSystem(self.spark._jsc.hadoopConfiguration())
        if not system.exists(root):
            return []
        found = []
        for status in system.listStatus(root):
            kind, _, number = status.getPath().getName().partition("-")
            if kind in ("batch", "folded") and system.exists(self.spark._jvm.org.apache.hadoop.fs.Path(status.getPath(), "_SUCCESS")):
                found.append((int(number), kind == "folded"))
        return sorted(found)

    def labels(self, before: int | None = None) -> DataFrame:
        """(vid, component) after all batches, or after those numbered below ``before``."""
        entries = [e for e in self.batches() if before is None or e[0] < before]
        folded = max((n for n, f in entries if f), default=None)
        names = [self._path(n, f) for n, f in entries if (f and n == folded) or (not f and (folded is None or n > folded))]
        if not names:
            return self.spark.createDataFrame([], "vid long, component long")
        log = self.spark.read.schema("vid long, component long, batch long").parquet(*names)
        return log.groupBy("vid").agg(F.max_by("component", "batch").alias("component"))

    def _path(self, number: int, folded: bool = False) -> str:
        return f"{self.folder}/{'folded' if folded else 'batch'}-{number:012d}"

    def update(self, edges: DataFrame, batch_id: int) -> None:
        known = self.labels(batch_id)
        e = edges.where("src is not null and dst is not null").select("src", "dst").distinct()
        a = e.join(known.withColumnRenamed("vid", "src").withColumnRenamed("component", "a"), "src", "left")
        b = a.join(known.withColumnRenamed("vid", "dst").withColumnRenamed("component", "b"), "dst", "left")
        path = work_path(self.spark, "pairs")
        pairs = materialize(b.select("src", "dst", F.coalesce("a", "src").alias("x"), F.coalesce("b", "dst").alias("y")), "pairs", path)
        moves = star_components(pairs, "x", "y").withColumnRenamed("vid", "old").withColumnRenamed("component", "fresh").where("old <> fresh")
        ends = pairs.select(F.col("src").alias("vid")).union(pairs.select("dst")).distinct()
        new = ends.join(known, "vid", "left_anti").select("vid", F.col("vid").alias("component"))
        first = new.join(moves, F.col("component") == F.col("old"), "left").select("vid", F.coalesce("fresh", "component").alias("component"))
        moved = known.join(moves, F.col("component") == F.col("old")).select("vid", F.col("fresh").alias("component"))
        first.union(moved).withColumn("batch", F.lit(batch_id).cast("long")).write.mode("overwrite").parquet(self._path(batch_id))
        drop_path(self.spark, path)
        plain = [n for n, f in self.batches() if not f]
        folded = max((n for n, f in self.batches() if f), default=-1)
        if len([n for n in plain if n > folded]) > self.compact_every:
            # the newest batch stays apart: it may run again
            keep = sorted(plain)[-2]
            self.labels(keep + 1).withColumn("batch", F.lit(keep).cast("long")).write.mode("overwrite").parquet(self._path(keep, True))
            for n, f in self.batches():
                if n < keep or (n == keep and not f):
                    drop_path(self.spark, self._path(n, f))


def run_once(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Drain what the source has into files of the shared folder and return them.

    mode "append" keeps every batch, "complete" the last one, "update" the last row of every key
    batch by batch, told apart by the column ``batch``.
    """
    spark = stream.sparkSession
    folder = work_path(spark, f"stream-{name}")
    columns = stream.columns

    def sink(rows: DataFrame, batch_id: int) -> None:
        rows.withColumn("batch", F.lit(batch_id).cast("long")).write.mode("overwrite").parquet(f"{folder}/rows/{batch_id:012d}")

    q = stream.writeStream.foreachBatch(sink).outputMode(mode).option("checkpointLocation", f"{folder}/log").trigger(availableNow=True).start()
    q.awaitTermination()
    if q.exception() is not None:
        raise q.exception()
    schema = stream.select("*", F.lit(0).cast("long").alias("batch")).schema
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/rows")
    if not path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path):
        return spark.createDataFrame([], schema).select(*columns)
    out = spark.read.schema(schema).option("recursiveFileLookup", True).parquet(f"{folder}/rows")
    if mode == "complete":
        out = out.where(F.col("batch") == out.agg(F.max("batch")).first()[0])
    return out if mode == "update" else out.select(*columns)
