"""Edges from event streams: first sight, windowed degrees, all-time presence, re-fits, joins.

Every function takes a streaming or a static frame of events (ts, user_id, event_type, value,
props), so a replayed stream and its batch twin share the code where streaming allows it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window, functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout


def read_events(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    """A stream over a folder of Parquet files, ts as an instant."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def event_edges(events: DataFrame) -> DataFrame:
    """ts, r (user), s (event type and hour)."""
    return events.select(F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").cast("string").alias("r"), F.concat_ws("@", "event_type", F.hour("ts").cast("string")).alias("s"))


def first_seen(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Each edge once while it stays within the watermark (stream), or once in all (static)."""
    edges = event_edges(events)
    if edges.isStreaming:
        return edges.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["r", "s"])
    return edges.groupBy("r", "s").agg(F.min("ts").alias("ts")).select("ts", "r", "s")


def _marked(events: DataFrame, delay: str) -> DataFrame:
    stamped = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return stamped.withWatermark("ts", delay) if events.isStreaming else stamped


def window_degrees(events: DataFrame, size: str = "1 day", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """start, event_type, n: events by tumbling or sliding window; late rows fall behind the watermark."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return _marked(events, delay).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def session_degrees(events: DataFrame, gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    """start, end, user_id, n: events by session."""
    return _marked(events, delay).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n")


def all_time_presence(events: DataFrame, ttl: str | None = None) -> DataFrame:
    """r, s: each edge when first seen, all time; state keyed by edge, so a busy row spreads out.

    Without ttl the engine's own deduplication keeps the state. ttl: how long an unseen edge is
    remembered, in event time; an edge that is seen again is remembered anew.
    """
    edges = event_edges(events)
    if not ttl:
        return edges.select("r", "s").dropDuplicates(["r", "s"])
    edges = edges.withWatermark("ts", ttl)

    def seen(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        last = max(b["ts"].max() for b in batches)
        if not state.exists:
            yield pd.DataFrame({"r": [key[0]], "s": [key[1]]})
        state.update((int(last.timestamp() * 1000),))
        state.setTimeoutTimestamp(max(int(last.timestamp() * 1000), state.getCurrentWatermarkMs()) + 1)

    return edges.groupBy("r", "s").applyInPandasWithState(seen, "r string, s string", "last long", "append", GroupStateTimeout.EventTimeTimeout)


def refit(events: DataFrame, fit: Callable[[DataFrame, int], None], checkpoint: str, fold: Callable[[DataFrame, int], None] | None = None, every: int = 1):
    """Start a query that re-fits on all edges so far after every `every` batches and folds the batch's rows in between.

    fit gets all edges (r, s, w) seen by then, fold those of the batch, both the batch number. New
    edges of a batch are a folder of their own beside the checkpoint, which a repeated batch
    overwrites, so the result is the same after a restart.
    """
    store = f"{checkpoint.rstrip('/')}-edges"

    def each(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        edges = batch.select("r", "s").distinct()
        former = spark.read.schema("r string, s string, batch long").option("basePath", store).parquet(store).where(F.col("batch") < number) if number else None
        new = edges.join(former, ["r", "s"], "left_anti") if number else edges
        new.write.mode("overwrite").parquet(f"{store}/batch={number}")
        if number % every == 0 or fold is None:
            seen = spark.read.schema("r string, s string, batch long").option("basePath", store).parquet(store).where(F.col("batch") <= number)
            fit(seen.select("r", "s", F.lit(1.0).alias("w")), number)
        else:
            fold(edges.withColumn("w", F.lit(1.0)), number)

    return event_edges(events).writeStream.option("checkpointLocation", checkpoint).foreachBatch(each).start()


def late_rows(query) -> int:
    """Rows that a query has dropped so far as older than its watermark."""
    return sum(int(op["numRowsDroppedByWatermark"]) for p in query.recentProgress for op in p["stateOperators"])


def last_before(events: DataFrame, first: str, then: str, bucket: str = "day") -> DataFrame:
    """user_id, ts, last_ts: each event of one type with the latest one of another type up to it (an as-of join).

    Two levels, so that no user's history has to pass one task in whole: the latest within a bucket
    of time, else the latest of the buckets before, of which there are few."""
    own = events.where(F.col("event_type").isin(first, then)).select("user_id", F.col("ts").cast("timestamp").alias("ts"), (F.col("event_type") == first).alias("is_first"), F.date_trunc(bucket, "ts").alias("bucket"))
    inside = Window.partitionBy("user_id", "bucket").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    near = own.withColumn("near", F.max(F.when(F.col("is_first"), F.col("ts"))).over(inside)).where(~F.col("is_first"))
    ends = own.groupBy("user_id", "bucket").agg(F.max(F.when(F.col("is_first"), F.col("ts"))).alias("end"))
    before = Window.partitionBy("user_id").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    ends = ends.select("user_id", "bucket", F.max("end").over(before).alias("far"))
    return near.join(ends, ["user_id", "bucket"]).select("user_id", "ts", F.coalesce("near", "far").alias("last_ts"))


def with_labels(events: DataFrame, labels: DataFrame) -> DataFrame:
    """Edges with their row's cluster: a stream-static join."""
    rows = labels.where("side = 'r'").select(F.col("id").alias("r"), "cluster")
    return event_edges(events).join(rows, "r", "left")


def followed_by(events: DataFrame, first: str, then: str, within: str = "1 hour") -> DataFrame:
    """user_id, ts, then_ts: events of one type with one of another within an interval (stream-stream)."""
    stamped = _marked(events, within)
    a = stamped.where(F.col("event_type") == first).select("user_id", "ts")
    b = stamped.where(F.col("event_type") == then).select(F.col("user_id").alias("then_user"), F.col("ts").alias("then_ts"))
    return a.join(b, F.expr(f"user_id = then_user AND then_ts > ts AND then_ts <= ts + interval {within}")).select("user_id", "ts", "then_ts")


def aligned_stream(forms: DataFrame, reference: DataFrame, costs) -> DataFrame:
    """site, item, ref, var, cost of streamed forms against static reference forms (item, ref), costs frozen."""
    from copartite.operators.align import align

    pairs = forms.join(reference, "item").select("site", "item", "ref", F.col("form").alias("var"))
    return align(pairs, costs).select("site", "item", "ref", "var", "cost")
