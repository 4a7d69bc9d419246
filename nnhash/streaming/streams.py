"""Structured Streaming around an index: appends, drift monitors, online searches, per-segment drift state."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState

from ..operators.boost import should_refresh
from ..operators.index import Index, index_rows
from ..operators.search import query_codes, verify
from ..operators.exact import ranked


def append_index(stream: DataFrame, index: Index, path: str, checkpoint: str, available_now: bool = True):
    """Writes index rows of arriving (id, vec) under ``path``, partitioned by table. A batch has its own folder that
    a retry overwrites, so a batch that is run again leaves no second copy."""

    def each(batch: DataFrame, number: int) -> None:
        rows = index_rows(batch, index.family, index.layout, index.buckets).withColumn("family_version", F.lit(index.version))
        rows.write.mode("overwrite").partitionBy("table_no").parquet(f"{path}/batch={number}")

    w = stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint)
    return (w.trigger(availableNow=True) if available_now else w.trigger(processingTime="10 seconds")).start()


def with_time(events: DataFrame) -> DataFrame:
    """Given timestamps have no zone; watermarks need one (UTC)."""
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def drift_monitor(events: DataFrame, watermark: str | None = "1 hour", window: str = "1 day", slide: str | None = None, gap: str | None = None, key: str = "event_type", value: str = "value") -> DataFrame:
    """(start, key, n, mean, dev): windowed statistics of a value, tumbling, sliding or by sessions; late rows beyond
    the watermark are dropped. Works on streams and, without effect of the watermark, on tables; no watermark is set
    where it is None, as for a stream that has one."""
    w = F.session_window("ts", gap) if gap else F.window("ts", window, slide) if slide else F.window("ts", window)
    e = with_time(events) if watermark else events
    e = e.withWatermark("ts", watermark) if e.isStreaming and watermark else e
    return e.groupBy(w.alias("w"), F.col(key).alias("key")).agg(F.count("*").alias("n"), F.avg(value).alias("mean"), F.stddev_pop(value).alias("dev")).select(F.col("w.start").alias("start"), "key", "n", "mean", "dev")


def without_repeats(events: DataFrame, watermark: str = "1 hour", key: str = "event_id") -> DataFrame:
    e = with_time(events)
    return e.withWatermark("ts", watermark).dropDuplicatesWithinWatermark([key]) if e.isStreaming else e.dropDuplicates([key])


def change_counts(events: DataFrame, n: int, threshold: float = 0.02, window: str = "1 day") -> DataFrame:
    """(start, changed, refresh): changed users in each window, and whether they are enough for one plane swap."""
    e = with_time(events)
    e = e.withWatermark("ts", "1 hour") if e.isStreaming else e
    out = e.groupBy(F.window("ts", window).alias("w")).agg(F.approx_count_distinct("user_id", 0.01).alias("changed") if e.isStreaming else F.countDistinct("user_id").alias("changed"))
    return out.select(F.col("w.start").alias("start"), "changed", (F.col("changed") / float(n) >= threshold).alias("refresh"))


def online_search(index: Index, objects: DataFrame, k: int, sink: str, checkpoint: str, stream: DataFrame, probes: int = 1, metric: str = "l2"):
    """Answers a stream of (qid, qvec) against the static index, batch by batch; only rows of the index's own family
    version are joined."""

    def each(batch: DataFrame, number: int) -> None:
        codes = query_codes(index, batch, probes)
        hits = index.rows.join(F.broadcast(codes), ["table_no", "bucket"]).select("qid", "id").distinct()
        ranked(verify(hits, objects, batch, metric), k).write.mode("overwrite").parquet(f"{sink}/batch={number}")

    return stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def segment_drift(events: DataFrame) -> DataFrame:
    """(event_type, n, mean): running state per segment, by a stateful pandas operator."""

    def step(key, batches, state: GroupState):
        n, total = state.get if state.exists else (0, 0.0)
        for b in batches:
            n, total = n + len(b), total + float(b["value"].sum())
        state.update((n, total))
        yield pd.DataFrame({"event_type": [key[0]], "n": [n], "mean": [total / n if n else np.nan]})

    return events.groupBy("event_type").applyInPandasWithState(step, "event_type string, n long, mean double", "n long, total double", "update", "NoTimeout")


def late_events(events: DataFrame, watermark_s: int) -> DataFrame:
    """How many rows of a table a watermark of so many seconds would call late, in the order of event ids. Ids are
    cut into a thousand ranges: the latest time before a range comes from the ranges' maxima, that within a range
    from its own rows, so no task sees more than a range."""
    from pyspark.sql import Window

    t = with_time(events).select(F.unix_micros("ts").alias("t"), "event_id")
    ends = t.agg(F.min("event_id"), F.max("event_id")).first()
    step = ((ends[1] or 0) - (ends[0] or 0)) // 1000 + 1
    t = t.withColumn("part", F.floor((F.col("event_id") - F.lit(ends[0] or 0)) / step))
    earlier = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row a range
    tops = t.groupBy("part").agg(F.max("t").alias("top")).select("part", F.max("top").over(earlier).alias("earlier"))
    seen = Window.partitionBy("part").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    t = t.join(F.broadcast(tops), "part", "left").withColumn("before", F.greatest(F.max("t").over(seen), "earlier"))
    return t.agg(F.count("*").alias("n"), F.sum((F.col("t") < F.col("before") - watermark_s * 1_000_000).cast("long")).alias("late"))


__all__ = ["append_index", "change_counts", "drift_monitor", "late_events", "online_search", "segment_drift", "should_refresh", "with_time", "without_repeats"]
