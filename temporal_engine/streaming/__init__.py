"""The same questions on live feeds: watermarked windows, stateful running counts, stream joins, back-tests over history.

Timestamps without a zone are cast first; event-time columns need one.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions import micros
from ..sources import CLICK, IMPRESSION, unified_rows


def with_event_time(df: DataFrame, column: str = "ts", delay: str = "1 hour") -> DataFrame:
    return df.withColumn(column, F.col(column).cast("timestamp")).withWatermark(column, delay)


def hop_counts(events: DataFrame, keys: list[str], window: str, hop: str | None = None, column: str = "ts") -> DataFrame:
    """Counts of tumbling or hopping windows, final once the watermark has passed."""
    w = F.window(column, window, hop) if hop else F.window(column, window)
    out = events.groupBy(*keys, w.alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return out.select(*keys, F.unix_micros("w.start").alias("start"), F.unix_micros("w.end").alias("end"), "n")


def session_counts(events: DataFrame, keys: list[str], gap: str, column: str = "ts") -> DataFrame:
    out = events.groupBy(*keys, F.session_window(column, gap).alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return out.select(*keys, F.unix_micros("w.start").alias("start"), F.unix_micros("w.end").alias("end"), "n")


def running_count(events: DataFrame, key: str, window: int | str, column: str = "ts") -> DataFrame:
    """(key, le, re, n): snapshots of a sliding count.  State of a key: edges not yet past the watermark, and the count there.

    A snapshot leaves once the watermark has passed its end, so late events within the delay change nothing that was sent.
    """
    w = micros(window)
    kind = events.schema[key].dataType.simpleString()

    def step(k: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        times, change, live = state.get if state.exists else ([], [], 0)
        edges = dict(zip(times, change, strict=True))
        for pdf in batches:
            for t in pdf["t"]:
                edges[t] = edges.get(t, 0) + 1
                edges[t + w] = edges.get(t + w, 0) - 1
        mark = state.getCurrentWatermarkMs() * 1000
        order, out = sorted(edges), []
        while len(order) > 1 and order[1] <= mark:
            live += edges.pop(order[0])
            if live > 0:
                out.append((k[0], order[0], order[1], live))
            order.pop(0)
        if len(order) == 1 and order[0] <= mark:
            live += edges.pop(order.pop(0))
        if order:
            state.update((order, [edges[t] for t in order], live))
            state.setTimeoutTimestamp(max(order[min(1, len(order) - 1)] // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        elif state.exists:
            state.remove()
        yield pd.DataFrame(out, columns=[key, "le", "re", "n"])

    rows = events.select(key, F.unix_micros(column).alias("t"), column)
    return rows.groupBy(key).applyInPandasWithState(step, f"`{key}` {kind}, le long, re long, n long", "times array<long>, change array<long>, live long", "append", GroupStateTimeout.EventTimeTimeout)


def non_clicks(log: DataFrame, d: str, delay: str = "1 hour") -> DataFrame:
    """Impressions without a click of the same user and ad within d: an outer join of two streams, sent when none can come."""
    at = F.timestamp_micros("time")
    shown = log.where(F.col("stream_id") == IMPRESSION).select("event_id", "user_id", F.col("kw_ad_id").alias("ad_id"), at.alias("shown_at")).withWatermark("shown_at", delay)
    clicks = log.where(F.col("stream_id") == CLICK).select(F.col("user_id").alias("c_user"), F.col("kw_ad_id").alias("c_ad"), at.alias("clicked_at")).withWatermark("clicked_at", delay)
    near = F.expr(f"user_id = c_user AND ad_id = c_ad AND clicked_at >= shown_at AND clicked_at <= shown_at + INTERVAL {micros(d) // 1_000_000} SECONDS")
    return shown.join(clicks, near, "left_outer").where("c_user is null").select("event_id", "user_id", "ad_id")


def unified_stream(spark: SparkSession, folder: str, schema, files: int = 1) -> DataFrame:
    return unified_rows(spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(folder))


def with_model(stream: DataFrame, model: DataFrame, ad: str = "ad_id") -> DataFrame:
    """A stream meets the whole model table as it is at each trigger; broadcast or not by Spark's size check."""
    return stream.join(model, [ad, "keyword"])


def retrain_each(stream: DataFrame, fit: Callable[[DataFrame, int], None], checkpoint: str):
    """fit(batch, number) at each trigger: where models are rebuilt from what has arrived."""
    return stream.writeStream.foreachBatch(fit).option("checkpointLocation", checkpoint)


def dedupe(stream: DataFrame, keys: list[str]) -> DataFrame:
    return stream.dropDuplicatesWithinWatermark(keys)


def backtest(query: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Runs a streaming query over all history that its source holds, then gives what it sent, as a table of files."""
    out = f"{checkpoint}/{name}-sent"
    q = query.writeStream.format("parquet").queryName(name).outputMode(mode).option("path", out).option("checkpointLocation", f"{checkpoint}/{name}").trigger(availableNow=True).start()
    q.awaitTermination()
    if q.exception():
        raise q.exception()
    return query.sparkSession.read.schema(query.schema).parquet(out)


def write_chunks(events: DataFrame, folder: str, shuffle_within: int | None = None, mark_after: str | None = None, files: int | None = None) -> int:
    """The log as a feed: files in the order of time (a file for each day that has events, or so many files), or out of order
    within a bound.  mark_after: a last file holds events of a user -1 that much later, which move the watermark past all others."""
    t = F.unix_micros(F.col("ts").cast("timestamp"))
    at = t if not shuffle_within else t + F.pmod(F.xxhash64("event_id"), F.lit(shuffle_within))
    dealt = events.withColumn("__day", F.floor(at / 86_400_000_000))
    days = [r[0] for r in dealt.select("__day").distinct().orderBy("__day").collect()]
    step = max(1, -(-len(days) // files)) if files else 1
    parts = [days[i : i + step] for i in range(0, len(days), step)]
    for part in parts:
        dealt.where((F.col("__day") >= part[0]) & (F.col("__day") <= part[-1])).drop("__day").coalesce(1).write.mode("append").parquet(folder)
    if mark_after:
        # one of each kind, as filters run before watermarks
        kinds = F.explode(F.array(*[F.struct(F.lit(-1 - i).alias("id"), F.lit(t).alias("kind")) for i, t in enumerate(("view", "click", "purchase"))])).alias("m")
        last = events.agg((F.max("ts") + F.expr(f"INTERVAL {micros(mark_after) // 1_000_000} SECONDS")).alias("ts")).select("ts", kinds)
        columns = {"ts": F.col("ts"), "event_id": F.col("m.id"), "user_id": F.lit(-1), "event_type": F.col("m.kind"), "value": F.lit(0.0), "props": F.lit('{"k": 0}')}
        mark = last.select(*[columns[c].cast(events.schema[c].dataType).alias(c) for c in events.columns])
        mark.coalesce(1).write.mode("append").parquet(folder)
    return len(parts)


def replay(events: DataFrame, query: Callable[[DataFrame], DataFrame], name: str, files: int = 6, mark_after: str = "60 days") -> DataFrame:
    """A live query over the events as a feed with a mark behind its end: all that it sends once everything is final."""
    import uuid

    from ..targeting.models import shared_folder

    spark = events.sparkSession
    root = f"{shared_folder(spark)}/feed-{name}-{uuid.uuid4().hex}"
    write_chunks(events, f"{root}/feed", mark_after=mark_after, files=files)
    log = unified_stream(spark, f"{root}/feed", events.schema, files=2)
    return backtest(query(log), name, root)
