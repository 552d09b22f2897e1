"""Partitioning by time: overlapping spans, disjoint ranges with carried totals, and one task, for queries without a key."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import _exact_floor, micros, span_ids
from . import snapshots
from .stream import TStream


def by_time(streams: TStream | list[TStream], width: int | str, back: int | str, plan: Callable[..., TStream], origin: int = 0, coalesce: list[str] | None = None, ahead: int = 0, rows: str = "cut") -> TStream:
    """The plan on spans of time: span i gets every event that has a say on its instants, and answers for its own width.

    back, ahead: how far behind its last instant, and before its first, an event has a say through the plan (a window looks
    back, an input shifted into the past looks ahead; of stacked ones: their sums).  Lifetimes of the inputs count by
    themselves.  rows: 'cut' leaves pieces cut at span borders (coalesce names the values that make all touching pieces one);
    'stitch' puts those together that were cut there, so snapshots are those of a run without spans; 'whole', for plans whose
    rows have the lifetimes of events, gives each row in the span where it begins, uncut.
    """
    own = streams if isinstance(streams, list) else [streams]
    width, back = micros(width), micros(back)
    dealt = [TStream(s.df.withColumn("span_id", F.explode(span_ids(F.col("le"), F.col("re"), width, back, ahead, origin))), ("span_id",), s.width) for s in own]
    out = plan(*dealt).df
    start = F.col("span_id") * F.lit(width) + F.lit(origin)
    end = start + F.lit(width)
    if rows == "whole":
        return TStream(out.where((F.col("le") >= start) & (F.col("le") < end)).drop("span_id"))
    flags = {"__from": F.col("le") < start, "__on": F.col("re") > end} if rows == "stitch" else {}
    clipped = out.withColumns(flags | {"le": F.greatest(F.col("le"), start), "re": F.least(F.col("re"), end)}).where("le < re").drop("span_id")
    if rows == "stitch":
        return TStream(_stitched(clipped))
    result = TStream(clipped)
    return result.coalesce_adjacent(*coalesce) if coalesce else result


def _stitched(pieces: DataFrame) -> DataFrame:
    """Pieces of equal payload of which one goes on where the next has come from become one; at most two a span and payload are cut."""
    payload = [c for c in pieces.columns if c not in ("le", "re", "__from", "__on")]
    w = Window.partitionBy(*payload).orderBy("le", "re")
    goes_on = F.col("__from") & F.lag("__on").over(w) & (F.lag("re").over(w) == F.col("le"))
    cut = pieces.where("__from or __on").withColumn("__new", F.when(F.coalesce(goes_on, F.lit(False)), 0).otherwise(1))
    cut = cut.withColumn("__i", F.sum("__new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    whole = cut.groupBy(*payload, "__i").agg(F.min("le").alias("le"), F.max("re").alias("re"))
    columns = [*payload, "le", "re"]
    return pieces.where("not __from and not __on").select(*columns).union(whole.select(*columns))


def replication(width: int | str, overlap: int | str) -> float:
    """Copies of an event on average."""
    return 1 + micros(overlap) / micros(width)


def choose_span(length: int | str, overlap: int | str, cores: int, rate: float = 1.0, task_cost: float = 1.0) -> int:
    """Width with the least time: copied work over the tasks that run at once, and a fixed cost of each task.

    rate: seconds to process a second of the log once.  Widths tried are the overlap times a power of the root of two.
    """
    length, overlap = micros(length), micros(overlap)

    def seconds(w: float) -> float:
        spans = max(1.0, length / w)
        at_once = min(cores, spans)
        return (1 + overlap / w) * (length / 1e6) * rate / at_once + task_cost * spans / cores

    return int(min((overlap * 2 ** (k / 2) for k in range(-12, 40)), key=seconds))


def global_count(s: TStream, strategy: str = "carry", width: int | str = "60 min", name: str = "n", origin: int = 0) -> TStream:
    """A count over all events, with no key.

    single: one task runs along all of time.  spans: overlapping spans.  carry: disjoint ranges of the edges; each range's
    sum is carried into the later ones, so nothing is copied (only for counts and sums).
    """
    if strategy == "single":
        return s.count(name)
    if strategy == "spans":
        return by_time(TStream(s.df, (), s.width), width, 0, lambda t: t.count(name), origin, rows="stitch")
    width = micros(width)
    e = snapshots.edges(s.df, [], {}).withColumn("cell", _exact_floor(F.col("t") - F.lit(origin), width))
    cells = e.groupBy("cell").agg(F.sum("__n").alias("net"), F.min("t").alias("first"))
    # one row for each range of time that holds an edge
    order = Window.orderBy("cell")
    carried = cells.select(F.col("cell").alias("c"), F.coalesce(F.sum("net").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"), F.lead("first").over(order).alias("next"))
    w = Window.partitionBy("cell").orderBy("t")
    run = e.join(carried, F.col("cell") == F.col("c")).select(F.col("t").alias("le"), F.coalesce(F.lead("t").over(w), F.col("next")).alias("re"), (F.col("before") + F.sum("__n").over(w.rowsBetween(Window.unboundedPreceding, 0))).alias(name))
    return TStream(run.where(f"re is not null and {name} > 0"))


def hot_key_count(s: TStream, keys: list[str], width: int | str, name: str = "n") -> TStream:
    """The carry strategy within keys: few keys with very many events each spread over (key, range of time)."""
    width = micros(width)
    e = snapshots.edges(s.df, keys, {}).withColumn("cell", _exact_floor(F.col("t"), width))
    cells = e.groupBy(*keys, "cell").agg(F.sum("__n").alias("net"), F.min("t").alias("first"))
    order = Window.partitionBy(*keys).orderBy("cell")
    carried = cells.select(*keys, "cell", F.coalesce(F.sum("net").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"), F.lead("first").over(order).alias("next"))
    w = Window.partitionBy(*keys, "cell").orderBy("t")
    run = e.join(carried, [*keys, "cell"]).select(*keys, F.col("t").alias("le"), F.coalesce(F.lead("t").over(w), F.col("next")).alias("re"), (F.col("before") + F.sum("__n").over(w.rowsBetween(Window.unboundedPreceding, 0))).alias(name))
    return TStream(run.where(f"re is not null and {name} > 0"), ())
