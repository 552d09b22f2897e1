"""Running counts without temporal operators: a set-oriented self-join, and a hand-written pass with a queue."""

from __future__ import annotations

from collections import deque
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def self_join_running_count(clicks: DataFrame, w: int, corrected: bool = True) -> DataFrame:
    """(ad_id, time, n) at each click.  Not corrected: without the upper bound on time, so later clicks count as well.

    Without that bound nearly every two clicks of an ad are a pair, so these are counted, not made: clicks of an instant are
    one row with their number, and a frame that only grows, from the last click back, has the number of their partners.
    """
    if not corrected:
        each = clicks.where("ad_id is not null and time is not null").groupBy("ad_id", "time").agg(F.count(F.lit(1)).alias("c"))
        partners = Window.partitionBy("ad_id").orderBy(F.desc("time")).rangeBetween(Window.unboundedPreceding, w - 1)
        return each.select("ad_id", "time", (F.col("c") * F.sum("c").over(partners)).alias("n")).where("n > 0")
    b = clicks.select(F.col("ad_id").alias("b_ad"), F.col("time").alias("b_time"))
    near = (F.col("ad_id") == F.col("b_ad")) & (F.col("b_time") > F.col("time") - F.lit(w)) & (F.col("b_time") <= F.col("time"))
    return clicks.join(b, near).groupBy("ad_id", "time").agg(F.count(F.lit(1)).alias("n"))


def deque_running_count(clicks: DataFrame, w: int) -> DataFrame:
    """(ad_id, time, n) at each click, by one ordered pass over each partition; it reports at arrivals only."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        ad, live, out = None, deque(), []
        for pdf in batches:
            for a, t in zip(pdf.ad_id, pdf.time, strict=True):
                if a != ad:
                    ad, live = a, deque()
                while live and live[0] <= t - w:
                    live.popleft()
                live.append(t)
                out.append((a, t, len(live)))
            yield pd.DataFrame(out, columns=["ad_id", "time", "n"])
            out = []

    return clicks.select("ad_id", "time").repartition("ad_id").sortWithinPartitions("ad_id", "time").mapInPandas(run, "ad_id string, time long, n long")
