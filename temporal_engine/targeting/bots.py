"""Bot users: more clicks or searches in a sliding window than thresholds allow."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import TStream, joins
from ..operators.lifetimes import END
from ..sources import CLICK, KEYWORD


def bot_list(log: DataFrame, t1: int, t2: int, hop: int, w: int, inclusive: bool = False, distinct: bool = False) -> TStream:
    """(user_id, stream_id, n) while a user is listed.  inclusive: reaching the threshold suffices; distinct: different ads or keywords.

    Clicks and searches are one tagged row set, so both counts share the shuffle by user.
    """
    s = TStream.points(log.where(F.col("stream_id").isin(CLICK, KEYWORD)).select("user_id", "stream_id", "kw_ad_id", "time"), "time")
    hopped = s.hop(hop, w)
    if distinct:
        counted = hopped.group_apply(["user_id", "stream_id"], lambda g: g.agg(n=("distinct", "kw_ad_id")))
    else:
        by_user = TStream(hopped.df.repartition("user_id"), ("user_id", "stream_id"))
        counted = TStream(_count_in_place(by_user.df))
    limit = F.when(F.col("stream_id") == CLICK, F.lit(t1)).otherwise(F.lit(t2))
    return counted.where(F.col("n") >= limit if inclusive else F.col("n") > limit)


def _count_in_place(df: DataFrame) -> DataFrame:
    """A count within (user, stream) of rows that are already dealt by user: no further exchange."""
    from pyspark.sql import Window

    from ..operators.snapshots import edges

    keys = ["user_id", "stream_id"]
    w = Window.partitionBy(*keys).orderBy("t")
    e = edges(df, keys, {})
    return e.select(*keys, F.col("t").alias("le"), F.lead("t").over(w).alias("re"), F.sum("__n").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("n")).where("n > 0 and re is not null")


def eliminate(log: DataFrame, bots: TStream, retroactive: bool = False) -> DataFrame:
    """The log without events of users that are listed then; retroactive: without all events of users ever listed."""
    marks = bots.df.select("user_id", "le", "re")
    if retroactive:
        marks = marks.groupBy("user_id").agg(F.lit(-END).alias("le"), F.lit(END).alias("re"))
    points = log.withColumns({"le": F.col("time"), "re": F.col("time") + 1})
    return joins.hit(points, marks, ["user_id"], keep=False).drop("le", "re")


def bot_report(log: DataFrame, bots: TStream) -> DataFrame:
    """Users, users ever listed, clicks and searches, and those of listed users."""
    users = log.groupBy("user_id").agg(F.count(F.when(F.col("stream_id").isin(CLICK, KEYWORD), 1)).alias("acts"))
    listed = bots.df.select("user_id").distinct().withColumn("listed", F.lit(1))
    both = users.join(listed, "user_id", "left")
    flag = F.coalesce("listed", F.lit(0))
    return both.agg(F.count(F.lit(1)).alias("users"), F.sum(flag).alias("bot_users"), F.sum("acts").alias("acts"), F.coalesce(F.sum(flag * F.col("acts")), F.lit(0)).alias("bot_acts"))
