"""Training examples: clicks and non-clicks with the user's profile as of then."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import decay
from ..operators import TStream
from ..sources import CLICK, IMPRESSION, KEYWORD


def _stream(log: DataFrame, stream: int, target: str) -> TStream:
    return TStream.points(log.where(F.col("stream_id") == stream).select("event_id", "user_id", F.col("kw_ad_id").alias(target), "time"), "time")


def non_clicks(log: DataFrame, d: int, match: tuple[str, ...] = ("user_id", "ad_id")) -> TStream:
    """Impressions that no click of the same user (and ad) follows within d."""
    clicks = _stream(log, CLICK, "ad_id").extend_back(d)
    clicks = TStream(clicks.df.select(*match, "le", "re"))
    return _stream(log, IMPRESSION, "ad_id").tanti(clicks, list(match))


def activities(log: DataFrame, d: int, match: tuple[str, ...] = ("user_id", "ad_id"), attribute_to: str = "click") -> TStream:
    """(event_id, user_id, ad_id, time, y): clicks (1) and non-clicks (0).  attribute_to 'impression': a click counts at the
    time of the latest impression of its user and ad within d before it, where there is one."""
    clicks = _stream(log, CLICK, "ad_id")
    if attribute_to == "impression":
        shown = _stream(log, IMPRESSION, "ad_id").df.withColumn("shown", F.col("le")).select("user_id", "ad_id", "shown", "le", F.lead("le", 1, (1 << 62) - 1).over(Window.partitionBy("user_id", "ad_id").orderBy("le", "event_id")).alias("re")).where("le < re")
        seen = clicks.as_of(TStream(shown), ["user_id", "ad_id"], ["shown"])
        at = F.when(F.col("time") - F.col("shown") <= d, F.col("shown")).otherwise(F.col("time"))
        clicks = TStream(seen.df.withColumn("time", at).drop("shown").withColumns({"le": F.col("time"), "re": F.col("time") + 1}), width=1)
    return clicks.with_cols(y=F.lit(1)).union(non_clicks(log, d, match).with_cols(y=F.lit(0)))


def profiles(log: DataFrame, tau: int, keys: tuple[str, ...] = ("user_id", "keyword")) -> TStream:
    """(user_id, keyword, n): how often a user searched a keyword in the last tau, for all of time."""
    return _stream(log, KEYWORD, "keyword").window(tau).group_apply(list(keys), lambda g: g.count("n"))


#: Weights of a dimension from its count (and its examples' total).
WEIGHTS = {"count": lambda: F.col("n").cast("double"), "binary": lambda: F.lit(1.0), "log": lambda: F.log1p(F.col("n").cast("double")), "tf": lambda: F.col("n") / F.sum("n").over(Window.partitionBy("event_id"))}


def training_data(log: DataFrame, tau: int, d: int, plan: str = "direct", keep_empty: bool = False, strict_before: bool = False, attribute_to: str = "click", weight: str = "count", half_life: int | None = None, match: tuple[str, ...] = ("user_id", "ad_id"), partitions: int | None = None) -> DataFrame:
    """(event_id, user_id, ad_id, time, y, keyword, n, weight), a row for each keyword of an example's profile.

    direct: examples meet the raw searches of the last tau on the user, all in one partitioning; the profile stream is never
    built.  one_key and two_key: examples meet the profile stream, partitioned by user, or by (user, keyword) and again by
    user.  strict_before: searches of the same instant don't count.  weight 'exp' and 'linear' fade with age (direct only).
    """
    acts = activities(log, d, match, attribute_to).df.select("event_id", "user_id", "ad_id", F.col("le").alias("time"), "y")
    lag = 1 if strict_before else 0
    if plan == "direct":
        words = log.where(F.col("stream_id") == KEYWORD).select(F.col("user_id").alias("w_user"), F.col("kw_ad_id").alias("keyword"), F.col("time").alias("at"))
        if partitions:
            acts, words = acts.repartition(partitions, "user_id"), words.repartition(partitions, "w_user")
        near = (F.col("user_id") == F.col("w_user")) & (F.col("at") > F.col("time") - tau - lag) & (F.col("at") <= F.col("time") - lag)
        pairs = acts.join(words, near)
        keys = ["user_id", "event_id", "ad_id", "time", "y", "keyword"]
        if weight in ("exp", "linear"):
            w = F.sum(decay(F.col("time") - F.col("at"), half_life or tau // 2, weight, tau))
            out = pairs.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), w.alias("weight"))
        else:
            out = pairs.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).withColumn("weight", WEIGHTS[weight]())
    else:
        words = _stream(log, KEYWORD, "keyword").window(tau)
        first = ["user_id", "keyword"] if plan == "two_key" else ["user_id"]
        dealt = words.df.repartition(partitions, *first) if partitions else words.df.repartition(*first)
        from ..operators.snapshots import edges

        w = Window.partitionBy("user_id", "keyword").orderBy("t")
        e = edges(dealt, ["user_id", "keyword"], {})
        p = e.select("user_id", "keyword", F.col("t").alias("le"), F.lead("t").over(w).alias("re"), F.sum("__n").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("n")).where("n > 0 and re is not null")
        if plan == "two_key":
            p = p.repartition(partitions, "user_id") if partitions else p.repartition("user_id")
        own = acts.repartition(partitions, "user_id") if partitions else acts.repartition("user_id")
        joined = own.join(p.withColumnRenamed("user_id", "p_user"), (F.col("user_id") == F.col("p_user")) & (F.col("le") <= F.col("time") - lag) & (F.col("time") - lag < F.col("re")))
        out = joined.select("user_id", "event_id", "ad_id", "time", "y", "keyword", "n").withColumn("weight", WEIGHTS[weight]())
    out = out.select("event_id", "user_id", "ad_id", "time", "y", "keyword", "n", "weight")
    if keep_empty:
        out = acts.join(out.select("event_id", "keyword", "n", "weight"), "event_id", "left").select(*out.columns)
    return out


def packed(train: DataFrame) -> DataFrame:
    """One row an example, its profile as a map."""
    entry = F.when(F.col("keyword").isNotNull(), F.struct("keyword", "weight"))
    return train.groupBy("event_id", "user_id", "ad_id", "time", "y").agg(F.map_from_entries(F.filter(F.collect_list(entry), lambda x: x.isNotNull())).alias("features"))


def split(df: DataFrame, by: str = "time", at: int | None = None, share: float = 0.5, seed: int = 1, key: str = "event_id", time: str = "time") -> tuple[DataFrame, DataFrame]:
    """Two parts: before and from an instant on, or by a hash of the key."""
    if by == "time":
        if at is None:
            raise ValueError("a split by time needs its instant")
        return df.where(F.col(time) < at), df.where(F.col(time) >= at)
    from ..functions import seeded_share

    part = seeded_share(seed, key)
    return df.where(part < share), df.where(part >= share)


def top_ads(log: DataFrame, n: int = 10) -> DataFrame:
    """The log with impressions and clicks of the n most clicked ads only; n is small, so their list is broadcast."""
    best = log.where(F.col("stream_id") == CLICK).groupBy("kw_ad_id").agg(F.count(F.lit(1)).alias("c")).orderBy(F.desc("c"), "kw_ad_id").limit(n).select(F.col("kw_ad_id").alias("best"))
    ads = log.where(F.col("stream_id") != KEYWORD).join(F.broadcast(best), F.col("kw_ad_id") == F.col("best"), "left_semi")
    return ads.unionByName(log.where(F.col("stream_id") == KEYWORD))


def ad_similarity(log: DataFrame) -> DataFrame:
    """(ad_a, ad_b, cosine) of the sets of users that clicked."""
    pairs = log.where(F.col("stream_id") == CLICK).select("user_id", F.col("kw_ad_id").alias("ad")).distinct()
    sizes = pairs.groupBy("ad").agg(F.count(F.lit(1)).alias("s"))
    both = pairs.toDF("user_id", "ad_a").join(pairs.toDF("user_id", "ad_b"), "user_id").where("ad_a < ad_b").groupBy("ad_a", "ad_b").agg(F.count(F.lit(1)).alias("common"))
    return both.join(sizes.toDF("ad_a", "sa"), "ad_a").join(sizes.toDF("ad_b", "sb"), "ad_b").select("ad_a", "ad_b", "common", (F.col("common") / F.sqrt(F.col("sa") * F.col("sb"))).alias("cosine"))
