"""Keyword selection: two-proportion z of the click rate with a keyword against the rate without, and the other schemes."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import z_score
from ..operators import TStream


def total_count(acts: DataFrame, ad: str = "ad_id") -> DataFrame:
    """Clicks and examples of each ad."""
    return acts.groupBy(ad).agg(F.sum("y").cast("long").alias("clicks"), F.count(F.lit(1)).alias("shown"))


def total_count_over(acts: DataFrame, h: int) -> TStream:
    """The same as a temporal query, for each interval of h."""
    s = TStream.points(acts, "time").tumble(h)
    return s.group_apply("ad_id", lambda g: g.agg(clicks=("sum", "y"), shown=("count", "y")))


def per_keyword_count(train: DataFrame, ad: str = "ad_id") -> DataFrame:
    """Clicks and examples of each ad with the keyword in the profile (presence, not weight)."""
    return train.where("keyword is not null").groupBy(ad, "keyword").agg(F.sum("y").cast("long").alias("clicks_with"), F.count(F.lit(1)).alias("shown_with"))


def scores(train: DataFrame, totals: DataFrame, support: int = 5, min_nonclick: int = 0, ad: str = "ad_id") -> DataFrame:
    """(ad, keyword, four counts, z) of pairs with the support: that many clicks with and without the keyword (and that many
    examples without a click on either side).  Pairs short of clicks with the keyword go before they meet the totals."""
    counts = per_keyword_count(train, ad).where(F.col("clicks_with") >= support)
    t = counts.join(totals, ad).where(F.col("clicks") - F.col("clicks_with") >= support)
    if min_nonclick:
        miss_with = F.col("shown_with") - F.col("clicks_with")
        t = t.where((miss_with >= min_nonclick) & (F.col("shown") - F.col("clicks") - miss_with >= min_nonclick))
    return t.withColumn("z", z_score(F.col("clicks_with"), F.col("shown_with"), F.col("clicks"), F.col("shown")))


def keyword_elimination(scored: DataFrame, theta: float) -> DataFrame:
    """Pairs at or above the threshold in size; 0 keeps all that have support."""
    return scored if theta == 0 else scored.where(F.abs("z") >= theta)


def top_keywords(scored: DataFrame, k: int, sign: int = 1, ad: str = "ad_id") -> DataFrame:
    """The k strongest keywords of each ad, by sign."""
    z = F.col("z") * sign
    w = Window.partitionBy(ad).orderBy(z.desc(), "keyword")
    return scored.where(z > 0).withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def reduce_training(train: DataFrame, kept: DataFrame, ad: str = "ad_id") -> DataFrame:
    return train.join(kept.select(ad, "keyword"), [ad, "keyword"], "left_semi")


def reduce_training_over(train: DataFrame, kept: TStream, ad: str = "ad_id") -> DataFrame:
    """The same with lists that have lifetimes, as when they are chosen anew at each report: an entry stays if its keyword is
    listed for its ad at the example's time."""
    columns = train.columns
    points = TStream.points(train, "time")
    return points.tsemi(TStream(kept.df.select(ad, "keyword", "le", "re")), [ad, "keyword"]).df.select(*columns)


def popular_keywords(train: DataFrame, n: int, ad: str = "ad_id") -> DataFrame:
    """The n keywords of each ad that occur in most examples."""
    w = Window.partitionBy(ad).orderBy(F.desc("shown_with"), "keyword")
    return per_keyword_count(train, ad).withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= n)


def feature_extraction(train: DataFrame, hierarchy: DataFrame, max_categories: int = 3, ad: str = "ad_id") -> DataFrame:
    """Keywords replaced by their categories: weights times confidences, summed.  hierarchy: (keyword, category, confidence)."""
    w = Window.partitionBy("keyword").orderBy(F.desc("confidence"), "category")
    best = hierarchy.withColumn("__r", F.row_number().over(w)).where(F.col("__r") <= max_categories).drop("__r")
    keys = [c for c in train.columns if c not in ("keyword", "n", "weight")]
    joined = train.join(best, "keyword").groupBy(*keys, "category").agg(F.sum(F.col("weight") * F.col("confidence")).alias("weight"))
    return joined.withColumnRenamed("category", "keyword").withColumn("n", F.lit(1).cast("long")).select(*train.columns)


def modulo_hierarchy(keywords: DataFrame) -> DataFrame:
    """A hierarchy for keywords kwN: by N mod 7, N div 10 and N mod 2, with confidences 0.6, 0.3 and 0.1."""
    k = F.expr("cast(substring(keyword, 3) as int)")
    cats = F.array(*[F.struct(F.concat(F.lit(p), v.cast("string")).alias("category"), F.lit(c).alias("confidence")) for p, v, c in (("c7_", k % 7, 0.6), ("c10_", F.floor(k / 10).cast("int"), 0.3), ("c2_", k % 2, 0.1))])
    return keywords.select("keyword").distinct().select("keyword", F.inline(cats))
