"""Measures: click rates, lift, coverage, dimensions, memory, and validity of the selection."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def ctr(acts: DataFrame, *by: str) -> DataFrame:
    out = acts.groupBy(*by).agg(F.sum("y").cast("long").alias("clicks"), F.count(F.lit(1)).alias("shown"))
    return out.withColumn("ctr", F.col("clicks") / F.col("shown"))


def dimensionality(scored: DataFrame, thetas: tuple[float, ...], ad: str = "ad_id") -> DataFrame:
    """(ad, theta, kept): keywords left at each threshold."""
    rows = scored.select(ad, F.explode(F.array(*[F.when((F.lit(t) == 0) | (F.abs("z") >= t), F.lit(float(t))) for t in thetas])).alias("theta"))
    return rows.where("theta is not null").groupBy(ad, "theta").agg(F.count(F.lit(1)).alias("kept"))


def example_sets(train: DataFrame, scored: DataFrame, theta: float, ad: str = "ad_id") -> DataFrame:
    """Clicks, examples, rate and lift of the examples with at least one positive or negative keyword and with only such.

    Base: examples with a kept keyword.  So those with a negative one and those with only positive ones make up all.
    """
    kept = scored.where(F.abs("z") >= theta).select(ad, "keyword", F.signum("z").alias("s"))
    each = train.join(kept, [ad, "keyword"]).groupBy(ad, "event_id", "y").agg(F.max(F.when(F.col("s") > 0, 1).otherwise(0)).alias("pos"), F.max(F.when(F.col("s") < 0, 1).otherwise(0)).alias("neg"))
    sets = F.array(F.lit("all"), F.when(F.col("pos") == 1, F.lit("some_positive")), F.when(F.col("neg") == 1, F.lit("some_negative")), F.when(F.col("neg") == 0, F.lit("only_positive")), F.when(F.col("pos") == 0, F.lit("only_negative")))
    rows = each.select(ad, "y", F.explode(sets).alias("example_set")).where("example_set is not null")
    out = rows.groupBy(ad, "example_set").agg(F.sum("y").cast("long").alias("clicks"), F.count(F.lit(1)).alias("shown")).withColumn("ctr", F.col("clicks") / F.col("shown"))
    base = F.max(F.when(F.col("example_set") == "all", F.col("ctr"))).over(Window.partitionBy(ad))
    return out.withColumns({"lift_abs": F.col("ctr") - base, "lift_rel": F.when(base > 0, (F.col("ctr") - base) / base)})


def lift_curve(predicted: DataFrame, thresholds: list[float], prediction: str = "prediction", *by: str) -> DataFrame:
    """(threshold, coverage, ctr, lift_abs, lift_rel): examples whose prediction is at least the threshold."""
    cells = predicted.select(*by, F.col("y"), F.explode(F.array(*[F.when(F.col(prediction) >= t, F.lit(float(t))) for t in thresholds])).alias("threshold")).where("threshold is not null")
    part = cells.groupBy(*by, "threshold").agg(F.sum("y").alias("c"), F.count(F.lit(1)).alias("n"))
    whole = predicted.groupBy(*by).agg(F.sum("y").alias("c0"), F.count(F.lit(1)).alias("n0"))
    both = part.join(whole, list(by)) if by else part.join(F.broadcast(whole))
    rate, base = F.col("c") / F.col("n"), F.col("c0") / F.col("n0")
    return both.select(*by, "threshold", (F.col("n") / F.col("n0")).alias("coverage"), rate.alias("ctr"), (rate - base).alias("lift_abs"), F.when(base > 0, (rate - base) / base).alias("lift_rel"))


def lift_by_coverage(predicted: DataFrame, shares: list[float], prediction: str = "prediction") -> DataFrame:
    """(coverage, ctr, lift_abs, lift_rel) of the examples with the highest predictions that make up each share of all.

    Cut-offs are quantiles of the predictions; examples that tie with one are in.
    """
    cuts = predicted.agg(F.percentile_approx(prediction, F.array(*[F.lit(max(0.0, 1 - s)) for s in shares]), 100_000).alias("c")).first()["c"] or []
    return lift_curve(predicted, [float(c) for c in cuts], prediction).distinct() if cuts else lift_curve(predicted, [0.0], prediction)


def lift_auc(curve: DataFrame, *by: str) -> DataFrame:
    """Area under lift against coverage, by trapezoids from coverage 0 on (lift there: that of the least coverage)."""
    w = Window.partitionBy(*by).orderBy("coverage", F.desc("threshold"))
    before, lift = F.lag("coverage", 1, 0.0).over(w), F.coalesce(F.lag("lift_abs").over(w), F.col("lift_abs"))
    return curve.withColumn("__a", (F.col("coverage") - before) * (F.col("lift_abs") + lift) / 2).groupBy(*by).agg(F.sum("__a").alias("auc"))


def lift_at(curve: DataFrame, coverage: float, *by: str) -> DataFrame:
    """The lift at the largest coverage not above the one given."""
    return curve.where(F.col("coverage") <= coverage).groupBy(*by).agg(F.max_by("lift_abs", "coverage").alias("lift_abs"), F.max_by("lift_rel", "coverage").alias("lift_rel"))


def avg_entries(train: DataFrame, examples: DataFrame) -> DataFrame:
    """Mean profile entries over all examples, those left without any included."""
    return train.where("keyword is not null").agg(F.count(F.lit(1)).alias("entries")).join(F.broadcast(examples.agg(F.count(F.lit(1)).alias("examples")))).select("entries", "examples", (F.col("entries") / F.col("examples")).alias("avg_entries"))


def null_rate(scored: DataFrame, theta: float) -> DataFrame:
    """Share of pairs above the threshold: about the level of significance where outcomes don't depend on keywords."""
    return scored.where("z is not null").agg(F.avg((F.abs("z") > theta).cast("double")).alias("share"), F.count(F.lit(1)).alias("pairs"))
