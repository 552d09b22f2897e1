"""Results that a limit inside a job once cut short."""

from pyspark.sql import functions as F

from temporal_engine import streaming
from temporal_engine.targeting import models


def test_stream_meets_the_whole_model(spark, tmp_path):
    n = 1_000_200
    model = spark.range(n).select(F.lit("ad1").alias("ad_id"), F.concat(F.lit("kw"), "id").alias("keyword"), F.col("id").cast("double").alias("weight"))
    # a few entries from every stretch of the table, so that any missing one shows
    spark.range(0, n, 50).select(F.lit("ad1").alias("ad_id"), F.concat(F.lit("kw"), "id").alias("keyword")).write.parquet(str(tmp_path / "feed"))
    feed = spark.readStream.schema("ad_id string, keyword string").parquet(str(tmp_path / "feed"))
    got = streaming.backtest(streaming.with_model(feed, model), "whole_model", str(tmp_path / "cp"))
    assert got.count() == n // 50 and got.agg(F.sum("weight")).first()[0] == sum(range(0, n, 50))


def test_chunks_hold_every_day(spark, tmp_path):
    events = spark.range(65).select(F.col("id").alias("event_id"), F.timestamp_seconds(F.col("id") * 86_400 + 7).cast("timestamp_ntz").alias("ts"))
    assert streaming.write_chunks(events, str(tmp_path / "feed")) == 65
    assert sorted(r.event_id for r in spark.read.parquet(str(tmp_path / "feed")).collect()) == list(range(65))


def test_score_ranks_every_ad(spark):
    n = 10_200
    ads = spark.range(n).select(F.concat(F.lit("ad"), "id").alias("ad_id"), "id")
    bias = ads.select("ad_id", F.lit(models.BIAS).alias("keyword"), (F.col("id") / n - 3).alias("weight"))
    words = ads.select("ad_id", F.concat(F.lit("k"), "id").alias("keyword"), F.lit(5.0).alias("weight"))
    model = bias.unionByName(words).cache()
    own = spark.range(0, n, 50).select(F.concat(F.lit("p"), "id").alias("profile_id"), F.lit(1).alias("time"), F.concat(F.lit("k"), "id").alias("keyword"), F.lit(1.0).alias("weight"))
    none = spark.createDataFrame([("empty", 1, None, None)], "profile_id string, time int, keyword string, weight double")
    best = {r.profile_id: r.ad_id for r in models.score(own.unionByName(none), model, top=1).collect()}
    # each profile's keyword makes one ad best; a profile without any takes the greatest intercept
    assert best == {f"p{i}": f"ad{i}" for i in range(0, n, 50)} | {"empty": f"ad{n - 1}"}


def test_score_equals_predict_as_of_each_time(spark):
    model = spark.createDataFrame([("a", models.BIAS, 0.5, 0, 10), ("a", "k", 1.0, 0, 10), ("a", models.BIAS, -0.5, 10, 20), ("b", models.BIAS, 0.0, 0, 20), ("b", "k", -1.0, 0, 10)], "ad_id string, keyword string, weight double, le long, re long")
    rows = [("p", 5, "k", 2.0), ("q", 15, "k", 2.0), ("r", 25, "k", 2.0), ("s", 5, None, None)]
    profiles = spark.createDataFrame(rows, "profile_id string, time long, keyword string, weight double")
    each = profiles.crossJoin(model.select("ad_id").distinct()).withColumnRenamed("profile_id", "event_id").withColumn("y", F.lit(0))
    want = {(r.event_id, r.ad_id): round(r.prediction, 9) for r in models.predict(each, model).collect()}
    assert {(r.profile_id, r.ad_id): round(r.prediction, 9) for r in models.score(profiles, model, top=9).collect()} == want and len(want) == 6


def test_mllib_fits_every_group(spark, monkeypatch):
    from types import SimpleNamespace

    from pyspark.ml import classification

    class Count:  # the library's place taken by a count of examples: only which models are fitted matters here
        def __init__(self, **_):
            pass

        def fit(self, df):
            return SimpleNamespace(coefficients=[0.0], intercept=1.0)

    monkeypatch.setattr(classification, "LogisticRegression", Count)
    rows = spark.range(1010).select((F.col("id") % 10).cast("string").alias("ad_id"), F.floor(F.col("id") / 10).alias("report"), F.col("id").alias("event_id"), F.lit(1).alias("y"), F.lit("k").alias("keyword"), F.lit(1.0).alias("weight"))
    got = models.fit_lr(rows, engine="mllib", by=("ad_id", "report"))
    assert got.select("ad_id", "report").distinct().count() == 1010


def test_mllib_fits_groups_without_keywords(spark):
    rows = [(i, "a", int(i % 3 == 0), None, None) for i in range(9)] + [(i, "b", i % 2, f"k{i % 3}", 1.0) for i in range(20, 40)]
    train = spark.createDataFrame(rows, "event_id long, ad_id string, y int, keyword string, weight double")
    got = {(r.ad_id, r.keyword): r.weight for r in models.fit_lr(train, engine="mllib").collect()}
    want = {(r.ad_id, r.keyword): r.weight for r in models.fit_lr(train).collect()}
    assert got.keys() == want.keys() and abs(got["a", models.BIAS] - want["a", models.BIAS]) < 1e-6
