import pytest
from conftest import DATA
from pyspark.sql import functions as F

from temporal_engine import streaming, workloads
from temporal_engine.sources import load, unified_log
from temporal_engine.targeting import training

HOUR = 3600 * 1_000_000


@pytest.fixture(scope="module")
def feeds(spark, tmp_path_factory):
    events = load(spark, f"{DATA}/sf0.001", "events")
    root = tmp_path_factory.mktemp("feed")
    streaming.write_chunks(events, f"{root}/ordered", mark_after="60 days")
    streaming.write_chunks(events, f"{root}/shuffled", shuffle_within=HOUR, mark_after="60 days")
    return root, events.schema


@pytest.mark.parametrize("kind", ["ordered", "shuffled"])
def test_running_count_equals_batch(spark, feeds, tmp_path, kind):
    root, schema = feeds
    log = streaming.unified_stream(spark, f"{root}/{kind}", schema, files=5).where("stream_id = 1").select(F.col("kw_ad_id").alias("ad_id"), F.timestamp_micros("time").alias("ts"))
    got = streaming.backtest(streaming.running_count(streaming.with_event_time(log, delay="2 days"), "ad_id", "6 hours"), f"rc_{kind}", str(tmp_path / "cp"))
    rows = {tuple(r) for r in got.select("ad_id", "le", "re", "n").collect()}
    batch = {tuple(r) for r in workloads.running_click_count(spark, f"{DATA}/sf0.001").collect()}
    assert rows == batch


def test_hop_counts_equal_batch(spark, feeds, tmp_path):
    root, schema = feeds
    stream = streaming.with_event_time(spark.readStream.schema(schema).option("maxFilesPerTrigger", 5).parquet(f"{root}/ordered"))
    got = streaming.backtest(streaming.hop_counts(stream, ["user_id"], "1 day", "6 hours"), "hops", str(tmp_path / "cp"))
    batch = streaming.hop_counts(spark.read.schema(schema).parquet(f"{root}/ordered").withColumn("ts", F.col("ts").cast("timestamp")), ["user_id"], "1 day", "6 hours")
    # the mark's own windows stay open
    assert {tuple(r) for r in got.collect()} == {tuple(r) for r in batch.where("user_id >= 0").collect()}


def test_non_clicks_equal_batch(spark, feeds, tmp_path):
    root, schema = feeds
    log = streaming.unified_stream(spark, f"{root}/shuffled", schema, files=5)
    got = streaming.backtest(streaming.non_clicks(log, "1 day", "2 hours"), "missed", str(tmp_path / "cp"))
    batch = {r.event_id for r in training.non_clicks(unified_log(spark, f"{DATA}/sf0.001"), 24 * HOUR).df.collect()}
    rows = {r.event_id for r in got.collect()}
    assert rows == batch


def test_sessions_models_retraining_and_dedupe_live(spark, feeds, tmp_path):
    root, schema = feeds
    stream = lambda: streaming.with_event_time(spark.readStream.schema(schema).option("maxFilesPerTrigger", 10).parquet(f"{root}/ordered"))
    table = spark.read.schema(schema).parquet(f"{root}/ordered").withColumn("ts", F.col("ts").cast("timestamp"))
    got = streaming.backtest(streaming.session_counts(stream(), ["user_id"], "6 hours"), "sessions", str(tmp_path / "s"))
    want = streaming.session_counts(table, ["user_id"], "6 hours").where("user_id >= 0")
    assert {tuple(r) for r in got.collect()} == {tuple(r) for r in want.collect()}
    twice = stream().select("event_id", "ts").union(stream().select("event_id", "ts"))
    once = streaming.backtest(streaming.dedupe(twice, ["event_id"]), "once", str(tmp_path / "d"))
    assert once.count() == once.select("event_id").distinct().count() == table.count()
    model = spark.createDataFrame([(f"ad{a}", f"kw{k}", 1.0) for a in range(3) for k in range(50)], "ad_id string, keyword string, w double")
    words = stream().select(F.lit("ad1").alias("ad_id"), F.concat(F.lit("kw"), F.get_json_object("props", "$.k")).alias("keyword"))
    joined = streaming.backtest(streaming.with_model(words, model), "scored", str(tmp_path / "m"))
    assert joined.count() == table.where(F.get_json_object("props", "$.k").cast("int") < 50).count()
    seen = []
    q = streaming.retrain_each(stream(), lambda batch, number: seen.append(batch.count()), str(tmp_path / "r")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert sum(seen) == table.count()
