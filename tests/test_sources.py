from conftest import DATA
from pyspark.sql import functions as F

from temporal_engine.sources import load, read_days, separate_streams, tag_union, unified_log, untag, write_by_day
from temporal_engine.targeting.training import split


def test_streams_tags_and_split(spark):
    log = unified_log(spark, f"{DATA}/sf0.001")
    parts = separate_streams(log)
    assert sum(p.count() for p in parts.values()) == log.count() == 1000
    both = tag_union(parts)
    assert untag(both, "clicks", parts["clicks"].columns).exceptAll(parts["clicks"]).count() == 0
    a, b = split(log, "time", at=1705363200000000)
    c, d = split(log, "hash")
    assert a.count() + b.count() == 1000 == c.count() + d.count() and 350 < c.count() < 650


def test_days_prune(spark, tmp_path):
    log = unified_log(spark, f"{DATA}/sf0.001")
    write_by_day(log, str(tmp_path / "log"))
    start = 1704844800000000
    t = read_days(spark, str(tmp_path / "log"), start, start + 86_400_000_000, 3600_000_000)
    want = log.where((F.col("time") >= start - 3600_000_000) & (F.col("time") < start + 86_400_000_000)).count()
    assert t.count() == want
    assert "PartitionFilters: [isnotnull(day" in t._jdf.queryExecution().executedPlan().toString()


def test_filter_reaches_the_scan(spark):
    plan = unified_log(spark, f"{DATA}/sf0.001", types=["click"])._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(event_type), EqualTo(event_type,click)]" in plan or "In(event_type" in plan
    assert "value" not in plan.split("ReadSchema")[1]
    assert load(spark, f"{DATA}/sf0.001", "region").count() == 5
