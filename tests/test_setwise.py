"""The self-join without its upper bound, at a size where its pairs can't be made."""

import random

from pyspark.sql import functions as F

from temporal_engine.baselines import setwise


def test_printed_form_equals_its_pairs(spark):
    r = random.Random(5)
    rows = [(r.choice(["a", "b", None]), r.choice([None, *range(-20, 40)])) for _ in range(200)]
    got = setwise.self_join_running_count(spark.createDataFrame(rows, "ad_id string, time long"), 7, corrected=False).collect()
    want = {}
    for a, t in rows:
        if a is not None and t is not None:
            want[a, t] = want.get((a, t), 0) + sum(b == a and u is not None and u > t - 7 for b, u in rows)
    assert {(x.ad_id, x.time): x.n for x in got} == want and len(got) == len(want)


def test_printed_form_makes_no_pairs(spark):
    n = 1_000_000  # half a million million pairs
    clicks = spark.range(n).select(F.lit("a").alias("ad_id"), F.col("id").alias("time"))
    got = setwise.self_join_running_count(clicks, 10, corrected=False)
    assert got.agg(F.sum("n")).first()[0] == n * (n + 1) // 2 + sum(min(t, 9) for t in range(n))
