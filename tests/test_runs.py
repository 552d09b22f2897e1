"""Joins by key and cell give their rows along time, so that columns store many pairs in little space."""

import pytest
from pyspark.sql import functions as F

from temporal_engine.operators import TStream


@pytest.mark.parametrize("broadcast", ["10m", "-1"])
def test_pairs_come_in_runs(spark, broadcast):
    side = lambda n, name, step, width: spark.range(n).select(F.col("id").alias(name), (F.col("id") % 2).alias("k"), (F.col("id") * step % 50 * 10).alias("a"), (F.col("id") * step % 50 * 10 + width).alias("b"))
    of = lambda df, name: [(r[name], r.k, r.a, r.b) for r in df.collect()]
    left, right = side(300, "i", 37, 110), side(600, "j", 91, 70)
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", broadcast)
    try:
        x, y = (TStream.intervals(df, "a", "b").select(name, "k") for df, name in ((left, "i"), (right, "j")))
        got = [tuple(r) for r in x.tjoin(y, ["k"], bucket=70).to_rows("i", "j", "le", "re").collect()]
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    want = [(i, j, max(a, c), min(b, d)) for i, k, a, b in of(left, "i") for j, m, c, d in of(right, "j") if k == m and a < d and c < b]
    assert sorted(got) == sorted(want)
    assert 3 * sum(p[2:] != q[2:] for p, q in zip(got, got[1:], strict=False)) < len(got)
