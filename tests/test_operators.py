"""Worked examples of the temporal operators, with hand-made expectations; the unit of time is a second."""

import pytest
from pyspark.sql import functions as F

from temporal_engine.functions import confidence_to_z, hop_end, micros, normal_cdf, z_score
from temporal_engine.operators import TStream, spans

S = 1_000_000


def rows(stream, *columns):
    return sorted(tuple(r[c] // S if c in ("le", "re") else r[c] for c in columns) for r in stream.df.collect())


def points(spark, data, columns):
    return TStream.points(spark.createDataFrame([(d[0] * S, *d[1:]) for d in data], ["t", *columns]), "t").select(*columns)


@pytest.fixture(scope="module")
def meters(spark):
    return points(spark, [(1, 1, 10), (2, 1, 0), (3, 1, 7), (5, 1, 4), (2, 2, 5), (2, 2, 6)], ["meter", "power"])


def test_windowed_count(spark, meters):
    out = meters.where("meter = 1 and power <> 0").window(3 * S).count()
    assert rows(out, "le", "re", "n") == [(1, 3, 1), (3, 4, 2), (4, 5, 1), (5, 6, 2), (6, 8, 1)]


def test_grouped_count_and_ties(spark, meters):
    out = meters.where("power <> 0").window(3 * S).group_apply("meter", lambda g: g.count())
    assert [r for r in rows(out, "meter", "le", "re", "n") if r[0] == 2] == [(2, 2, 5, 2)]


def test_step_function_rise(spark):
    s = TStream.intervals(spark.createDataFrame([(0, 5 * S, 50), (5 * S, 10 * S, 180), (10 * S, 15 * S, 200)], ["a", "b", "power"]), "a", "b").select("power")
    before = s.select(F.col("power").alias("before")).shift(5 * S, 5 * S)
    out = s.with_cols(k=F.lit(1)).tjoin(before.with_cols(k=F.lit(1)), ["k"], "power - before > 100")
    assert rows(out, "le", "re", "power", "before") == [(5, 10, 180, 50)]


def test_anti_join_takes_the_instant_of_the_click(spark):
    shown = points(spark, [(0, "u"), (10, "u"), (12, "u"), (20, "u")], ["user_id"])
    click = points(spark, [(12, "u")], ["user_id"]).extend_back(5 * S)
    assert rows(shown.tanti(click, ["user_id"]), "le") == [(0,), (20,)]
    assert rows(shown.tsemi(click, ["user_id"]), "le") == [(10,), (12,)]


def test_hop(spark):
    out = points(spark, [(7, 1), (15, 1)], ["x"]).hop(15 * S, 30 * S)
    assert rows(out, "le", "re") == [(15, 45), (30, 60)]


def test_spans_assign_and_stitch(spark):
    s = points(spark, [(0, 1), (9, 1), (10, 1), (19, 1)], ["x"]).window(5 * S)
    whole = rows(s.count(coalesce=True), "le", "re", "n")
    assert rows(spans.by_time(s, 10 * S, 0, lambda t: t.count(), coalesce=["n"]), "le", "re", "n") == whole
    for strategy in ("single", "carry"):
        assert rows(spans.global_count(s, strategy, 10 * S), "le", "re", "n") == rows(s.count(), "le", "re", "n")


def test_mass_is_kept(spark):
    s = points(spark, [(i * i % 37, i % 3) for i in range(60)], ["k"]).window(4 * S)
    out = s.group_apply("k", lambda g: g.count()).df
    assert out.agg(F.sum(F.col("n") * (F.col("re") - F.col("le")))).first()[0] == 60 * 4 * S


def test_frames_equal_general_sweep(spark):
    s = points(spark, [(i * i % 23, i % 2, i % 5) for i in range(40)], ["k", "v"]).window(6 * S)
    loose = TStream(s.df, s.keys, None)
    for f in ("min", "max", "distinct", "count"):
        plan = lambda g, f=f: g.agg(x=(f, "v"))
        a, b = s.group_apply("k", plan), loose.group_apply("k", plan)
        if f == "count":
            b = s.group_apply("k", lambda g: g.count("x"))
        assert rows(a, "k", "le", "re", "x") == rows(b, "k", "le", "re", "x")


def test_sum_avg_var(spark):
    out = points(spark, [(0, 2.0), (1, 4.0)], ["v"]).window(3 * S).agg(s=("sum", "v"), a=("avg", "v"), q=("var", "v"), n=("count", "v"))
    assert rows(out, "le", "re", "s", "a", "q", "n") == [(0, 1, 2.0, 2.0, 0.0, 1), (1, 3, 6.0, 3.0, 1.0, 2), (3, 4, 4.0, 4.0, 0.0, 1)]


def test_until_next_as_of_and_views(spark):
    s = points(spark, [(1, "a", 1), (4, "a", 2)], ["k", "v"]).until_next("k")
    left = points(spark, [(0, "a"), (1, "a"), (3, "a"), (9, "a"), (2, "b")], ["k"])
    assert rows(left.as_of(s, ["k"], ["v"]), "le", "k", "v") == sorted([(0, "a", None), (1, "a", 1), (3, "a", 1), (9, "a", 2), (2, "b", None)], key=lambda r: r[:2])
    assert rows(left.tjoin(s, ["k"], mode="point"), "le", "k", "v") == [(1, "a", 1), (3, "a", 1), (9, "a", 2)]
    assert left.to_edges().count() == 10
    assert s.snapshots_at(spark.createDataFrame([(2 * S,)], ["t"])).select("v").collect() == [(1,)]


def test_theta_join_in_buckets_equals_brute_force(spark):
    a = [(i, i + i % 7 + 1) for i in range(0, 60, 3)]
    b = [(i, i + i % 11 + 1) for i in range(0, 60, 5)]
    sa = TStream.intervals(spark.createDataFrame([(x * S, y * S, i) for i, (x, y) in enumerate(a)], ["p", "q", "i"]), "p", "q").select("i")
    sb = TStream.intervals(spark.createDataFrame([(x * S, y * S, i) for i, (x, y) in enumerate(b)], ["p", "q", "j"]), "p", "q").select("j")
    expected = sorted((i, j) for i, (x, y) in enumerate(a) for j, (u, v) in enumerate(b) if x < v and u < y and (i + j) % 2)
    for width in (2 * S, 7 * S, 100 * S):
        assert rows(sa.tjoin(sb, [], "(i + j) % 2 = 1", bucket=width), "i", "j") == expected


def test_user_operator(spark):
    import pandas as pd

    s = points(spark, [(1, "a", 2), (4, "a", 3), (12, "a", 5)], ["k", "v"])
    out = s.group_apply("k", lambda g: g.udo(lambda pdf: pd.DataFrame({"total": [int(pdf.v.sum())]}), "total long", 10 * S, 20 * S))
    assert rows(out, "k", "le", "re", "total") == [("a", 10, 20, 5), ("a", 20, 30, 10), ("a", 30, 40, 5)]


def test_union_and_zero_rows(spark):
    a, b = points(spark, [(1, 1)], ["x"]), points(spark, [(9, 2)], ["x"])
    assert rows(a.union(b).window(2 * S).count(emit_zero=True), "le", "re", "n") == [(1, 3, 1), (3, 9, 0), (9, 11, 1)]


def test_functions(spark):
    assert micros("6 hours") == 6 * 3600 * S and micros("15 min") == 900 * S and micros("1 day 2 h") == 26 * 3600 * S
    one = spark.range(1)
    z = one.select(z_score(F.lit(20), F.lit(100), F.lit(50), F.lit(1000))).first()[0]
    assert z == pytest.approx(4.1208, abs=1e-3)
    assert one.select(z_score(F.lit(5), F.lit(5), F.lit(10), F.lit(10))).first()[0] is None
    assert one.select(normal_cdf(F.lit(1.96))).first()[0] == pytest.approx(0.975, abs=1e-4)
    assert one.select(hop_end(F.lit(-1).cast("long"), 10)).first()[0] == 0
    assert confidence_to_z(0.95) == 1.96
