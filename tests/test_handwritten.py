"""The pipeline by hand against the temporal one; models, calibration and ranking beyond one task."""

import numpy as np
import pytest
from conftest import DATA, canonical
from pyspark.sql import functions as F

from temporal_engine import workloads
from temporal_engine.baselines import handwritten
from temporal_engine.operators import TStream
from temporal_engine.sources import unified_log
from temporal_engine.targeting import DENSE, bots, features, measures, models, pipeline, training

SF = f"{DATA}/sf0.01"


def test_predictions_equal_the_temporal_pipeline(spark):
    log = unified_log(spark, SF, coarse=True).cache()
    want = pipeline.run(log, DENSE, at=workloads.MID).predicted.toPandas()
    got = handwritten.custom_pipeline(log, DENSE, at=workloads.MID).toPandas()
    assert len(want) > 500
    both = want.merge(got, on=["event_id", "ad_id", "y"])
    assert len(both) == len(want) == len(got) and np.abs(both.prediction_x - both.prediction_y).max() < 1e-6


def test_training_data_equals_the_temporal_plans(spark):
    log = unified_log(spark, f"{DATA}/sf0.001")
    columns = ["event_id", "user_id", "ad_id", "time", "y", "keyword", "n"]
    clean = bots.eliminate(log, bots.bot_list(log, DENSE.t1, DENSE.t2, DENSE.bot_hop, DENSE.bot_window))
    want = canonical(training.training_data(clean, DENSE.tau, DENSE.d).select(*columns).toPandas())
    assert canonical(handwritten.training_data(log).where("keyword is not null").select(*columns).toPandas()) == want
    assert canonical(workloads.plan_training_data(spark, f"{DATA}/sf0.001").select(*columns).toPandas()) == want


def test_gradient_steps_reach_the_newton_solution(spark):
    rng = np.random.default_rng(2)
    rows = []
    for i in range(400):
        ad = f"ad{i % 2}"
        words = [f"k{j}" for j in range(5) if rng.random() < 0.4]
        y = int(rng.random() < 1 / (1 + np.exp(-(1.2 * ("k0" in words) - 1.2 * ("k1" in words) - 0.3))))
        rows += [(i, ad, i, y, k, float(rng.integers(1, 3))) for k in words] or [(i, ad, i, y, None, None)]
    train = spark.createDataFrame(rows, "event_id long, ad_id string, time long, y int, keyword string, weight double")
    get = lambda df: {(r.ad_id, r.keyword): r.weight for r in df.collect()}
    a, b = get(models.fit_lr(train)), get(models.fit_lr(train, engine="sql", max_iter=45))
    assert a.keys() == b.keys() and max(abs(a[k] - b[k]) for k in a) < 0.02
    with pytest.raises(Exception, match="engine='sql'"):
        models.fit_lr(train, most=10).collect()


def test_calibration_in_cells_equals_a_whole_ad(spark):
    rng = np.random.default_rng(3)
    val = [(i, f"ad{i % 3}", int(rng.random() < 0.3), round(float(rng.random()) ** 2, 2)) for i in range(600)]
    ask = [(i, f"ad{i % 4}", None, round(float(rng.random()), 2)) for i in range(200)]
    kind = "event_id long, ad_id string, y int, prediction double"
    v, q = spark.createDataFrame(val, kind), spark.createDataFrame(ask, kind)
    whole = {r.event_id: r.ctr for r in models.calibrate(q, v, 20, cells=1).collect()}
    cells = {r.event_id: r.ctr for r in models.calibrate(q, v, 20, cells=16).collect()}
    assert len(cells) == 200
    for i, ad, _, p in ask:
        own = sorted((x for x in val if x[1] == ad), key=lambda x: (x[3], x[0]))
        if not own:
            assert cells[i] is None or np.isnan(cells[i])
            continue
        n = min(20, len(own))
        lo = next(k for k in range(len(own) - n + 1) if k == len(own) - n or p - own[k][3] <= own[k + n][3] - p)
        want = sum(x[2] for x in own[lo : lo + n]) / n
        assert cells[i] == pytest.approx(want) and whole[i] == pytest.approx(want)


def test_ranking_equals_all_ads(spark):
    rng = np.random.default_rng(4)
    model = [(f"ad{a:02d}", "__bias__", float(rng.normal())) for a in range(30)] + [(f"ad{a:02d}", f"k{k}", float(rng.normal())) for a in range(30) for k in range(12) if rng.random() < 0.15]
    prof = [(p, 5, f"k{k}", float(rng.integers(1, 3))) for p in range(40) for k in range(14) if rng.random() < 0.25]
    m = spark.createDataFrame(model, "ad_id string, keyword string, weight double")
    x = spark.createDataFrame(prof, "profile_id long, time long, keyword string, weight double")
    got: dict = {}
    for r in models.score(x, m, top=4).collect():
        got.setdefault(r.profile_id, {})[r["rank"]] = r.ad_id
    w = {(a, k): v for a, k, v in model}
    for p in {r[0] for r in prof}:
        own = [(k, v) for q, _, k, v in prof if q == p]
        s = {f"ad{a:02d}": w[f"ad{a:02d}", "__bias__"] + sum(v * w.get((f"ad{a:02d}", k), 0.0) for k, v in own) for a in range(30)}
        assert [got[p][i] for i in range(1, 5)] == sorted(s, key=lambda a: (-s[a], a))[:4]
    timed = m.withColumns({"le": F.lit(0).cast("long"), "re": F.lit(10).cast("long")}).union(m.withColumns({"weight": -F.col("weight"), "le": F.lit(10).cast("long"), "re": F.lit(20).cast("long")}))
    now = models.score(x, timed, top=4).collect()
    assert {(r.profile_id, r.ad_id, r["rank"]) for r in now} == {(p, a, i) for p, d in got.items() for i, a in d.items()}


def test_balance_keeps_clicks_and_about_as_many_others(spark):
    rows = [(i, "a", int(i % 10 == 0), f"k{j}", 1.0) for i in range(3000) for j in range(2)]
    out = models.balance(spark.createDataFrame(rows, "event_id long, ad_id string, y int, keyword string, weight double")).select("event_id", "y").distinct().toPandas()
    assert (out.y == 1).sum() == 300 and 240 <= (out.y == 0).sum() <= 360


def test_lists_with_lifetimes(spark):
    train = spark.createDataFrame([(1, "a", 5, 1, "k"), (2, "a", 15, 0, "k"), (3, "a", 15, 0, "z")], "event_id long, ad_id string, time long, y int, keyword string")
    kept = TStream(spark.createDataFrame([("a", "k", 0, 10), ("a", "z", 10, 20)], "ad_id string, keyword string, le long, re long"))
    assert sorted(r.event_id for r in features.reduce_training_over(train, kept).collect()) == [1, 3]


def test_lift_at_a_coverage(spark):
    p = spark.createDataFrame([(i / 100, int(i >= 80)) for i in range(100)], "prediction double, y int")
    c = measures.lift_by_coverage(p, [0.1, 0.2, 1.0])
    assert c.count() == 3
    at = measures.lift_at(c, 0.25).first()
    assert at.lift_abs == pytest.approx(0.8, abs=0.06)


def test_selected_keywords_lift_more_than_categories_and_popular_ones(spark):
    """Planted outcomes: the schemes' order at small coverage, and their entries."""
    from test_targeting import planted

    log = unified_log(spark, f"{DATA}/sf0.1", coarse=True).cache()
    lift, entries = {}, {}
    for s in ("ke", "ke_pop", "f_ex"):
        out = pipeline.run(log, at=workloads.MID, scheme=s, theta=1.96, n=6, relabel=planted)
        lift[s] = measures.lift_at(measures.lift_by_coverage(out.predicted, [0.05, 0.1, 0.2]), 0.21).first().lift_abs
        entries[s] = out.train.count()
    assert lift["ke"] > 1.2 * lift["ke_pop"] and lift["ke"] > 1.2 * lift["f_ex"] and entries["ke"] < entries["f_ex"]
