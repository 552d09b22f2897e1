import numpy as np
import pytest
from conftest import DATA
from pyspark.sql import functions as F

from temporal_engine.functions import micros
from temporal_engine.sources import unified_log
from temporal_engine.targeting import DENSE, bots, features, measures, models, pipeline, training

S, DAY = 1_000_000, micros("1 day")


def log(spark, data):
    return spark.createDataFrame([(i, t * S, k, u, x) for i, (t, k, u, x) in enumerate(data)], "event_id long, time long, stream_id int, user_id string, kw_ad_id string")


def test_bot_threshold_and_lag(spark):
    data = log(spark, [(t, 1, "u", "ad1") for t in (1, 2, 3)] + [(t, 2, "u", "kw1") for t in (5, 20, 70)] + [(20, 1, "v", "ad1")])
    found = bots.bot_list(data, 2, 9, 10 * S, 30 * S)
    assert [(r.user_id, r.le // S, r.re // S, r.n) for r in found.df.collect()] == [("u", 10, 40, 3)]
    assert bots.bot_list(data, 3, 9, 10 * S, 30 * S).df.count() == 0
    assert bots.bot_list(data, 3, 9, 10 * S, 30 * S, inclusive=True).df.count() == 1
    assert bots.bot_list(data, 0, 0, 10 * S, 30 * S, distinct=True).df.agg(F.max("n")).first()[0] == 1
    left = {(r.user_id, r.time // S) for r in bots.eliminate(data, found).collect()}
    assert ("u", 20) not in left and {("u", 5), ("u", 70), ("v", 20)} <= left
    assert {r.user_id for r in bots.eliminate(data, found, retroactive=True).collect()} == {"v"}


def test_profile_at_the_same_instant(spark):
    data = log(spark, [(10, 2, "u", "kw1"), (10, 1, "u", "ad1"), (4, 2, "u", "kw1")])
    rows = lambda **k: [(r.keyword, r.n) for r in training.training_data(data, 6 * S, 5 * S, **k).collect()]
    assert rows() == [("kw1", 1)] and rows(strict_before=True) == [("kw1", 1)]
    data = log(spark, [(10, 2, "u", "kw1"), (10, 1, "u", "ad1")])
    for plan in ("direct", "one_key", "two_key"):
        assert rows(plan=plan) == [("kw1", 1)] and rows(plan=plan, strict_before=True) == []


def test_weights(spark):
    data = log(spark, [(8, 2, "u", "a"), (9, 2, "u", "a"), (9, 2, "u", "b"), (10, 1, "u", "ad1")])
    w = lambda k: {r.keyword: round(r.weight, 6) for r in training.training_data(data, 60 * S, S, weight=k, half_life=1 * S).collect()}
    assert w("count") == {"a": 2, "b": 1} and w("binary") == {"a": 1, "b": 1} and w("tf") == {"a": round(2 / 3, 6), "b": round(1 / 3, 6)}
    assert w("exp") == {"a": 0.75, "b": 0.5} and w("log")["b"] == round(np.log(2), 6)


def test_null_rate_and_nesting(spark):
    l = unified_log(spark, f"{DATA}/sf0.01")
    acts = training.activities(l, DENSE.d).df
    scored = features.scores(training.training_data(l, DENSE.tau, DENSE.d), features.total_count(acts), 5, 5).cache()
    assert 0.0 <= measures.null_rate(scored, 1.96).first()[0] < 0.15
    sizes = [features.keyword_elimination(scored, t).count() for t in (0, 1.28, 1.96, 2.56)]
    assert sizes == sorted(sizes, reverse=True)
    sets = {(r.ad_id, r.example_set): (r.clicks, r.shown) for r in measures.example_sets(training.training_data(l, DENSE.tau, DENSE.d), scored, 1.28).collect()}
    for ad in {a for a, _ in sets}:
        total = sets[ad, "all"]
        for some, only in (("some_negative", "only_positive"), ("some_positive", "only_negative")):
            parts = [sets.get((ad, x), (0, 0)) for x in (some, only)]
            assert tuple(map(sum, zip(*parts, strict=True))) == total


def test_newton_against_dense_solution():
    rng = np.random.default_rng(0)
    x = (rng.random((200, 6)) < 0.4) * rng.integers(1, 4, (200, 6))
    y = (rng.random(200) < 1 / (1 + np.exp(-(x @ [1, -1, 0.5, 0, 0, 0.2] - 0.3)))).astype(float)
    r, c = np.nonzero(x)
    w = models.newton(r, c, x[r, c].astype(float), y, 6, 1.0)
    full = np.column_stack([x, np.ones(200)])
    grad = full.T @ (y - 1 / (1 + np.exp(-full @ w))) - np.append(np.ones(6), 0) * w
    assert np.abs(grad).max() < 1e-6


@pytest.fixture(scope="module")
def small(spark):
    rng = np.random.default_rng(1)
    rows = []
    for i in range(300):
        ad = f"ad{i % 2}"
        words = [f"k{j}" for j in range(4) if rng.random() < 0.5]
        y = int(rng.random() < 1 / (1 + np.exp(-(1.5 * ("k0" in words) - 1.5 * ("k1" in words)))))
        rows += [(i, ad, i * 10, y, k, 1.0) for k in words] or [(i, ad, i * 10, y, None, None)]
    return spark.createDataFrame(rows, "event_id long, ad_id string, time long, y int, keyword string, weight double").cache()


def test_engines_agree(spark, small):
    get = lambda df: {(r.ad_id, r.keyword): r.weight for r in df.collect()}
    a = get(models.fit_lr(small))
    b = get(models.fit_lr(small, engine="mllib", max_iter=200))
    assert a.keys() == b.keys() and max(abs(a[k] - b[k]) for k in a) < 1e-2
    assert a["ad0", "k0"] > 0 > a["ad0", "k1"]
    hop = models.fit_lr_hopping(small, 1000, 2000)
    assert {r.le for r in hop.select("le").collect()} == {1000, 2000, 3000, 4000}
    assert models.fit_lr_online(small).where("keyword = 'k0' and weight > 0").count() == 2


def test_predict_calibrate_score(spark, small):
    model = models.fit_lr(small)
    p = models.predict(small, model).cache()
    assert p.count() == 300 and p.where("prediction between 0 and 1").count() == 300
    val = spark.createDataFrame([(i, "ad0", y, v) for i, (v, y) in enumerate([(0.1, 0), (0.2, 0), (0.6, 1), (0.7, 0), (0.9, 1)])], "event_id long, ad_id string, y int, prediction double")
    q = spark.createDataFrame([(1, "ad0", 0, 0.65), (2, "ad0", 0, 0.0), (3, "ad0", 0, 1.0)], "event_id long, ad_id string, y int, prediction double")
    got = {r.event_id: r.ctr for r in models.calibrate(q, val, 3).collect()}
    assert got == {1: pytest.approx(2 / 3), 2: pytest.approx(1 / 3), 3: pytest.approx(2 / 3)}
    prof = spark.createDataFrame([("a", 50, "k0", 1.0), ("b", 50, "k1", 1.0)], "profile_id string, time long, keyword string, weight double")
    best = models.score(prof, model, top=1)
    assert best.count() == 2
    values = spark.createDataFrame([("ad0", 1.0), ("ad1", 100.0)], "ad_id string, value double")
    assert {r.ad_id for r in models.choose_ad(models.score(prof, model, top=2), values).collect()} == {"ad1"}


def test_coverage_and_lift(spark):
    p = spark.createDataFrame([(0.9, 1), (0.8, 0), (0.3, 1), (0.1, 0)], "prediction double, y int")
    c = {r.threshold: r for r in measures.lift_curve(p, [0.0, 0.5]).collect()}
    assert (c[0.0].coverage, c[0.0].lift_abs) == (1, 0) and (c[0.5].coverage, c[0.5].ctr, c[0.5].lift_abs) == (0.5, 0.5, 0)


def planted(acts, train):
    """Outcomes that depend on the profile: three keywords of each ad raise, three lower the rate."""
    k, a = F.expr("cast(substring(keyword, 3) as int)"), F.expr("cast(substring(ad_id, 3) as int)")
    m = F.pmod(k - a, F.lit(20))
    beta = F.when(m.isin(0, 7, 13), 1.5).when(m.isin(3, 9, 16), -1.5).otherwise(0.0)
    pull = train.groupBy("event_id").agg(F.sum(beta).alias("b"))
    draw = F.pmod(F.col("event_id") * F.lit(2654435761), F.lit(1000003)) / 1000003
    label = acts.join(pull, "event_id", "left").withColumn("y", F.when(draw < 1 / (1 + F.exp(2.6 - F.coalesce("b", F.lit(0.0)))), 1).otherwise(0)).drop("b")
    return label, train.drop("y").join(label.select("event_id", "y"), "event_id").select(*train.columns)


def test_pipeline_finds_planted_keywords_and_lifts(spark):
    log_ = unified_log(spark, f"{DATA}/sf0.1", coarse=True).cache()
    out = {s: pipeline.run(log_, at=1705363200000000, scheme=s, theta=1.96, n=6, relabel=planted, cache=True, thresholds=tuple(i / 20 for i in range(20))) for s in ("ke", "ke_pop")}
    ke = out["ke"]
    m = F.pmod(F.expr("cast(substring(keyword, 3) as int)") - F.expr("cast(substring(ad_id, 3) as int)"), F.lit(20))
    kept = ke.kept.withColumn("m", m)
    assert kept.where(m.isin(0, 7, 13) & (F.col("z") > 0)).count() >= 25 and kept.where(m.isin(3, 9, 16) & (F.col("z") < 0)).count() >= 20
    lift = {s: measures.lift_auc(r.curve).first()[0] for s, r in out.items()}
    assert lift["ke"] > 0 and lift["ke"] > lift["ke_pop"]
