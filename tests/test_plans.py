import random

import pytest
from pyspark.sql import functions as F

from temporal_engine.plans import Cluster, Query, Stats, annotate, make_stages, parse
from temporal_engine.plans.annotate import exchanges, exhaustive, satisfies
from temporal_engine.plans.local import LocalEngine
from temporal_engine.plans.stages import run_plan
from temporal_engine.plans.tplan import NONE, RANDOM, TIME, count_queries

U, UK = frozenset(["user_id"]), frozenset(["user_id", "kw"])
H = 3600 * 1_000_000


def gen_train():
    words = Query.source("log").where("stream_id = 2").group_apply(["user_id", "kw"], lambda g: g.window("6 hours").count())
    return Query.source("log").where("stream_id < 2").tjoin(words, ["user_id"], mode="point").node


STATS = Stats({"log": 1e6}, {U: 1e4, frozenset(["kw"]): 1e3, UK: 1e6}, time_range=30 * 24 * H)


def test_one_coarse_key_serves_both():
    cost, plan = annotate(gen_train(), STATS, Cluster(machines=50), allow_time=False)
    assert set(exchanges(plan)) == {U}
    two = Query.source("log").where("stream_id = 2").hint_partition("user_id", "kw").group_apply(["user_id", "kw"], lambda g: g.window("6 hours").count()).hint_partition("user_id")
    fixed = Query.source("log").where("stream_id < 2").hint_partition("user_id").tjoin(two, ["user_id"], mode="point").node
    assert cost < annotate(fixed, STATS, Cluster(machines=50), allow_time=False)[0]


def test_time_where_the_key_has_no_parallelism():
    one_user = Stats({"log": 1e6}, {U: 1, frozenset(["kw"]): 1, UK: 1}, time_range=30 * 24 * H)
    assert set(exchanges(annotate(gen_train(), one_user, Cluster(machines=50))[1])) == {TIME}
    plain = Query.source("log").window("30 min").count().node
    assert exchanges(annotate(plain, STATS, Cluster(machines=50))[1]) == [TIME]


@pytest.mark.parametrize("seed", range(8))
def test_search_equals_exhaustive(seed):
    r = random.Random(seed)
    q = Query.source("log")
    for _ in range(2):
        if r.random() < 0.5:
            q = q.where("stream_id = 1")
        q = q.group_apply(r.choice([["user_id"], ["kw"], ["user_id", "kw"]]), lambda g: g.window(H).count())
    if r.random() < 0.5:
        q = q.tjoin(Query.source("log"), [r.choice(["user_id", "kw"])])
    stats = Stats({"log": r.choice([1e4, 1e7])}, {U: r.choice([3, 1e4]), frozenset(["kw"]): 50, UK: 1e5}, time_range=r.choice([10, 1000]) * H)
    for time in (False, True):
        assert annotate(q.node, stats, Cluster(machines=20), time)[0] == pytest.approx(exhaustive(q.node, stats, Cluster(machines=20), time))


def test_implication_and_dependencies():
    assert satisfies(U, UK) and not satisfies(UK, U) and satisfies(U, RANDOM) and satisfies(NONE, U) and not satisfies(RANDOM, U)
    geo = Stats({"log": 1e6}, determines=[(frozenset(["cust"]), "nation"), (frozenset(["nation"]), "region")])
    assert satisfies(frozenset(["region"]), frozenset(["cust"]), geo)
    laid = Stats({"log": 1e6}, {frozenset(["cust"]): 1e4, frozenset(["nation"]): 1e3}, layout={"log": frozenset(["nation"])}, determines=geo.determines)
    plan = Query.source("log").group_apply(["cust"], lambda g: g.forever().count()).node
    assert exchanges(annotate(plan, laid, Cluster(machines=50))[1]) == []


def test_stages():
    x = Query.source("x").hint_partition("a")
    y = Query.source("y").hint_partition("a")
    root = x.tjoin(y, ["a"]).hint_partition("b").group_apply(["b"], lambda g: g.count()).node
    first, second = make_stages(root)
    assert (first.key, second.key) == (frozenset("a"), frozenset("b")) and set(first.inputs.values()) == {"x", "y"} and list(second.inputs.values()) == ["stage0"]
    with pytest.raises(ValueError):
        make_stages(x.tjoin(Query.source("y").hint_partition("c"), ["a"]).node)


def test_text_equals_builder():
    q = parse("SELECT ad_id, COUNT(*) AS n FROM log WHERE stream_id = 1 GROUP BY ad_id WINDOW 6 HOURS HAVING n > 2")
    built = Query.source("log").where("stream_id = 1").group_apply(["ad_id"], lambda g: g.window("6 hours").count()).where("n > 2")
    assert q.node.show() == built.node.show() and count_queries(q.node) == 4
    with pytest.raises(ValueError):
        parse("SELECT 1")


def log_rows(seed, n=120):
    r = random.Random(seed)
    return [{"user_id": f"u{r.randrange(4)}", "kw": f"k{r.randrange(3)}", "stream_id": r.randrange(3), "time": r.randrange(0, 400) * 60_000_000} for _ in range(n)]


def result(stream, *columns):
    return sorted(tuple(r[c] for c in columns) for r in stream.df.select(*columns).collect())


@pytest.mark.parametrize("seed", range(2))
def test_native_embedded_spans_and_local_agree(spark, seed):
    data = log_rows(seed)
    df = spark.createDataFrame(data)
    events = [d | {"le": d["time"], "re": d["time"] + 1} for d in data]
    counted = lambda key: Query.source("log").where("stream_id = 1").hint_partition(*key, time=not key).group_apply(["user_id", "kw"], lambda g: g.window(H).count())
    cols = ("user_id", "kw", "le", "re", "n")
    local = sorted(tuple(r[c] for c in cols) for r in LocalEngine(counted(["user_id"]).node).run({"log": events}))
    assert result(run_plan(counted(["user_id"]).node, {"log": df}), *cols) == local
    assert result(run_plan(counted(["user_id"]).node, {"log": df}, embedded=True, buckets=3), *cols) == local
    out = run_plan(counted([]).node, {"log": df}, span=2 * H)
    whole = out.df.groupBy("user_id", "kw").agg(F.sum(F.col("n") * (F.col("re") - F.col("le"))).alias("mass"))
    masses: dict = {}
    for u, k, a, b, n in local:
        masses[u, k] = masses.get((u, k), 0) + n * (b - a)
    assert {(r[0], r[1]): r[2] for r in whole.collect()} == masses


def test_two_input_plan_natively_and_embedded(spark):
    data = log_rows(5)
    df, events = spark.createDataFrame(data), [d | {"le": d["time"], "re": d["time"] + 1} for d in data]
    clicks = Query.source("log").where("stream_id = 1").select("user_id").extend_back(H).hint_partition("user_id")
    plan = Query.source("log").where("stream_id = 0").hint_partition("user_id").tanti(clicks, ["user_id"]).node
    cols = ("user_id", "kw", "le")
    local = sorted(tuple(r[c] for c in cols) for r in LocalEngine(plan).run({"log": events}))
    assert result(run_plan(plan, {"log": df}), *cols) == local == result(run_plan(plan, {"log": df}, embedded=True, buckets=2), *cols)
