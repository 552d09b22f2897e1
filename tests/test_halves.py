"""Aggregates that can't be undone, against every instant looked at by itself, and in time that does not grow with the window."""

import random
import time

import pytest
from conftest import DATA
from pyspark.sql import functions as F

from temporal_engine import workloads
from temporal_engine.operators import TStream

KINDS = ("count", "sum", "avg", "min", "max", "distinct")


def brute(rows, w):
    out = []
    for key in {r[0] for r in rows}:
        own = [(t, t + w, v) for k, t, v in rows if k == key]
        times = sorted({x for a, b, _ in own for x in (a, b)})
        for t, nxt in zip(times, times[1:], strict=False):
            live = [v for a, b, v in own if a <= t < b]
            if live:
                v = [x for x in live if x is not None]
                out.append((key, t, nxt, len(v), sum(v) if v else None, sum(v) / len(v) if v else None, min(v, default=None), max(v, default=None), len(set(v))))
    return sorted(out, key=str)


@pytest.mark.parametrize("seed,w", [(0, 1), (1, 7), (2, 10), (3, 1000)])
def test_all_halves_at_once(spark, seed, w):
    r = random.Random(seed)
    # ties, gaps, times below 0, values that come again, nulls, a null key
    rows = [(r.choice(["a", "b", None]), r.choice([r.randrange(-40, 40), r.randrange(300, 340)]), r.choice([None, 1, 2, 3, 50])) for _ in range(150)]
    s = TStream.points(spark.createDataFrame(rows, "k string, at long, v long"), "at").select("k", "v").window(w)
    got = s.group_apply("k", lambda g: g.agg(**{f: (f, "v") for f in KINDS})).to_rows("k", "le", "re", *KINDS)
    assert sorted((tuple(x) for x in got.collect()), key=str) == brute(rows, w)
    every = s.agg(**{f: (f, "v") for f in KINDS}).to_rows("le", "re", *KINDS)
    assert sorted((("x", *x) for x in every.collect()), key=str) == brute([("x", *x[1:]) for x in rows], w)


def test_time_does_not_grow_with_what_is_live(spark):
    n = 60_000  # a frame run through for each instant took n * n / 2 steps and more
    events = spark.range(n).select(F.lit("a").alias("k"), F.col("id").alias("at"), (F.col("id") * 7919 % n).alias("v"))
    s = TStream.points(events, "at").select("k", "v").window(n // 2)
    begin = time.time()
    got = s.group_apply("k", lambda g: g.agg(x=("distinct", "v"), y=("max", "v"))).df.agg(F.max("x"), F.count("y")).first()
    assert tuple(got) == (n // 2, n + n // 2 - 1) and time.time() - begin < 60


@pytest.mark.parametrize("name", ["snapshot_distinct", "snapshot_max", "snapshot_min", "snapshot_distinct_users"])
def test_no_frame_moves_along(spark, name):
    plan = workloads.QUERIES[name](spark, f"{DATA}/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    assert "RowFrame, unbounded" in plan and "RangeFrame, -" not in plan


@pytest.mark.parametrize("name,passes", [("snapshot_distinct", 2), ("snapshot_max", 2), ("snapshot_min", 2), ("snapshot_distinct_users", 2)])
def test_rows_are_dealt_once_and_joined_with_nothing(spark, name, passes):
    plan = workloads.QUERIES[name](spark, f"{DATA}/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    # besides the rows, only the marks of cells are dealt; windows: one along time, one back along time or of the values
    assert "Join" not in plan and plan.count("Window [") == passes and plan.count("RepartitionByExpression") == 1


@pytest.mark.parametrize("kinds", [("distinct",), ("count", "distinct"), ("min",), ("max",), ("avg", "distinct")])
def test_each_kind_by_itself(spark, kinds):
    r, w = random.Random(7), 10
    # begins at borders of cells and just before them, cells without a begin, one value again and again
    rows = [(r.choice(["a", None]), r.choice([0, 9, 10, 19, 20, 29, 50, 57, 120, r.randrange(-30, 200)]), r.choice([None, 4, 4, 5])) for _ in range(80)]
    s = TStream.points(spark.createDataFrame(rows, "k string, at long, v long"), "at").select("k", "v").window(w)
    got = s.group_apply("k", lambda g: g.agg(**{f: (f, "v") for f in kinds})).to_rows("k", "le", "re", *kinds)
    want = [(*x[:3], *(x[3 + KINDS.index(f)] for f in kinds)) for x in brute(rows, w)]
    assert sorted((tuple(x) for x in got.collect()), key=str) == sorted(want, key=str)
