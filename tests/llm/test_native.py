"""Mixing, sharding and line dedup: whole tables against brute force, and the edge cases."""

import re

import pytest
from conftest import DATA

from temporal_engine.llm import linededup, mixing, sharding
from temporal_engine.llm.queries import QUERIES

EDGE = [(1, None, "a", None), (2, "", None, "en"), (None, "one two", "b", None), (3, "x " * 5000, "a", "en"), (3, "x " * 5000, "a", "en"), (4, "tie", "b", None), (5, "tie", "b", None)]


def test_mix_meets_targets(spark):
    p = QUERIES["op1_mixing"](spark, f"{DATA}/sf0.01").toPandas()
    assert len(p) == 1000 and (p.taken <= 3 * p["size"]).all()
    by = p.groupby("source_size").agg(taken=("taken", "sum"), target=("target", "first")).reset_index()
    assert by.target.sum() == pytest.approx(p["size"].sum()) and (by.target <= 3 * by.source_size + 1e-6).all()
    assert ((by.taken - by.target).abs() <= 0.03 * by.target).all()


def test_water_filling_clamps_and_reshares(spark):
    s = spark.createDataFrame([("a", 10, 5), ("b", 1000, 2), ("c", 90, 1), (None, 0, 5)], "source string, source_size long, weight long")
    t = {r.source: r.target for r in mixing.water_fill(s).collect()}
    assert t["a"] == 30 and t[None] == 0 and t["b"] + t["c"] == pytest.approx(1070) and t["c"] == 270 and t["b"] == 800
    assert {r.target for r in mixing.water_fill(s, budget=9.0).collect()} == {30.0, 3000.0, 270.0, 0.0}


def test_mix_edges(spark, frame):
    m = mixing.mix_sources(frame(EDGE)).collect()
    assert len(m) == len(EDGE) and {r.mix_size for r in m if not r.text} == {0}
    named = mixing.mix_sources(frame(EDGE).withColumnRenamed("lang", "MIX_SIZE"))
    assert "mix_size_1" in named.columns and named.count() == len(EDGE)
    assert mixing.mix_sources(frame([])).count() == 0
    w = spark.createDataFrame([("a", 1)], "source string, weight long")
    only = {r.source: r.mix_repeats for r in mixing.mix_sources(frame(EDGE), w).collect()}
    assert only["b"] == 0 and only["a"] >= 1
    a, b = (sorted(map(str, mixing.mix_sources(frame(EDGE)).collect())) for _ in range(2))
    assert a == b
    assert mixing.repeat_rows(mixing.mix_sources(frame(EDGE)), ["doc_id"]).count() == sum(r.mix_repeats for r in m)


def test_shards(spark):
    p = QUERIES["op4_sharding"](spark, f"{DATA}/sf0.01").toPandas()
    by = p.groupby("shard").slot.agg(["size", "max", "nunique"])
    assert len(p) == 1000 and len(by) == 24 and by["size"].max() - by["size"].min() <= 1
    assert (by["max"] + 1 == by["size"]).all() and (by["nunique"] == by["size"]).all()


def test_shards_match_the_mixture(spark):
    rows = [(i, "t", "a" if i % 3 else "b", None) for i in range(600)]
    out = sharding.shard_rows(spark.createDataFrame(rows, "doc_id long, text string, source string, lang string"), 10).toPandas()
    per = out.groupby(["shard", "source"]).size().unstack()
    assert per.a.between(39, 41).all() and per.b.between(19, 21).all()


def test_shard_edges(frame):
    out = sharding.shard_rows(frame(EDGE), 3).collect()
    assert sorted((r.shard, r.slot) for r in out) == [(0, 0), (0, 1), (0, 2), (1, 0), (1, 1), (2, 0), (2, 1)]
    assert sharding.shard_rows(frame([]), 3).count() == 0
    assert "shard_1" in sharding.shard_rows(frame(EDGE).withColumnRenamed("lang", "Shard"), 3).columns


def brute_lines(docs, percent=80):
    lines = [(i, t, k, x, frozenset(w for w in re.split(r"[\x09-\x0D\x20]+", x.lower()) if w)) for i, t in docs if t is not None for k, x in enumerate(t.split("\n"))]
    first = {}
    for at, row in enumerate(lines):
        first.setdefault(row[4], at)
    own = sorted((s for s in first if s), key=first.get)
    late = {y for n, y in enumerate(own) for x in own[:n] if 100 * len(x & y) >= percent * len(x | y)}
    left = {i: [] for i, t in docs}
    for at, (i, _, _, x, s) in enumerate(lines):
        if not s or first[s] == at and s not in late:
            left[i].append(x)
    return {i: None if t is None else "\n".join(left[i]) for i, t in docs}


def test_lines_equal_brute_force(spark):
    from temporal_engine.llm.shared import load

    docs = load(spark, f"{DATA}/sf0.001", "documents").select("doc_id", "text")
    want = brute_lines([tuple(r) for r in docs.orderBy("doc_id").collect()])
    got = {r.doc_id: r.text for r in linededup.drop_repeated_lines(docs).collect()}
    assert got == want


def test_line_edges(frame):
    near = "a b c d e f g h i j"
    rows = [(1, near + "\n\nshort", "s", None), (2, near.replace("j", "k") + "\nown line here", "s", None), (3, None, "s", None), (4, "", "s", None), (5, "\n \n", "s", None), (6, "SHORT", "s", None), (None, near, "s", None), (7, "dup row", "s", None), (7, "dup row", "s", None)]
    got = sorted((r.doc_id is None, r.doc_id, r.text, r.removed_lines) for r in linededup.drop_repeated_lines(frame(rows)).collect())
    assert [(r[1], r[2]) for r in got] == [(1, near + "\n\nshort"), (2, "own line here"), (3, None), (4, ""), (5, "\n \n"), (6, ""), (7, "dup row"), (7, "dup row"), (None, "")]
    assert linededup.drop_repeated_lines(frame([])).count() == 0
    assert "removed_lines_1" in linededup.drop_repeated_lines(frame(rows).withColumnRenamed("lang", "Removed_Lines")).columns
