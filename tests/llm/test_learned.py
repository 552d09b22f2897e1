"""Toxicity and language: held-out accuracy, edge cases, and the segment scan against brute force."""

import numpy as np
from conftest import DATA

from temporal_engine.llm import langid, toxicity
from temporal_engine.llm.queries import QUERIES
from temporal_engine.llm.shared import load


def test_segments_equal_definition():
    rng = np.random.default_rng(0)
    for _ in range(50):
        n = 30
        at = np.flatnonzero(rng.random(n) < 0.3)
        score = rng.integers(1, 6, len(at)).astype(float)
        full = np.full(n, -1.0)
        full[at] = score
        # maximal segments by their definition: the best segment, then the same to either side of it
        def best(a, b):
            top = max(((full[i:j].sum(), -(j - i), -i, (i, j)) for i in range(a, b) for j in range(i + 1, b + 1)), default=None)
            if top is None or top[0] <= 0:
                return []
            i, j = top[3]
            return [*best(a, i), (i, j - 1, top[0]), *best(j, b)]

        got = toxicity.maximal_segments(at, score, 1.0)
        assert [round(s, 6) for _, _, s in got] == [round(s, 6) for _, _, s in best(0, n)]


def test_toxic_words_are_found(spark, frame):
    rng = np.random.default_rng(1)
    rows, labels = [], []
    for i in range(600):
        w = [f"word{rng.integers(200)}" for _ in range(30)]
        bad = i % 6 == 0
        if bad:
            w[rng.integers(30)] = str(rng.choice(["nasty", "vile", "rotten"]))
        rows.append((i, " ".join(w), None, None))
        labels.append((i, int(bad)))
    rows += [(1000, None, None, None), (1001, "", None, None), (1002, "123 !!", None, None), (1003, "so NASTY!", None, None), (1004, "fine " * 20000 + "vile", None, None)]
    docs = frame(rows)
    model = toxicity.fit(docs, spark.createDataFrame([*labels, (None, 1), (5, None)], "doc_id long, toxic int").where(toxicity.remainder("doc_id", 5) != 0))
    got = {r.doc_id: r for r in toxicity.score_toxicity(docs, model).collect()}
    assert len(got) == len(rows) and sum((got[i].score >= 0.5) == bool(y) for i, y in labels) == 600
    assert all(got[k].score < 0.5 and got[k].passages == [] for k in (1000, 1001, 1002)) and got[1003].score >= 0.5
    p = got[1003].passages[0]
    assert (p.first_byte, p.end_byte) == (3, 8)
    kept = toxicity.keep_clean(docs, model)
    assert kept.columns == docs.columns and kept.count() == len(rows) - sum(r.score >= 0.5 for r in got.values())
    nothing = toxicity.fit(docs, spark.createDataFrame([], "doc_id long, toxic int"))
    assert {round(r.score, 6) for r in toxicity.score_toxicity(docs, nothing).collect()} == {0.0}


def test_toxicity_held_out(spark):
    p = QUERIES["op6_toxicity"](spark, f"{DATA}/sf0.01").toPandas().merge(load(spark, f"{DATA}/sf0.01", "labels").toPandas(), on="doc_id")
    h = p[p.held_out]
    assert (h.predicted == h.toxic).mean() >= 0.93 and p.score.between(0, 1).all() and h[h.toxic == 0].predicted.mean() <= 0.02


def test_language_held_out(spark):
    p = QUERIES["op10_langid"](spark, f"{DATA}/sf0.01").toPandas().merge(load(spark, f"{DATA}/sf0.01", "documents").select("doc_id", "lang").toPandas(), on="doc_id")
    h = p[p.held_out]
    assert (h.lang_pred == h.lang).mean() >= 0.97 and p.score.between(0, 1).all()


def test_language_edges(frame):
    rows = [(i, ("le chat est ici " if i % 2 else "the dog was here ") * 5, None, "fr" if i % 2 else "en") for i in range(80)]
    rows += [(100, None, None, "en"), (101, "", None, None), (102, "12 34 … !!", None, None), (103, "été", None, None), (104, "the dog " * 30000, None, None)]
    docs = frame(rows)
    model = langid.fit(docs.where("doc_id < 80"))
    got = {r.doc_id: r for r in langid.predict_language(docs, model).collect()}
    assert [got[k].lang_pred for k in (100, 101, 102)] == ["und"] * 3 and got[104].lang_pred == "en" and got[103].lang_pred in ("en", "fr")
    assert all(got[i].lang_pred == lang for i, _, _, lang in rows[:80])
    none = langid.fit(docs.where("false"))
    assert {r.lang_pred for r in langid.predict_language(docs, none).collect()} == {"und"}
