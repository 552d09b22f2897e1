"""Stages of the corpus pipeline: each against its own input."""

from conftest import DATA

import corpus_pipeline
from temporal_engine.llm.shared import load

from .conftest import groups, shingle_set
from .test_native import brute_lines


def test_stages(spark, tmp_path):
    sf = f"{DATA}/sf0.001"
    docs = load(spark, sf, "documents")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "line dedup", "near dedup", "mixing", "encoding"]
    kept = []
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, sf).write.parquet(str(tmp_path / str(k)))
        after = spark.read.parquet(str(tmp_path / str(k)))
        if k < 4:
            assert after.columns == docs.columns
        kept.append((docs, after))
        docs = after
    before, after = kept[1]
    want = brute_lines([(r.doc_id, r.text) for r in before.orderBy("doc_id").collect()])
    got = {r.doc_id: r.text for r in after.collect()}
    assert got == {k: v for k, v in want.items() if k in got} and all(not want[k].strip() for k in want.keys() - got.keys())
    before, after = kept[2]
    want = groups({r.doc_id: shingle_set(r.text, 5) for r in before.collect()})
    assert {r.doc_id for r in after.collect()} == {k for k, v in want.items() if k == v}
    before, after = kept[4]
    assert sorted((r.doc_id, r.text) for r in before.collect()) == sorted((r.doc_id, r.text) for r in after.collect())
    assert after.columns == ["doc_id", "source", "lang", "n_tokens", "ids", "text"]


def test_near_stage_keeps_one_of_each_group(spark, frame):
    text = " ".join(f"w{i}" for i in range(50))
    rows = [(1, text, "s", "en"), (2, text, "s", "en"), (3, text + " more", "s", "en"), (4, "own text of this one", "s", "en")]
    out = corpus_pipeline.drop_copies(spark, frame(rows), "")
    assert sorted(r.doc_id for r in out.collect()) == [1, 4]


def test_encoding_runs_in_one_worker_a_task(spark):
    out = corpus_pipeline.encode(spark, load(spark, f"{DATA}/sf0.001", "documents"), "")
    assert out._jdf.queryExecution().executedPlan().toString().count("MapInArrow") == 1
