"""Input columns named like inner ones, long texts, empty tables, repeated rows, and brute-force twins of the rest."""

import hashlib
import time
import zlib

import numpy as np
import pytest
from conftest import DATA
from pyspark.sql import functions as F

import corpus_pipeline
from temporal_engine.llm import cosine, langid, linededup, minhash, mixing, sentencepiece, sharding, toxicity
from temporal_engine.llm.queries import QUERIES
from temporal_engine.llm.shared import load

P = pytest.importorskip("temporal_engine._tokenizer_assets")
#: Names that steps of the operators use within.
INNER = ("row at p first offset n_rows rank stretch hash bucket of key tie0 in_stretch s giant target rest source_size whole size id tie before part picked gone did th g_did "
         "touched c n b prefix cold place no line y l_id d_id s_id w rep component node d1 half k").split()  # fmt: skip


@pytest.fixture
def clashing(frame):
    rows = [(i, f"line one of {i}\nshared line of words here\nthe dog was number {i}", "a" if i % 3 else "b", "en") for i in range(12)]
    df = frame(rows)
    return df.select("*", *[(F.col("doc_id") * 1000 + k).alias(c) for k, c in enumerate(INNER)])


def same_extras(before, after):
    want = {r.doc_id: tuple(r[c] for c in INNER) for r in before.collect()}
    for r in after.collect():
        assert tuple(r[c] for c in INNER) == want[r.doc_id]


def test_inner_names_are_free_for_inputs(spark, clashing):
    out = sharding.shard_rows(clashing, 3)
    same_extras(clashing, out)
    assert sorted((r.shard, r.slot) for r in out.collect()) == [(s, k) for s in range(3) for k in range(4)]
    out = mixing.mix_sources(clashing)
    same_extras(clashing, out)
    same_extras(clashing, mixing.repeat_rows(out, clashing.columns))
    out = linededup.drop_repeated_lines(clashing)
    same_extras(clashing, out)
    assert sum(r.text.count("shared") for r in out.collect()) == 1
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(12)], "doc_id long, toxic int").withColumn("d_id", F.lit(7))
    model = toxicity.fit(clashing, labels)
    same_extras(clashing, toxicity.keep_clean(clashing, model, 2.0))
    assert toxicity.score_toxicity(clashing, model).count() == 12
    found = langid.predict_language(clashing, langid.fit(clashing))
    assert {r.lang_pred for r in found.collect()} == {"en"}
    assert minhash.near_duplicates(clashing).count() == 12


def test_pipeline_stages_keep_clashing_columns(spark, clashing):
    sf = f"{DATA}/sf0.001"
    for _, stage in corpus_pipeline.STAGES[:4]:
        after = stage(spark, clashing, sf)
        assert after.columns == clashing.columns
        same_extras(clashing, after)
    assert corpus_pipeline.STAGES[4][1](spark, clashing, sf).count() == 12


def test_pipeline_stages_on_edges(spark, frame):
    sf = f"{DATA}/sf0.001"
    rows = [(None, "no id here at all", None, None), (1, None, "a", None), (2, "", "a", "en"), (3, "x " * 50000, "a", "en"), (3, "x " * 50000, "a", "en"), (4, "tie of two", "b", "en"), (5, "tie of two", "b", "en")]
    for docs in (frame(rows), frame([])):
        for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
            docs = spark.createDataFrame(stage(spark, docs, sf).collect(), docs.schema) if k < 4 else stage(spark, docs, sf)
        assert docs.columns == ["doc_id", "source", "lang", "n_tokens", "ids", "text"]


def test_shards_equal_brute_force(spark):
    docs = [(r.doc_id, r.text, r.source) for r in load(spark, f"{DATA}/sf0.001", "documents").collect()]
    by: dict = {}
    for i, t, s in docs:
        raw = (t or "").encode()
        by.setdefault(s, []).append((hashlib.md5(f"42:{i}".encode()).hexdigest(), i, zlib.crc32(raw), len(raw) + 8))
    places = []
    for s, own in by.items():
        key = "n" if s is None else f"s{s}"
        places += [((2 * k - 1) / (2 * len(own)), key, *x) for k, x in enumerate(sorted(own), 1)]
    want, n = {}, len(places)
    for p, x in enumerate(sorted(places)):
        shard = p * 24 // n
        want[x[3]] = (shard, p - -(-shard * n // 24))
    got = {r.doc_id: (r.shard, r.slot) for r in QUERIES["op4_sharding"](spark, f"{DATA}/sf0.001").collect()}
    assert got == want


def test_language_equals_one_text_at_a_time(spark):
    docs = load(spark, f"{DATA}/sf0.001", "documents")
    model = langid.fit(docs)
    for r in langid.predict_language(docs.select("doc_id", "text"), model).join(docs.select("doc_id", "text"), "doc_id").limit(40).collect():
        raw = np.frombuffer((r.text or "").encode(), np.uint8)
        used = [x[ok] for x, ok in langid.gram_buckets(raw, np.array([0, len(raw)]))] if len(raw) else []
        rows = np.concatenate([model.logits[x] for x in used]) if used else np.zeros((0, len(model.languages)))
        z = (rows.sum(0) / max(len(rows), 1) + model.bias) / model.temperature
        p = np.exp(z - z.max()) / np.exp(z - z.max()).sum()
        if any(c.isalpha() for c in r.text or ""):
            assert r.lang_pred == model.languages[int(p.argmax())] and abs(r.score - p.max()) < 1e-4
        else:
            assert r.lang_pred == "und"


def test_segments_of_many_hits_take_linear_time():
    rng = np.random.default_rng(4)
    n = 100_000
    at = np.arange(n) * 4
    began = time.time()
    some = toxicity.maximal_segments(at, rng.uniform(0.5, 3.4, n), 1.0)  # sums fall between hits: no segment swallows the rest
    falling = toxicity.maximal_segments(at, np.full(n, 1.0), 1.0)
    rising = toxicity.maximal_segments(at, np.full(n, 3.5), 1.0)
    assert time.time() - began < 10 and len(falling) == n and len(rising) == 1 and 0 < len(some) <= n


def test_long_runs_are_encoded_in_seconds():
    sp = pytest.importorskip("sentencepiece")
    path = P.path("piece_bpe_32k.model")
    lib, own = sp.SentencePieceProcessor(model_file=path), sentencepiece.PieceModel.get(path)
    began = time.time()
    for text in (" " * 100_000, "a" + "b" * 30_000, "the" * 20_000, "x " * 40_000):
        raw = np.frombuffer(text.encode(), np.uint8)
        ids, n = own.encode(raw, np.array([0, len(raw)]))
        assert ids.tolist() == lib.encode(text) and n.tolist() == [len(ids)]
    assert time.time() - began < 60


def test_long_lines_and_hot_words(spark, frame):
    # most lines share frequent words in one band of sizes; near pairs among them are found nevertheless
    common = [f"c{i}" for i in range(12)]
    rows = [(k, " ".join([*common, f"r{k}", f"q{k // 2}"]), "s", "en") for k in range(120)]
    rows += [(500, " ".join(f"w{i}" for i in range(60_000)), "s", "en"), (501, " ".join(f"w{i}" for i in range(59_000)), "s", "en"), (502, "\n" * 30_000, "s", "en")]
    from .test_native import brute_lines

    want = brute_lines([(r[0], r[1]) for r in rows])
    assert {r.doc_id: r.text for r in linededup.drop_repeated_lines(frame(rows)).collect()} == want


def test_learned_operators_on_empty_tables_and_repeats(spark, frame):
    empty = frame([])
    docs = frame([(1, "the dog was here", "s", "en"), (1, "the dog was here", "s", "en"), (2, "le chat est ici", "s", "fr")])
    none = toxicity.fit(empty, spark.createDataFrame([], "doc_id long, toxic int"))
    assert toxicity.score_toxicity(empty, none).count() == 0 and toxicity.score_toxicity(docs, none).count() == 3
    model = langid.fit(docs)
    assert langid.predict_language(empty, model).count() == 0
    got = langid.predict_language(docs, model).collect()
    assert len(got) == 3 and len({(r.lang_pred, round(r.score, 9)) for r in got if r.doc_id == 1}) == 1
    path = P.path("piece_bpe_32k.model")
    assert sentencepiece.encode_pieces(empty, path).count() == 0
    ids = [r.ids for r in sentencepiece.encode_pieces(docs, path).where("doc_id = 1").collect()]
    assert len(ids) == 2 and ids[0] == ids[1]


def test_labels_of_one_hash_are_not_one(spark):
    x = [1.0, 2.0, 3.0]
    df = spark.createDataFrame([(1, x, "a"), (2, x, "b"), (3, x, "a"), (4, x, None)], "vec_id long, embedding array<double>, label string")
    got = {r.vec_id: (r.n_links, r.component_id) for r in cosine.near_vectors(df).collect()}
    assert got == {1: (1, 1), 2: (0, 2), 3: (1, 1), 4: (0, 4)}


def test_tiles_do_not_depend_on_partitions(spark, monkeypatch):
    monkeypatch.setattr(cosine, "TILE", 8)
    monkeypatch.setattr(cosine, "RUN", 2)
    rng = np.random.default_rng(8)
    base = rng.normal(size=(6, 10))
    rows = [(i, [float(v) for v in base[i % 6] + rng.normal(scale=0.1, size=10)], i % 2) for i in range(150)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    from .test_near import brute_vectors

    want = brute_vectors(rows)
    for n in (1, 13):
        assert {r.vec_id: (r.n_links, r.component_id) for r in cosine.near_vectors(df.repartition(n)).collect()} == want


def test_bit_maps_bound_the_intersection():
    rng = np.random.default_rng(6)
    pool = rng.integers(1, 1 << 62, 3000, dtype=np.uint64)
    sets = [np.unique(rng.choice(pool, rng.integers(1, 900))) for _ in range(40)]
    sets += [np.unique(np.append(s[: int(len(s) * 0.95)], rng.integers(1, 1 << 62, 3, dtype=np.uint64))) for s in sets]
    i, j = minhash.possible(np.array([len(s) for s in sets]), np.arange(len(sets)), [minhash.bit_map(s) for s in sets], 80)
    open_ = {frozenset(x) for x in zip(i.tolist(), j.tolist(), strict=True)}
    for a in range(len(sets)):
        for b in range(a + 1, len(sets)):
            n = len(np.intersect1d(sets[a], sets[b]))
            if n and 100 * n >= 80 * (len(sets[a]) + len(sets[b]) - n):
                assert frozenset((a, b)) in open_


def test_telephony_readings_equal_one_file_at_a_time(spark, frame):
    from temporal_engine.llm import telephony

    rows = [(1, "abc" * 500, None, None), (2, None, None, None), (3, "é" * 32, None, None), (4, "x" * 200_000, None, None)]
    for r in telephony.media_digest(telephony.text_media(frame(rows))).collect():
        raw = (next(x[1] for x in rows if x[0] == r.doc_id) or "").encode()
        raw += bytes(-len(raw) % 64) or (bytes(64) if not raw else b"")
        flat = telephony.expand(telephony.ALAW, 1, raw)
        blocks = np.concatenate([telephony.adpcm_decode(np.frombuffer(raw[k : k + 64], np.uint8), 64) for k in range(0, len(raw), 64)])
        level = lambda x: int(np.sqrt((x.astype(float) ** 2).mean()))
        assert f"alaw_level={level(flat)};adpcm_samples={len(blocks)};adpcm_level={level(blocks)};" in r.feature + ";"
