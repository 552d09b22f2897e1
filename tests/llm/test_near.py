"""Near-duplicate documents and vectors against all pairs."""

import numpy as np
from conftest import DATA

from temporal_engine.llm import cosine, minhash
from temporal_engine.llm.components import connected
from temporal_engine.llm.shared import Scratch, load

from .conftest import groups, shingle_set


def test_documents_equal_all_pairs(spark):
    docs = load(spark, f"{DATA}/sf0.001", "documents")
    sets = {r.doc_id: shingle_set(r.text, 4) for r in docs.collect()}
    want = groups(sets)
    for r in minhash.near_duplicates(docs, width=4).collect():
        assert (r.component_id, r.n_shingles, r.kept) == (want[r.doc_id], len(sets[r.doc_id]), r.doc_id == want[r.doc_id])


def test_chain_of_near_copies_and_edges(spark, frame):
    base = [f"w{i}" for i in range(60)]
    chain = []
    for k in range(12):  # each differs from the next a little, ends differ a lot
        base = [*base[5:], *[f"n{k}_{i}" for i in range(5)]]
        chain.append((k, " ".join(base), None, None))
    edge = [(100, None, None, None), (101, "", None, None), (102, " \n", None, None), (103, "one", None, None), (104, "ONE", None, None), (None, "one", None, None), (105, "long " * 30000, None, None), (103, "one", None, None)]
    rows = chain + edge
    sets = {r[0]: shingle_set(r[1], 5) for r in rows if r[0] is not None}
    want = groups(sets)
    got = minhash.near_duplicates(frame(rows)).collect()
    assert len(got) == len(rows)
    for r in got:
        assert r.component_id == (want[r.doc_id] if r.doc_id is not None else None)
    assert minhash.near_duplicates(frame([])).count() == 0


def test_large_group_of_pairs_below_the_threshold(spark, frame):
    rng = np.random.default_rng(3)
    rows = []
    for k in range(300):  # one text with many own changes: most pairs share buckets, few are similar enough
        w = [f"t{i}" for i in range(120)]
        for i in rng.choice(120, rng.integers(2, 6), replace=False):
            w[i] = f"x{k}_{i}"
        rows.append((k, " ".join(w), None, None))
    sets = {r[0]: shingle_set(r[1], 5) for r in rows}
    want = groups(sets)
    got = {r.doc_id: r.component_id for r in minhash.near_duplicates(frame(rows)).collect()}
    assert sum(got[k] != want[k] for k in want) == 0


def test_half_keys_meet_at_the_expected_rate():
    rng = np.random.default_rng(5)
    hits = 0
    for _ in range(60):
        both = rng.integers(1, 1 << 62, 160, dtype=np.uint64)
        x, y = (np.unique(np.concatenate([both, rng.integers(1, 1 << 62, 20, dtype=np.uint64)])) for _ in range(2))
        a, b = minhash.half_keys([x, y], 8, 2)
        hits += bool((a[:8] == b[:8]).any() and (a[8:] == b[8:]).any())
    assert hits >= 59


def test_components_of_a_long_path(spark):
    edges = [(i, i + 1) for i in range(50)] + [(200, 100), (100, 300)]
    out = {r.node: r.component for r in connected(spark.createDataFrame(edges, "a long, b long"), Scratch(spark, "t"), "p").collect()}
    assert all(out[i] == 0 for i in range(1, 51)) and out[200] == out[300] == 100


def brute_vectors(rows, threshold=0.98):
    fine = [(i, np.array(v, float), lab) for i, v, lab in rows if v is not None and lab is not None and None not in v and np.isfinite(np.array(v, float)).all() and np.any(v)]
    links, root = {i: 0 for i, _, _ in rows}, {i: i for i, _, _ in rows}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for n, (i, x, a) in enumerate(fine):
        for j, y, b in fine[n + 1 :]:
            if a == b and len(x) == len(y) and x @ y / (np.sqrt(x @ x) * np.sqrt(y @ y)) >= threshold:
                links[i] += 1
                links[j] += 1
                p, q = find(i), find(j)
                root[max(p, q)] = min(p, q)
    return {i: (links[i], find(i)) for i in links}


def test_vectors_equal_all_pairs(spark, monkeypatch):
    monkeypatch.setattr(cosine, "TILE", 16)
    rng = np.random.default_rng(2)
    centers = rng.normal(size=(12, 20))
    rows = [(i, [float(np.float32(v)) for v in centers[i % 12] + rng.normal(scale=0.13, size=20)], int(i % 2)) for i in range(180)]
    rows += [(200 + k, rows[0][1], rows[0][2]) for k in range(5)] + [(300, [2 * v for v in rows[0][1]], 0), (301, None, 0), (302, [0.0] * 20, 0), (303, [float("nan")] * 20, 0), (304, [None] * 20, 0), (305, [float("inf")] * 20, 0), (306, rows[0][1], None), (307, rows[0][1][:10], 0), (308, [], 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    got = {r.vec_id: (r.n_links, r.component_id) for r in cosine.near_vectors(df).collect()}
    assert got == brute_vectors(rows)
    assert cosine.near_vectors(df.where("false")).count() == 0


def test_given_vectors(spark):
    df = load(spark, f"{DATA}/sf0.001", "embeddings")
    rows = [(r.vec_id, r.embedding, r.label) for r in df.collect()]
    assert {r.vec_id: (r.n_links, r.component_id) for r in cosine.near_vectors(df).collect()} == brute_vectors(rows)
