"""Operator 6: toxic passages by maximum-scoring segment search.

Tokens are runs of letters, ASCII lower-cased; a token scores by itself or by its leading 4, 5 or 6 bytes, whichever is
higher.  Features that are commoner in toxic than in other labelled documents compete for the credit of each toxic document
(a noisy-or model fitted by expectation maximisation), so words that merely stand beside toxic ones, as in copies of one
passage, lose theirs.  The credited counts give log-odds under an informative Dirichlet prior; a token scores its log-odds
less a drift where the log-odds are significant, and minus the drift elsewhere.  A linear-time scan finds all maximal-scoring
segments of a whole document.  With lambda and K from the scores' distribution over all tokens of the clean sample, repeats
included, a segment's expected number of chance occurrences in n tokens is K n exp(-lambda S); segments under a cut-off are the toxic passages, and a document's score
is a logistic function, fitted on the labelled rows, of its normalised segment scores.

The model is fitted on at most ``max_rows`` labelled rows (the first by a hash of doc_id; 20,000 by default).  Its table of
features is bounded by that sample and travels with the tasks.  Every text is scored whole, at any size of input.

Defined cases: null or empty text, or one without letters, has no passage and gets the score of that; null labels are not
learned from; with no label of either kind every score is 0; repeated rows are scored alike; an empty table gives an empty
result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import load
from .textkernel import _BYTE, LOWER, U, Words, _powers, buffers, chunks, mix64

NO_LETTER = np.ones(256, bool)
NO_LETTER[65:91] = NO_LETTER[97:123] = NO_LETTER[128:] = False
PREFIXES = (4, 5, 6)


@dataclass
class ToxicModel:
    keys: np.ndarray = field(default_factory=lambda: np.zeros(0, U))
    scores: np.ndarray = field(default_factory=lambda: np.zeros(0))
    drift: float = 1.0
    lam: float = 1.0
    k: float = 0.1
    weights: np.ndarray = field(default_factory=lambda: np.array([-30.0, 0, 0]))
    cut: float = 0.05

    def sieve(self) -> np.ndarray:
        out = np.zeros(1 << 16, bool)
        out[(self.keys & U(0xFFFF)).astype(np.int64)] = True
        return out


def features(raw: np.ndarray, off: np.ndarray) -> tuple[Words, list[np.ndarray]]:
    """Tokens of a chunk and, for each, hashes of the token and of its prefixes (0: shorter than that)."""
    w = Words(raw, off, NO_LETTER)
    out = [w.hash]
    if len(w.start):
        power, inverse = _powers(len(raw))
        with np.errstate(over="ignore"):
            run = np.zeros(len(raw) + 1, U)
            np.cumsum(_BYTE[LOWER[raw]] * power, out=run[1:])
            for k in PREFIXES:
                long = w.end - w.start > k
                to = np.minimum(w.start + k, w.end)
                out.append(np.where(long, mix64((run[to] - run[w.start]) * inverse[w.start] + U(k)), U(0)))
    return w, out


def token_hits(model: ToxicModel, sieve: np.ndarray, w: Words, feats: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Positions of tokens that score above 0, and their scores."""
    maybe = np.zeros(len(w.start), bool)
    for f in feats:
        maybe |= sieve[(f & U(0xFFFF)).astype(np.int64)]
    at = np.flatnonzero(maybe)
    best = np.full(len(at), -np.inf)
    for f in feats:
        pos = np.minimum(np.searchsorted(model.keys, f[at]), max(len(model.keys) - 1, 0))
        best = np.maximum(best, np.where(model.keys[pos] == f[at], model.scores[pos], -np.inf))
    good = best > -np.inf
    return at[good], best[good]


def maximal_segments(at: np.ndarray, score: np.ndarray, drift: float) -> list[tuple[int, int, float]]:
    """All maximal-scoring segments (first and last token, score) of a sequence that scores -drift but at the given places.

    One pass with a stack, in linear time: each segment keeps the nearest earlier one whose sum before it is lower, so a search
    skips what an earlier one has skipped; where there is none, all earlier segments are final.  Only scoring tokens are
    visited, the runs between them enter as one negative step.
    """
    done: list[tuple] = []
    stack: list[tuple] = []  # first, last, sum before, sum at its end, the nearest earlier one with a lower sum before
    total, before = 0.0, -1
    for p, s in zip(at.tolist(), score.tolist(), strict=True):
        total -= drift * (p - before - 1)
        first, low, high = p, total, total + s
        total, before = high, p
        k = len(stack) - 1
        while True:
            while k >= 0 and stack[k][2] >= low:
                k = stack[k][4]
            if k < 0:
                done += stack
                stack = [(first, p, low, high, -1)]
                break
            if stack[k][3] >= high:
                stack.append((first, p, low, high, k))
                break
            first, _, low, _, link = stack[k]
            del stack[k:]
            k = link
    return [(int(a), int(b), hi - lo) for a, b, lo, hi, _ in done + stack]


def passages(model: ToxicModel, at: np.ndarray, score: np.ndarray, n: int) -> list[tuple[int, int, float]]:
    """Significant segments with their normalised scores lambda S - ln(K n), whose exponential is the number expected by chance."""
    base = np.log(model.k * n)
    found = [(a, b, model.lam * s - base) for a, b, s in maximal_segments(at, score, model.drift)]
    return [x for x in found if np.exp(-x[2]) <= model.cut] or sorted(found, key=lambda x: -x[2])[:1]


def _facts(model: ToxicModel, found: list[tuple[int, int, float]]) -> tuple[float, float]:
    """Best normalised score, moved so that no passage is 0, and the logarithm of the number of passages."""
    return (max(x[2] for x in found) + 20.0, np.log1p(len(found))) if found else (0.0, 0.0)


def _scored(model: ToxicModel, column: pa.Array) -> Iterator[tuple[float, list[tuple[int, int, float, int, int]]]]:
    raw, off = buffers(column)
    sieve = model.sieve()
    for i, j in chunks(off):
        part = off[i : j + 1]
        w, feats = features(raw[part[0] : part[-1]], part - part[0])
        at, score = token_hits(model, sieve, w, feats) if len(model.keys) else (np.zeros(0, np.int64), np.zeros(0))
        lo = np.searchsorted(at, w.first)
        for k in range(j - i):
            found, begin = [], w.first[k]
            if lo[k] < lo[k + 1]:
                found = passages(model, at[lo[k] : lo[k + 1]] - begin, score[lo[k] : lo[k + 1]], int(w.first[k + 1] - begin))
            x = np.array([1.0, *_facts(model, found)])
            here = off[i + k] - off[i]
            yield 1 / (1 + np.exp(-float(x @ model.weights))), [(a, b, s, int(w.start[begin + a] - here), int(w.end[begin + b] - here)) for a, b, s in found]


def _apply(model: ToxicModel):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            score, spans = [], []
            for s, found in _scored(model, batch.column(1)):
                score.append(s)
                spans.append([{"first_token": a, "last_token": b, "bits": float(z), "first_byte": x, "end_byte": y} for a, b, z, x, y in found])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(score, pa.float64()), pa.array(spans, SPANS)], ["row", "score", "passages"])

    return run


SPANS = pa.list_(pa.struct([("first_token", pa.int64()), ("last_token", pa.int64()), ("bits", pa.float64()), ("first_byte", pa.int64()), ("end_byte", pa.int64())]))
SPANS_SQL = "array<struct<first_token:bigint,last_token:bigint,bits:double,first_byte:bigint,end_byte:bigint>>"


def _document_features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        raw, off = buffers(batch.column(1))
        label, rows = batch.column(0).to_pylist(), []
        for i, j in chunks(off):
            part = off[i : j + 1]
            w, feats = features(raw[part[0] : part[-1]], part - part[0])
            for k in range(j - i):
                s = slice(w.first[k], w.first[k + 1])
                u = np.unique(np.concatenate([f[s] for f in feats]))
                rows.append((label[i + k], u[u != 0].view(np.int64)))
        lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum([len(u) for _, u in rows])]).astype(np.int32)), pa.array(np.concatenate([u for _, u in rows]) if rows else np.zeros(0, np.int64)))
        yield pa.RecordBatch.from_arrays([pa.array([y for y, _ in rows], pa.int32()), lists], ["y", "f"])


def fit(docs: DataFrame, labels: DataFrame, max_rows: int = 20000, label: str = "toxic", key: str = "doc_id", text: str = "text", alpha: float = 2.0, drift: float = 1.0) -> ToxicModel:
    """labels(key, label): the rows that may be learned from; at most max_rows of them are, the first by a hash of the key."""
    from .shared import Scratch

    ids = labels.select(F.col(f"`{key}`").alias("l_id"), F.col(f"`{label}`").cast("int").alias("y")).where("l_id is not null and y in (0, 1)").groupBy("l_id").agg(F.max("y").alias("y")).orderBy(F.xxhash64("l_id"), "l_id").limit(max_rows)
    scratch = Scratch(docs.sparkSession, "toxicity")
    # bounded by max_rows, so the ids may be broadcast
    texts = docs.select(F.col(f"`{key}`").alias("d_id"), F.col(f"`{text}`").alias("text"))
    sample = texts.join(F.broadcast(ids), F.col("d_id") == F.col("l_id")).select("y", "text")
    seen = scratch.table(sample.mapInArrow(_document_features, "y int, f array<long>"), "features")
    n0, n1 = (int(x or 0) for x in seen.agg(F.sum(1 - F.col("y")), F.sum("y")).first())
    if not n0 or not n1:
        return ToxicModel()
    counts = seen.select("y", F.explode("f").alias("f")).groupBy("f").agg(F.sum("y").alias("c1"), F.sum(1 - F.col("y")).alias("c0"))
    # significantly commoner in toxic documents; the rest can't take credit from these
    p1, p0 = (F.col("c1") + 0.5) / (n1 + 1.0), (F.col("c0") + 0.5) / (n0 + 1.0)
    z = F.log(p1 / p0) / F.sqrt(1 / (F.col("c1") + 0.5) + 1 / (F.col("c0") + 0.5))
    chosen = scratch.table(counts.where((F.col("c1") >= 3) & (F.log(p1 / p0) > 1.0) & (z > 1.64)), "chosen")
    table = chosen.toPandas()
    if not len(table):
        return ToxicModel()
    keys = table.f.to_numpy()
    order = np.argsort(keys.view(U))
    keys, c1, c0 = keys.view(U)[order], table.c1.to_numpy(float)[order], table.c0.to_numpy(float)[order]
    held = seen.withColumn("d", F.monotonically_increasing_id()).select("d", "y", F.explode("f").alias("f")).join(chosen.select("f"), "f").where("y = 1").select("d", "f").toPandas()
    doc = np.unique(held.d.to_numpy(), return_inverse=True)[1]
    tok = np.searchsorted(keys, held.f.to_numpy().view(U))
    q, docs1 = c1 / (c1 + c0 + 1.0), int(doc.max()) + 1 if len(doc) else 0
    credit = c1
    for _ in range(300):
        missing = np.exp(np.bincount(doc, np.log1p(-np.minimum(q, 1 - 1e-9))[tok], docs1))
        p = 1 - missing * (1 - 0.002)
        credit = np.bincount(tok, q[tok] / np.maximum(p, 1e-9)[doc], len(keys))
        q = credit / (c1 + c0 + 1.0)
    keep = q > 0.3
    keys, credit, c0 = keys[keep], credit[keep], c0[keep]
    # log-odds with a prior of alpha documents a feature, dealt by its frequency in all documents
    prior = alpha * (credit + c0) / (n0 + n1) + 0.1
    odds = np.log((credit + prior) / (n1 + alpha - credit).clip(0.5)) - np.log((c0 + prior) / (n0 + alpha - c0))
    model = ToxicModel(keys, np.maximum(odds - drift, 0.1), drift)
    good = odds > drift
    model.keys, model.scores = model.keys[good], model.scores[good]
    if not len(model.keys):
        return ToxicModel()
    model.lam, model.k = extreme_values(*_clean_scores(model, sample), drift)
    _calibrate(model, sample)
    return model


def _clean_scores(model: ToxicModel, sample: DataFrame) -> tuple[float, np.ndarray, np.ndarray]:
    """Tokens of the clean rows, the scores that tokens have there, and how many have each; a tenth of a token is added for each
    feature, as one that the clean rows lack may still occur."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sieve = model.sieve()
        for batch in batches:
            raw, off = buffers(batch.column(0))
            for i, j in chunks(off):
                part = off[i : j + 1]
                w, feats = features(raw[part[0] : part[-1]], part - part[0])
                score, many = np.unique(token_hits(model, sieve, w, feats)[1], return_counts=True)
                # the row without a score counts all tokens
                yield pa.RecordBatch.from_arrays([pa.array([None, *score.tolist()], pa.float64()), pa.array([len(w.start), *many.tolist()], pa.int64())], ["s", "n"])

    t = sample.where("y = 0").select("text").mapInArrow(run, "s double, n long").groupBy("s").agg(F.sum("n").alias("n")).toPandas()
    hit = t.s.notna().to_numpy()
    score, back = np.unique(np.concatenate([t.s.to_numpy(float)[hit], model.scores]), return_inverse=True)
    count = np.bincount(back, np.concatenate([t.n.to_numpy(float)[hit], np.full(len(model.scores), 0.1)]))
    return float(t.n.to_numpy(float)[~hit].sum()) + 0.1 * len(model.scores), score, count


def _lambda(score: np.ndarray, rate: np.ndarray, rest: float, drift: float) -> float:
    """The token distribution times exp(lambda score) sums to 1."""
    lo, hi = 1e-6, 50.0
    for _ in range(200):
        mid = (lo + hi) / 2
        with np.errstate(over="ignore"):
            lo, hi = (mid, hi) if rest * np.exp(-mid * drift) + (rate * np.exp(mid * score)).sum() < 1 else (lo, mid)
    return lo


def extreme_values(tokens: float, score: np.ndarray, count: np.ndarray, drift: float, cell: float = 0.1) -> tuple[float, float]:
    """lambda and K of tokens of which so many have each score, and all others -drift.

    K comes from sums of 1, 2, ... independent tokens: how likely one is at least 0, and how likely it is below 0 where the
    distribution is tilted by exp(lambda score).  For these, scores are rounded to whole cells.
    """
    rate = count / max(tokens, count.sum() + 1e-6)
    rest = 1 - rate.sum()
    lam = _lambda(score, rate, rest, drift)
    if lam < 1e-5 or rest * drift <= (rate * score).sum():
        return lam, 1.0  # clean tokens score above 0 on average: nothing is significant
    low, step = max(1, round(drift / cell)), np.maximum(np.rint(score / cell).astype(np.int64), 1)
    one = np.zeros(low + int(step.max()) + 1)
    one[0] = rest
    np.add.at(one, low + step, rate)
    x = (np.arange(len(one)) - low) * cell
    at = _lambda(step * cell, rate, rest, low * cell)
    tilted = one * np.exp(at * x)
    p, t, total = one, tilted, 0.0
    for k in range(1, 301):
        part = (t[: k * low].sum() + p[k * low :].sum()) / k
        total += part
        if part < 1e-7:
            break
        p, t = np.convolve(p, one), np.convolve(t, tilted)
    return lam, float(max(cell * np.exp(-2 * total) / ((x * tilted).sum() * -np.expm1(-at * cell)), 1e-12))


def _calibrate(model: ToxicModel, sample: DataFrame) -> None:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = [_facts(model, [(a, b, z) for a, b, z, _, _ in found]) for _, found in _scored(model, batch.column(1))]
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int32()), pa.array([a for a, _ in x], pa.float64()), pa.array([b for _, b in x], pa.float64())], ["y", "a", "b"])

    t = sample.mapInArrow(run, "y int, a double, b double").toPandas()
    y, x = t.y.to_numpy(float), np.column_stack([np.ones(len(t)), t.a, t.b])
    w = np.zeros(3)
    ridge = np.diag([1e-3, 1e-2, 1e-2])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve(x.T * (p * (1 - p)) @ x + ridge, x.T @ (y - p) - ridge @ w)
        w += step
        if abs(step).max() < 1e-9:
            break
    model.weights = w


def score_toxicity(docs: DataFrame, model: ToxicModel, row: str = "doc_id", text: str = "text") -> DataFrame:
    """docs -> (row, score, passages): the passages with token and byte ranges and normalised scores."""
    kind = docs.schema[row].dataType.simpleString()
    return docs.select(F.col(f"`{row}`").alias("row"), F.col(f"`{text}`").alias("text")).mapInArrow(_apply(model), f"row {kind}, score double, passages {SPANS_SQL}").withColumnRenamed("row", row)


def _clean(model: ToxicModel, level: float, at: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = [s < level for s, _ in _scored(model, batch.column(at))]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return run


def keep_clean(docs: DataFrame, model: ToxicModel, level: float = 0.5, text: str = "text") -> DataFrame:
    """The rows of docs whose text scores below the level, with all their columns."""
    return docs.mapInArrow(_clean(model, level, docs.columns.index(text)), docs.schema)


def remainder(key: str, n: int) -> F.Column:
    """crc32 of the id as text, modulo n; a null id counts as no text."""
    return F.crc32(F.coalesce(F.col(key).cast("string"), F.lit("")).cast("binary")) % n


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels")
    model = fit(docs, labels.where(remainder("doc_id", 5) != 0))
    s = score_toxicity(docs.select("doc_id", "text"), model)
    return s.select("doc_id", (remainder("doc_id", 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), F.size("passages").cast("long").alias("n_passages"))
