"""Operator 10: language identification by averaged hashed subword embeddings and a linear softmax.

A text's features are its byte 2-, 3- and 4-grams, ASCII lower-cased, every byte that belongs to no letter read as a blank;
each is hashed into a table of embeddings.  The average of a text's embeddings goes through a linear softmax.  Both are
trained together by stochastic gradient descent in numpy on at most ``max_rows`` labelled texts (the first by a hash of
doc_id; whole texts).  As averaging is linear, the trained table is multiplied out: a feature then adds one row of logits,
so a text costs one gather a byte and n-gram length, whatever the embedding's width.

Calibrated rejection: a temperature, fitted on a fifth of the sample held back from training, makes the score a probability;
``accepted`` tells if it reaches the level at which the held-back rows that pass are right in 99 % of cases.

Defined cases: null text or a text without a letter is ``und`` with score 0 and not accepted; with no labelled row every text
is ``und``; languages are the distinct labels in the sample; repeated rows are predicted alike; an empty table gives an empty
result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import Scratch, load
from .textkernel import buffers, chunks
from .toxicity import NO_LETTER, remainder

SIZES = (2, 3, 4)
BITS = 15
FOLD = np.arange(256, dtype=np.uint8)
FOLD[65:91] += 32
FOLD[NO_LETTER] = 32


@dataclass
class LanguageModel:
    languages: list[str]
    logits: np.ndarray  # one row of logits a bucket
    bias: np.ndarray
    temperature: float = 1.0
    level: float = 0.0


def gram_buckets(raw: np.ndarray, off: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each n-gram length: the bucket at each byte, and which of them lie within one document and hold a letter."""
    b = FOLD[raw].astype(np.uint32)
    n = len(b)
    left = np.repeat(off[1:], np.diff(off)) - np.arange(n) if n else np.zeros(0, np.int64)
    letter = b != 32
    h = b.copy()
    some = letter.copy()
    for k in range(1, max(SIZES)):
        h[: n - k] = h[: n - k] * np.uint32(0x01000193) + b[k:] + np.uint32(k)
        some[: n - k] |= letter[k:]
        if k + 1 in SIZES:
            x = h * np.uint32(0x9E3779B1)
            yield (x >> np.uint32(32 - BITS)).astype(np.int64), some & (left > k)


def _histograms(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        raw, off = buffers(batch.column(1))
        bucket, weight = [], []
        for i, j in chunks(off):
            p = off[i : j + 1]
            grams = list(gram_buckets(raw[p[0] : p[-1]], p - p[0]))
            for k in range(i, j):
                s = slice(off[k] - p[0], off[k + 1] - p[0])
                u, c = np.unique(np.concatenate([x[s][ok[s]] for x, ok in grams]), return_counts=True)
                bucket.append(u.astype(np.int32))
                weight.append((c / max(c.sum(), 1)).astype(np.float32))
        at = pa.array(np.concatenate([[0], np.cumsum([len(u) for u in bucket])]).astype(np.int32))
        flat = lambda x, t: pa.ListArray.from_arrays(at, pa.array(np.concatenate(x) if x else np.zeros(0, t)))
        yield pa.RecordBatch.from_arrays([batch.column(0), flat(bucket, np.int32), flat(weight, np.float32)], ["y", "b", "w"])


def train(y: np.ndarray, buckets: list[np.ndarray], weights: list[np.ndarray], classes: int, width: int = 16, epochs: int = 8, rate: float = 2.0, seed: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Stochastic gradient descent, one text a step; returns the table of logits and the bias."""
    rng = np.random.default_rng(seed)
    e = rng.uniform(-1 / width, 1 / width, (1 << BITS, width)).astype(np.float32)
    w, bias = np.zeros((width, classes), np.float32), np.zeros(classes, np.float32)
    steps, done = epochs * len(y), 0
    for _ in range(epochs):
        for i in rng.permutation(len(y)):
            b, c = buckets[i], weights[i]
            if not len(b):
                continue
            lr = rate * (1 - done / steps)
            done += 1
            h = c @ e[b]
            z = h @ w + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[y[i]] -= 1
            back = w @ p
            w -= lr * np.outer(h, p)
            bias -= 0.1 * lr * p
            # an embedding's share of the average times a common factor, so that rare features move too
            e[b] -= (lr * np.sqrt(len(b))) * c[:, None] * back
    return e @ w, bias


def fit(docs: DataFrame, max_rows: int = 3000, lang: str = "lang", key: str = "doc_id", text: str = "text") -> LanguageModel:
    """docs: rows that may be learned from; at most max_rows of those with a language are, the first by a hash of the key."""
    rows = docs.select(F.col(f"`{key}`").alias("id"), F.col(f"`{lang}`").cast("string").alias("y"), F.col(f"`{text}`").alias("text")).where("y is not null")
    ids = rows.where("id is not null").select(F.col("id").alias("s_id")).distinct().orderBy(F.xxhash64("s_id"), "s_id").limit(max_rows)
    # bounded by max_rows, so the ids may be broadcast
    sample = rows.join(F.broadcast(ids), F.col("id") == F.col("s_id")).select("y", "text")
    held = Scratch(docs.sparkSession, "langid").table(sample.mapInArrow(_histograms, "y string, b array<int>, w array<float>"), "histograms")
    t = held.orderBy(F.xxhash64("b"), "y").toArrow()
    names = sorted(set(t["y"].to_pylist()))
    if not names:
        return LanguageModel([], np.zeros((1 << BITS, 0), np.float32), np.zeros(0, np.float32))
    y = np.array([names.index(x) for x in t["y"].to_pylist()])
    rows = lambda c: [np.asarray(x.values) for x in t[c]]
    b, w = rows("b"), rows("w")
    back = np.arange(len(y)) % 5 == 4
    own = np.flatnonzero(~back) if back.any() else np.arange(len(y))
    logits, bias = train(y[own], [b[i] for i in own], [w[i] for i in own], len(names))
    model = LanguageModel(names, logits.astype(np.float32), bias)
    kept = [i for i in np.flatnonzero(back) if len(b[i])]
    if kept:
        z = np.array([w[i] @ logits[b[i]] + bias for i in kept])
        model.temperature = min(np.geomspace(0.05, 5, 60), key=lambda s: -np.log(np.maximum(_softmax(z / s)[np.arange(len(kept)), y[kept]], 1e-12)).mean())
        p = _softmax(z / model.temperature)
        right, top = p.argmax(1) == y[kept], p.max(1)
        order = np.argsort(-top)
        share = np.cumsum(right[order]) / np.arange(1, len(kept) + 1)
        good = np.flatnonzero(share >= 0.99)
        model.level = float(top[order][good[-1]]) if len(good) else 1.0
    return model


def _softmax(z: np.ndarray) -> np.ndarray:
    p = np.exp(z - z.max(axis=1, keepdims=True))
    return p / p.sum(axis=1, keepdims=True)


def _predict(model: LanguageModel):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = np.array([*model.languages, "und"], dtype=object)
        for batch in batches:
            raw, off = buffers(batch.column(1))
            z, n = np.zeros((len(off) - 1, len(model.languages))), np.zeros(len(off) - 1)
            letters = np.zeros(len(off) - 1, bool)
            for i, j in chunks(off, 1 << 17):
                p = off[i : j + 1]
                part, at = raw[p[0] : p[-1]], p - p[0]
                if not len(part):
                    continue
                for x, ok in gram_buckets(part, at):
                    y = model.logits[x]
                    y[~ok] = 0
                    run_y, run_n = np.zeros((len(part) + 1, y.shape[1])), np.zeros(len(part) + 1, np.int64)
                    np.cumsum(y, axis=0, out=run_y[1:])
                    np.cumsum(ok, out=run_n[1:])
                    z[i:j] += run_y[at[1:]] - run_y[at[:-1]]
                    n[i:j] += run_n[at[1:]] - run_n[at[:-1]]
                ascii_letter = ~NO_LETTER[part] & (part < 128)
                run_n = np.concatenate([[0], np.cumsum(ascii_letter)])
                letters[i:j] = run_n[at[1:]] > run_n[at[:-1]]
            # letters outside ASCII are looked for only in texts that have none within it
            for k in np.flatnonzero(~letters & (np.diff(off) > 0)):
                letters[k] = any(c.isalpha() for c in raw[off[k] : off[k + 1]].tobytes().decode("utf-8", "replace"))
            if model.languages:
                p = _softmax((z / np.maximum(n, 1)[:, None] + model.bias) / model.temperature)
                best, score = p.argmax(1), p.max(1)
            else:
                best, score, letters = np.zeros(len(n), int), np.zeros(len(n)), np.zeros(len(n), bool)
            best, score = np.where(letters, best, len(model.languages)), np.where(letters, score, 0.0)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(names[best], pa.string()), pa.array(score), pa.array(letters & (score >= model.level))], ["row", "lang_pred", "score", "accepted"])

    return run


def predict_language(docs: DataFrame, model: LanguageModel, row: str = "doc_id", text: str = "text") -> DataFrame:
    """docs -> (row, lang_pred, score, accepted)."""
    kind = docs.schema[row].dataType.simpleString()
    return docs.select(F.col(f"`{row}`").alias("row"), F.col(f"`{text}`").alias("text")).mapInArrow(_predict(model), f"row {kind}, lang_pred string, score double, accepted boolean").withColumnRenamed("row", row)


def op10_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = fit(docs.where(remainder("doc_id", 4) != 2))
    out = predict_language(docs, model)
    return out.select("doc_id", (remainder("doc_id", 4) == 2).alias("held_out"), "lang_pred", "score", "accepted")
