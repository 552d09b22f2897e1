"""The calibration of op6: lambda and K against drawn tokens, and the counts behind them against brute force."""

import re
from collections import Counter

import numpy as np
import pytest

from temporal_engine.llm import toxicity


@pytest.mark.parametrize(("score", "rate", "drift"), [([0.73, 2.1, 3.37], [0.05, 0.01, 0.003], 1.0), ([1.31], [0.2], 1.0), ([4.2, 5.9], [0.02, 0.005], 1.0)])
def test_segments_of_drawn_tokens_are_as_many_as_expected(score, rate, drift):
    rng, n, size = np.random.default_rng(5), 600_000, 1000
    score, rate = np.array(score), np.array(rate)
    lam, k = toxicity.extreme_values(n, score, rate * n, drift)
    kind = np.searchsorted(np.cumsum(rate), rng.random(n))
    at = np.flatnonzero(kind < len(rate))
    texts = np.split(at, np.searchsorted(at, np.arange(size, n, size)))
    found = np.array([s for x in texts for _, _, s in toxicity.maximal_segments(x % size, score[kind[x]], drift)])
    level = np.sort(found)[-200]
    # expected and found at a level that about 200 of the segments reach; scores that lie in steps jump by exp(lambda step)
    jump = np.exp(lam * score.min()) if len(score) == 1 else 3.0
    assert 1 / jump < k * n * np.exp(-lam * level) / (found >= level).sum() < jump


def test_clean_tokens_are_counted_with_repeats(spark, frame):
    clean = [f"calm day number {'grim ' * (i % 5)} tale of weather" for i in range(60)]
    toxic = [f"grim vile brute {i} vile" for i in range(40)]
    docs = frame([(i, x, None, None) for i, x in enumerate(clean + toxic)])
    labels = spark.createDataFrame([(i, int(i >= 60)) for i in range(100)], "doc_id long, toxic int")
    model = toxicity.fit(docs, labels)
    words = Counter(w for x in clean for w in re.findall("[a-z]+", x))
    tokens, score, count = toxicity._clean_scores(model, docs.join(labels, "doc_id").select(labels.toxic.alias("y"), "text"))
    assert tokens == pytest.approx(sum(words.values()) + 0.1 * len(model.scores))
    hits = count.sum() - 0.1 * len(model.scores)
    assert hits == pytest.approx(0) or hits == pytest.approx(words["grim"])
    rate, rest = count / tokens, 1 - count.sum() / tokens
    assert rest * np.exp(-model.lam) + (rate * np.exp(model.lam * score)).sum() == pytest.approx(1, abs=1e-6)
    assert (model.lam, model.k) == pytest.approx(toxicity.extreme_values(tokens, score, count, 1.0))
