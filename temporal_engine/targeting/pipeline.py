"""From the log to scored test examples."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import DENSE, Profile, bots, features, measures, models, training


@dataclass
class Result:
    clean: DataFrame
    train: DataFrame
    scores: DataFrame
    kept: DataFrame
    model: DataFrame
    predicted: DataFrame
    curve: DataFrame


SCHEMES = ("all", "ke", "ke_pop", "f_ex")


def reduce_by(scheme: str, train: DataFrame, own: DataFrame, acts: DataFrame, p: Profile, theta: float, n: int, hierarchy: DataFrame | None) -> tuple[DataFrame, DataFrame | None]:
    """own: the examples learned from, whose counts choose the keywords; train: all examples, which are cut down alike."""
    if scheme == "all":
        return train, None
    if scheme == "f_ex":
        return features.feature_extraction(train, hierarchy if hierarchy is not None else features.modulo_hierarchy(train)), None
    if scheme == "ke_pop":
        kept = features.popular_keywords(own, n)
    else:
        kept = features.keyword_elimination(features.scores(own, features.total_count(acts), p.support, p.min_nonclick), theta)
    return features.reduce_training(train, kept), kept


def run(log: DataFrame, p: Profile = DENSE, at: int | None = None, scheme: str = "ke", theta: float = 1.28, n: int = 20, hierarchy: DataFrame | None = None, relabel=None, thresholds: tuple[float, ...] = tuple(i / 50 for i in range(50)), l2: float = 1.0, cache: bool = False) -> Result:
    """Bots out, examples, selection on the first half, models on balanced examples, predictions and lift on the second.

    at: the instant that divides learning from testing.  relabel: a function of the examples, for planted outcomes.
    cache: examples and models are kept for the steps that read them again; where they would fill the disks, leave it off.
    """
    clean = bots.eliminate(log, bots.bot_list(log, p.t1, p.t2, p.bot_hop, p.bot_window))
    acts = training.activities(clean, p.d).df.select("event_id", "user_id", "ad_id", "time", "y")
    train = training.training_data(clean, p.tau, p.d)
    if relabel is not None:
        acts, train = relabel(acts, train)
    if cache:
        acts, train = acts.persist(), train.persist()
    if at is None:
        at = acts.agg(F.expr("percentile_approx(time, 0.5)")).first()[0]
    own, own_acts = train.where(F.col("time") < at), acts.where(F.col("time") < at)
    reduced, kept = reduce_by(scheme, train, own, own_acts, p, theta, n, hierarchy)
    entries = reduced.select("event_id", "keyword", "weight")
    full = acts.join(entries, "event_id", "left")
    model = models.fit_lr(models.balance(full.where(F.col("time") < at)), l2=l2)
    if cache:
        model = model.persist()
    predicted = models.predict(full.where(F.col("time") >= at), model)
    if cache:
        predicted = predicted.persist()
    scored = features.scores(own, features.total_count(own_acts), p.support, p.min_nonclick)
    return Result(clean, reduced, scored, kept if kept is not None else scored, model, predicted, measures.lift_curve(predicted, list(thresholds)))
