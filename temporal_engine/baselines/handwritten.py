"""The targeting pipeline written by hand in two reducers, without temporal operators: one for each user, one for each ad.

It stands for what one writes where no temporal engine is at hand, and gives the rows of the temporal pipeline: queues and
sorted lists for bots, non-clicks and profiles in the first reducer; counts, selection, a model and predictions in the second.
A user's events, and an ad's examples, are held in one task, which the temporal pipeline does not need.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections import Counter, defaultdict

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import seeded_share
from ..targeting import DENSE, Profile
from ..targeting.models import BIAS, _fit_group

ROWS = "event_id long, user_id string, ad_id string, time long, y int, share double, keyword string, n long"


def _listed(times: list[int], limit: int, p: Profile) -> list[tuple[int, int]]:
    """Periods in which more than limit of these events are in the window of the last report."""
    change: Counter = Counter()
    for t in times:
        change[(t // p.bot_hop + 1) * p.bot_hop] += 1
        change[((t + p.bot_window) // p.bot_hop + 1) * p.bot_hop] -= 1
    out, live, at = [], 0, sorted(change)
    for a, b in zip(at, at[1:], strict=False):
        live += change[a]
        if live > limit:
            out.append((a, b))
    return out


def _user(p: Profile, without_bots: bool):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        rows = pdf.sort_values(["time", "event_id"]).to_dict("records")
        if without_bots:
            bad = [x for stream, limit in ((1, p.t1), (2, p.t2)) for x in _listed([r["time"] for r in rows if r["stream_id"] == stream], limit, p)]
            rows = [r for r in rows if not any(a <= r["time"] < b for a, b in bad)]
        clicks = defaultdict(list)
        searches = [(r["time"], r["kw_ad_id"]) for r in rows if r["stream_id"] == 2]
        times = [t for t, _ in searches]
        for r in rows:
            if r["stream_id"] == 1:
                clicks[r["kw_ad_id"]].append(r["time"])
        out = []
        for r in rows:
            t, ad = r["time"], r["kw_ad_id"]
            if r["stream_id"] == 2:
                continue
            if r["stream_id"] == 0:
                later = clicks[ad]
                k = bisect_left(later, t)
                if k < len(later) and later[k] <= t + p.d:
                    continue
            seen = Counter(w for _, w in searches[bisect_right(times, t - p.tau) : bisect_right(times, t)])
            head = (r["event_id"], r["user_id"], ad, t, int(r["stream_id"] == 1), r["share"])
            out += [(*head, w, n) for w, n in seen.items()] or [(*head, None, None)]
        return pd.DataFrame(out, columns=["event_id", "user_id", "ad_id", "time", "y", "share", "keyword", "n"]).astype({"n": "Int64"})

    return run


def training_data(log: DataFrame, p: Profile = DENSE, without_bots: bool = True) -> DataFrame:
    """(event_id, user_id, ad_id, time, y, share, keyword, n), with a row without keyword for an example without a profile."""
    rows = log.select("event_id", "user_id", "kw_ad_id", "stream_id", "time", seeded_share(1, "event_id").alias("share"))
    return rows.groupBy("user_id").applyInPandas(_user(p, without_bots), ROWS)


def _scored(own: pd.DataFrame, p: Profile) -> pd.DataFrame:
    examples = own.drop_duplicates("event_id")
    clicks, shown = int(examples.y.sum()), len(examples)
    g = own[own.keyword.notna()].groupby("keyword").y.agg(clicks_with="sum", shown_with="size").reset_index()
    g = g[(g.clicks_with >= p.support) & (clicks - g.clicks_with >= p.support)]
    miss, rest = g.shown_with - g.clicks_with, shown - g.shown_with
    if p.min_nonclick:
        good = (miss >= p.min_nonclick) & (shown - clicks - miss >= p.min_nonclick)
        g, rest = g[good], rest[good]
    g = g.assign(clicks=clicks, shown=shown)
    a, b = g.clicks_with / g.shown_with, (clicks - g.clicks_with) / rest.where(rest > 0)
    v = a * (1 - a) / g.shown_with + b * (1 - b) / rest
    return g.assign(z=((a - b) / np.sqrt(v.where(v > 0))))


def scores(train: DataFrame, p: Profile = DENSE) -> DataFrame:
    """(ad_id, keyword, four counts, z) of all examples given, by a reducer for each ad."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        out = _scored(pdf, p)
        out.insert(0, "ad_id", pdf.ad_id.iloc[0])
        return out[["ad_id", "keyword", "clicks_with", "shown_with", "clicks", "shown", "z"]]

    return train.groupBy("ad_id").applyInPandas(run, "ad_id string, keyword string, clicks_with long, shown_with long, clicks long, shown long, z double")


def custom_pipeline(log: DataFrame, p: Profile = DENSE, at: int = 0, theta: float = 1.28, l2: float = 1.0) -> DataFrame:
    """(event_id, ad_id, y, prediction) of the examples from at on, by models of the examples before."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        own = pdf[pdf.time < at]
        kept = set()
        if len(own):
            z = _scored(own, p)
            kept = set(z[z.z.abs() >= theta].keyword if theta else z.keyword)
        cut = pdf[pdf.keyword.isin(kept)]
        heads = pdf.drop_duplicates("event_id")[["event_id", "time", "y", "share"]]
        full = heads.merge(cut[["event_id", "keyword", "n"]], on="event_id", how="left").rename(columns={"n": "weight"})
        empty = pd.DataFrame({"event_id": [], "ad_id": [], "y": [], "prediction": []})
        first, later = full[full.time < at], full[full.time >= at]
        c, n = int(heads[heads.time < at].y.sum()), int((heads.time < at).sum())
        if not n or later.empty:
            return empty
        chosen = first[(first.y == 1) | (first.share < min(1.0, c / max(n - c, 1)))]
        if chosen.empty:
            return empty
        model = _fit_group(chosen, l2, 50).set_index("keyword").weight
        dot = (later.weight.astype(float) * later.keyword.map(model)).fillna(0.0).groupby(later.event_id).sum()
        out = later.drop_duplicates("event_id")[["event_id", "y"]].copy()
        out["prediction"] = 1 / (1 + np.exp(-(model[BIAS] + out.event_id.map(dot).to_numpy())))
        out.insert(1, "ad_id", pdf.ad_id.iloc[0])
        return out

    return training_data(log, p).groupBy("ad_id").applyInPandas(run, "event_id long, ad_id string, y int, prediction double")
