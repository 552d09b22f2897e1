"""The pipeline up to the training data and its counts as temporal plans: written once, for history, spans of time, and live."""

from __future__ import annotations

from ..plans.tplan import Node, Query, count_queries
from . import DENSE, Profile

COLUMNS = ("event_id", "user_id", "kw_ad_id", "stream_id", "time")


def log() -> Query:
    return Query.source("log")


def bot_list(p: Profile = DENSE) -> Query:
    """(user_id, n) while a user is listed."""
    listed = lambda stream, limit: log().where(f"stream_id = {stream}").hop(p.bot_hop, p.bot_window).group_apply(["user_id"], lambda g: g.count()).where(f"n > {limit}")
    return listed(1, p.t1).union(listed(2, p.t2))


def clean(p: Profile = DENSE) -> Query:
    """The log without events of users listed then."""
    return log().tanti(bot_list(p), ["user_id"])


def activities(source: Query, p: Profile = DENSE) -> Query:
    """(event_id, user_id, ad_id, time, y): clicks, and impressions that no click follows."""
    rows = lambda stream, y: source.where(f"stream_id = {stream}").select("event_id", "user_id", "kw_ad_id as ad_id", "time", f"{y} as y")
    clicks = rows(1, 1)
    return clicks.union(rows(0, 0).tanti(clicks.extend_back(p.d), ["user_id", "ad_id"]))


def profiles(source: Query, p: Profile = DENSE) -> Query:
    """(user_id, keyword, n) for all of time."""
    searches = source.where("stream_id = 2").select("user_id", "kw_ad_id as keyword")
    return searches.window(p.tau).group_apply(["user_id", "keyword"], lambda g: g.count())


def training_data(p: Profile = DENSE, without_bots: bool = True) -> Query:
    """(event_id, user_id, ad_id, time, y, keyword, n): examples as of their time."""
    source = clean(p) if without_bots else log()
    return activities(source, p).tjoin(profiles(source, p), ["user_id"], mode="point")


def totals(p: Profile = DENSE, window: int | str = "1 day", without_bots: bool = False) -> Query:
    """(ad_id, clicks, shown) of the last window, for all of time."""
    source = clean(p) if without_bots else log()
    return activities(source, p).select("ad_id", "y").window(window).group_apply(["ad_id"], lambda g: g.agg(clicks=("sum", "y"), shown=("count", "y")))


def click_rate(w: int | str = "6 hours") -> Query:
    """(ad_id, clicks, n): the running click rate's parts for each ad."""
    both = log().where("stream_id < 2").select("kw_ad_id as ad_id", "stream_id as clicked")
    return both.window(w).group_apply(["ad_id"], lambda g: g.agg(clicks=("sum", "clicked"), n=("count", "clicked")))


PLANS = {
    "bot_list": lambda: bot_list().node,
    "clean": lambda: clean().node,
    "activities": lambda: activities(log()).node,
    "profiles": lambda: profiles(log()).node,
    "training_data": lambda: training_data().node,
    "totals": lambda: totals().node,
    "click_rate": lambda: click_rate().node,
}


def effort() -> dict[str, int]:
    """Temporal operators in each part of the pipeline."""
    return {name: count_queries(make()) for name, make in PLANS.items()}


def plan(name: str) -> Node:
    return PLANS[name]()
