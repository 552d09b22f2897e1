"""Named workloads over the given tables: each a query and, where SQL can express it, the SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .baselines import handwritten, setwise
from .functions import half_up, micros, sigmoid
from .operators import TStream, joins, spans
from .operators.lifetimes import END
from .sources import CLICK, IMPRESSION, bag_of_words, host, load, unified_log
from .targeting import DENSE, PAPER, THETAS, Profile, bots, features, measures, models, training

H, MIN, DAY = micros("1 hour"), micros("1 min"), micros("1 day")
MID = 1705363200000000  # 2024-01-16 00:00, the middle of the log

# -- SQL fragments ------------------------------------------------------------------------------------------------------


def log_sql(coarse: bool = False) -> str:
    k = "CAST(json_extract_string(props, '$.k') AS INT)"
    kw = f"({k} // 5)" if coarse else k
    return f"""u AS (SELECT event_id, epoch_us(ts) AS time, CASE event_type WHEN 'view' THEN 0 WHEN 'click' THEN 1 ELSE 2 END AS stream_id,
      CAST(user_id AS VARCHAR) AS user_id, CASE WHEN event_type IN ('view', 'click') THEN 'ad' || CAST({k} % 10 AS VARCHAR) ELSE 'kw' || CAST({kw} AS VARCHAR) END AS kw_ad_id FROM events)"""


def sweep_sql(source: str, keys: list[str], name: str = "n", value: str | None = None) -> str:
    """Snapshots of source(keys, le, re): counts, or sums of a value."""
    ks = "".join(f"{k}, " for k in keys)
    part = f"PARTITION BY {', '.join(keys)}" if keys else ""
    group = ", ".join([*keys, "t"])
    v = value or "1"
    return f"""(SELECT {ks}t AS le, nxt AS re, CAST(run AS BIGINT) AS {name}, tot FROM (
      SELECT {ks}t, sum(d) OVER ({part} ORDER BY t ROWS UNBOUNDED PRECEDING) AS run, sum(v) OVER ({part} ORDER BY t ROWS UNBOUNDED PRECEDING) AS tot, lead(t) OVER ({part} ORDER BY t) AS nxt FROM (
        SELECT {group}, sum(d) AS d, sum(v) AS v FROM (SELECT {ks}le AS t, 1 AS d, {v} AS v FROM {source} UNION ALL SELECT {ks}re AS t, -1 AS d, -({v}) AS v FROM {source}) GROUP BY {group}))
      WHERE run > 0 AND nxt IS NOT NULL)"""


def coalesce_sql(source: str, keys: list[str], value: str) -> str:
    ks = "".join(f"{k}, " for k in keys)
    part = f"PARTITION BY {', '.join(keys)}" if keys else ""
    return f"""(SELECT {ks}min(le) AS le, max(re) AS re, {value} FROM (SELECT *, sum(brk) OVER ({part} ORDER BY le ROWS UNBOUNDED PRECEDING) AS island FROM (
      SELECT *, CASE WHEN le = lag(re) OVER ({part} ORDER BY le) AND {value} = lag({value}) OVER ({part} ORDER BY le) THEN 0 ELSE 1 END AS brk FROM {source})) GROUP BY {ks}island, {value})"""


def acts_sql(d: int, match: tuple[str, ...] = ("user_id", "kw_ad_id"), source: str = "u") -> str:
    same = " AND ".join(f"c.{m} = i.{m}" for m in match)
    return f"""acts AS (SELECT event_id, user_id, kw_ad_id AS ad_id, time, 1 AS y FROM {source} WHERE stream_id = 1 UNION ALL
      SELECT event_id, user_id, kw_ad_id AS ad_id, time, 0 AS y FROM {source} i WHERE stream_id = 0 AND NOT EXISTS (
        SELECT 1 FROM {source} c WHERE c.stream_id = 1 AND {same} AND i.time >= c.time - {d} AND i.time <= c.time))"""


def train_sql(tau: int, lag: int = 0, source: str = "u") -> str:
    return f"""train AS (SELECT a.event_id, a.user_id, a.ad_id, a.time, a.y, k.kw_ad_id AS keyword, count(*) AS n FROM acts a JOIN {source} k
      ON k.stream_id = 2 AND k.user_id = a.user_id AND k.time > a.time - {tau} - {lag} AND k.time <= a.time - {lag} GROUP BY ALL)"""


def score_sql(support: int = 5, min_nonclick: int = 0, theta: float = 0.0) -> str:
    extra = f"AND shown_with - clicks_with >= {min_nonclick} AND (shown - clicks) - (shown_with - clicks_with) >= {min_nonclick}" if min_nonclick else ""
    keep = f"WHERE abs(z) >= {theta}" if theta else ""
    return f"""tot AS (SELECT ad_id, CAST(sum(y) AS BIGINT) AS clicks, count(*) AS shown FROM acts GROUP BY ad_id),
    cnt AS (SELECT ad_id, keyword, CAST(sum(y) AS BIGINT) AS clicks_with, count(*) AS shown_with FROM train GROUP BY ad_id, keyword),
    raw AS (SELECT ad_id, keyword, clicks_with, shown_with, clicks, shown, clicks_with / shown_with AS p, (clicks - clicks_with) / nullif(shown - shown_with, 0) AS q FROM cnt JOIN tot USING (ad_id)
      WHERE clicks_with >= {support} AND clicks - clicks_with >= {support} {extra}),
    scored AS (SELECT * FROM (SELECT ad_id, keyword, clicks_with, shown_with, clicks, shown, (p - q) / sqrt(nullif(p * (1 - p) / shown_with + q * (1 - q) / (shown - shown_with), 0)) AS z FROM raw) {keep})"""


SCORE_COLUMNS = "ad_id, keyword, clicks_with, shown_with, clicks, shown, round(z, 6) AS z"

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def add(name: str, sql: str | None = None):
    def put(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


def _points(spark: SparkSession, sf: str, stream: int, target: str = "ad_id") -> TStream:
    kind = {IMPRESSION: ["view"], CLICK: ["click"]}.get(stream, ["purchase", "signup", "error"])
    return TStream.points(unified_log(spark, sf, types=kind).select("event_id", "user_id", F.col("kw_ad_id").alias(target), "time"), "time")


# -- snapshots: the running click count and its kin -----------------------------------------------------------------------
_CLICKS = f"(SELECT kw_ad_id AS ad_id, time AS le, time + {6 * H} AS re FROM u WHERE stream_id = 1)"


@add("running_click_count", f"WITH {log_sql()} SELECT ad_id, le, re, n FROM {sweep_sql(_CLICKS, ['ad_id'])}")
def running_click_count(spark, sf):
    return _points(spark, sf, CLICK).window(6 * H).group_apply("ad_id", lambda g: g.count()).to_rows("ad_id", "le", "re", "n")


@add("running_click_count_coalesced", f"WITH {log_sql()}, s AS {sweep_sql(_CLICKS, ['ad_id'])} SELECT ad_id, le, re, n FROM {coalesce_sql('s', ['ad_id'], 'n')}")
def running_click_count_coalesced(spark, sf):
    return _points(spark, sf, CLICK).window(6 * H).group_apply("ad_id", lambda g: g.count(coalesce=True)).to_rows("ad_id", "le", "re", "n")


@add("running_click_count_hot_keys", ORACLES["running_click_count"])
def running_click_count_hot_keys(spark, sf):
    return spans.hot_key_count(_points(spark, sf, CLICK).window(6 * H), ["ad_id"], 2 * DAY).to_rows("ad_id", "le", "re", "n")


_SHOWN = f"(SELECT kw_ad_id AS ad_id, time AS le, time + {6 * H} AS re, CASE stream_id WHEN 1 THEN 1 ELSE 0 END AS c FROM u WHERE stream_id IN (0, 1))"


@add("running_ctr", f"WITH {log_sql()} SELECT ad_id, le, re, n, CAST(tot AS BIGINT) AS clicks, round(tot / (n - tot), 6) AS ctr FROM {sweep_sql(_SHOWN, ['ad_id'], value='c')} WHERE n > tot")
def running_ctr(spark, sf):
    log = unified_log(spark, sf, types=["view", "click"])
    s = TStream.points(log.select(F.col("kw_ad_id").alias("ad_id"), "time", F.when(F.col("stream_id") == CLICK, 1).otherwise(0).alias("c")), "time").window(6 * H)
    out = s.group_apply("ad_id", lambda g: g.agg(n=("count", "c"), clicks=("sum", "c"))).df.where("n > clicks")
    return out.select("ad_id", "le", "re", "n", F.col("clicks").cast("long").alias("clicks"), F.round(F.col("clicks") / (F.col("n") - F.col("clicks")), 6).alias("ctr"))


_SELF = "SELECT a.kw_ad_id AS ad_id, a.time, count(*) AS n FROM u a JOIN u b ON a.kw_ad_id = b.kw_ad_id AND b.stream_id = 1 AND b.time > a.time - {w} {upper} WHERE a.stream_id = 1 GROUP BY a.kw_ad_id, a.time"


@add("rcc_self_join", f"WITH {log_sql()} " + _SELF.format(w=6 * H, upper="AND b.time <= a.time"))
def rcc_self_join(spark, sf):
    return setwise.self_join_running_count(_points(spark, sf, CLICK).df, 6 * H)


@add("rcc_self_join_printed", f"WITH {log_sql()} " + _SELF.format(w=6 * H, upper=""))
def rcc_self_join_printed(spark, sf):
    return setwise.self_join_running_count(_points(spark, sf, CLICK).df, 6 * H, corrected=False)


@add("rcc_deque", f"WITH {log_sql()} SELECT kw_ad_id AS ad_id, time, count(*) OVER (PARTITION BY kw_ad_id ORDER BY time RANGE BETWEEN {6 * H - 1} PRECEDING AND CURRENT ROW) AS n FROM u WHERE stream_id = 1")
def rcc_deque(spark, sf):
    return setwise.deque_running_count(_points(spark, sf, CLICK).df, 6 * H)


# -- meters ---------------------------------------------------------------------------------------------------------------
def _meters(spark, sf):
    return TStream.points(load(spark, sf, "events").select(F.col("user_id").alias("meter"), F.round(F.col("value") * 100).cast("long").alias("power"), "event_id", "ts"), "ts", raw=False).select("meter", "power", "event_id")


_METER = "m AS (SELECT user_id AS meter, CAST(round(value * 100) AS BIGINT) AS power, event_id, epoch_us(ts) AS le FROM events)"


@add("meter_nonzero", f"WITH {_METER} SELECT meter, power, event_id, le, le + 1 AS re FROM m WHERE power > 10000")
def meter_nonzero(spark, sf):
    return _meters(spark, sf).where("power > 10000").df


@add("meter_count", f"WITH {_METER}, x AS (SELECT le, le + {3 * H} AS re FROM m WHERE power > 10000) SELECT le, re, n FROM {sweep_sql('x', [])}")
def meter_count(spark, sf):
    return spans.global_count(_meters(spark, sf).where("power > 10000").window(3 * H), "carry", DAY).to_rows("le", "re", "n")


@add("meter_group_count", f"WITH {_METER}, x AS (SELECT meter, le, le + {3 * H} AS re FROM m WHERE power > 10000) SELECT meter, le, re, n FROM {sweep_sql('x', ['meter'])}")
def meter_group_count(spark, sf):
    return _meters(spark, sf).where("power > 10000").window(3 * H).group_apply("meter", lambda g: g.count()).to_rows("meter", "le", "re", "n")


_STEP = f"st AS (SELECT meter, power, le, coalesce(lead(le) OVER (PARTITION BY meter ORDER BY le), {END}) AS re FROM m)"


@add("meter_rise", f"WITH {_METER}, {_STEP} SELECT a.meter, a.power, b.power AS before, greatest(a.le, b.le + {5 * H}) AS le, least(a.re, b.re + {5 * H}) AS re FROM st a JOIN st b ON a.meter = b.meter AND a.le < b.re + {5 * H} AND b.le + {5 * H} < a.re WHERE a.power - b.power > 10000")
def meter_rise(spark, sf):
    now = _meters(spark, sf).until_next("meter").select("meter", "power")
    before = now.select("meter", F.col("power").alias("before")).shift(5 * H, 5 * H)
    return now.tjoin(before, ["meter"], "power - before > 10000").to_rows("meter", "power", "before", "le", "re")


# -- other aggregates -------------------------------------------------------------------------------------------------------
def _values(spark, sf):
    e = load(spark, sf, "events").select("event_type", half_up(F.col("value") * 100).alias("value"), F.pmod("user_id", F.lit(7)).alias("u7"), "ts")
    return TStream.points(e, "ts", raw=False).select("event_type", "value", "u7").window(DAY)


_VALUES = f"v AS (SELECT event_type, CAST(round(value * 100) AS BIGINT) AS value, user_id % 7 AS u7, epoch_us(ts) AS le, epoch_us(ts) + {DAY} AS re FROM events)"
_PROBES = "pr AS (SELECT event_type, le AS t FROM v UNION SELECT event_type, re FROM v)"


def _frame_sql(what: str) -> str:
    return f"""WITH {_VALUES}, {_PROBES}, ag AS (SELECT p.event_type, p.t, {what} AS x, count(*) AS live FROM pr p JOIN v ON v.event_type = p.event_type AND v.le <= p.t AND p.t < v.re GROUP BY p.event_type, p.t),
      nx AS (SELECT event_type, t, lead(t) OVER (PARTITION BY event_type ORDER BY t) AS re FROM pr) SELECT ag.event_type, ag.t AS le, nx.re, ag.x FROM ag JOIN nx USING (event_type, t) WHERE nx.re IS NOT NULL"""


for _name, _f, _col, _what in (("snapshot_min", "min", "value", "min(value)"), ("snapshot_max", "max", "value", "max(value)"), ("snapshot_distinct", "distinct", "u7", "count(DISTINCT u7)")):

    def _framed(spark, sf, f=_f, c=_col):
        return _values(spark, sf).group_apply("event_type", lambda g: g.agg(x=(f, c))).to_rows("event_type", "le", "re", "x")

    add(_name, _frame_sql(_what))(_framed)


@add("snapshot_distinct_users", _frame_sql("count(DISTINCT user_id)").replace("user_id % 7 AS u7", "user_id"))
def snapshot_distinct_users(spark, sf):
    e = load(spark, sf, "events").select("event_type", "user_id", "ts")
    return TStream.points(e, "ts", raw=False).select("event_type", "user_id").window(DAY).group_apply("event_type", lambda g: g.agg(x=("distinct", "user_id"))).to_rows("event_type", "le", "re", "x")


for _name, _f, _what in (("snapshot_sum", "sum", "CAST(tot AS DOUBLE)"), ("snapshot_avg", "avg", "round(tot / n, 6)")):

    def _summed(spark, sf, f=_f):
        out = _values(spark, sf).group_apply("event_type", lambda g: g.agg(x=(f, "value"))).df
        return out.select("event_type", "le", "re", F.round("x", 6).alias("x") if f == "avg" else F.col("x"))

    add(_name, f"WITH {_VALUES} SELECT event_type, le, re, {_what} AS x FROM {sweep_sql('v', ['event_type'], value='value')}")(_summed)

_HOPPED = "(floor((epoch_us(ts) {plus}) / {h}) + 1) * {h}"


def _hop_sql(h: int, w: int) -> str:
    at = lambda plus: f"CAST(((epoch_us(ts){plus}) // {h} + 1) * {h} AS BIGINT)"
    return f"(SELECT user_id, {at('')} AS le, {at(f' + {w}')} AS re FROM events)"


@add("window_hop_count", f"SELECT user_id, le, re, n FROM {sweep_sql(_hop_sql(6 * H, DAY), ['user_id'])}")
def window_hop_count(spark, sf):
    return TStream.points(load(spark, sf, "events").select("user_id", "ts"), "ts", raw=False).select("user_id").hop(6 * H, DAY).group_apply("user_id", lambda g: g.count()).to_rows("user_id", "le", "re", "n")


@add("window_hop_quarter", f"SELECT user_id, le, re, n FROM {sweep_sql(_hop_sql(H // 4, DAY), ['user_id'])}")
def window_hop_quarter(spark, sf):
    return TStream.points(load(spark, sf, "events").select("user_id", "ts"), "ts", raw=False).select("user_id").hop(H // 4, DAY).group_apply("user_id", lambda g: g.count()).to_rows("user_id", "le", "re", "n")


@add("window_tumble", f"SELECT user_id, le, re, n FROM {sweep_sql(_hop_sql(DAY, DAY), ['user_id'])}")
def window_tumble(spark, sf):
    return TStream.points(load(spark, sf, "events").select("user_id", "ts"), "ts", raw=False).select("user_id").tumble(DAY).group_apply("user_id", lambda g: g.count()).to_rows("user_id", "le", "re", "n")


@add("session_gap", f"WITH e AS (SELECT user_id, epoch_us(ts) AS t FROM events), b AS (SELECT *, CASE WHEN t < lag(t) OVER (PARTITION BY user_id ORDER BY t) + {6 * H} THEN 0 ELSE 1 END AS brk FROM e), s AS (SELECT *, sum(brk) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS k FROM b) SELECT user_id, min(t) AS le, max(t) + {6 * H} AS re, count(*) AS n FROM s GROUP BY user_id, k")
def session_gap(spark, sf):
    e = load(spark, sf, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    out = e.groupBy("user_id", F.session_window("ts", "6 hours").alias("s")).agg(F.count(F.lit(1)).alias("n"))
    return out.select("user_id", F.unix_micros("s.start").alias("le"), F.unix_micros("s.end").alias("re"), "n")


# -- joins ------------------------------------------------------------------------------------------------------------------
def _orders(spark, sf):
    o, li = load(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_orderdate"), load(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_shipdate")
    both = o.join(li, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_custkey", "o_orderkey", "o_orderdate").agg(F.max("l_shipdate").alias("shipped"))
    return TStream.intervals(both, "o_orderdate", "shipped", raw=False).select("o_custkey", "o_orderkey")


_ORDERS = "o AS (SELECT o_custkey, o_orderkey, epoch_us(o_orderdate) AS le, epoch_us(max(l_shipdate)) AS re FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_custkey, o_orderkey, o_orderdate HAVING epoch_us(max(l_shipdate)) > epoch_us(o_orderdate))"


@add("tjoin_intervals", f"WITH {_ORDERS} SELECT a.o_custkey, a.o_orderkey, b.o_orderkey AS other, greatest(a.le, b.le) AS le, least(a.re, b.re) AS re FROM o a JOIN o b ON a.o_custkey = b.o_custkey AND a.o_orderkey < b.o_orderkey AND a.le < b.re AND b.le < a.re")
def tjoin_intervals(spark, sf):
    o = _orders(spark, sf)
    return o.tjoin(o.select("o_custkey", F.col("o_orderkey").alias("other")), ["o_custkey"], "o_orderkey < other").to_rows("o_custkey", "o_orderkey", "other", "le", "re")


_THETA = f"s AS (SELECT s_suppkey, s_nationkey, {{origin}} + (s_suppkey % 300) * {7 * DAY} AS le, {{origin}} + (s_suppkey % 300) * {7 * DAY} + {30 * DAY} AS re FROM supplier)".replace("{origin}", "788918400000000")


@add("tjoin_theta_bucket", f"WITH {_ORDERS}, {_THETA} SELECT s_suppkey, o_orderkey, greatest(o.le, s.le) AS le, least(o.re, s.re) AS re FROM o JOIN s ON o.le < s.re AND s.le < o.re WHERE o.o_custkey % 50 = s.s_nationkey")
def tjoin_theta_bucket(spark, sf):
    start = F.lit(788918400000000) + (F.col("s_suppkey") % 300) * F.lit(7 * DAY)
    s = TStream.intervals(load(spark, sf, "supplier").select("s_suppkey", "s_nationkey", start.alias("a"), (start + F.lit(30 * DAY)).alias("b")), "a", "b").select("s_suppkey", "s_nationkey")
    return s.tjoin(_orders(spark, sf), [], "o_custkey % 50 = s_nationkey", bucket=30 * DAY).to_rows("s_suppkey", "o_orderkey", "le", "re")


@add("tjoin_theta_nation", f"WITH {_ORDERS}, {_THETA} SELECT s_suppkey, o_orderkey, greatest(o.le, s.le) AS le, least(o.re, s.re) AS re FROM o JOIN customer ON c_custkey = o_custkey JOIN s ON o.le < s.re AND s.le < o.re WHERE c_nationkey = s_nationkey")
def tjoin_theta_nation(spark, sf):
    start = F.lit(788918400000000) + (F.col("s_suppkey") % 300) * F.lit(7 * DAY)
    s = TStream.intervals(load(spark, sf, "supplier").select("s_suppkey", F.col("s_nationkey").alias("nation"), start.alias("a"), (start + F.lit(30 * DAY)).alias("b")), "a", "b").select("s_suppkey", "nation")
    o, c = _orders(spark, sf).df, load(spark, sf, "customer").select("c_custkey", "c_nationkey")
    orders = TStream.intervals(o.join(c, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", F.col("c_nationkey").alias("nation"), F.col("le").alias("a"), F.col("re").alias("b")), "a", "b").select("o_orderkey", "nation")
    return orders.tjoin(s, ["nation"], bucket=30 * DAY).to_rows("s_suppkey", "o_orderkey", "le", "re")


_POINT = f"WITH {log_sql()}, k AS (SELECT user_id, kw_ad_id AS keyword, time AS le, coalesce(lead(time) OVER (PARTITION BY user_id ORDER BY time), {END}) AS re FROM u WHERE stream_id = 2)"


@add("tjoin_point", _POINT + " SELECT a.event_id, a.user_id, k.keyword FROM u a JOIN k ON a.user_id = k.user_id AND k.le <= a.time AND a.time < k.re WHERE a.stream_id = 1")
def tjoin_point(spark, sf):
    words = _points(spark, sf, 2, "keyword").select("user_id", "keyword").until_next("user_id")
    return _points(spark, sf, CLICK).tjoin(words, ["user_id"], mode="point").to_rows("event_id", "user_id", "keyword")


@add("tjoin_as_of", _POINT + " SELECT a.event_id, a.user_id, k.keyword FROM u a LEFT JOIN k ON a.user_id = k.user_id AND k.le <= a.time AND a.time < k.re WHERE a.stream_id = 1")
def tjoin_as_of(spark, sf):
    words = _points(spark, sf, 2, "keyword").select("user_id", "keyword").until_next("user_id")
    return _points(spark, sf, CLICK).as_of(words, ["user_id"], ["keyword"]).to_rows("event_id", "user_id", "keyword")


def _hit_sql(no: str) -> str:
    return f"WITH {log_sql()} SELECT event_id, user_id, kw_ad_id AS ad_id FROM u i WHERE stream_id = 0 AND {no} EXISTS (SELECT 1 FROM u c WHERE c.stream_id = 1 AND c.user_id = i.user_id AND i.time >= c.time - {DAY} AND i.time <= c.time)"


def _clicks_back(spark, sf):
    return _points(spark, sf, CLICK).select("user_id").extend_back(DAY)


@add("tanti", _hit_sql("NOT"))
def tanti(spark, sf):
    return _points(spark, sf, IMPRESSION).tanti(_clicks_back(spark, sf), ["user_id"]).to_rows("event_id", "user_id", "ad_id")


@add("tanti_by_join", _hit_sql("NOT"))
def tanti_by_join(spark, sf):
    return joins.hit_by_join(_points(spark, sf, IMPRESSION).df, _clicks_back(spark, sf).df, ["user_id"], keep=False).select("event_id", "user_id", "ad_id")


@add("tsemi", _hit_sql(""))
def tsemi(spark, sf):
    return _points(spark, sf, IMPRESSION).tsemi(_clicks_back(spark, sf), ["user_id"]).to_rows("event_id", "user_id", "ad_id")


# -- bots -------------------------------------------------------------------------------------------------------------------
def bots_sql(p: Profile, op: str = ">") -> str:
    at = lambda plus: f"CAST(((time{plus}) // {p.bot_hop} + 1) * {p.bot_hop} AS BIGINT)"
    src = f"(SELECT user_id, stream_id, {at('')} AS le, {at(f' + {p.bot_window}')} AS re FROM u WHERE stream_id IN (1, 2))"
    return f"bots AS (SELECT user_id, stream_id, le, re, n FROM {sweep_sql(src, ['user_id', 'stream_id'])} WHERE n {op} CASE stream_id WHEN 1 THEN {p.t1} ELSE {p.t2} END), clean AS (SELECT * FROM u e WHERE NOT EXISTS (SELECT 1 FROM bots b WHERE b.user_id = e.user_id AND b.le <= e.time AND e.time < b.re))"


def _bots(log: DataFrame, p: Profile = DENSE, **kw) -> TStream:
    return bots.bot_list(log, p.t1, p.t2, p.bot_hop, p.bot_window, **kw)


for _name, _p, _op in (("bot_list", DENSE, ">"), ("bot_list_inclusive", DENSE, ">="), ("bot_list_paper", PAPER, ">")):

    def _listed(spark, sf, p=_p, inc=_op == ">="):
        return _bots(unified_log(spark, sf), p, inclusive=inc).to_rows("user_id", "stream_id", "le", "re", "n")

    add(_name, f"WITH {log_sql()}, {bots_sql(_p, _op)} SELECT user_id, stream_id, le, re, n FROM bots")(_listed)


@add("bot_elim", f"WITH {log_sql()}, {bots_sql(DENSE)} SELECT * FROM clean")
def bot_elim(spark, sf):
    log = unified_log(spark, sf)
    return bots.eliminate(log, _bots(log))


@add("bot_elim_retroactive", f"WITH {log_sql()}, {bots_sql(DENSE)} SELECT * FROM u WHERE user_id NOT IN (SELECT user_id FROM bots)")
def bot_elim_retroactive(spark, sf):
    log = unified_log(spark, sf)
    return bots.eliminate(log, _bots(log), retroactive=True)


@add("bot_report", f"WITH {log_sql()}, {bots_sql(DENSE)} SELECT count(DISTINCT user_id) AS users, count(DISTINCT CASE WHEN user_id IN (SELECT user_id FROM bots) THEN user_id END) AS bot_users, count(CASE WHEN stream_id > 0 THEN 1 END) AS acts, count(CASE WHEN stream_id > 0 AND user_id IN (SELECT user_id FROM bots) THEN 1 END) AS bot_acts FROM u")
def bot_report(spark, sf):
    log = unified_log(spark, sf)
    return bots.bot_report(log, _bots(log))


# -- training data ----------------------------------------------------------------------------------------------------------
for _name, _d, _m in (("non_clicks", DENSE.d, ("user_id", "ad_id")), ("non_clicks_5min", PAPER.d, ("user_id", "ad_id")), ("non_clicks_any_ad", DENSE.d, ("user_id",))):

    def _missed(spark, sf, d=_d, m=_m):
        return training.non_clicks(unified_log(spark, sf, types=["view", "click"]), d, m).to_rows("event_id", "user_id", "ad_id", "time")

    add(_name, f"WITH {log_sql()}, {acts_sql(_d, tuple('kw_ad_id' if x == 'ad_id' else x for x in _m))} SELECT event_id, user_id, ad_id, time FROM acts WHERE y = 0")(_missed)


@add("activities", f"WITH {log_sql()}, {acts_sql(DENSE.d)} SELECT * FROM acts")
def activities(spark, sf):
    return training.activities(unified_log(spark, sf, types=["view", "click"]), DENSE.d).to_rows("event_id", "user_id", "ad_id", "time", "y")


for _name, _tau in (("profiles", DENSE.tau), ("profiles_6h", PAPER.tau)):

    def _profiles(spark, sf, tau=_tau):
        return training.profiles(unified_log(spark, sf, types=["purchase", "signup", "error"]), tau).to_rows("user_id", "keyword", "le", "re", "n")

    add(_name, f"WITH {log_sql()}, k AS (SELECT user_id, kw_ad_id AS keyword, time AS le, time + {_tau} AS re FROM u WHERE stream_id = 2) SELECT user_id, keyword, le, re, n FROM {sweep_sql('k', ['user_id', 'keyword'])}")(_profiles)

_TRAIN = f"WITH {log_sql()}, {acts_sql(DENSE.d)}, {train_sql(DENSE.tau)}"
_TRAIN_COLS = "event_id, user_id, ad_id, time, y, keyword, n"


def _train(spark, sf, **kw):
    return training.training_data(unified_log(spark, sf), DENSE.tau, DENSE.d, **kw)


for _name, _kw, _sql in (
    ("training_data", {}, f"{_TRAIN} SELECT {_TRAIN_COLS} FROM train"),
    ("training_data_one_key", {"plan": "one_key"}, f"{_TRAIN} SELECT {_TRAIN_COLS} FROM train"),
    ("training_data_two_key", {"plan": "two_key"}, f"{_TRAIN} SELECT {_TRAIN_COLS} FROM train"),
    ("training_data_strict", {"strict_before": True}, f"WITH {log_sql()}, {acts_sql(DENSE.d)}, {train_sql(DENSE.tau, 1)} SELECT {_TRAIN_COLS} FROM train"),
    ("training_data_keep_empty", {"keep_empty": True}, f"{_TRAIN} SELECT a.event_id, a.user_id, a.ad_id, a.time, a.y, t.keyword, t.n FROM acts a LEFT JOIN train t USING (event_id)"),
):

    def _examples(spark, sf, kw=_kw):
        return _train(spark, sf, **kw).select(*_TRAIN_COLS.split(", "))

    add(_name, _sql)(_examples)

_IMP = f"""WITH {log_sql()}, {acts_sql(DENSE.d)}, moved AS (SELECT a.event_id, a.user_id, a.ad_id, a.y, CASE WHEN a.y = 1 THEN coalesce((SELECT max(i.time) FROM u i WHERE i.stream_id = 0 AND i.user_id = a.user_id AND i.kw_ad_id = a.ad_id AND i.time <= a.time AND i.time >= a.time - {DENSE.d}), a.time) ELSE a.time END AS time FROM acts a)
 SELECT a.event_id, a.user_id, a.ad_id, a.time, a.y, k.kw_ad_id AS keyword, count(*) AS n FROM moved a JOIN u k ON k.stream_id = 2 AND k.user_id = a.user_id AND k.time > a.time - {DENSE.tau} AND k.time <= a.time GROUP BY ALL"""


@add("training_data_impression", _IMP)
def training_data_impression(spark, sf):
    return _train(spark, sf, attribute_to="impression").select(*_TRAIN_COLS.split(", "))


@add("profiles_decay", f"WITH {log_sql()}, {acts_sql(DENSE.d)} SELECT a.event_id, k.kw_ad_id AS keyword, round(sum(exp(-ln(2) * (a.time - k.time) / {float(DAY)})), 6) AS weight FROM acts a JOIN u k ON k.stream_id = 2 AND k.user_id = a.user_id AND k.time > a.time - {DENSE.tau} AND k.time <= a.time GROUP BY a.event_id, k.kw_ad_id")
def profiles_decay(spark, sf):
    return _train(spark, sf, weight="exp", half_life=DAY).select("event_id", "keyword", F.round("weight", 6).alias("weight"))


@add("top_ads", f"WITH {log_sql()}, best AS (SELECT kw_ad_id FROM u WHERE stream_id = 1 GROUP BY 1 ORDER BY count(*) DESC, kw_ad_id LIMIT 5) SELECT * FROM u WHERE stream_id = 2 OR kw_ad_id IN (SELECT kw_ad_id FROM best)")
def top_ads(spark, sf):
    return training.top_ads(unified_log(spark, sf), 5)


@add("ad_similarity", f"WITH {log_sql()}, c AS (SELECT DISTINCT user_id, kw_ad_id AS ad FROM u WHERE stream_id = 1), z AS (SELECT ad, count(*) AS s FROM c GROUP BY ad) SELECT a.ad AS ad_a, b.ad AS ad_b, count(*) AS common, round(count(*) / sqrt(any_value(x.s) * any_value(y.s)), 6) AS cosine FROM c a JOIN c b ON a.user_id = b.user_id AND a.ad < b.ad JOIN z x ON x.ad = a.ad JOIN z y ON y.ad = b.ad GROUP BY a.ad, b.ad")
def ad_similarity(spark, sf):
    return training.ad_similarity(unified_log(spark, sf, types=["click"])).withColumn("cosine", F.round("cosine", 6))


# -- selection --------------------------------------------------------------------------------------------------------------
@add("total_count", f"WITH {log_sql()}, {acts_sql(DENSE.d)} SELECT ad_id, CAST(sum(y) AS BIGINT) AS clicks, count(*) AS shown FROM acts GROUP BY ad_id")
def total_count(spark, sf):
    return features.total_count(training.activities(unified_log(spark, sf, types=["view", "click"]), DENSE.d).df)


@add("per_kw_count", f"{_TRAIN} SELECT ad_id, keyword, CAST(sum(y) AS BIGINT) AS clicks_with, count(*) AS shown_with FROM train GROUP BY ad_id, keyword")
def per_kw_count(spark, sf):
    return features.per_keyword_count(_train(spark, sf))


def _scores(spark, sf, **kw):
    log = unified_log(spark, sf)
    acts = training.activities(log, DENSE.d).df
    return features.scores(training.training_data(log, DENSE.tau, DENSE.d), features.total_count(acts), **kw)


def _rounded(df: DataFrame) -> DataFrame:
    return df.select("ad_id", "keyword", "clicks_with", "shown_with", "clicks", "shown", F.round("z", 6).alias("z"))


add("kw_scores", f"{_TRAIN}, {score_sql()} SELECT {SCORE_COLUMNS} FROM scored")(lambda spark, sf: _rounded(_scores(spark, sf)))
add("kw_scores_sound", f"{_TRAIN}, {score_sql(5, 5)} SELECT {SCORE_COLUMNS} FROM scored")(lambda spark, sf: _rounded(_scores(spark, sf, min_nonclick=5)))
for _t in THETAS:
    add(f"ke_select_{str(_t).replace('.', '_')}", f"{_TRAIN}, {score_sql(theta=_t)} SELECT {SCORE_COLUMNS} FROM scored")(lambda spark, sf, t=_t: _rounded(features.keyword_elimination(_scores(spark, sf), t)))

_TOP = "SELECT ad_id, keyword, round(z, 6) AS z, rank FROM (SELECT *, row_number() OVER (PARTITION BY ad_id ORDER BY z {dir}, keyword) AS rank FROM scored WHERE z {op} 0) WHERE rank <= 5"
for _name, _s, _dir, _op in (("top_keywords_positive", 1, "DESC", ">"), ("top_keywords_negative", -1, "ASC", "<")):
    add(_name, f"{_TRAIN}, {score_sql()} " + _TOP.format(dir=_dir, op=_op))(lambda spark, sf, s=_s: features.top_keywords(_scores(spark, sf), 5, s).select("ad_id", "keyword", F.round("z", 6).alias("z"), F.col("rank").cast("long").alias("rank")))


@add("reduced_training", f"{_TRAIN}, {score_sql(theta=1.28)} SELECT {_TRAIN_COLS} FROM train WHERE (ad_id, keyword) IN (SELECT (ad_id, keyword) FROM scored)")
def reduced_training(spark, sf):
    return features.reduce_training(_train(spark, sf), features.keyword_elimination(_scores(spark, sf), 1.28)).select(*_TRAIN_COLS.split(", "))


@add("dims_by_theta", f"{_TRAIN}, {score_sql()}, th AS (SELECT unnest([{', '.join(map(str, THETAS))}])::DOUBLE AS theta) SELECT ad_id, theta, count(*) AS kept FROM scored JOIN th ON theta = 0 OR abs(z) >= theta GROUP BY ad_id, theta")
def dims_by_theta(spark, sf):
    return measures.dimensionality(_scores(spark, sf), THETAS)


_SETS = """ea AS (SELECT t.ad_id, event_id, y, max(CASE WHEN z > 0 THEN 1 ELSE 0 END) AS pos, max(CASE WHEN z < 0 THEN 1 ELSE 0 END) AS neg FROM train t JOIN scored s ON t.ad_id = s.ad_id AND t.keyword = s.keyword GROUP BY ALL),
 sets AS (SELECT ad_id, y, 'all' AS example_set FROM ea UNION ALL SELECT ad_id, y, 'some_positive' FROM ea WHERE pos = 1 UNION ALL SELECT ad_id, y, 'some_negative' FROM ea WHERE neg = 1 UNION ALL SELECT ad_id, y, 'only_positive' FROM ea WHERE neg = 0 UNION ALL SELECT ad_id, y, 'only_negative' FROM ea WHERE pos = 0),
 ag AS (SELECT ad_id, example_set, CAST(sum(y) AS BIGINT) AS clicks, count(*) AS shown, sum(y) / count(*) AS ctr FROM sets GROUP BY ad_id, example_set), ba AS (SELECT ad_id, ctr AS base FROM ag WHERE example_set = 'all')
 SELECT ad_id, example_set, clicks, shown, round(ctr, 6) AS ctr, round(ctr - base, 6) AS lift_abs, round((ctr - base) / nullif(base, 0), 6) AS lift_rel FROM ag JOIN ba USING (ad_id)"""


#: acts and train of the first half, from which keywords are chosen; test: the examples' entries of the second.
_HALF = f"""WITH {log_sql()}, {acts_sql(DENSE.d).replace("acts AS", "acts0 AS", 1)}, {train_sql(DENSE.tau).replace("train AS", "train0 AS", 1).replace("FROM acts a", "FROM acts0 a")},
 acts AS (SELECT * FROM acts0 WHERE time < {MID}), train AS (SELECT * FROM train0 WHERE time < {MID}), test AS (SELECT * FROM train0 WHERE time >= {MID})"""


@add("example_sets", f"{_HALF}, {score_sql(theta=1.28)}, {_SETS.replace('FROM train t', 'FROM test t')}")
def example_sets(spark, sf):
    """Keywords are chosen on the first half of the log, the sets measured on the second."""
    train = _train(spark, sf)
    acts = training.activities(unified_log(spark, sf, types=["view", "click"]), DENSE.d).df.where(F.col("time") < MID)
    scored = features.scores(train.where(F.col("time") < MID), features.total_count(acts))
    out = measures.example_sets(train.where(F.col("time") >= MID), scored, 1.28)
    return out.select("ad_id", "example_set", "clicks", "shown", *[F.round(c, 6).alias(c) for c in ("ctr", "lift_abs", "lift_rel")])


@add("ctr_by_ad", f"WITH {log_sql()}, {acts_sql(DENSE.d)} SELECT ad_id, CAST(sum(y) AS BIGINT) AS clicks, count(*) AS shown, round(sum(y) / count(*), 6) AS ctr FROM acts GROUP BY ad_id")
def ctr_by_ad(spark, sf):
    return measures.ctr(training.activities(unified_log(spark, sf, types=["view", "click"]), DENSE.d).df, "ad_id").withColumn("ctr", F.round("ctr", 6))


@add("avg_entries", f"{_TRAIN}, {score_sql(theta=1.28)} SELECT (SELECT count(*) FROM train) AS entries_all, (SELECT count(*) FROM train t JOIN scored s ON t.ad_id = s.ad_id AND t.keyword = s.keyword) AS entries_kept, count(*) AS examples FROM acts")
def avg_entries(spark, sf):
    log = unified_log(spark, sf)
    acts, train = training.activities(log, DENSE.d).df, _train(spark, sf)
    kept = features.reduce_training(train, features.keyword_elimination(_scores(spark, sf), 1.28))
    one = measures.avg_entries(train, acts).select(F.col("entries").alias("entries_all"), "examples")
    two = measures.avg_entries(kept, acts).select(F.col("entries").alias("entries_kept"))
    return one.join(F.broadcast(two)).select("entries_all", "entries_kept", "examples")


@add("null_rate", f"{_TRAIN}, {score_sql(5, 5)} SELECT count(*) AS pairs, round(avg(CASE WHEN abs(z) > 1.96 THEN 1.0 ELSE 0.0 END), 6) AS share FROM scored WHERE z IS NOT NULL")
def null_rate(spark, sf):
    return measures.null_rate(_scores(spark, sf, min_nonclick=5), 1.96).select("pairs", F.round("share", 6).alias("share"))


@add("ke_pop", f"{_TRAIN}, c AS (SELECT ad_id, keyword, CAST(sum(y) AS BIGINT) AS clicks_with, count(*) AS shown_with FROM train GROUP BY ad_id, keyword) SELECT ad_id, keyword, clicks_with, shown_with, rank FROM (SELECT *, row_number() OVER (PARTITION BY ad_id ORDER BY shown_with DESC, keyword) AS rank FROM c) WHERE rank <= 20")
def ke_pop(spark, sf):
    return features.popular_keywords(_train(spark, sf), 20).withColumn("rank", F.col("rank").cast("long"))


_HIER = "h AS (SELECT DISTINCT kw_ad_id AS keyword, CAST(substr(kw_ad_id, 3) AS INT) AS k FROM u WHERE stream_id = 2), hc AS (SELECT keyword, 'c7_' || (k % 7) AS category, 0.6 AS confidence FROM h UNION ALL SELECT keyword, 'c10_' || (k // 10), 0.3 FROM h UNION ALL SELECT keyword, 'c2_' || (k % 2), 0.1 FROM h)"


@add("f_ex", f"{_TRAIN}, {_HIER} SELECT event_id, ad_id, y, category, round(CAST(sum(n * confidence) AS DOUBLE), 6) AS weight FROM train JOIN hc USING (keyword) GROUP BY event_id, ad_id, y, category")
def f_ex(spark, sf):
    train = _train(spark, sf)
    words = unified_log(spark, sf, types=["purchase", "signup", "error"]).select(F.col("kw_ad_id").alias("keyword"))
    return features.feature_extraction(train, features.modulo_hierarchy(words)).select("event_id", "ad_id", "y", F.col("keyword").alias("category"), F.round("weight", 6).alias("weight"))


# -- retail: ties and real intervals -----------------------------------------------------------------------------------------
_RETAIL = f"""li AS (SELECT l_orderkey * 10 + l_linenumber AS event_id, o_custkey AS user_id, epoch_us(o_orderdate) AS time, l_partkey AS keyword, p_type AS ad_id, CASE l_returnflag WHEN 'R' THEN 1 ELSE 0 END AS y FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN part ON p_partkey = l_partkey),
 rt AS (SELECT a.event_id, a.ad_id, a.y, p.p_brand AS keyword, count(*) AS n FROM li a JOIN li b ON a.user_id = b.user_id AND b.time > a.time - {{tau}} - {{lag}} AND b.time <= a.time - {{lag}} JOIN part p ON p.p_partkey = b.keyword GROUP BY ALL)""".replace("{tau}", str(360 * DAY))


def _retail(spark, sf, lag: int):
    o, p = load(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_orderdate"), load(spark, sf, "part").select("p_partkey", "p_brand", "p_type")
    li = load(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_returnflag")
    rows = li.join(o, F.col("o_orderkey") == F.col("l_orderkey")).join(p, F.col("p_partkey") == F.col("l_partkey"))
    from .functions import to_micros

    rows = rows.select((F.col("l_orderkey") * 10 + F.col("l_linenumber")).alias("event_id"), F.col("o_custkey").alias("user_id"), to_micros("o_orderdate").alias("time"), F.col("p_brand").alias("brand"), F.col("p_type").alias("ad_id"), F.when(F.col("l_returnflag") == "R", 1).otherwise(0).alias("y"))
    before = rows.select(F.col("user_id").alias("b_user"), F.col("time").alias("at"), F.col("brand").alias("keyword"))
    near = (F.col("user_id") == F.col("b_user")) & (F.col("at") > F.col("time") - F.lit(360 * DAY) - lag) & (F.col("at") <= F.col("time") - lag)
    return rows, rows.join(before, near).groupBy("event_id", "ad_id", "y", "keyword").agg(F.count(F.lit(1)).alias("n"))


for _name, _lag in (("retail_profiles", 0), ("retail_profiles_strict", 1)):

    def _shops(spark, sf, lag=_lag):
        return _retail(spark, sf, lag)[1].groupBy("ad_id", "keyword").agg(F.sum("y").cast("long").alias("clicks_with"), F.count(F.lit(1)).alias("shown_with"), F.sum("n").alias("entries"))

    add(_name, f"WITH {_RETAIL.replace('{lag}', str(_lag))} SELECT ad_id, keyword, CAST(sum(y) AS BIGINT) AS clicks_with, count(*) AS shown_with, CAST(sum(n) AS BIGINT) AS entries FROM rt GROUP BY ad_id, keyword")(_shops)


# -- documents: many dimensions ------------------------------------------------------------------------------------------------
_BAG = r"bag AS (SELECT doc_id AS event_id, lang AS ad_id, toxic AS y, keyword FROM (SELECT DISTINCT doc_id, lang, toxic, unnest(regexp_split_to_array(lower(text), '[^a-zà-ÿß]+')) AS keyword FROM documents JOIN labels USING (doc_id)) WHERE keyword <> ''), acts AS (SELECT doc_id AS event_id, lang AS ad_id, toxic AS y FROM documents JOIN labels USING (doc_id)), train AS (SELECT * FROM bag)"


@add("ke_documents", f"WITH {_BAG}, {score_sql(5, 5, 1.28)} SELECT {SCORE_COLUMNS} FROM scored")
def ke_documents(spark, sf):
    d = load(spark, sf, "documents").join(load(spark, sf, "labels").select("doc_id", F.col("toxic").alias("y")), "doc_id").select(F.col("doc_id").alias("event_id"), F.col("lang").alias("ad_id"), "y", "text")
    words = bag_of_words(d, "event_id").select("event_id", "keyword").join(d.select("event_id", "ad_id", "y"), "event_id")
    return _rounded(features.keyword_elimination(features.scores(words, features.total_count(d), 5, 5), 1.28))


# -- scoring with fixed weights, lift ------------------------------------------------------------------------------------------
_PRED = f"{_TRAIN}, pr AS (SELECT a.event_id, a.ad_id, a.y, 1 / (1 + exp(-(-0.5 + coalesce(sum(t.n * ((CAST(substr(t.keyword, 3) AS INT) * 7) % 11 - 5)), 0) / 10.0))) AS prediction FROM acts a LEFT JOIN train t USING (event_id) GROUP BY a.event_id, a.ad_id, a.y)"


def _fixed_predictions(spark, sf):
    """Predictions by whole-number weights from the keyword's number, so that SQL can replay them."""
    t = _train(spark, sf, keep_empty=True)
    w = (F.expr("cast(substring(keyword, 3) as int)") * 7) % 11 - 5
    return t.groupBy("event_id", "ad_id", "y").agg(sigmoid(F.lit(-0.5) + F.coalesce(F.sum(F.col("n") * w), F.lit(0)) / 10.0).alias("prediction"))


_STEPS = [0.0, 0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.8, 0.9]
_CURVE = f"{_PRED}, th AS (SELECT unnest([{', '.join(map(str, _STEPS))}])::DOUBLE AS threshold), w AS (SELECT sum(y) AS c0, count(*) AS n0 FROM pr), cv AS (SELECT threshold, count(*) / any_value(n0) AS coverage, sum(y) / count(*) AS ctr, sum(y) / count(*) - any_value(c0) / any_value(n0) AS lift_abs, (sum(y) / count(*) - any_value(c0) / any_value(n0)) / (any_value(c0) / any_value(n0)) AS lift_rel FROM pr JOIN th ON prediction >= threshold CROSS JOIN w GROUP BY threshold)"


@add("lift_curve", f"{_CURVE} SELECT threshold, round(coverage, 6) AS coverage, round(ctr, 6) AS ctr, round(lift_abs, 6) AS lift_abs, round(lift_rel, 6) AS lift_rel FROM cv")
def lift_curve(spark, sf):
    out = measures.lift_curve(_fixed_predictions(spark, sf), _STEPS)
    return out.select("threshold", *[F.round(c, 6).alias(c) for c in ("coverage", "ctr", "lift_abs", "lift_rel")])


@add("lift_auc", f"{_CURVE}, tr AS (SELECT (coverage - coalesce(lag(coverage) OVER w, 0)) * (lift_abs + coalesce(lag(lift_abs) OVER w, lift_abs)) / 2 AS a FROM cv WINDOW w AS (ORDER BY coverage, threshold DESC)) SELECT round(sum(a), 6) AS auc FROM tr")
def lift_auc(spark, sf):
    return measures.lift_auc(measures.lift_curve(_fixed_predictions(spark, sf), _STEPS)).select(F.round("auc", 6).alias("auc"))


# -- partitioning by time -------------------------------------------------------------------------------------------------------
_GLOBAL = f"WITH g AS (SELECT epoch_us(ts) AS le, epoch_us(ts) + {30 * MIN} AS re FROM events) SELECT le, re, n FROM {sweep_sql('g', [])}"


def _all_events(spark, sf):
    return TStream.points(load(spark, sf, "events").select("ts"), "ts", raw=False).select().window(30 * MIN)


@add("global_count_single", _GLOBAL)
def global_count_single(spark, sf):
    return spans.global_count(_all_events(spark, sf), "single").to_rows("le", "re", "n")


@add("global_count_carry", _GLOBAL)
def global_count_carry(spark, sf):
    return spans.global_count(_all_events(spark, sf), "carry", DAY).to_rows("le", "re", "n")


_COALESCED = f"WITH g AS (SELECT epoch_us(ts) AS le, epoch_us(ts) + {30 * MIN} AS re FROM events), s AS {sweep_sql('g', [])} SELECT le, re, n FROM {coalesce_sql('s', [], 'n')}"


@add("global_count_spans", _COALESCED)
def global_count_spans(spark, sf):
    # pieces cut at the borders of the spans are put together again, as are all touching ones of equal count
    return spans.by_time(_all_events(spark, sf), DAY, 0, lambda s: s.count(), coalesce=["n"]).to_rows("le", "re", "n")


_WIDTHS = (1, 5, 15, 30, 60, 180, 720)
_SWEEP = " UNION ALL ".join(f"SELECT {m} AS minutes, 1 + 30.0::DOUBLE / {m} AS replication, CAST(sum(1 + (re - 1) // {m * MIN} - le // {m * MIN}) AS BIGINT) AS pieces, CAST(sum(n * (re - le)) AS BIGINT) AS mass FROM s" for m in _WIDTHS)


@add("span_sweep", f"WITH g AS (SELECT epoch_us(ts) AS le, epoch_us(ts) + {30 * MIN} AS re FROM events), s AS {sweep_sql('g', [])} {_SWEEP}")
def span_sweep(spark, sf):
    """Rows and copied work for span widths from a minute to half a day: the shape of the cost against the width."""
    parts = None
    for m in _WIDTHS:
        s = _all_events(spark, sf)
        out = spans.by_time(s, m * MIN, 0, lambda t: t.count())
        row = out.df.agg(F.count(F.lit(1)).alias("pieces"), F.sum(F.col("n") * (F.col("re") - F.col("le"))).alias("mass")).select(F.lit(m).alias("minutes"), F.lit(spans.replication(m * MIN, 30 * MIN)).alias("replication"), "pieces", "mass")
        parts = row if parts is None else parts.unionByName(row)
    return parts


# -- models: rows only, as SQL has no such fit ----------------------------------------------------------------------------------
def _halves(spark, sf):
    train = _train(spark, sf)
    return train.where(F.col("time") < MID), train.where(F.col("time") >= MID)


@add("lr_fit")
def lr_fit(spark, sf):
    return models.fit_lr(models.balance(_halves(spark, sf)[0]))


@add("lr_fit_hopping")
def lr_fit_hopping(spark, sf):
    return models.fit_lr_hopping(_train(spark, sf), 7 * DAY, 14 * DAY)


@add("lr_predict")
def lr_predict(spark, sf):
    own, later = _halves(spark, sf)
    return models.predict(later, models.fit_lr(own))


@add("lr_calibrate")
def lr_calibrate(spark, sf):
    own, later = _halves(spark, sf)
    model = models.fit_lr(own)
    return models.calibrate(models.predict(later, model), models.predict(own, model))


@add("lr_rank")
def lr_rank(spark, sf):
    own, later = _halves(spark, sf)
    return models.score(later.select(F.col("event_id").alias("profile_id"), "time", "keyword", "weight"), models.fit_lr(own))


@add("lr_pipeline")
def lr_pipeline(spark, sf):
    """From the log to predictions of the second half."""
    from .targeting import pipeline

    return pipeline.run(unified_log(spark, sf), DENSE, at=MID).predicted


@add("handwritten_pipeline")
def handwritten_pipeline(spark, sf):
    """The same in two hand-written reducers."""
    return handwritten.custom_pipeline(unified_log(spark, sf), DENSE, at=MID)


@add("lift_by_scheme")
def lift_by_scheme(spark, sf):
    """Lift against coverage on the second half, for models by all keywords, selected, popular, and by categories."""
    from .targeting import pipeline

    out = None
    for scheme in pipeline.SCHEMES:
        run = pipeline.run(unified_log(spark, sf), DENSE, at=MID, scheme=scheme, hierarchy=_hierarchy(spark, sf) if scheme == "f_ex" else None)
        rows = measures.lift_by_coverage(run.predicted.persist(), [i / 20 for i in range(1, 21)]).withColumn("scheme", F.lit(scheme))
        out = rows if out is None else out.unionByName(rows)
    return out


@add("optimizer_plans")
def optimizer_plans(spark, sf):
    """The exchanges chosen for each plan of the pipeline, with and without spans of time, by the statistics of the log: of that of
    its three busiest users (few), and of all (many)."""
    from .plans import Cluster, Stats, annotate
    from .plans.annotate import exchanges
    from .plans.tplan import _name, walk
    from .targeting import temporal

    log, rows = unified_log(spark, sf), []
    busiest = log.where("user_id is not null").groupBy("user_id").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "user_id").limit(3)
    logs = {"few": log.join(F.broadcast(busiest.select("user_id")), "user_id", "left_semi"), "many": log}
    for many, own in logs.items():
        shown, words = own.where("stream_id < 2"), own.where("stream_id = 2")
        sources = {"log": own, "shown": shown.select(F.col("kw_ad_id").alias("ad_id")), "words": words.select(F.col("kw_ad_id").alias("keyword"))}
        stats = Stats.of(sources, [["user_id"], ["kw_ad_id"], ["ad_id"], ["keyword"]], "time")
        users = int(stats.distinct[frozenset(["user_id"])])
        for name in temporal.PLANS:
            for time in (False, True):
                cost, best = annotate(temporal.plan(name), stats, Cluster(machines=100), time)
                rows.append((name, many, int(stats.rows["log"]), users, time, len(walk(best)), sorted({_name(k) for k in exchanges(best)}), float(cost)))
    return spark.createDataFrame(rows, "plan string, log string, events long, users long, spans boolean, nodes int, exchanges array<string>, cost double")


# -- the pipeline as plans, and by hand --------------------------------------------------------------------------------------------
_CLEAN_TRAIN = f"WITH {log_sql()}, {bots_sql(DENSE)}, {acts_sql(DENSE.d, source='clean')}, {train_sql(DENSE.tau, source='clean')}"


@add("handwritten_training_data", f"{_CLEAN_TRAIN} SELECT {_TRAIN_COLS} FROM train")
def handwritten_training_data(spark, sf):
    return handwritten.training_data(unified_log(spark, sf)).where("keyword is not null").select(*_TRAIN_COLS.split(", "))


@add("handwritten_scores", f"{_CLEAN_TRAIN}, {score_sql()} SELECT {SCORE_COLUMNS} FROM scored")
def handwritten_scores(spark, sf):
    return _rounded(handwritten.scores(handwritten.training_data(unified_log(spark, sf))))


def _planned(spark, sf, name: str, users: float = 1e4, time: bool = False, **kw):
    """A plan of the pipeline with the exchanges that its costs call for."""
    from .plans import Cluster, Stats, annotate
    from .plans.stages import run_plan
    from .targeting import temporal

    log = unified_log(spark, sf)
    stats = Stats.of({"log": log}, [["user_id"], ["kw_ad_id"]], "time") if not users else Stats({"log": 1e6}, {frozenset([k]): users for k in ("user_id", "ad_id", "kw_ad_id", "keyword")}, time_range=30.0 * DAY, columns={"log": frozenset(temporal.COLUMNS)})
    return run_plan(annotate(temporal.plan(name), stats, Cluster(machines=50), time)[1], {"log": log}, **kw)


@add("plan_training_data", f"{_CLEAN_TRAIN} SELECT {_TRAIN_COLS} FROM train")
def plan_training_data(spark, sf):
    """The training data as one temporal plan, its statistics taken from the log."""
    return _planned(spark, sf, "training_data", users=0).df.select(*_TRAIN_COLS.split(", "))


@add("plan_activities_by_time", f"WITH {log_sql()}, {acts_sql(DENSE.d)} SELECT * FROM acts")
def plan_activities_by_time(spark, sf):
    """A plan with an input shifted into the past, on spans of time: with one user there is no other way to spread it."""
    return _planned(spark, sf, "activities", users=1, time=True, span=5 * DAY).df.select("event_id", "user_id", "ad_id", "time", "y")


_RATE = f"{{src}} AS (SELECT kw_ad_id AS ad_id, time AS le, time + {6 * H} AS re, stream_id AS v FROM u WHERE stream_id < 2)"


@add("plan_click_rate", f"WITH {log_sql()}, {_RATE.format(src='r')} SELECT ad_id, le, re, CAST(tot AS DOUBLE) AS clicks, n FROM {sweep_sql('r', ['ad_id'], value='v')}")
def plan_click_rate(spark, sf):
    return _planned(spark, sf, "click_rate").df.select("ad_id", "le", "re", F.col("clicks").cast("double").alias("clicks"), "n")


# -- live: the same plans on a feed ------------------------------------------------------------------------------------------------
def _live(spark, sf, name: str, node, key: tuple[str, ...]):
    """Feeds the log by days, and then a mark far behind its end, through a plan; gives what was sent."""
    from . import streaming
    from .plans import run_stream

    return streaming.replay(load(spark, sf, "events"), lambda log: run_stream(node, log, key=key, delay="2 hours"), name)


@add("stream_click_count", ORACLES["running_click_count"])
def stream_click_count(spark, sf):
    from .plans.tplan import Query

    clicks = Query.source("log").where("stream_id = 1").window(6 * H).group_apply(["kw_ad_id"], lambda g: g.count())
    return _live(spark, sf, "clicks", clicks.node, ("kw_ad_id",)).select(F.col("kw_ad_id").alias("ad_id"), "le", "re", "n")


@add("stream_activities", f"WITH {log_sql()}, {acts_sql(DENSE.d)} SELECT * FROM acts")
def stream_activities(spark, sf):
    from .targeting import temporal

    return _live(spark, sf, "activities", temporal.plan("activities"), ("user_id",)).select("event_id", "user_id", "ad_id", "time", "y")


@add("stream_training_data", f"{_CLEAN_TRAIN} SELECT {_TRAIN_COLS} FROM train")
def stream_training_data(spark, sf):
    """Bots out, examples and their profiles as of then, in one live operator keyed by user."""
    from .targeting import temporal

    return _live(spark, sf, "training", temporal.plan("training_data"), ("user_id",)).select(*_TRAIN_COLS.split(", "))


# -- calibration and ranking, with fixed weights that SQL can replay ---------------------------------------------------------------
_PR_TIME = "prt AS (SELECT pr.*, time FROM pr JOIN acts USING (event_id))"
_CALIBRATED = f"""{_PRED}, {_PR_TIME}, va AS (SELECT ad_id, y, prediction AS v, row_number() OVER (PARTITION BY ad_id ORDER BY prediction, event_id) AS r FROM prt WHERE time < {MID}),
 nb AS (SELECT q.event_id, va.y, row_number() OVER (PARTITION BY q.event_id ORDER BY abs(v - q.prediction), CASE WHEN v < q.prediction THEN 0 ELSE 1 END, CASE WHEN v < q.prediction THEN -r ELSE r END) AS k FROM prt q JOIN va ON va.ad_id = q.ad_id WHERE q.time >= {MID})
 SELECT event_id, ad_id, prt.y, round(prediction, 6) AS prediction, round(ctr, 6) AS ctr FROM prt LEFT JOIN (SELECT event_id, avg(y) AS ctr FROM nb WHERE k <= 25 GROUP BY event_id) USING (event_id) WHERE time >= {MID}"""


@add("calibrate_knn", _CALIBRATED)
def calibrate_knn(spark, sf):
    """Each prediction of the second half by the 25 nearest of the first half and its ad."""
    at = training.activities(unified_log(spark, sf, types=["view", "click"]), DENSE.d).df.select(F.col("event_id").alias("e"), "time")
    p = _fixed_predictions(spark, sf).join(at, F.col("event_id") == F.col("e")).drop("e")
    columns = ["event_id", "ad_id", "y", "prediction"]
    out = models.calibrate(p.where(F.col("time") >= MID).select(*columns), p.where(F.col("time") < MID).select(*columns), 25, cells=4)
    return out.select("event_id", "ad_id", "y", F.round("prediction", 6).alias("prediction"), F.round("ctr", 6).alias("ctr"))


_MODEL = """kws AS (SELECT DISTINCT kw_ad_id AS keyword, CAST(substr(kw_ad_id, 3) AS INT) AS k FROM u WHERE stream_id = 2), ads AS (SELECT 'ad' || a AS ad_id, a FROM (SELECT unnest(range(10)) AS a)),
 mo AS (SELECT ad_id, keyword, ((k * 7 + a * 3) % 11 - 5) / 8.0::DOUBLE AS w FROM kws, ads WHERE (k + a) % 3 = 0), bi AS (SELECT ad_id, (a * 5 % 7 - 12) / 8.0::DOUBLE AS b FROM ads)"""
_RANKED_SQL = f"""{_TRAIN}, {_MODEL}, pf AS (SELECT DISTINCT event_id FROM train WHERE time >= {MID}), d AS (SELECT t.event_id, mo.ad_id, sum(t.n * w) AS s FROM train t JOIN mo USING (keyword) WHERE t.time >= {MID} GROUP BY t.event_id, mo.ad_id),
 p AS (SELECT pf.event_id, bi.ad_id, 1 / (1 + exp(-(b + coalesce(s, 0)))) AS prediction, b + coalesce(s, 0) AS x FROM pf CROSS JOIN bi LEFT JOIN d ON d.event_id = pf.event_id AND d.ad_id = bi.ad_id),
 rk AS (SELECT event_id AS profile_id, ad_id, prediction, row_number() OVER (PARTITION BY event_id ORDER BY x DESC, ad_id) AS rank FROM p)"""


def _fixed_model(spark, sf):
    """(ad_id, keyword, weight): whole eighths from the numbers of keyword and ad, for a third of the pairs, and intercepts."""
    words = unified_log(spark, sf, types=["purchase", "signup", "error"]).select(F.col("kw_ad_id").alias("keyword")).distinct()
    k, a = F.expr("try_cast(substring(keyword, 3) as int)"), F.col("a")
    pairs = words.withColumn("a", F.explode(F.sequence(F.lit(0), F.lit(9)))).where((k + a) % 3 == 0)
    ad = F.concat(F.lit("ad"), a.cast("string")).alias("ad_id")
    own = pairs.select(ad, "keyword", (((k * 7 + a * 3) % 11 - 5) / 8.0).alias("weight"))
    bias = spark.range(10).select(F.col("id").cast("int").alias("a")).select(ad, F.lit(models.BIAS).alias("keyword"), ((a * 5 % 7 - 12) / 8.0).alias("weight"))
    return own.unionByName(bias)


def _fixed_ranks(spark, sf, top: int):
    later = _train(spark, sf).where(F.col("time") >= MID).select(F.col("event_id").alias("profile_id"), "time", "keyword", "weight")
    return models.score(later, _fixed_model(spark, sf), top=top)


@add("score_rank", f"{_RANKED_SQL} SELECT profile_id, ad_id, round(prediction, 6) AS prediction, rank FROM rk WHERE rank <= 3")
def score_rank(spark, sf):
    return _fixed_ranks(spark, sf, 3).select("profile_id", "ad_id", F.round("prediction", 6).alias("prediction"), F.col("rank").cast("long").alias("rank"))


@add("choose_ad", f"{_RANKED_SQL}, be AS (SELECT profile_id, ad_id, prediction * (1 + CAST(substr(ad_id, 3) AS INT) % 4) AS benefit FROM rk), ch AS (SELECT *, row_number() OVER (PARTITION BY profile_id ORDER BY benefit DESC, ad_id DESC) AS r FROM be) SELECT profile_id, ad_id, round(benefit, 6) AS benefit FROM ch WHERE r = 1")
def choose_ad(spark, sf):
    values = spark.range(10).select(F.concat(F.lit("ad"), F.col("id").cast("string")).alias("ad_id"), (1 + F.col("id") % 4).cast("double").alias("value"))
    return models.choose_ad(_fixed_ranks(spark, sf, 10), values).withColumn("benefit", F.round("benefit", 6))


_ENTRIES = f"""{_TRAIN}, {score_sql(theta=1.28)}, {_HIER}, pc AS (SELECT ad_id, keyword, row_number() OVER (PARTITION BY ad_id ORDER BY count(*) DESC, keyword) AS rank FROM train GROUP BY ad_id, keyword),
 en AS (SELECT 'all' AS scheme, count(*) AS entries FROM train UNION ALL SELECT 'ke', count(*) FROM train t JOIN scored s ON t.ad_id = s.ad_id AND t.keyword = s.keyword
 UNION ALL SELECT 'ke_pop', count(*) FROM train t JOIN pc ON t.ad_id = pc.ad_id AND t.keyword = pc.keyword AND rank <= 20 UNION ALL SELECT 'f_ex', count(*) FROM (SELECT DISTINCT event_id, category FROM train JOIN hc USING (keyword)))
 SELECT scheme, entries, (SELECT count(*) FROM acts) AS examples, round(entries / (SELECT count(*) FROM acts), 6) AS avg_entries FROM en"""


def _hierarchy(spark, sf):
    words = unified_log(spark, sf, types=["purchase", "signup", "error"]).select(F.col("kw_ad_id").alias("keyword"))
    return features.modulo_hierarchy(words)


@add("entries_by_scheme", _ENTRIES)
def entries_by_scheme(spark, sf):
    """Mean entries of a profile for all keywords, selected, popular, and categories."""
    train, acts = _train(spark, sf), training.activities(unified_log(spark, sf, types=["view", "click"]), DENSE.d).df
    kept = features.keyword_elimination(_scores(spark, sf), 1.28)
    parts = {"all": train, "ke": features.reduce_training(train, kept), "ke_pop": features.reduce_training(train, features.popular_keywords(train, 20)), "f_ex": features.feature_extraction(train, _hierarchy(spark, sf))}
    out = None
    for scheme, rows in parts.items():
        one = measures.avg_entries(rows, acts).select(F.lit(scheme).alias("scheme"), "entries", "examples", F.round("avg_entries", 6).alias("avg_entries"))
        out = one if out is None else out.unionByName(one)
    return out


@add("snapshot_top3", f"WITH {log_sql()}, g AS (SELECT kw_ad_id AS ad_id, time AS le, time + {6 * H} AS re, CAST(user_id AS BIGINT) AS v FROM u WHERE stream_id = 1), s AS {sweep_sql('g', ['ad_id'])} SELECT s.ad_id, s.le, s.re, CAST(list_aggregate(list_slice(list_reverse_sort(list(g.v)), 1, 3), 'sum') AS BIGINT) AS top_sum FROM s JOIN g ON g.ad_id = s.ad_id AND g.le <= s.le AND s.le < g.re GROUP BY s.ad_id, s.le, s.re")
def snapshot_top3(spark, sf):
    """The three greatest user numbers of each snapshot, as their sum."""
    s = _points(spark, sf, CLICK).with_cols(v=F.col("user_id").cast("long")).window(6 * H).group_apply("ad_id", lambda g: g.agg(top=("top3", "v")))
    return s.df.select("ad_id", "le", "re", F.aggregate("top", F.lit(0).cast("long"), lambda a, x: a + x).alias("top_sum"))


# -- other applications ----------------------------------------------------------------------------------------------------------
@add("pageview_features", r"SELECT host, count(*) AS pages, count(DISTINCT url) AS urls FROM (SELECT url, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host FROM pages) GROUP BY host")
def pageview_features(spark, sf):
    return load(spark, sf, "pages").select("url", host(F.col("url")).alias("host")).groupBy("host").agg(F.count(F.lit(1)).alias("pages"), F.countDistinct("url").alias("urls"))


@add("conversation_turns", "SELECT conv_id, turn, count(CASE WHEN role = 'user' THEN 1 END) OVER (PARTITION BY conv_id ORDER BY turn RANGE BETWEEN 2 PRECEDING AND CURRENT ROW) AS user_turns FROM conversations")
def conversation_turns(spark, sf):
    from pyspark.sql import Window

    w = Window.partitionBy("conv_id").orderBy("turn").rangeBetween(-2, 0)
    return load(spark, sf, "conversations").select("conv_id", "turn", F.count(F.when(F.col("role") == "user", 1)).over(w).alias("user_turns"))


@add("ctr_rollup", f"WITH {log_sql()}, {acts_sql(DENSE.d)} SELECT ad_id, y, count(*) AS n FROM acts GROUP BY ROLLUP (ad_id, y)")
def ctr_rollup(spark, sf):
    return training.activities(unified_log(spark, sf, types=["view", "click"]), DENSE.d).df.rollup("ad_id", "y").agg(F.count(F.lit(1)).alias("n"))
