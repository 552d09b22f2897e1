"""One plan on history and on live feeds: a plan of one fragment runs within each key, over events as they arrive.

State of a key are the events that still have a say.  Once the watermark has passed an instant, and what lies ahead of it that
the plan may ask for, results there are final; rows leave when they have ended by then, so late events within the delay change
nothing that was sent, and the rows sent are those of the same plan on the whole history.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import TStream
from .annotate import reach
from .local import LocalEngine
from .stages import lower
from .tplan import Node, walk


def bare(plan: Node) -> Node:
    """The plan without its exchanges."""
    made: dict[int, Node] = {}
    for n in walk(plan):
        made[id(n)] = made[id(n.inputs[0])] if n.op == "exchange" else n.with_inputs(*(made[id(i)] for i in n.inputs))
    return made[id(plan)]


def _common_key(plan: Node) -> frozenset:
    """Columns that every stateful operator has among its keys: one partitioning serves them all."""
    keyed = [frozenset(n.keys) for n in walk(plan) if not n.stateless and n.op not in ("source", "exchange")]
    return frozenset.intersection(*keyed) if keyed else frozenset()


def run_stream(plan: Node, events: DataFrame, source: str = "log", time: str = "time", delay: str = "1 hour", key: tuple[str, ...] = ()) -> DataFrame:
    """events: a stream (or a table) of point events with a column of microseconds -> the plan's rows with le and re.

    key: the columns to partition by; by default all that the plan's operators have in common.
    """
    plan = bare(plan)
    far = reach(plan)
    own = _common_key(plan)
    keys = list(key) or sorted(own)
    if far is None or not keys or not set(keys) <= own:
        raise ValueError("a live plan needs a bound on its look-back and a key that all its operators share")
    back, ahead = (int(x) for x in far)
    columns = [c for c in events.columns if c not in ("le", "re")]
    empty = events.sparkSession.createDataFrame([], T.StructType([f for f in events.schema if f.name in columns]))
    schema = lower(plan, {source: TStream.points(empty, time)}).df.schema
    names = [f.name for f in schema]
    engine = LocalEngine(plan)

    def step(k: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held, sent = (pickle.loads(state.get[0]), state.get[1]) if state.exists else ([], -(1 << 62))
        for pdf in batches:
            for r in pdf[columns].to_dict("records"):
                held.append(r | {"le": int(r[time]), "re": int(r[time]) + 1})
        safe = state.getCurrentWatermarkMs() * 1000 - ahead
        rows = list(engine.run({source: held}))
        out = [r for r in rows if sent < r["re"] <= safe]
        open_ = [r for r in rows if r["re"] > safe]
        first = min([safe, *(r["le"] for r in open_)])
        # an event that ended where an open row begins marks that border
        held = [r for r in held if r["re"] + back >= first]
        if held:
            state.update((pickle.dumps(held), max(sent, safe)))
            ends = [r["re"] + ahead for r in open_] + [r["re"] + back + ahead for r in held]
            state.setTimeoutTimestamp(max(min(ends) // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        elif state.exists:
            state.remove()
        yield pd.DataFrame(out, columns=names)

    live = events.withColumn("__at", F.timestamp_micros(F.col(time))).withWatermark("__at", delay)
    return live.groupBy(*keys).applyInPandasWithState(step, schema, "events binary, sent long", "append", GroupStateTimeout.EventTimeTimeout)
