"""Aggregates of each snapshot: a maximal period in which the active set is the same.

Counts and sums come from edges (+ at le, - at re) summed for each instant and then along time, so simultaneous events make
one snapshot.  Empty snapshots give no row.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import _exact_floor, hop_end

EXACT = "decimal(38,6)"


def _by(keys: list[str]) -> Window:
    return Window.partitionBy(*keys).orderBy("t")


def edges(df: DataFrame, keys: list[str], values: dict[str, object]) -> DataFrame:
    """(keys, t, change of the count, change of each value): edges summed for each instant."""
    up = [F.lit(1).cast("long").alias("__n"), *[F.col(c).cast(EXACT).alias(n) for n, c in values.items()]]
    down = [F.lit(-1).cast("long").alias("__n"), *[(-F.col(c).cast(EXACT)).alias(n) for n, c in values.items()]]
    both = df.select(*keys, F.inline(F.array(F.struct(F.col("le").alias("t"), *up), F.struct(F.col("re").alias("t"), *down))))
    return both.groupBy(*keys, "t").agg(*[F.sum(c).alias(c) for c in ["__n", *values]])


def sweep(df: DataFrame, keys: list[str], names: dict[str, object], values: dict[str, object] | None = None, emit_zero: bool = False) -> DataFrame:
    """names: the column for the count; values: columns for exact sums.  One shuffle by the keys: the edges follow it."""
    values = values or {}
    source = df.repartition(*[F.col(k) for k in keys]) if keys else df
    changed = edges(source, keys, values)
    total = _by(keys).rowsBetween(Window.unboundedPreceding, 0)
    count = next(iter(names))
    out = changed.select(*keys, F.col("t").alias("le"), F.lead("t").over(_by(keys)).alias("re"), F.sum("__n").over(total).alias(count), *[F.sum(v).over(total).alias(v) for v in values])
    return out.where("re is not null" if emit_zero else f"re is not null and {count} > 0")


def invertible(df: DataFrame, keys: list[str], parts: dict[str, tuple[str, str]]) -> DataFrame:
    values: dict[str, object] = {}
    prepared = df
    for name, (f, c) in parts.items():
        if f != "count":
            values[f"__s_{name}"] = c
        if f == "var":
            prepared = prepared.withColumn(f"__q_{name}", F.col(c) * F.col(c))
            values[f"__v_{name}"] = f"__q_{name}"
    out = sweep(prepared, keys, {"__count": None}, values)
    cols = []
    for name, (f, _) in parts.items():
        n, s = F.col("__count"), F.col(f"__s_{name}").cast("double") if f != "count" else None
        value = {"count": n, "sum": s, "avg": s / n if s is not None else n}.get(f)
        if f == "var":
            value = F.col(f"__v_{name}").cast("double") / n - (s / n) * (s / n)
        cols.append(value.alias(name))
    return out.select(*keys, "le", "re", *cols)


#: Each takes the values of a frame and the frame.
_FRAMES: dict[str, Callable] = {
    "count": lambda c, w: F.count(c).over(w),
    "sum": lambda c, w: F.sum(c).over(w),
    "avg": lambda c, w: F.avg(c).over(w),
    "min": lambda c, w: F.min(c).over(w),
    "max": lambda c, w: F.max(c).over(w),
    "distinct": lambda c, w: F.size(F.collect_set(c).over(w)).cast("long"),
    "collect": lambda c, w: F.sort_array(F.collect_list(c).over(w)),
}


def _frame(f: str):
    """A listed aggregate, or topN: the N greatest values, falling."""
    if f.startswith("top") and f[3:].isdigit():
        return lambda c, w: F.slice(F.sort_array(F.collect_list(c).over(w), asc=False), 1, int(f[3:]))
    return _FRAMES[f]


#: Aggregates of a set that follow from those of two parts of it.
_HALVES = {"count", "sum", "avg", "min", "max", "distinct"}


def halved(df: DataFrame, keys: list[str], parts: dict[str, tuple[str, str]], width: int) -> DataFrame:
    """Aggregates that can't be undone, for one common lifetime, in linear time: no frame is run through again for each instant.

    On a grid of that width, what is live at an instant has begun in its cell so far, or began in the cell before and ends later
    in this one.  So each event gives two rows, its begin and its end, dealt by key and cell, and a snapshot joins a running value
    of the begins up to it with one of the ends after it.  Where all are counts, those after it are a total less those so far and
    nothing runs backwards.  Two marks, at the next cell's first begin and at the first end of the own events, come after the
    instants of a cell and end its last snapshot, so nothing is joined.

    Sorts compare only the first column without looking into rows, so a value stands before the scope there, and the instants, whose
    scope comes first, are put along time by a sort of one number before.
    """
    columns = sorted({c for _, c in parts.values()})
    place = {c: f"__c{i}" for i, c in enumerate(columns)}
    scope = ["__cell", *keys]
    source = df.select(*keys, *[F.col(c).alias(p) for c, p in place.items()], "le", "re", _exact_floor(F.col("le"), width).alias("__in"))
    edge = lambda t, new, later: F.struct(F.col(t).alias("t"), F.lit(new).alias("__new"), (F.col("__in") + later).alias("__cell"))
    # rows without a time go where it is worked out already: before, a filter would work it out once more
    rows = source.select(*keys, *place.values(), F.inline(F.array(edge("le", True, 0), edge("re", False, 1)))).where("t is not null")
    firsts = source.groupBy(*keys, "__in").agg(F.min("le").alias("le")).where("le is not null")
    mark = lambda after, later: F.struct((F.col("le") + F.lit(after)).alias("t"), F.lit(None).cast("boolean").alias("__new"), (F.col("__in") + later).alias("__cell"))
    marks = firsts.select(*keys, F.inline(F.array(mark(0, -1), mark(width, 0))))
    rows = rows.unionByName(marks, allowMissingColumns=True).repartition(*[F.col(k) for k in scope])
    ever = lambda w: w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    for c in sorted({c for f, c in parts.values() if f == "distinct"}):
        # of each value only its first begin and its last end in a cell count; one that begins before its last end is there throughout.
        # With its ends before its begins the two are neighbours, so each sees all that it needs one row on or back
        v = place[c]
        own = Window.partitionBy(v, *scope).orderBy("__new", "t")
        beside = lambda x: F.when(F.col("__new"), F.lag(x).over(own)).otherwise(F.lead(x).over(own))
        begins = F.when(F.col("__new"), F.col("t") < beside("t")).otherwise(beside("t") < F.col("t"))
        marked = rows.withColumns({"__one": F.col(v).isNotNull() & ~beside("__new").eqNullSafe(F.col("__new")), "__all": F.coalesce(begins, F.lit(False))})
        step = F.when(F.col("__new"), 1).otherwise(-1).cast("long")
        rows = marked.withColumns({f"{v}_step": F.when(F.col("__one") & ~F.col("__all"), step).otherwise(0), f"{v}_old": F.when(F.col("__one") & ~F.col("__new"), 1).otherwise(0).cast("long")}).drop("__one", "__all")

    new, old = (lambda c: F.when(F.col("__new"), c)), (lambda c: F.when(~F.col("__new"), c))
    at: dict[str, F.Column] = {"__n": F.count(new(F.lit(1))), "__o": F.count(old(F.lit(1)))}
    for name, (f, c) in parts.items():
        x = F.col(place[c])
        if f == "distinct":
            at |= {f"{name}__n": F.sum(f"{place[c]}_step"), f"{name}__o": F.sum(f"{place[c]}_old")}
        else:
            one = {"min": F.min, "max": F.max, "count": F.count}.get(f, F.sum)
            at |= {f"{name}__n": one(new(x)), f"{name}__o": one(old(x))}
            if f == "avg":
                at |= {f"{name}__nn": F.count(new(x)), f"{name}__on": F.count(old(x))}
    instants = rows.groupBy(*scope, "t").agg(*[c.alias(n) for n, c in at.items()])

    order = Window.partitionBy(*scope).orderBy("t")
    so_far = order.rowsBetween(Window.unboundedPreceding, 0)
    later = Window.partitionBy(*scope).orderBy(F.desc("t")).rowsBetween(Window.unboundedPreceding, -1)

    backwards = not {f for f, _ in parts.values()} <= {"count", "distinct"}

    def number(begins: str, ends: str):
        if backwards:
            return F.sum(begins).over(so_far) + F.coalesce(F.sum(ends).over(later), F.lit(0))
        return F.sum(F.col(begins) - F.col(ends)).over(so_far) + F.sum(ends).over(ever(order))

    found = {"__live": number("__n", "__o")}
    for name, (f, _) in parts.items():
        if f == "distinct":
            found[name] = F.sum(f"{name}__n").over(so_far) + F.sum(f"{name}__o").over(ever(order))
        elif f == "count":
            found[name] = number(f"{name}__n", f"{name}__o")
        elif f in ("min", "max"):
            a, b = getattr(F, f)(f"{name}__n").over(so_far), getattr(F, f)(f"{name}__o").over(later)
            found[name] = (F.least if f == "min" else F.greatest)(a, b)
        else:
            a, b = F.sum(f"{name}__n").over(so_far), F.sum(f"{name}__o").over(later)
            s = F.coalesce(a + b, a, b)
            if f == "avg":
                n = number(f"{name}__nn", f"{name}__on")
                s = s / F.when(n > 0, n)
            found[name] = s
    # what lives at the last instant of a cell ends in the next one, so the next instant is there: its first begin or first end, a mark
    found["re"] = F.lead("t").over(order)
    out = instants.sortWithinPartitions("t").select(*scope, "t", "__n", "__o", *[c.alias(n) for n, c in found.items()]).where("__live > 0 and __n + __o > 0")
    return out.select(*keys, F.col("t").alias("le"), "re", *parts)


def framed(df: DataFrame, keys: list[str], parts: dict[str, tuple[str, str]], width: int) -> DataFrame:
    """Aggregates that can't be undone, for one common lifetime: by halves where they can be; lists (collect, topN) by a probe row at
    each end and range frames of that width."""
    if {f for f, _ in parts.values()} <= _HALVES:
        return halved(df, keys, parts, width)
    columns = sorted({c for _, c in parts.values()})
    begin = F.struct(F.col("le").alias("t"), F.lit(True).alias("__own"), *[F.col(c).alias(c) for c in columns])
    end = F.struct(F.col("re").alias("t"), F.lit(False).alias("__own"), *[F.lit(None).cast(df.schema[c].dataType).alias(c) for c in columns])
    rows = df.select(*keys, F.inline(F.array(begin, end)))
    if keys:
        rows = rows.repartition(*[F.col(k) for k in keys])
    frame = _by(keys).rangeBetween(-(width - 1), 0)
    live = F.count(F.when(F.col("__own"), 1)).over(frame)
    value = lambda f, c: _frame(f)(F.when(F.col("__own"), F.col(c)), frame)
    out = rows.select(*keys, "t", live.alias("__live"), *[value(f, c).alias(n) for n, (f, c) in parts.items()])
    one = out.dropDuplicates([*keys, "t"])
    ends = one.withColumn("re", F.lead("t").over(_by(keys)))
    return ends.where("__live > 0 and re is not null").select(*keys, F.col("t").alias("le"), "re", *parts)


def general(df: DataFrame, keys: list[str], parts: dict[str, tuple[str, str]]) -> DataFrame:
    """Any lifetimes: one ordered pass a key with heaps of the active values.  A function given for a name takes the list of a
    snapshot's values and gives a number."""
    scope = keys or ["__all"]
    rows = df if keys else df.withColumn("__all", F.lit(1))
    numeric = {"min", "max", "sum", "avg"}
    top = lambda f: int(f[3:]) if isinstance(f, str) and f.startswith("top") and f[3:].isdigit() else 0
    fields = [rows.schema[k] for k in scope] + [T.StructField("le", T.LongType()), T.StructField("re", T.LongType())]
    for name, (f, c) in parts.items():
        kind = T.LongType() if f in ("distinct", "count") else T.ArrayType(df.schema[c].dataType) if f == "collect" or top(f) else T.DoubleType() if callable(f) or f in numeric else df.schema[c].dataType
        fields.append(T.StructField(name, kind))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("le", kind="stable")
        rows_, ends, out, i, t = pdf.to_dict("records"), [], [], 0, None
        while i < len(rows_) or ends:
            now = min(x for x in ((rows_[i]["le"] if i < len(rows_) else None), (ends[0][0] if ends else None)) if x is not None)
            if ends and t is not None and t < now:
                live = [r for _, _, r in ends]
                line = {k: pdf[k].iloc[0] for k in scope} | {"le": t, "re": now}
                for name, (f, c) in parts.items():
                    v = [r[c] for r in live if r[c] is not None and r[c] == r[c]]
                    if callable(f) or top(f):
                        line[name] = float(f(v)) if callable(f) else sorted(v, reverse=True)[: top(f)]
                        continue
                    line[name] = {"count": lambda v=v: len(v), "sum": lambda v=v: float(sum(v)), "avg": lambda v=v: sum(v) / len(v) if v else None, "min": lambda v=v: min(v, default=None), "max": lambda v=v: max(v, default=None), "distinct": lambda v=v: len(set(v)), "collect": lambda v=v: sorted(v)}[f]()
                out.append(line)
            while ends and ends[0][0] <= now:
                heapq.heappop(ends)
            while i < len(rows_) and rows_[i]["le"] == now:
                heapq.heappush(ends, (rows_[i]["re"], i, rows_[i]))
                i += 1
            t = now
        return pd.DataFrame(out, columns=[f.name for f in fields])

    out = rows.groupBy(*scope).applyInPandas(run, T.StructType(fields))
    return out if keys else out.drop("__all")


def coalesce(df: DataFrame, keys: list[str], values: list[str]) -> DataFrame:
    """Touching pieces of equal values become one."""
    w = Window.partitionBy(*keys).orderBy("le")
    same = F.col("le") == F.lag("re").over(w)
    for v in values:
        same = same & F.col(v).eqNullSafe(F.lag(v).over(w))
    marked = df.select(*keys, *values, "le", "re", F.when(F.coalesce(same, F.lit(False)), 0).otherwise(1).alias("__new"))
    island = marked.withColumn("__i", F.sum("__new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    out = island.groupBy(*keys, "__i").agg(F.min("le").alias("le"), F.max("re").alias("re"), *[F.first(v).alias(v) for v in values])
    return out.select(*keys, "le", "re", *values)


def user_operator(df: DataFrame, keys: list[str], fn: Callable, schema: str, hop: int, window: int, origin: int) -> DataFrame:
    """Events are dealt to the reports whose window holds them, then each (keys, report) runs the user's function."""
    first, last = hop_end(F.col("le"), hop, origin), hop_end(F.col("le") + F.lit(window), hop, origin) - F.lit(hop)
    dealt = df.withColumn("report", F.explode(F.sequence(first, last, F.lit(hop)))) if window >= hop else df.withColumn("report", first).where(last >= first)
    kinds = ", ".join(f"`{k}` {df.schema[k].dataType.simpleString()}" for k in keys)
    head = f"{kinds}, report bigint, " if keys else "report bigint, "

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        out = fn(pdf.sort_values("le", kind="stable"))
        for i, k in enumerate([*keys, "report"]):
            if k in out:
                out = out.drop(columns=k)
            out.insert(i, k, pdf[k].iloc[0])
        return out

    out = dealt.groupBy(*keys, "report").applyInPandas(run, head + schema)
    return out.withColumn("le", F.col("report")).withColumn("re", F.col("report") + F.lit(hop)).drop("report")
