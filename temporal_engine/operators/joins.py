"""Temporal joins: results live where both sides do."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import _exact_floor


def _sides(left: DataFrame, right: DataFrame, on: list[str]) -> DataFrame:
    names = {c: f"__r_{c}" for c in right.columns if c in ("le", "re", *on)}
    return right.withColumnsRenamed(names)


def temporal_join(left: DataFrame, right: DataFrame, on: list[str], where: str | Column | None = None, mode: str = "intervals", bucket: int | None = None) -> DataFrame:
    """mode 'intervals': the output lives in the intersection; 'point': left events that are points keep their lifetime.

    Without equality keys, lifetimes are cut at a grid of ``bucket`` microseconds, which gives the join a key; a pair that
    shares several cells counts in the one where the later of the two begins.  With keys and a bucket, both sides come
    along time within a key: rows come in runs of equal times and like lists, which columns store in little space.
    """
    if not on and bucket is None:
        raise ValueError("a join without keys needs a bucket width")
    r = _sides(left, right, on)
    keys = [F.col(k) == F.col(f"__r_{k}") for k in on]
    if mode == "point":
        alive = (F.col("__r_le") <= F.col("le")) & (F.col("le") < F.col("__r_re"))
    else:
        alive = (F.col("le") < F.col("__r_re")) & (F.col("__r_le") < F.col("re"))
    if bucket is not None:
        cells = lambda a, b: F.explode(F.sequence(_exact_floor(F.col(a), bucket), _exact_floor(F.col(b) - 1, bucket)))
        if on:  # a cell's rows are dealt with those that begin with them
            deal = lambda df, p: df.repartition(*[F.col(p + k) for k in on], _exact_floor(F.col(f"{p}le"), bucket))
            left, r = deal(left, ""), deal(r, "__r_")
        left = left.withColumn("__cell", cells("le", "re") if mode != "point" else _exact_floor(F.col("le"), bucket))
        r = r.withColumn("__r_cell", cells("__r_le", "__r_re"))
        if on:  # exploded once more, for the optimizer takes a sort right below a join away
            along = lambda df, p: df.sortWithinPartitions(*[p + k for k in on], f"{p or '__'}cell", f"{p}le", f"{p}re")
            left = along(left, "").withColumn("__cell", F.explode(F.array("__cell")))
            r = along(r, "__r_").withColumn("__r_cell", F.explode(F.array("__r_cell")))
        keys.append(F.col("__cell") == F.col("__r_cell"))
        if mode != "point":
            alive = alive & (F.col("__cell") == _exact_floor(F.greatest("le", "__r_le"), bucket))
    condition = alive
    for k in keys:
        condition = k & condition
    out = left.join(r, condition)
    if where is not None:
        out = out.where(where)
    if mode != "point":
        out = out.withColumns({"__le": F.greatest("le", "__r_le"), "__re": F.least("re", "__r_re")}).drop("le", "re").withColumnsRenamed({"__le": "le", "__re": "re"})
    drop = ["__r_le", "__r_re", "__cell", "__r_cell", *[f"__r_{k}" for k in on]]
    return out.drop(*drop)


def as_of(left: DataFrame, right: DataFrame, on: list[str], columns: list[str]) -> DataFrame:
    """Left points with the columns of the right event alive then; right lifetimes must not overlap within a key.

    Both sides run along time in one window, so no pair is ever made.  Left events without a live right one get nulls.
    """
    value = F.struct(F.col("le").alias("__s"), F.col("re").alias("__e"), *[F.col(c) for c in columns])
    l_cols = [c for c in left.columns if c not in on]
    r = right.select(*on, F.col("le").alias("__t"), F.lit(0).alias("__side"), value.alias("__v"), F.lit(None).cast(F_struct(left, l_cols)).alias("__l"))
    lft = left.select(*on, F.col("le").alias("__t"), F.lit(1).alias("__side"), F.lit(None).cast(r.schema["__v"].dataType).alias("__v"), F.struct(*l_cols).alias("__l"))
    w = Window.partitionBy(*on).orderBy("__t", "__side").rowsBetween(Window.unboundedPreceding, 0)
    run = r.unionByName(lft).withColumn("__last", F.last("__v", ignorenulls=True).over(w)).where("__side = 1")
    live = F.col("__last.__e") > F.col("__t")
    return run.select(*on, "__l.*", *[F.when(live, F.col(f"__last.{c}")).alias(c) for c in columns])


def F_struct(df: DataFrame, columns: list[str]):  # noqa: N802
    return df.select(F.struct(*columns).alias("x")).schema["x"].dataType


def hit(left: DataFrame, right: DataFrame, on: list[str], keep: bool) -> DataFrame:
    """Left points that fall into a live right event (keep) or do not: one window along time, whatever the skew.

    The largest end of the right events that have begun tells whether one is alive.
    """
    cols = [c for c in left.columns if c not in on]
    marks = right.select(*on, F.col("le").alias("__t"), F.col("re").alias("__end"), F.lit(None).cast(F_struct(left, cols)).alias("__l"))
    rows = left.select(*on, F.col("le").alias("__t"), F.lit(None).cast("long").alias("__end"), F.struct(*cols).alias("__l"))
    w = Window.partitionBy(*on).orderBy("__t").rangeBetween(Window.unboundedPreceding, 0)
    run = rows.unionByName(marks).withColumn("__far", F.max("__end").over(w)).where("__l is not null")
    alive = F.coalesce(F.col("__far") > F.col("__t"), F.lit(False))
    return run.where(alive if keep else ~alive).select(*on, "__l.*").select(*left.columns)


def hit_by_join(left: DataFrame, right: DataFrame, on: list[str], keep: bool) -> DataFrame:
    """The same by a semi or anti join; fewer rows move where the right side is small."""
    r = _sides(left, right, on)
    condition = (F.col("__r_le") <= F.col("le")) & (F.col("le") < F.col("__r_re"))
    for k in on:
        condition = (F.col(k) == F.col(f"__r_{k}")) & condition
    return left.join(r, condition, "left_semi" if keep else "left_anti")
