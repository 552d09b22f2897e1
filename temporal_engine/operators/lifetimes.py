"""Windows are changes of lifetimes: arithmetic on le and re, no state."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import hop_end

#: The end of time.
END = (1 << 62) - 1


def sliding(df: DataFrame, w: int) -> DataFrame:
    """At t, active are the events stamped in (t - w, t]."""
    return df.withColumn("re", F.col("le") + F.lit(w))


def hopping(df: DataFrame, h: int, w: int, origin: int = 0) -> DataFrame:
    """Reports on a grid of h: at a grid point T, active are the events stamped in [T - w, T)."""
    out = df.withColumn("re", hop_end(F.col("le") + F.lit(w), h, origin)).withColumn("le", hop_end(F.col("le"), h, origin))
    return out if w >= h else out.where("le < re")


def shifted(df: DataFrame, dl: int, dr: int) -> DataFrame:
    return df.withColumns({"le": F.col("le") + F.lit(dl), "re": F.col("re") + F.lit(dr)}).where("le < re")


def unbounded(df: DataFrame) -> DataFrame:
    return df.withColumn("re", F.lit(END))


def until_next(df: DataFrame, keys: list[str]) -> DataFrame:
    """A step function: each event lives until the next one of its keys; of simultaneous ones all do."""
    firsts = df.groupBy(*keys, "le").agg(F.count(F.lit(1)).alias("__n"))
    ends = firsts.select(*keys, F.col("le"), F.coalesce(F.lead("le").over(Window.partitionBy(*keys).orderBy("le")), F.lit(END)).alias("__end"))
    return df.drop("re").join(ends, [*keys, "le"]).withColumnRenamed("__end", "re")
