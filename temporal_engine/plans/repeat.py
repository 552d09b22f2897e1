"""Whether a query gives the same rows when it runs again, dealt otherwise."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def fingerprint(df: DataFrame) -> tuple[int, int]:
    """Rows, and a sum over them that their order has no part in; columns count by name."""
    columns = sorted(df.columns)
    h = F.xxhash64(*[F.col(f"`{c}`") for c in columns])
    n, s = df.agg(F.count(F.lit(1)), F.sum(h.cast("decimal(38,0)"))).first()
    return int(n), int(s or 0)


def assert_repeatable(query: Callable[[], DataFrame], partitions: tuple[int, ...] = (3, 17)) -> tuple[int, int]:
    """Runs the query once for each number of shuffle partitions, without coalescing them; raises where rows differ."""
    spark = query().sparkSession
    names = ("spark.sql.shuffle.partitions", "spark.sql.adaptive.coalescePartitions.enabled")
    before = [spark.conf.get(n) for n in names]
    seen = []
    try:
        spark.conf.set(names[1], "false")
        for p in partitions:
            spark.conf.set(names[0], str(p))
            seen.append(fingerprint(query()))
    finally:
        for n, v in zip(names, before, strict=True):
            spark.conf.set(n, v)
    if len(set(seen)) > 1:
        raise AssertionError(f"runs differ: {seen}")
    return seen[0]
