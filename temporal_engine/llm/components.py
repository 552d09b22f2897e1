"""Connected components of a distributed edge list by alternating large and small stars; nothing is gathered on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from .shared import Scratch


def _large(edges: DataFrame) -> DataFrame:
    both = edges.union(edges.select("b", "a"))
    low = both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("u"), F.least("a", "m").alias("m"))
    return both.join(low, F.col("a") == F.col("u")).where("b > a").select(F.greatest("b", "m").alias("a"), F.least("b", "m").alias("b"))


def _small(edges: DataFrame) -> DataFrame:
    low = edges.groupBy("a").agg(F.min("b").alias("m"))
    ends = edges.join(low.withColumnRenamed("a", "u"), F.col("a") == F.col("u")).where("b <> m").select(F.greatest("b", "m").alias("a"), F.least("b", "m").alias("b"))
    return ends.union(low.select("a", F.col("m").alias("b")))


#: Rows that a task of a round handles at least, so that few links don't take a task for each of very many partitions.
TASK_ROWS = 50_000


def _written(edges: DataFrame, scratch: Scratch, name: str, most: int | None) -> tuple[DataFrame, tuple[int, int]]:
    """The edges written, with their number and a checksum, which come with the write.  most: a bound on their number."""
    if most is not None:
        edges = edges.coalesce(max(8, most // TASK_ROWS))
    seen = Observation()
    marked = edges.observe(seen, F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("a", "b")).alias("x"))
    table = scratch.table(marked, name)
    return table, (seen.get["n"], seen.get["x"])


def connected(edges: DataFrame, scratch: Scratch, name: str) -> DataFrame:
    """edges(a, b), two different nodes each -> (node, component) for every node but the smallest of each component.

    Each round is written to the shared folder; the loop ends when a round leaves the edges as they were, which is a star
    around the smallest node of each component.  A round gives at most as many edges as it takes.
    """
    now, mark = _written(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(), scratch, f"{name}_0", None)
    k = 0
    while mark[0]:
        k += 1
        after, new = _written(_small(_large(now).distinct()).distinct(), scratch, f"{name}_{k}", 2 * mark[0])
        scratch.drop(f"{name}_{k - 1}")
        now, was, mark = after, mark, new
        if mark == was:
            break
    return now.select(F.col("a").alias("node"), F.col("b").alias("component"))
