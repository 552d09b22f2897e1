"""Operator 1: mixing sources to target weights by capped water-filling.

Targets: every source asks for its weight's share of the budget; a source whose share exceeds ``max_epochs`` times its
own size is clamped there and what it cannot take is reshared among the others by weight, until none is above.  That
fixed point is min(cap, weight * level) with one common level, found by one pass over the sources sorted by cap / weight.

Sampling: a document is taken floor(target / size) times as a whole, and once more if it lies in the leading part of its
source's seeded order that makes up the remaining fraction (whole documents; the document on the border goes to the side
that leaves the smaller error).  Documents above 1 % of their source, a hundred at most, are drawn first in the same way,
and the others make up what those missed, so a source ends within half a document of at most 1 % of its size.

The seeded order needs running sums over a source that may hold a third of all rows.  Rows are dealt by (source, leading
hash digits); running sums over those buckets come from their totals, those within a bucket from a window over it alone.

Defined cases: null source is a source of its own, last in order; null or empty text has size 0 and is taken 0 words;
repeated rows are separate rows; null doc_id hashes as empty; an empty table gives an empty result; extra columns stay,
whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import Scratch, free_name, load, packed, seeded_hex, unpacked

#: Words end at space or one of the control characters tab to carriage return.
WORD = r"[^\x20\x09-\x0D]+"
CYCLE = (5, 2, 1)


def word_count(text: str) -> F.Column:
    return F.coalesce(F.regexp_count(F.col(f"`{text}`"), F.lit(WORD)), F.lit(0)).cast("long")


def cyclic_weights(sources: DataFrame, cycle=CYCLE) -> DataFrame:
    """Weights 5, 2, 1, repeating over the sources by code point, null last.  One row a source goes through one task."""
    w = Window.orderBy(F.col("source").asc_nulls_last())
    k = F.pmod(F.row_number().over(w) - 1, F.lit(len(cycle))) + 1
    return sources.withColumn("weight", F.element_at(F.array(*[F.lit(int(x)) for x in cycle]), k).cast("long"))


def water_fill(sources: DataFrame, max_epochs: int = 3, budget: float = 1.0) -> DataFrame:
    """sources(source, source_size, weight) -> the same with target.

    budget: as a part of all sizes.  Over the sources by cap / weight, the first k are clamped where the level left for
    the others, (budget - their caps) / (weights of the others), is still at or above the next one's cap / weight.
    """
    cap = F.col("source_size") * F.lit(max_epochs)
    whole = Window.partitionBy()
    order = Window.orderBy((F.col("cap") / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    total = F.sum("source_size").over(whole)
    asked = total if budget == 1.0 else F.floor(total * F.lit(float(budget)))
    s = (
        sources.withColumn("cap", cap)
        .withColumn("asked", asked)
        .withColumn("left", F.col("asked") - F.coalesce(F.sum("cap").over(before), F.lit(0)))
        .withColumn("open_weight", F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(before), F.lit(0)))
        # products of whole numbers, so the comparison is exact
        .withColumn("fits", F.col("left") * F.col("weight") < F.col("cap") * F.col("open_weight"))
        .withColumn("opened", F.max(F.col("fits").cast("int")).over(order.rowsBetween(Window.unboundedPreceding, 0)))
    )
    # the first source that is not clamped sets the level for all that follow
    lead = F.first(F.when(F.col("fits"), F.struct("left", "open_weight")), ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, 0))
    s = s.withColumn("lead", lead)
    level = (F.col("weight") * F.col("lead.left")) / F.col("lead.open_weight")
    target = F.when(F.col("opened") == 1, F.least(level, F.col("cap").cast("double"))).otherwise(F.col("cap").cast("double"))
    return s.withColumn("target", target.cast("double")).select("source", "source_size", "weight", "target")


def source_key(source: str) -> F.Column:
    """A null source joins as itself: the key holds a flag and the name."""
    return F.when(F.col(f"`{source}`").isNull(), "n").otherwise(F.concat(F.lit("s"), F.col(f"`{source}`").cast("string")))


def mix_sources(docs: DataFrame, weights: DataFrame | None = None, max_epochs: int = 3, budget: float = 1.0, seed: int = 42, hash_digits: int = 3, giant_part: float = 0.01, text: str = "text", size: str | None = None, source: str = "source", key: str = "doc_id") -> DataFrame:
    """docs with columns mix_size, mix_source_size, mix_target, mix_repeats added (names are made free if taken).

    weights(source, weight): whole numbers above 0; None takes the cycle 5, 2, 1.  A source without a weight counts 0 and
    is not taken.  size: a column that holds the sizes, else words of the text are counted.  hash_digits: 16 ** hash_digits
    buckets for each source.  giant_part: documents above this part of their source (so at most 1 / giant_part of them) are
    chosen first; the others then make up what those missed.
    """
    n_size, h, bucket, k, tie = "size", "hash", "bucket", "key", "tie"
    measured = word_count(text) if size is None else F.coalesce(F.col(f"`{size}`"), F.lit(0)).cast("long")
    row_tie = F.xxhash64(F.col(f"`{text}`")) if text in docs.columns else F.lit(0).cast("long")
    rows = packed(docs, size=measured, hash=seeded_hex(seed, key), tie=row_tie, id=F.col(f"`{key}`"), source=F.col(f"`{source}`"), key=source_key(source))
    rows = rows.withColumn(bucket, F.substring(h, 1, hash_digits))
    totals = rows.groupBy(F.col(k).alias("k")).agg(F.sum(n_size).alias("source_size"), F.first("source", ignorenulls=True).cast("string").alias("source"))
    if weights is None:
        weighed = cyclic_weights(totals.select("source", "source_size"))
    else:
        w = weights.select(F.col("source").alias("w_source"), F.col("weight").cast("long").alias("weight")).where("weight > 0")
        weighed = totals.select("source", "source_size").join(w, F.col("source").eqNullSafe(F.col("w_source"))).drop("w_source")
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    plan = water_fill(weighed, max_epochs, budget).select(source_key("source").alias("p_k"), "source_size", "target", F.floor(ratio).alias("whole"))
    plan = plan.withColumn("rest", F.col("target") - F.col("whole") * F.col("source_size"))
    rows = rows.join(plan, F.col(k) == F.col("p_k"), "left").withColumn("giant", F.col(n_size) > F.col("source_size") * F.lit(giant_part))
    order = [F.col(h), F.col("id").asc_nulls_last(), F.col(n_size), F.col(tie)]
    # documents above 1 % of their source: at most a hundred a source
    g = rows.where("giant").select(k, h, "id", n_size, tie, "rest", "source_size")
    of = Window.partitionBy(k)
    end = F.sum(n_size).over(of.orderBy(*order).rowsBetween(Window.unboundedPreceding, 0))
    share = F.sum(n_size).over(of) * F.col("rest") / F.col("source_size")
    chosen = g.withColumn("picked", end - F.col(n_size) / F.lit(2.0) <= share)
    giants = chosen.groupBy(F.col(k).alias("g_k")).agg(F.sum(F.when(F.col("picked"), F.col(n_size)).otherwise(0)).alias("g_taken"), F.sum(n_size).alias("g_size"))
    parts = rows.groupBy(F.col(k).alias("s_k"), F.col(bucket).alias("s_b")).agg(F.sum(F.when(F.col("giant"), 0).otherwise(F.col(n_size))).alias("part"))
    over = Window.partitionBy("s_k").orderBy("s_b").rowsBetween(Window.unboundedPreceding, -1)
    starts = parts.withColumn("before", F.coalesce(F.sum("part").over(over), F.lit(0))).join(giants, F.col("s_k") == F.col("g_k"), "left").drop("g_k", "part")
    joined = rows.join(starts, (F.col(k) == F.col("s_k")) & (F.col(bucket) == F.col("s_b")), "left")
    # a bucket's running sums: giants have their own order, spread over few rows, so theirs is recomputed from the source's giants
    inside = Window.partitionBy(k, bucket).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    small = F.when(F.col("giant"), 0).otherwise(F.col(n_size))
    small_end = F.col("before") + F.sum(small).over(inside)
    g_rows = chosen.where("picked").select(F.col(k).alias("q_k"), F.col(h).alias("q_h"), F.col("id").alias("q_key"), F.col(tie).alias("q_tie")).distinct()
    # "taken" is decided here for small ones, below by a join for giants
    small_take = small_end - F.col(n_size) / F.lit(2.0) <= F.col("rest") - F.coalesce(F.col("g_taken"), F.lit(0))
    joined = joined.withColumn("small_take", ~F.col("giant") & small_take)
    joined = joined.join(g_rows, F.col("giant") & (F.col(k) == F.col("q_k")) & (F.col(h) == F.col("q_h")) & F.col("id").eqNullSafe(F.col("q_key")) & F.col(tie).eqNullSafe(F.col("q_tie")), "left")
    extra = F.when(F.col("small_take") | F.col("q_k").isNotNull(), 1).otherwise(0)
    repeats = F.coalesce(F.col("whole"), F.lit(0)) + F.when(F.col("target").isNull() | (F.col("rest") <= 0), 0).otherwise(extra)
    added = {"size": F.col(n_size), "source_size": F.coalesce(F.col("source_size"), F.lit(0)).cast("long"), "target": F.coalesce(F.col("target"), F.lit(0.0)), "repeats": repeats.cast("long")}
    return joined.select(*unpacked(joined), *[c.alias(free_name(docs, f"mix_{n}")) for n, c in added.items()])


def repeat_rows(mixed: DataFrame, columns: list[str], repeats: str = "mix_repeats") -> DataFrame:
    """The mix itself: each row as often as it is taken."""
    n = free_name(mixed, "copy_no")
    return mixed.where(F.col(repeats) > 0).withColumn(n, F.explode(F.sequence(F.lit(1), F.col(repeats).cast("int")))).select(*[F.col(f"`{c}`") for c in columns])


def op1_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "source", word_count("text").alias("words"))
    # counted once: the steps that follow read the narrow table, not the texts
    m = mix_sources(Scratch(spark, "mixing").table(docs, "sizes"), size="words")
    return m.select(
        "doc_id",
        F.col("mix_size").alias("size"),
        F.col("mix_source_size").alias("source_size"),
        F.col("mix_target").alias("target"),
        (F.col("mix_repeats") * F.col("mix_size")).alias("taken"),
        F.col("mix_repeats").alias("repeats"),
    )
