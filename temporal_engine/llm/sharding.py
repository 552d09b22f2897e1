"""Operator 4: sharding by proportional stratified interleaving.

Each source's rows are ranked in a seeded order; a row's fractional rank is (rank - 1/2) / rows of its source.  Sorted by
fractional rank, any stretch of the table holds every source in proportion, so cutting the order into equal stretches
gives shards that match the mixture, with row counts at most one apart (law ``rows``).

Neither rank goes through one task.  Ranks within a source: rows are dealt by (source, leading hash digits); a bucket's
first rank comes from the bucket counts.  Ranks in the whole order: rows are dealt by the leading part of the fractional
rank; a stretch's first rank comes from the stretch counts.  Hot sources are so spread over 16 ** hash_digits buckets.

Whole copies are not kept together: a group of copies may hold a third of all rows, which no shard could take under the
law of rows.  The CRC tells equal texts.

Defined cases: null source is a source of its own; null text counts no bytes and has the CRC of no bytes; repeated rows are
separate rows, each with its own slot; null doc_id hashes as empty; an empty table gives an empty result; extra columns stay, whatever
their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import free_name, load, packed, seeded_hex, unpacked


def shard_rows(docs: DataFrame, shards: int = 24, seed: int = 42, hash_digits: int = 3, stretches: int = 4096, source: str = "source", key: str = "doc_id", tie: tuple[str, ...] = ()) -> DataFrame:
    """docs with shard (0 to shards - 1) and slot (gapless from 0 within the shard); tie: more columns that order equal keys."""
    named_source = F.when(F.col(f"`{source}`").isNull(), "n").otherwise(F.concat(F.lit("s"), F.col(f"`{source}`").cast("string")))
    ties = {f"tie{i}": F.col(f"`{x}`") for i, x in enumerate(tie)}
    rows = packed(docs, hash=seeded_hex(seed, key), of=named_source, key=F.col(f"`{key}`"), **ties).withColumn("bucket", F.substring("hash", 1, hash_digits))
    counts = rows.groupBy(F.col("of").alias("c_of"), F.col("bucket").alias("c_bucket")).agg(F.count(F.lit(1)).alias("c"))
    before = Window.partitionBy("c_of").orderBy("c_bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("c_of", "c_bucket", F.coalesce(F.sum("c").over(before), F.lit(0)).alias("first"), F.sum("c").over(Window.partitionBy("c_of")).alias("of_source"))
    order = [F.col("hash"), F.col("key").asc_nulls_last(), *[F.col(x).asc_nulls_last() for x in ties]]
    ranked = rows.join(starts, (F.col("of") == F.col("c_of")) & (F.col("bucket") == F.col("c_bucket")))
    ranked = ranked.withColumn("rank", F.col("first") + F.row_number().over(Window.partitionBy("of", "bucket").orderBy(*order)))
    # (2 rank - 1) / (2 rows) in whole numbers: the stretch is exact, the sort key is the same ratio as a double
    odd, twice = F.col("rank") * 2 - 1, F.col("of_source") * 2
    ranked = ranked.withColumns({"stretch": F.floor(odd * stretches / twice).cast("long"), "at": odd / twice})
    sizes = ranked.groupBy(F.col("stretch").alias("z")).agg(F.count(F.lit(1)).alias("in_stretch"))
    # one row a stretch: a few thousand rows, whatever the input
    running = Window.orderBy("z").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select("z", F.coalesce(F.sum("in_stretch").over(running), F.lit(0)).alias("offset"), F.sum("in_stretch").over(Window.partitionBy()).alias("n_rows"))
    place = Window.partitionBy("stretch").orderBy("at", "of", *order)
    placed = ranked.join(offsets, F.col("stretch") == F.col("z")).withColumn("p", F.col("offset") + F.row_number().over(place) - 1)
    placed = placed.withColumn("s", F.expr(f"p * {shards} div n_rows").cast("int"))
    # the first place of shard k is the ceiling of k * rows / shards
    slot = F.expr(f"p - (s * n_rows + {shards} - 1) div {shards}").cast("long")
    return placed.select(*unpacked(placed), F.col("s").alias(free_name(docs, "shard")), slot.alias(free_name(docs, "slot")))


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    text = F.coalesce(F.col("text"), F.lit(""))
    docs = load(spark, sf_dir, "documents").select("doc_id", "source", (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(text.cast("binary")).cast("long").alias("text_crc32"))
    out = shard_rows(docs, tie=("text_crc32", "size"))
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
