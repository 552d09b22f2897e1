"""Tables, logs and sinks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import to_micros

#: Streams of the unified log.
IMPRESSION, CLICK, KEYWORD = 0, 1, 2

UNIFIED = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("time", T.LongType()), T.StructField("stream_id", T.IntegerType()), T.StructField("user_id", T.StringType()), T.StructField("kw_ad_id", T.StringType())])


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def unified_rows(events: DataFrame, coarse: bool = False) -> DataFrame:
    """events -> the unified log (time, stream, user, keyword or ad) and event_id, in one projection."""
    k = F.get_json_object("props", "$.k").cast("int")
    stream = F.when(F.col("event_type") == "view", IMPRESSION).when(F.col("event_type") == "click", CLICK).otherwise(KEYWORD)
    keyword = F.floor(k / 5).cast("int") if coarse else k
    target = F.when(stream == KEYWORD, F.concat(F.lit("kw"), keyword.cast("string"))).otherwise(F.concat(F.lit("ad"), (k % 10).cast("string")))
    return events.select("event_id", to_micros("ts").alias("time"), stream.cast("int").alias("stream_id"), F.col("user_id").cast("string").alias("user_id"), target.alias("kw_ad_id"))


def unified_log(spark: SparkSession, sf_dir: str, coarse: bool = False, types: list[str] | None = None) -> DataFrame:
    """The unified log of the events table; types: only these event types are read (the filter reaches the scan)."""
    events = load(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "props")
    if types:
        events = events.where(F.col("event_type").isin(types))
    return unified_rows(events, coarse)


def separate_streams(log: DataFrame) -> dict[str, DataFrame]:
    """The log as one table a stream: impressions, clicks, keywords."""
    names = {"impressions": (IMPRESSION, "ad_id"), "clicks": (CLICK, "ad_id"), "keywords": (KEYWORD, "keyword")}
    return {n: log.where(F.col("stream_id") == i).select("event_id", "time", "user_id", F.col("kw_ad_id").alias(c)) for n, (i, c) in names.items()}


def tag_union(inputs: dict[str, DataFrame], tag: str = "source_tag") -> DataFrame:
    """Several inputs as one: a superset of their columns and a tag."""
    parts = [df.withColumn(tag, F.lit(name)) for name, df in inputs.items()]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p, allowMissingColumns=True)
    return out


def untag(tagged: DataFrame, name: str, columns: list[str], tag: str = "source_tag") -> DataFrame:
    return tagged.where(F.col(tag) == name).select(*columns)


def bag_of_words(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, keyword, n): lower-cased words, split at everything that is no letter of the four languages."""
    words = docs.select(key, F.explode(F.split(F.lower(F.col(text)), "[^a-zà-ÿß]+")).alias("keyword")).where("keyword <> ''")
    return words.groupBy(key, "keyword").agg(F.count(F.lit(1)).alias("n"))


def host(url: Column) -> Column:
    return F.regexp_extract(url, r"^[a-z]+://([^/:?#]+)", 1)


def read_log(spark: SparkSession, path: str, schema: T.StructType, kind: str = "parquet", stream: bool = False, **options) -> DataFrame:
    """A log with a declared schema from parquet, csv or json files, at rest or as they arrive."""
    reader = (spark.readStream if stream else spark.read).schema(schema).format(kind)
    for k, v in options.items():
        reader = reader.option(k, v)
    return reader.load(path)


def write_by_day(df: DataFrame, path: str, time: str = "time") -> None:
    """Parquet partitioned by day, so that later reads prune by time."""
    df.withColumn("day", F.to_date(F.timestamp_micros(F.col(time)))).write.mode("overwrite").partitionBy("day").parquet(path)


def read_days(spark: SparkSession, path: str, start: int, end: int, reach: int = 0, time: str = "time") -> DataFrame:
    """Rows of [start - reach, end): days outside are pruned; reach: what windows over the range look back on."""
    day = lambda us: F.to_date(F.timestamp_micros(F.lit(us)))
    t = spark.read.parquet(path)
    return t.where((F.col("day") >= day(start - reach)) & (F.col("day") <= day(end - 1)) & (F.col(time) >= start - reach) & (F.col(time) < end)).drop("day")


def write_bucketed(df: DataFrame, table: str, key: str = "user_id", buckets: int = 64) -> None:
    """A table bucketed by key: later steps by this key read it without a shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)
