"""Corpus pipeline: toxicity, line dedup, near-dedup, mixing, encoding.  Each stage is written as Parquet and read again as
the next one's documents.

Every function takes (spark, docs, sf_dir) and returns a DataFrame; all but the last return the columns of documents.
The result of run() is given as Parquet in the folder that all executors share, so it outlives lost executors.

Defined cases, for every stage: null texts stay (as clean, without lines, linked with nothing, of size 0, with null ids); empty
texts likewise, with no ids; a null doc_id stays, last in order and linked with nothing; null sources are a source of their own;
repeated rows are judged alike, so toxic ones all go, their lines do not remove each other's, the near stage keeps or drops all
rows of a doc_id, and the mix takes each by itself; ties follow doc_id, text and line number; very long texts are taken whole; an
empty table gives an empty table; extra columns, whatever their names, go through all stages but the last.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from temporal_engine.llm import linededup, minhash, mixing, sentencepiece, toxicity
from temporal_engine.llm.shared import Scratch, free_name, load


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose score reaches one half go.  The model learns from all labelled documents that are in docs."""
    model = toxicity.fit(docs, load(spark, sf_dir, "labels"))
    return toxicity.keep_clean(docs, model)


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated lines go; a document that loses all of its lines to earlier ones goes with them."""
    count = free_name(docs, "removed_lines")
    out = linededup.drop_repeated_lines(docs)
    out = out.where((F.col(count) == 0) | (F.trim("text") != "") | F.col("text").isNull())
    return out.select(*[F.length("text").cast("long").alias(c) if c == "n_chars" else F.col(f"`{c}`") for c in docs.columns])


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays: the one with the smallest doc_id.  Shingles of five words, similarity 0.8."""
    found = minhash.near_duplicates(docs)
    gone = found.where(~F.col("kept")).select(F.col("doc_id").alias("gone_id")).distinct()
    return docs.join(gone, docs["doc_id"] == gone["gone_id"], "left_anti")


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources to target weights: documents are repeated or left out as the mix takes them."""
    return mixing.repeat_rows(mixing.mix_sources(docs), docs.columns)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, source, lang, n_tokens, ids and the text decoded from them."""
    from temporal_engine import _tokenizer_assets

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    both = sentencepiece.round_trip(docs, path, keep=["doc_id", "source", "lang"])
    return both.select("doc_id", "source", "lang", F.size("ids").cast("long").alias("n_tokens"), "ids", F.col("decoded").alias("text"))


STAGES = [("toxicity", drop_toxic), ("line dedup", drop_lines), ("near dedup", drop_copies), ("mixing", mix), ("encoding", encode)]

#: The learned stage and the encoder can't be put in SQL; the stages are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "pipeline")
    docs = load(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = scratch.table(stage(spark, docs, sf_dir), f"{k}_{name.replace(' ', '_')}")
    return docs
