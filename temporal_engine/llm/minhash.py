"""Operator 2: near-duplicate documents by MinHash with tensored banding.

Two small collections of half keys, each a hash of ``rows`` minimum values, are computed for a document; every pair of one
half key from either collection is a table key.  So collections ** 2 tables cost 2 * collections * rows minimum values
instead of collections ** 2 * 2 * rows.  With 8 and 2: 64 tables from 32 values.  A pair of similarity s shares a key unless
one collection has no common half key: found with probability (1 - (1 - s ** rows) ** collections) ** 2, 0.9994 at 0.8.

Exact copies of a shingle set are one class from the start.  Candidates are confirmed on full shingle sets made again from
whole texts.  Within a table bucket, members are first compared with one leader, which joins most groups of near copies at a
cost in proportion to their size.  What is left is every pair that shares a bucket and is not yet in one component.  Members of
a bucket are dealt into blocks (of a large bucket by bands of set size, of which only neighbours can be similar), and two
blocks are compared by bit maps of their sets, whose size follows the set's (a bit that only one map has is an element that
only one set has, so the bound on the intersection is safe).  Only members with a possible partner go on: their sets are
compared in full, and of the links that a block confirms, those that join two components are kept.  So a block gives rows in
proportion to its members, and no candidate pair that could join two components is left out.

Defined cases: null text, no words: empty set, linked with nothing.  Null doc_id: linked with nothing, component null, kept.
A doc_id that occurs in several rows is one node: rows with equal text give equal rows; different texts under one doc_id are
taken as linked.  Very long texts are read whole.  An empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .components import connected
from .shared import Scratch, load
from .textkernel import U, buffers, document_sets, mix64

SIGNATURE = "doc_id long, n_shingles long, d1 long, d2 long, half array<long>, bits binary"
LEAST_BITS, MOST_BITS, BLOCK = 512, 1 << 14, 256


def _hashers(collections: int, rows: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(7)
    n = 2 * collections * rows
    return rng.integers(1, 1 << 63, n, dtype=U) * U(2) + U(1), rng.integers(0, 1 << 63, n, dtype=U)


def half_keys(sets: list[np.ndarray], collections: int, rows: int) -> np.ndarray:
    """One row a set: first the half keys of one collection, then those of the other."""
    times, plus = _hashers(collections, rows)
    flat, at = np.concatenate(sets), np.concatenate([[0], np.cumsum([len(s) for s in sets])[:-1]])
    out = np.zeros((len(sets), 2 * collections), U)
    with np.errstate(over="ignore"):
        for k in range(2 * collections * rows):
            low = np.minimum.reduceat((flat ^ plus[k]) * times[k], at)
            out[:, k // rows] = mix64(out[:, k // rows] * U(31) + mix64(low) + U(1))
    return out


def _signatures(width: int, collections: int, rows: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, off = buffers(batch.column(1))
            n, digest, halves, bits, wait, size = [], [], [], [], [], 0
            for s in document_sets(raw, off, width):
                n.append(len(s))
                bits.append(bit_map(s))
                digest.append(blake2b(s.tobytes(), digest_size=16).digest())
                wait.append(s)
                size += len(s)
                if size > 1 << 16:
                    halves += _halves(wait, collections, rows)
                    wait, size = [], 0
            halves += _halves(wait, collections, rows)
            d = np.frombuffer(b"".join(digest), np.int64).reshape(-1, 2)
            flat = pa.array(np.concatenate(halves).view(np.int64) if halves else np.zeros(0, np.int64))
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum([len(h) for h in halves])]), pa.int32()), flat)
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(n, pa.int64()), pa.array(d[:, 0]), pa.array(d[:, 1]), lists, pa.array(bits, pa.binary())], ["doc_id", "n_shingles", "d1", "d2", "half", "bits"])

    return run


def bit_map(s: np.ndarray) -> bytes:
    """A map of about eight bits an element; its size is a power of two, so a larger one can be folded to a smaller one."""
    size = min(max(LEAST_BITS, 1 << (8 * max(len(s), 1) - 1).bit_length()), MOST_BITS)
    held = np.zeros(size, bool)
    held[(s >> U(65 - size.bit_length())).astype(np.int64)] = True
    return np.packbits(held).tobytes()


def possible(n: np.ndarray, c: np.ndarray, maps: list[bytes], percent: int, side: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Places of pairs in different components whose sets may be similar enough by their sizes and bit maps; with sides, one of each.

    Sets whose maps are of one size are compared, and of sizes near it: others differ too much in size.
    """
    size = np.array([len(m) for m in maps])
    steps = range(math.ceil(math.log2(100 / percent)) + 1)
    found_i, found_j = [], []
    for z in np.unique(size):
        a = np.flatnonzero(size == z)
        for y in (z << k for k in steps):
            b = np.flatnonzero(size == y)
            if not len(b):
                continue
            left, right = (np.unpackbits(np.frombuffer(b"".join(maps[k] for k in at.tolist()), np.uint8)).reshape(len(at), -1) for at in (a, b))
            if y != z:
                right = right.reshape(len(b), -1, y // z).max(2)
            left, right = left.astype(np.float32), right.astype(np.float32)
            both = left @ right.T
            most = np.minimum(n[a][:, None] - (left.sum(1)[:, None] - both), n[b][None, :] - (right.sum(1)[None, :] - both))
            good = (100 * most >= percent * (n[a][:, None] + n[b][None, :] - most)) & (c[a][:, None] != c[b][None, :])
            if side is not None:
                good &= side[a][:, None] != side[b][None, :]
            if y == z:
                good &= np.triu(np.ones(good.shape, bool), 1)
            i, j = np.nonzero(good)
            found_i.append(a[i])
            found_j.append(b[j])
    return (np.concatenate(found_i), np.concatenate(found_j)) if found_i else (np.zeros(0, np.int64), np.zeros(0, np.int64))


def _flagged(percent: int):
    """Pairs of blocks -> their members with a possible partner in another component.  g stands for that list of members: the
    same list from several tables is one group."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in range(batch.num_rows):
                parts = [batch.column(c)[r].values for c in ((0,) if batch.column(1)[r].as_py() is None else (0, 1))]
                rep, n, c = (np.concatenate([np.asarray(p.field(x)) for p in parts]) for x in ("rep", "n", "c"))
                side = np.repeat(np.arange(len(parts)), [len(p) for p in parts]) if len(parts) > 1 else None
                i, j = possible(n, c, [m for p in parts for m in p.field("bits").to_pylist()], percent, side)
                if len(i):
                    at = np.unique(np.concatenate([i, j]))
                    at = at[np.argsort(rep[at])]
                    g = int.from_bytes(blake2b(rep[at].tobytes(), digest_size=8).digest(), "little", signed=True)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), g)), pa.array(rep[at]), pa.array(c[at])], ["g", "rep", "c"])

    return run


def _joined(rep: list[int], c: list[int], sets: list[np.ndarray], percent: int) -> list[tuple[int, int]]:
    """Confirmed links among the members of a group that join two components: a forest over these."""
    root = {x: x for x in c}

    def top(x: int) -> int:
        while root[x] != x:
            root[x] = x = root[root[x]]
        return x

    out = []
    pairs = possible(np.array([len(s) for s in sets]), np.array(c), [bit_map(s) for s in sets], percent)
    for i, j in zip(*(x.tolist() for x in pairs), strict=True):
        a, b = top(c[i]), top(c[j])
        if a != b and _similar(sets[i], sets[j], percent):
            root[max(a, b)] = min(a, b)
            out.append((rep[i], rep[j]))
    return out


def _similar(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    both = len(np.intersect1d(x, y, assume_unique=True))
    return both > 0 and 100 * both >= percent * (len(x) + len(y) - both)


def _confirm_groups(width: int, percent: int):
    """(g, rep, c, text), sorted by g -> the links that join components of a group."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, rep, c, sets = None, [], [], []

        def close() -> Iterator[pa.RecordBatch]:
            if links := _joined(rep, c, sets, percent):
                yield pa.RecordBatch.from_arrays([pa.array([a for a, _ in links], pa.int64()), pa.array([b for _, b in links], pa.int64())], ["a", "b"])

        for batch in batches:
            rows = zip(*(batch.column(k).to_pylist() for k in range(3)), document_sets(*buffers(batch.column(3)), width), strict=True)
            for g, r, own, s in rows:
                if g != now:
                    yield from close()
                    now, rep, c, sets = g, [], [], []
                rep.append(r)
                c.append(own)
                sets.append(s)
        yield from close()

    return run


def _halves(sets: list[np.ndarray], collections: int, rows: int) -> list[np.ndarray]:
    full = [s for s in sets if len(s)]
    made = iter(half_keys(full, collections, rows) if full else [])
    return [next(made) if len(s) else np.zeros(0, U) for s in sets]


def _confirm(width: int, percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            good = []
            for x, y in zip(document_sets(*buffers(batch.column(2)), width), document_sets(*buffers(batch.column(3)), width), strict=True):
                good.append(_similar(x, y, percent))
            yield batch.select([0, 1]).filter(pa.array(good, pa.bool_()))

    return run


def _sized(percent: int) -> F.Column:
    """No pair whose set sizes differ more than this can reach the similarity."""
    return 100 * F.least("n", "m") >= percent * F.greatest("n", "m")


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80, collections: int = 8, rows: int = 2, key: str = "doc_id", text: str = "text") -> DataFrame:
    """docs -> (doc_id, n_shingles, component_id, kept), a row for each row of docs.  percent: similarity, in hundredths."""
    spark = docs.sparkSession
    scratch = Scratch(spark, "minhash")
    texts = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
    sig = scratch.table(texts.mapInArrow(_signatures(width, collections, rows), SIGNATURE), "signatures")
    classes = scratch.table(sig.where("n_shingles > 0 and doc_id is not null").groupBy("d1", "d2").agg(F.min("doc_id").alias("rep"), F.first("n_shingles").alias("n"), F.first("half").alias("half"), F.first("bits").alias("bits")), "classes")
    side = lambda k: F.slice("half", 1 + k * collections, collections)
    keyed = classes.select("rep", "n", F.posexplode(side(0)).alias("i", "x"), side(1).alias("other")).select("rep", "n", "i", "x", F.posexplode("other").alias("j", "y")).select(F.xxhash64("i", "j", "x", "y").alias("k"), "rep", "n")
    shared = keyed.groupBy("k").agg(F.min("rep").alias("low"), F.max("rep").alias("high")).where("low < high").select("k")
    buckets = scratch.table(keyed.join(shared, "k"), "buckets")
    wanted = texts.join(buckets.select(F.col("rep").alias("w")).distinct(), F.col("doc_id") == F.col("w"), "left_semi")
    wanted = scratch.table(wanted, "wanted")

    def confirmed(pairs: DataFrame) -> DataFrame:
        left, right = wanted.toDF("a", "ta"), wanted.toDF("b", "tb")
        return pairs.join(left, "a").join(right, "b").select("a", "b", "ta", "tb").mapInArrow(_confirm(width, percent), "a long, b long")

    # first every member with its bucket's leader
    lead = buckets.groupBy("k").agg(F.min(F.struct("rep", "n")).alias("lead"))
    pairs = buckets.join(lead, "k").where("rep <> lead.rep").select(F.col("lead.rep").alias("a"), F.col("rep").alias("b"), "n", F.col("lead.n").alias("m"))
    tried = scratch.table(pairs.where(_sized(percent)).select("a", "b").distinct(), "leaders")
    links = scratch.table(confirmed(tried).distinct(), "links")
    label = connected(links, scratch, "first")
    # then all pairs of a bucket that are in different components, block by block
    members = buckets.join(label, F.col("rep") == F.col("node"), "left").select("k", "rep", "n", F.coalesce("component", "rep").alias("c"))
    still = members.groupBy("k").agg(F.min("c").alias("c0"), F.max("c").alias("c1"), F.count(F.lit(1)).alias("size")).where("c0 < c1").select("k", (F.col("size") > BLOCK).alias("large"))
    # sets of which one has less than percent of the other's size are at least two bands apart
    band = F.when(F.col("large"), F.floor(F.log("n") / (math.log(100 / min(percent, 99)) * (1 + 1e-9))).cast("int")).otherwise(-2)
    open_ = members.join(still, "k").select("k", "large", band.alias("band"), "rep", "n", "c")
    dealt = open_.groupBy("k", "band").agg(F.ceil(F.count(F.lit(1)) / BLOCK).alias("blocks")).withColumnsRenamed({"k": "k_", "band": "band_"})
    open_ = open_.join(dealt, (F.col("k") == F.col("k_")) & (F.col("band") == F.col("band_"))).join(classes.select("rep", "bits"), "rep")
    blocks = open_.groupBy("k", "large", "band", F.pmod(F.xxhash64("rep"), F.col("blocks")).alias("block")).agg(F.collect_list(F.struct("rep", "n", "c", "bits")).alias("members"))
    blocks = scratch.table(blocks, "blocks")
    # a block against itself needs no join; against others only in large buckets
    alone = blocks.select(F.col("members").alias("in_a"), F.lit(None).cast(blocks.schema["members"].dataType).alias("in_b"))
    many = blocks.where("large").select("k", "band", "block", "members")
    x = many.toDF("k", "band", "block_a", "in_a")
    y = many.withColumn("own", F.lit(True)).union(many.select("k", F.col("band") - 1, "block", "members", F.lit(False))).toDF("k", "band", "block_b", "in_b", "own")
    faced = alone.union(x.join(y, ["k", "band"]).where("not own or block_a < block_b").select("in_a", "in_b"))
    flagged = scratch.table(faced.mapInArrow(_flagged(percent), "g long, rep long, c long").distinct(), "flagged")
    groups = flagged.join(wanted.toDF("w", "text"), F.col("rep") == F.col("w")).select("g", "rep", "c", "text")
    more = scratch.table(groups.repartition("g").sortWithinPartitions("g", "rep").mapInArrow(_confirm_groups(width, percent), "a long, b long").distinct(), "more_links")
    # the first components stand for their links
    label = connected(more.union(label.select(F.col("node").alias("a"), F.col("component").alias("b"))), scratch, "second")
    facts = classes.join(label, F.col("rep") == F.col("node"), "left").select(F.col("d1").alias("e1"), F.col("d2").alias("e2"), F.coalesce("component", "rep").alias("component"))
    # rows that are in no class are dealt by themselves
    fine = (F.col("n_shingles") > 0) & F.col("doc_id").isNotNull()
    rows = sig.select("doc_id", "n_shingles", F.when(fine, F.col("d1")).otherwise(F.xxhash64("doc_id", F.monotonically_increasing_id())).alias("d1"), F.when(fine, F.col("d2")).alias("d2"))
    out = rows.join(facts, (F.col("d1") == F.col("e1")) & (F.col("d2") == F.col("e2")), "left")
    component = F.coalesce("component", "doc_id")
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def op2_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(load(spark, sf_dir, "documents"), width=4)
