"""op3's index: the smaller set of a pair has a shorter prefix, and no near pair is lost; ranks are sorted as plain numbers."""

import random

import pytest
from pyspark.sql import functions as F

from temporal_engine.llm import linededup
from temporal_engine.llm.shared import Scratch


def near(a, b, percent):
    return 100 * len(a & b) >= percent * len(a | b)


def lines_of(seed, vocabulary=60):
    """Lines of 1 to 40 words, each with some changed forms of other sizes."""
    rng = random.Random(seed)
    out = []
    for _ in range(40):
        words = rng.sample([f"w{k}" for k in range(vocabulary)], rng.randint(1, 40))
        out.append(words)
        for _ in range(3):
            cut = words[: len(words) - rng.randint(0, max(1, len(words) // 4))] or words
            out.append(cut + [f"x{rng.randint(0, 9)}" for _ in range(rng.randint(0, max(1, len(words) // 5)))])
    return [" ".join(w) for w in out]


def classes_of(spark, lines, percent):
    docs = spark.createDataFrame([(k, x) for k, x in enumerate(lines)], "doc_id long, text string")
    cut = docs.select(F.col("doc_id").alias("did"), F.xxhash64("text").alias("th"), F.lit(0).alias("no"), linededup._hashes(F.col("text")).alias("h"))
    tokens = F.transform("h", lambda t: F.call_function("shiftrightunsigned", t, F.lit(33)).cast("int"))
    cut = cut.select("did", "th", "no", F.size("h").alias("n"), F.xxhash64(F.sort_array("h")).alias("c"), tokens.alias("tok"))
    return Scratch(spark, "index").table(linededup._classes(Scratch(spark, "index").table(cut, "cut"), percent), "classes")


@pytest.mark.parametrize("percent", [60, 80, 95])
def test_every_near_pair_is_a_candidate_once(spark, percent, monkeypatch):
    monkeypatch.setattr(linededup, "HOT", 150)  # so that some tokens are hot, and stand in bands
    lines = lines_of(percent)
    classes = classes_of(spark, lines, percent)
    none = spark.createDataFrame([], "c long")
    sets = {r.id: set(lines[r["first"].did].split()) for r in classes.collect()}
    assert classes.where("cold < size(prefix)").count()
    pairs = [frozenset((r.c, r.d)) for r in linededup._candidates(classes, none, percent).collect()]
    want = {frozenset((i, j)) for i in sets for j in sets if i < j and near(sets[i], sets[j], percent)}
    assert len(pairs) == len(set(pairs)) and want and want <= set(pairs)
    # two late classes need not meet, all else must
    late = [i for i in sets if i % 2]
    pairs = {frozenset((r.c, r.d)) for r in linededup._candidates(classes, spark.createDataFrame([(i,) for i in late], "c long"), percent).collect()}
    assert {p for p in want if not p <= set(late)} <= pairs and not any(p <= set(late) for p in pairs)


def test_the_smaller_set_has_the_shorter_prefix(spark):
    classes = classes_of(spark, [" ".join(f"w{k}" for k in range(90)), "a b"], 80)
    smaller, larger = linededup._index(classes, spark.createDataFrame([], "c long"), 80)
    # 90 - 72 + 1 tokens as the larger set; 90 - 80 + 1 as the smaller, as 80 of 90 + 90 tokens are common at least
    assert larger.count() == 19 and smaller.where(f"shiftright(zx & {(1 << 48) - 1}, 1) = 90").count() >= 11
    assert smaller.select("c", F.shiftright("zx", 48).alias("at")).distinct().count() == 11


def test_ranks_of_a_table_read_back_are_sorted_as_plain_numbers(spark):
    table = Scratch(spark, "ranks").table(spark.createDataFrame([([5, 3, 9],)], "tok array<int>"), "t")
    levels = F.split(F.lit(",".join(["1"] * linededup.BUCKETS)), ",").cast("array<tinyint>")
    out = table.select(F.sort_array(linededup.ranks("tok", levels)).alias("r"))
    assert not out.schema["r"].dataType.containsNull
    assert out.first().r == [(1 << 32) + 3, (1 << 32) + 5, (1 << 32) + 9]
