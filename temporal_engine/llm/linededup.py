"""Operator 3: line dedup by an exact set-similarity join.

A line's tokens are its distinct lower-cased words.  Lines with equal token sets are one class.  A class's tokens are ordered
by rarity, and only the prefix that two sets of the asked similarity must share in part is indexed, of the smaller set of a pair
a shorter one than of the larger.  Classes that meet in a prefix token are candidates if their sizes, bit maps of their sets, and the places of the tokens they meet in leave room for
the similarity.  Candidates are decided by the Jaccard similarity of the full token sets, made again from the texts.  A line
goes if an earlier line, in the order of doc_id, text and line number, has a similarity of at least the threshold; the first of
each class stays unless an earlier class is near.

Near copies of one line, however many, are not paired with each other: among the classes that share a token of more than WARM
occurrences, each first meets the earliest one, and those that are near it are decided.  Only classes that are still open then
meet all others.

Texts are cut into words once.  Up to the candidates, a token is 31 bits of its hash: two tokens of a line that fall together
are both kept, so common tokens stay common and the filters stay safe.  Rarity is counted over all lines in 262,144
hash buckets, a table of fixed size; any order of tokens gives right results, rarer ones first give few candidates.  A token that
holds more than one in HOT of all tokens meets only classes of its own and the next larger band of sizes, so no frequent word
brings all its classes together.  Where a table must be cut down to rows that take part in something, a bit map of fixed size
drops most of the others before the shuffle, and a join decides.

Only DataFrame functions are used.  Defined cases: null text stays null; lines without a word are never compared or removed;
a document whose lines all go keeps an empty text; null doc_id comes last; repeated rows count as one document, so their
lines do not remove each other's; token sets are told apart by a 64-bit hash; an empty table gives an empty result; extra
columns stay, whatever their names.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import Scratch, free_name, load

BUCKETS, CHUNK, SIEVE_WORDS = 1 << 18, 1 << 12, 1 << 17
HOT, WARM, WIDE = 1 << 10, 1 << 10, 64
LAST = (1 << 63) - 1
_SPACES = r"[\x09-\x0D\x20]+"
_PLACE = ["did", "th", "no"]


def _words(line: Column) -> Column:
    """Words of a line; one that has only blanks as white space is cut without a pattern, which is much cheaper."""
    odd = F.lit(False)
    for c in "\t\v\f\r":
        odd = odd | F.contains(line, F.lit(c))
    return F.when(odd, F.split(line, _SPACES)).otherwise(F.split(line, " "))


def _hashes(line: Column) -> Column:
    """Hashes of the distinct lower-cased words; hashed before they are made distinct, as whole numbers are cheaper to compare."""
    return F.array_remove(F.array_distinct(F.transform(_words(line), lambda w: F.xxhash64(w))), F.xxhash64(F.lit("")))


def _texts(docs: DataFrame, key: str, text: str) -> DataFrame:
    return docs.select(F.coalesce(F.col(f"`{key}`").cast("long"), F.lit(LAST)).alias("did"), F.xxhash64(f"`{text}`").alias("th"), F.col(f"`{text}`").alias("text"))


def bit_map(tokens: str, word: int | None = None) -> Column:
    """64 bits of a token set; word: of its tokens with that seventh bit only."""
    bit = lambda t: F.call_function("shiftleft", F.lit(1).cast("long"), t.bitwiseAND(63))
    own = (lambda t: bit(t)) if word is None else (lambda t: F.when(t.bitwiseAND(64) == 64 * word, bit(t)).otherwise(F.lit(0).cast("long")))
    return F.aggregate(tokens, F.lit(0).cast("long"), lambda s, t: s.bitwiseOR(own(t)))


def _levels(lines: DataFrame) -> tuple[list[int], int]:
    """For each bucket twice the logarithm of its number of tokens, and the number of all.

    A table of fixed size, whatever the input; it comes to the driver as a text of one character a bucket.
    """
    spark = lines.sparkSession
    bucket = F.col("t").bitwiseAND(BUCKETS - 1)
    counts = lines.select(F.explode("tok").alias("t")).groupBy(bucket.alias("b")).agg(F.count(F.lit(1)).alias("c"))
    level = F.floor(2 * F.log2(F.coalesce("c", F.lit(0)) + 1)).cast("int")
    every = spark.range(BUCKETS).select(F.col("id").cast("int").alias("b")).join(counts, "b", "left")
    chunk = F.floor(F.col("b") / CHUNK).alias("chunk")
    rows = every.groupBy(chunk).agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("b", F.char(level + 33).alias("v")))), lambda x: x["v"]), "").alias("v"), F.sum("c").alias("c")).collect()
    found = {r["chunk"]: [ord(v) - 33 for v in r["v"]] for r in rows}
    return [v for k in sorted(found) for v in found[k]], sum(r["c"] or 0 for r in rows)


def _level(count: float) -> int:
    return max(1, math.floor(2 * math.log2(count + 1)))


def _sieve(keys: DataFrame, *columns: str) -> DataFrame:
    """One row: a bit map of fixed size of the columns' hashes."""
    h = F.xxhash64(*columns)
    words = keys.select(F.floor(F.pmod(h, F.lit(64 * SIEVE_WORDS)) / 64).cast("int").alias("w"), F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(h, F.lit(64)).cast("int")).alias("bit"))
    words = words.groupBy("w").agg(F.bit_or("bit").alias("bits"))
    every = keys.sparkSession.range(SIEVE_WORDS).select(F.col("id").cast("int").alias("w"))
    return every.join(words, "w", "left").agg(F.transform(F.array_sort(F.collect_list(F.struct("w", F.coalesce("bits", F.lit(0).cast("long")).alias("bits")))), lambda x: x["bits"]).alias("bits"))


def _in_sieve(table: DataFrame, *columns) -> Column:
    h = F.xxhash64(*columns)
    word = F.element_at(table.scalar(), (F.floor(F.pmod(h, F.lit(64 * SIEVE_WORDS)) / 64) + 1).cast("int"))
    return F.pmod(F.call_function("shiftrightunsigned", word, F.pmod(h, F.lit(64)).cast("int")), F.lit(2)) == 1


def ranks(tokens: str, levels: Column) -> Column:
    """Level of each token's bucket, then the token.  No rank is null, and the type says so: only then Spark sorts them as plain numbers."""
    rank = lambda t: F.shiftleft(F.get(levels, t.bitwiseAND(BUCKETS - 1)).cast("long"), 32).bitwiseOR(t)
    return F.transform(tokens, lambda t: F.coalesce(rank(t), F.lit(0).cast("long")))


def _classes(table: DataFrame, percent: int) -> DataFrame:
    """id, c, first (place of its first line), lines (their number), n, b0 and b1 (bit map), prefix (rarest first), rare and cold
    (how many of its tokens are not warm, and not hot)."""
    levels, total = _levels(table)
    stored = F.split(F.lit(",".join(map(str, levels))), ",").cast("array<tinyint>")
    rank = ranks("tok", stored)
    # sets of more than WIDE tokens have two words, the first for tokens whose seventh bit is 0
    b0 = F.when(F.col("n") > WIDE, bit_map("tok", 0)).otherwise(bit_map("tok"))
    b1 = F.when(F.col("n") > WIDE, bit_map("tok", 1)).otherwise(F.lit(0).cast("long"))
    ranked = table.where("n > 0").select(*_PLACE, "c", "n", b0.alias("b0"), b1.alias("b1"), F.sort_array(rank).alias("r"))
    # sets so small that no other set can reach the similarity need no prefix
    size = F.expr(f"case when {percent} * (n + 1) <= 100 * n then n - ({percent} * n + 99) div 100 + 1 else 0 end").cast("int")
    ranked = ranked.select(*_PLACE, "c", "n", "b0", "b1", F.slice("r", F.lit(1), size).alias("r"))
    low = lambda x: x.bitwiseAND(0x7FFFFFFF).cast("int")

    def below(level: int) -> Column:
        """How many ranks lie below the level; the ends of the sorted array mostly tell."""
        return F.when(F.get("r", F.size("r") - 1) < (level << 32), F.size("r")).when(F.get("r", F.lit(0)) >= (level << 32), 0).otherwise(F.size(F.filter("r", lambda x: x < (level << 32))))

    ranked = ranked.select(F.struct(*_PLACE).alias("place"), "c", "n", "b0", "b1", F.transform("r", low).alias("prefix"), below(_level(WARM)).alias("rare"), below(_level(total / HOT)).alias("cold"))
    classes = ranked.groupBy("c").agg(F.min("place").alias("first"), F.count(F.lit(1)).alias("lines"), *[F.first(x).alias(x) for x in ("n", "b0", "b1", "prefix", "rare", "cold")])
    return classes.withColumn("id", F.monotonically_increasing_id())


def _band(percent: int) -> Column:
    """Bands of sizes: two sets of which one has less than percent of the other's size are at least two apart."""
    return F.floor(F.log("n") / (math.log(100 / min(percent, 99)) * (1 + 1e-9))).cast("long") + 1


def _key(k: Column) -> Column:
    """A token, and the band where it is hot."""
    return F.shiftleft(F.col("t").cast("long"), 8).bitwiseOR(k)


def _least(percent: int, n: str, m: str) -> str:
    """What sets of sizes n and m must have in common: a pair of similarity s has at least s (n + m) / (1 + s) tokens in common."""
    return f"(({percent} * ({n} + {m}) + {99 + percent}) div {100 + percent})"


def _room(percent: int, n: str, m: str) -> tuple[str, str]:
    """Conditions: what sets of sizes n and m must have in common, and whether sizes and bit maps (b0, b1 and e0, e1) allow it."""
    need = _least(percent, n, m)
    # a bit that only one map has is a token that only one set has; maps of one word and of two meet as one word
    two = f"least({n} - bit_count(b0 & ~e0) - bit_count(b1 & ~e1), {m} - bit_count(e0 & ~b0) - bit_count(e1 & ~b1))"
    one = f"least({n} - bit_count((b0 | b1) & ~(e0 | e1)), {m} - bit_count((e0 | e1) & ~(b0 | b1)))"
    return need, f"{percent} * greatest({n}, {m}) <= 100 * least({n}, {m}) and case when least({n}, {m}) > {WIDE} then {two} else {one} end >= {need}"


def _with_earliest(classes: DataFrame, percent: int) -> DataFrame:
    """Pairs (c, d) of a class and the earliest one that it shares a warm token with, if they may be near."""
    own = F.slice("prefix", F.col("rare") + 1, F.size("prefix") - F.col("rare"))
    warm = classes.where("size(prefix) > rare").select("id", "first", "n", "b0", "b1", F.when(F.col("cold") < F.size("prefix"), _band(percent)).alias("band"), (F.col("cold") - F.col("rare")).alias("cold"), F.posexplode(own).alias("at", "t"))
    rows = warm.select(_key(F.when(F.col("at") >= F.col("cold"), F.col("band")).otherwise(0)).alias("t"), "id", "first", "n", "b0", "b1")
    lead = rows.groupBy("t").agg(F.min(F.struct("first", "id", "n", "b0", "b1")).alias("l"))
    lead = lead.select(F.col("t").alias("lt"), F.col("l.id").alias("d"), F.col("l.n").alias("m"), F.col("l.b0").alias("e0"), F.col("l.b1").alias("e1"))
    pairs = rows.drop("first").join(lead, F.col("t") == F.col("lt")).where(F.col("id") != F.col("d")).where(_room(percent, "n", "m")[1])
    return pairs.select(F.col("id").alias("c"), "d").distinct()


def _index(classes: DataFrame, late: DataFrame, percent: int) -> tuple[DataFrame, DataFrame]:
    """Rows of the classes as the smaller (t, c, b0, b1, zx) and as the larger (t, d, e0, e1, zy) of a pair.

    Sets of sizes n <= m have a share of 2 s / (1 + s) of n in common, so one of the tokens before the last so many of the smaller
    is also among the prefix of the larger.  A hot token stands in the larger's own band, and for the smaller in its own and the
    next.  A row is five numbers, as it is what the join shuffles most: token and band, class, bit map, and in one number from the
    highest bit down the token's place (15 bits, later ones count as the last of these, which is safe), the set's size (47), and
    whether the class is late (1).
    """
    indexed = classes.where("size(prefix) > 0").join(late.select(F.col("c").alias("id"), F.lit(1).alias("late")), "id", "left")
    indexed = indexed.select("id", "n", "b0", "b1", "prefix", "cold", F.coalesce("late", F.lit(0)).alias("late"), F.when(F.col("cold") < F.size("prefix"), _band(percent)).alias("band"))
    short = F.slice("prefix", F.lit(1), F.expr(f"n - {_least(percent, 'n', 'n')} + 1").cast("int"))
    hot = F.col("at") >= F.col("cold")
    z = F.shiftleft(F.least("at", F.lit((1 << 15) - 1)).cast("long"), 48).bitwiseOR(F.shiftleft(F.col("n").cast("long"), 1) + F.col("late"))

    def rows(df: DataFrame, tokens: Column, band: Column) -> DataFrame:
        each = df.select("id", "n", "b0", "b1", "cold", "late", "band", F.posexplode(tokens).alias("at", "t"))
        return each.select(_key(F.when(hot, band).otherwise(0)).alias("t"), "id", "b0", "b1", z.alias("z"), hot.alias("hot"))

    own, up = F.col("band"), F.col("band") + 1
    smaller = rows(indexed, short, own).union(rows(indexed.where("cold < size(prefix)"), short, up).where("hot"))
    return smaller.drop("hot").toDF("t", "c", "b0", "b1", "zx"), rows(indexed, F.col("prefix"), own).drop("hot").toDF("t", "d", "e0", "e1", "zy")


def _candidates(classes: DataFrame, late: DataFrame, percent: int) -> DataFrame:
    """Pairs of classes (c, d), by their numbers, that may be near, each once; one of them is still open at least."""
    x, y = _index(classes, late, percent)
    n, m = (f"shiftright({z} & {(1 << 48) - 1}, 1)" for z in ("zx", "zy"))
    need, room = _room(percent, n, m)
    # of a pair, c is the smaller, by numbers if the sizes are equal
    pairs = x.join(y, "t").where(f"({n} < {m} or {n} = {m} and c < d) and zx & zy & 1 = 0").where(room)
    # all common tokens up to the last that the prefixes share are met; behind it, at most what is left of either set is common,
    # and of what is left, nothing of the prefix that ends at the rarer token
    rest = f"greatest({_least(percent, n, n)}, ({percent} * {m} + 99) div 100) - 1"
    left = F.expr(f"least({n} - shiftright(zx, 48) - 1, {m} - shiftright(zy, 48) - 1, {rest}) - {need}")
    pairs = pairs.select("c", "d", left.alias("left"))
    return pairs.groupBy("c", "d").agg(F.count(F.lit(1)).alias("met"), F.min("left").alias("left")).where("met + left >= 0").select("c", "d")


def _later(pairs: DataFrame, classes: DataFrame, texts: DataFrame, scratch: Scratch, name: str, percent: int) -> DataFrame:
    """c: the later class of each pair that is near by the full token sets."""
    ends = pairs.select("c").union(pairs.select("d")).distinct()
    wanted = scratch.table(classes.select(F.col("id").alias("c"), "first.*").join(ends, "c"), f"{name}_wanted")
    some = scratch.table(_sieve(wanted, *_PLACE), f"{name}_bits")
    found = texts.select("did", "th", F.posexplode(F.split("text", "\n")).alias("no", "line")).where(_in_sieve(some, *_PLACE))
    sets = found.join(wanted, _PLACE).dropDuplicates(["c"]).select("c", F.struct(*_PLACE).alias("f"), _hashes(F.lower("line")).alias("h"))
    sets = scratch.table(sets, f"{name}_sets")
    both = pairs.join(sets, "c").join(sets.toDF("d", "g", "k"), "d").select("c", "d", "f", "g", F.size("h").alias("n"), F.size("k").alias("m"), F.size(F.array_intersect("h", "k")).alias("common"))
    near = both.where(f"100 * common >= {percent} * (n + m - common)")
    out = scratch.table(near.select(F.when(F.col("f") > F.col("g"), F.col("c")).otherwise(F.col("d")).alias("c")).distinct(), name)
    scratch.release()
    return out


def removed_lines(docs: DataFrame, percent: int = 80, key: str = "doc_id", text: str = "text") -> DataFrame:
    """did, th, gone: the numbers of each document's lines that have an earlier match."""
    spark = docs.sparkSession
    scratch = Scratch(spark, "lines", block_mb=16)
    texts = _texts(docs, key, text)
    lines = texts.select("did", "th", F.posexplode(F.split(F.lower("text"), "\n")).alias("no", "line"))
    lines = lines.select(*_PLACE, _hashes(F.col("line")).alias("h"))
    tokens = F.transform("h", lambda t: F.call_function("shiftrightunsigned", t, F.lit(33)).cast("int"))
    cut = scratch.table(lines.select(*_PLACE, F.size("h").alias("n"), F.xxhash64(F.sort_array("h")).alias("c"), tokens.alias("tok")), "tokens", dictionary=False)
    classes = scratch.table(_classes(cut, percent), "classes")
    table = scratch.table(cut.where("n > 0").select(*_PLACE, "c"), "lines")
    scratch.drop("tokens")
    scratch.release()
    late = _later(scratch.table(_with_earliest(classes, percent), "first_pairs"), classes, texts, scratch, "first_late", percent)
    pairs = scratch.table(_candidates(classes, late, percent), "pairs")
    scratch.release()
    late = late.union(_later(pairs, classes, texts, scratch, "late", percent)).distinct()
    marked = classes.select("id", "c", "first", "lines").join(late.select(F.col("c").alias("id"), F.lit(True).alias("late")), "id", "left")
    # a line that is alone in a class that is not late stays
    marked = marked.where("lines > 1 or late").select("c", "first", "late")
    gone = table.join(marked, "c").where(F.coalesce("late", F.lit(False)) | (F.struct(*_PLACE) != F.col("first")))
    return scratch.table(gone.groupBy("did", "th").agg(F.collect_set("no").alias("gone")), "gone")


def drop_repeated_lines(docs: DataFrame, percent: int = 80, key: str = "doc_id", text: str = "text") -> DataFrame:
    """docs with the text cut down to the lines that stay, and removed_lines, their number (the name is made free if taken).

    Only rows that a bit map of the texts with removed lines lets through are joined with them.
    """
    count = free_name(docs, "removed_lines")
    gone = removed_lines(docs, percent, key, text)
    touched = Scratch(docs.sparkSession, "touched").table(_sieve(gone, "th"), "bits")
    rows = docs.select(F.struct("*").alias("row"), F.coalesce(F.col(f"`{key}`").cast("long"), F.lit(LAST)).alias("did"), F.xxhash64(f"`{text}`").alias("th"))
    may = _in_sieve(touched, "th")
    none = F.lit(None).cast("array<int>").alias("gone")
    out = rows.where(may).join(gone, ["did", "th"], "left").select("row", "gone").union(rows.where(~may).select("row", none))
    old = F.col("row").getField(text)
    left = F.array_join(F.filter(F.split(old, "\n"), lambda x, i: ~F.array_contains("gone", i)), "\n")
    new = F.when(F.col("gone").isNull(), old).otherwise(left)
    return out.select(*[new.alias(c) if c == text else F.col("row").getField(c).alias(c) for c in docs.columns], F.coalesce(F.size("gone"), F.lit(0)).alias(count))


def op3_linededup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    out = drop_repeated_lines(docs)
    return out.select("doc_id", F.col("removed_lines").cast("long").alias("removed_lines"), F.octet_length("text").cast("long").alias("bytes_left"), F.md5("text").alias("text_md5"))
