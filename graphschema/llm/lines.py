"""Near-duplicate lines by an exact set-similarity join with prefix, positional and length filters; DataFrame functions only.

A line is the set of its words, unchanged. Words are ordered by rarity: the class of their count over all documents, in a table of BUCKETS hashed
counters, and then their hash. With similarity t, lines that match share one of their first |x| - ceil(t |x|) + 1 words in this order, so
only these prefixes move and meet, with a 128-bit map of all words that bounds the overlap from above. Equal sets are one class before any pair is made; a class's earliest place stands for it. What moves is narrow: hashes,
sizes and places; the text of a line moves only if it is in a pair that passes the filters. Prefixes meet in PASSES rounds by the words' hashes, so the disk holds the entries of one round only.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import discard, fresh, materialise

BUCKETS = 1 << 20
NO_ID = -(1 << 63)
OTHER_SPACE = "\t\x0b\x0c\r\n"
BROADCAST_PLACES = 300_000
LONG_LIST = 8
SPREAD = 2
PASSES = 3


def line_words(line: Column) -> Column:
    """Words of a line, repeats included."""
    # One plain character to split at needs no regular expression.
    odd = reduce(lambda a, b: a | b, (F.contains(line, F.lit(c)) for c in OTHER_SPACE))
    plain = F.when(odd, F.translate(line, OTHER_SPACE, " " * len(OTHER_SPACE))).otherwise(line)
    return F.array_remove(F.split(plain, " "), "")


def has_words(line: Column) -> Column:
    return F.length(F.btrim(line, F.lit(" " + OTHER_SPACE))) > 0


def split_lines(docs: DataFrame) -> DataFrame:
    """pos (doc_id, NO_ID for null), h (hash of the text), line_no (from 0), line; lines end at \\n; null texts have no lines."""
    text = F.col("text").cast("string")
    rows = docs.where("text is not null").select(F.coalesce(F.col("doc_id").cast("bigint"), F.lit(NO_ID)).alias("pos"), F.xxhash64(text).alias("h"), text.alias("text"))
    return rows.select("pos", "h", F.posexplode(F.split("text", "\n")).alias("line_no", "line"))


def rarity(docs: DataFrame) -> Column:
    """The table of counts as a constant of one byte a bucket: three classes to a doubling, at most 127. BUCKETS bytes reach the driver, whatever the corpus."""
    lines = docs.where("text is not null").select(F.explode(F.split(F.col("text").cast("string"), "\n")).alias("line"))
    counts = lines.select(F.explode(line_words(F.col("line"))).alias("w")).groupBy(F.xxhash64("w").bitwiseAND(BUCKETS - 1).alias("b")).agg(F.count("*").alias("n"))
    kind = F.least(F.lit(127), F.floor(3 * F.log2(F.coalesce("n", F.lit(0)) + 1))).cast("int")
    every = docs.sparkSession.range(BUCKETS).join(counts, F.col("id") == F.col("b"), "left").select("id", kind.alias("k"))
    runs = every.groupBy(F.floor(F.col("id") / 4096).alias("g")).agg(F.sort_array(F.collect_list(F.struct("id", "k"))).alias("own"))
    runs = runs.select("g", F.array_join(F.transform("own", lambda x: F.lpad(F.hex(x["k"]), 2, "0")), "").alias("digits"))
    table = bytes.fromhex("".join(r.digits for r in sorted(runs.collect())))
    return F.lit(table)


def ordered(words: Column, table: Column) -> Column:
    """Distinct words as ascending numbers: class of count (rarest first) in the high byte, then 55 bits of the hash."""

    def number(h: Column) -> Column:
        kind = F.ascii(F.substring(table, (h.bitwiseAND(BUCKETS - 1) + 1).cast("int"), F.lit(1)).cast("string"))
        return F.shiftleft(kind.cast("bigint"), 55).bitwiseOR(F.shiftrightunsigned(h, 9))

    return F.sort_array(F.array_distinct(F.transform(F.transform(words, lambda w: F.xxhash64(w)), number)))


def needed(size: Column, similar: tuple[int, int]) -> Column:
    """ceil(t * size)"""
    return F.ceil(size * similar[0] / F.lit(float(similar[1])) - 1e-9).cast("int")


def line_classes(spark: SparkSession, docs: DataFrame, similar: tuple[int, int]) -> DataFrame:
    """k1 (a name of a set of words; sets are told apart by 128 bits), its earliest place (pos, h, line_no), size, prefix, and two maps of 64 bits with one bit set for each word."""
    lines = split_lines(docs).where(has_words(F.col("line"))).select("pos", "h", "line_no", ordered(line_words(F.col("line")), rarity(docs)).alias("words"))
    size = F.size("words")
    # A word's seven low bits choose one of two maps and a bit in it.
    bits = [F.expr(f"aggregate(words, 0L, (out, w) -> if((w & 64) = {half}, out | shiftleft(1L, cast(w & 63 AS int)), out))").alias(name) for half, name in ((0, "map_a"), (64, "map_b"))]
    keyed = lines.select(F.xxhash64("words").alias("k1"), F.xxhash64(F.lit(7), F.reverse("words")).alias("k2"), "pos", "h", "line_no", size.alias("size"), F.slice("words", 1, size - needed(size, similar) + 1).alias("prefix"), *bits)
    return keyed.groupBy("k1", "k2").agg(F.min(F.struct("pos", "h", "line_no", "size", "prefix", "map_a", "map_b")).alias("at")).select("k1", "at.*")


def _fits(x: list[Column], y: list[Column], similar: tuple[int, int]) -> Column:
    """Can two lines match that share a word here? x, y: size, place of the word, two maps."""
    (xs, xa, *xm), (ys, ya, *ym) = x, y
    # J >= t needs an overlap of ceil(t / (1 + t) * (|x| + |y|)). From the first shared word on no more than the shorter rest can be shared; and
    # every bit that only one map has stands for a word that only one line has.
    overlap = F.ceil((xs + ys) * float(similar[0]) / float(similar[0] + similar[1]) - 1e-9)
    apart = sum((F.bit_count(a.bitwiseXOR(b)) for a, b in zip(xm, ym)), F.lit(0))
    return (F.least(xs, ys) * similar[1] >= F.greatest(xs, ys) * similar[0]) & (F.least(xs - xa, ys - ya) >= overlap) & (xs + ys - apart >= 2 * overlap)


def _side(name: str) -> list[Column]:
    """size, place, maps of an entry: matched << 62 | size << 32 | place is one number."""
    sa = F.col(f"{name}.sa")
    return [F.shiftright(sa, 32).bitwiseAND(0x3FFFFFFF), sa.bitwiseAND(0xFFFFFFFF), F.col(f"{name}.map_a"), F.col(f"{name}.map_b")]


def _pair(x: str, y: str) -> list[Column]:
    return [F.least(F.col(f"{x}.k1"), F.col(f"{y}.k1")).alias("k1"), F.greatest(F.col(f"{x}.k1"), F.col(f"{y}.k1")).alias("k1_b")]


def centre_pairs(classes: DataFrame, similar: tuple[int, int]) -> DataFrame:
    """k1, k1_b: members of a list of lines of like size beyond its first LONG_LIST with the list's earliest one: fewer rows than the lists have members.

    Lists here are those of the prefix's SPREAD smallest and SPREAD largest hashes, which near copies mostly share.
    """
    ratio = similar[1] / similar[0]
    by_hash = F.sort_array(F.transform("prefix", lambda w: w.bitwiseAND((1 << 55) - 1)))
    some = classes.withColumn("by_hash", by_hash)
    chosen = F.array_distinct(F.concat(F.slice("by_hash", 1, SPREAD), F.slice(F.reverse("by_hash"), 1, SPREAD)))
    # Any place of a shared word is allowed: the centre is only a likely partner, and its pairs are verified like all others.
    sa = F.shiftleft(F.col("size").cast("bigint"), 32)
    entry = some.select(F.explode(chosen).alias("w"), F.floor(F.log(F.col("size").cast("double")) / math.log(ratio)).alias("kind"), "k1", "pos", "line_no", sa.alias("sa"), "map_a", "map_b")
    # One exchange and no second copy of the entries: the window streams over each list and remembers its first row.
    lists = Window.partitionBy("w", "kind").orderBy("pos", "line_no", "k1")
    head = F.struct("k1", "sa", "map_a", "map_b")
    ranked = entry.select(head.alias("x"), F.first(head).over(lists.rowsBetween(Window.unboundedPreceding, 0)).alias("c"), F.row_number().over(lists).alias("at"))
    met = ranked.where((F.col("at") > LONG_LIST) & (F.col("x.k1") != F.col("c.k1")) & _fits(_side("x"), _side("c"), similar))
    return met.select(*_pair("x", "c")).distinct()


def remaining_pairs(classes: DataFrame, similar: tuple[int, int], part: int) -> DataFrame:
    """k1, k1_b of classes that share a prefix word of this part of the words and pass the filters, unless the later one (in one document: both) has been matched."""
    rows = classes.select("k1", "pos", "size", "matched", "map_a", "map_b", F.posexplode("prefix").alias("at", "w")).where(F.pmod(F.shiftright("w", 8), F.lit(PASSES)) == part)
    sa = F.shiftleft(F.col("matched").cast("bigint"), 62).bitwiseOR(F.shiftleft(F.col("size").cast("bigint"), 32)).bitwiseOR(F.col("at"))
    entry = rows.select("w", "k1", "pos", sa.alias("sa"), "map_a", "map_b")
    # Equal plans, and no condition on one side alone: both sides read one exchange.
    x, y = entry.alias("x"), entry.alias("y")
    unmatched = lambda name: F.shiftright(F.col(f"{name}.sa"), 62) == 0
    # Only a line that has not been matched yet needs an earlier one; else the first line of a group would meet all its members.
    open_pair = ((F.col("x.pos") <= F.col("y.pos")) & unmatched("y")) | ((F.col("y.pos") <= F.col("x.pos")) & unmatched("x"))
    met = x.join(y, (F.col("x.w") == F.col("y.w")) & (F.col("x.k1") < F.col("y.k1")) & open_pair & _fits(_side("x"), _side("y"), similar))
    return met.select(*_pair("x", "y")).distinct()  # a pair may share several prefix words


def later_of_matches(spark: SparkSession, docs: DataFrame, classes: DataFrame, pairs: DataFrame, similar: tuple[int, int]) -> DataFrame:
    """pos, h, line_no of the later class of each pair whose sets have Jaccard similarity of similar or more."""
    ends = pairs.select("k1").unionByName(pairs.select(F.col("k1_b").alias("k1"))).distinct()
    places = materialise(spark, classes.select("k1", F.col("pos").alias("p_pos"), F.col("h").alias("p_h"), F.col("line_no").alias("p_no")).join(ends, "k1", "left_semi"), "places")
    asked = F.broadcast(places) if places.count() <= BROADCAST_PLACES else places  # else both sides are dealt by place
    found = split_lines(docs).join(asked, (F.col("pos") == F.col("p_pos")) & (F.col("h") == F.col("p_h")) & (F.col("line_no") == F.col("p_no")))
    lines = materialise(spark, found.select("k1", "pos", "h", "line_no", "line"), "lines")
    place = F.struct("pos", "h", "line_no")
    first = lines.select("k1", place.alias("x"), F.col("line").alias("xl"))
    second = lines.select(F.col("k1").alias("k1_b"), place.alias("y"), F.col("line").alias("yl"))
    both = pairs.join(first, "k1").join(second, "k1_b").select("x", "y", F.array_distinct(line_words(F.col("xl"))).alias("xw"), F.array_distinct(line_words(F.col("yl"))).alias("yw"))
    same = F.size(F.array_intersect("xw", "yw"))
    hits = both.where(same * similar[1] >= (F.size("xw") + F.size("yw") - same) * similar[0])
    out = materialise(spark, hits.select(F.greatest("x", "y").alias("y")).select("y.*").distinct(), "matched")
    discard(spark, places, lines)
    return out


def matched_classes(spark: SparkSession, docs: DataFrame, classes: DataFrame, similar: tuple[int, int]) -> DataFrame:
    """pos, h, line_no of classes that match an earlier class.

    One match is enough to remove a line. So members of long lists first meet their list's earliest member, which settles groups of near copies with one
    pair a member; then all lines that may match meet, unless the later one is settled.
    """
    pairs = materialise(spark, centre_pairs(classes, similar), "line-pairs")
    first = later_of_matches(spark, docs, classes, pairs, similar)
    discard(spark, pairs)
    marked = classes.join(first.withColumn("matched", F.lit(1)), ["pos", "h", "line_no"], "left").select("k1", "size", F.coalesce("matched", F.lit(0)).alias("matched"), "prefix", "map_a", "map_b", "pos", "h", "line_no")
    marked = materialise(spark, marked, "marked")
    parts = [materialise(spark, remaining_pairs(marked, similar, k), "line-pairs") for k in range(PASSES)]
    pairs = materialise(spark, reduce(DataFrame.unionByName, parts).distinct(), "line-pairs")
    discard(spark, marked, *parts)
    rest = later_of_matches(spark, docs, classes, pairs, similar)
    discard(spark, pairs)
    return first.unionByName(rest).distinct()


def dedup_lines(spark: SparkSession, docs: DataFrame, similar: tuple[int, int] = (80, 100)) -> DataFrame:
    """Every row of docs with n_lines, n_removed and text without the lines that an earlier line matches.

    A line goes if some line at an earlier place (smaller doc_id, nulls first, then a hash of the text, then line number) has a set of words with Jaccard
    similarity of similar or more, kept or not. Lines without words stay. Rows equal in doc_id and text count as one
    document. A null text has no lines and stays null; an empty text is one line without words; an empty table gives no rows. Other columns stay as they are,
    but for columns named n_lines and n_removed, which the new ones replace.
    """
    classes = materialise(spark, line_classes(spark, docs, similar), "classes")
    gone = matched_classes(spark, docs, classes, similar)
    first = classes.select("pos", "h", "line_no").join(gone, ["pos", "h", "line_no"], "left_anti")
    pos, h, k_pos, k_h, keep, every, kept = fresh(docs, "pos", "h", "k_pos", "k_h", "keep", "every", "kept")
    stay = first.groupBy(F.col("pos").alias(k_pos), F.col("h").alias(k_h)).agg(F.collect_list("line_no").alias(keep))  # of one text
    stay = materialise(spark, stay, "keep")
    discard(spark, classes)
    text = F.col("text").cast("string")
    rows = docs.withColumn(pos, F.coalesce(F.col("doc_id").cast("bigint"), F.lit(NO_ID))).withColumn(h, F.xxhash64(text))
    joined = rows.join(stay, (F.col(pos) == F.col(k_pos)) & (F.col(h) == F.col(k_h)), "left")
    lines = F.split(text, "\n")
    left = F.filter(lines, lambda line, k: F.coalesce(F.array_contains(keep, k), F.lit(False)) | ~has_words(line))
    out = joined.withColumn(every, F.size(lines)).withColumn(kept, left)
    others = [F.col(c) for c in docs.columns if c.lower() not in ("text", "n_lines", "n_removed")]
    n = F.when(F.col("text").isNotNull(), F.col(every)).otherwise(0).cast("bigint")
    removed = n - F.when(F.col("text").isNotNull(), F.size(kept)).otherwise(0).cast("bigint")
    return out.select(*others, F.when(F.col("text").isNotNull(), F.array_join(kept, "\n")).alias("text"), n.alias("n_lines"), removed.alias("n_removed"))
