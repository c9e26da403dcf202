"""Near-duplicate documents by bottom-k sketches of one hash function.

A document is the set of its word shingles' 64-bit hashes; its sketch is the k smallest. Pairs pass an estimate on the union of both
sketches, then the exact Jaccard similarity of the full sets. Two sketches that pass share so many values that they share one among
their rarest (a prefix whose length follows from the least estimate), so documents meet in inverted lists of prefix values and no pair
that passes is left out. Lists of up to `list_limit` members are expanded. Members of longer lists first meet two centres, one of them the
member whose values are the most widespread; then members that the links found so far leave in different components are compared block by block, until no such pair is left unseen.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import connected_components, discard, fresh, materialise, merged_components
from .words import Words, mix, runs, slices, words_of

SKETCH = 64
LEFT, RIGHT = 150_000, 600_000  # shingles in a block of a long list's smaller components, and in a part of the whole list
NAMES_AT_ONCE = 4096
BROADCAST_IDS = 1_000_000


def shingle_sets(words: Words, n: int) -> Iterator[np.ndarray]:
    """Of each document: its distinct shingle hashes, ascending; shorter texts give their whole sequence, empty ones nothing."""
    h = words.hashes()
    full = runs(h, n)
    bounds = words.first.tolist()
    for a, b in zip(bounds, bounds[1:]):
        if b - a >= n:
            yield np.unique(full[a : b - n + 1])
        elif b > a:
            yield mix(runs(h[a:b], b - a) + np.uint64(b - a))
        else:
            yield np.zeros(0, np.uint64)


def sets_of(column: pa.Array, n: int) -> Iterator[np.ndarray]:
    for a, b in slices(column):
        yield from shingle_sets(words_of(column[a:b], lower=True), n)


def sketch_documents(docs: DataFrame, n: int) -> DataFrame:
    """doc_id, h (hash of the text), n_shingles, key_a, key_b (a 128-bit fingerprint of the set), sketch (ascending, as signed numbers)."""
    text = F.col("text").cast("string")
    cols = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.xxhash64(text).alias("h"), text.alias("text"))

    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes, keys, ends, parts = [], [], [0], []
            for a, b in slices(batch.column(2)):
                for own in shingle_sets(words_of(batch.column(2)[a:b], lower=True), n):
                    sizes.append(len(own))
                    keys.append((own.sum(dtype=np.uint64), mix(own ^ np.uint64(0x5851F42D4C957F2D)).sum(dtype=np.uint64)))
                    parts.append(own[:SKETCH])
                    ends.append(ends[-1] + len(parts[-1]))
            flat = np.concatenate(parts) if parts else np.zeros(0, np.uint64)
            pairs = np.array(keys, np.uint64).reshape(-1, 2).view(np.int64)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(sizes, pa.int64()), pa.array(pairs[:, 0]), pa.array(pairs[:, 1]), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array((flat ^ np.uint64(1 << 63)).view(np.int64)))],
                ["doc_id", "h", "n_shingles", "key_a", "key_b", "sketch"],
            )

    return cols.mapInArrow(sketch, "doc_id bigint, h bigint, n_shingles bigint, key_a bigint, key_b bigint, sketch array<bigint>")


def prefix_lists(spark: SparkSession, sketches: DataFrame, least: float) -> DataFrame:
    """key, node, n_shingles, common, members: the lists that two or more sets share; sketches: node, n_shingles, sketch, one row for each distinct set.

    An estimate of `least` takes a share of `least` of either sketch, so two such sketches meet in what is left of each in the order of
    (count, value), and one place more. Values of one set only come first and make no list. common: how widespread a set's values are, the
    sum of their counts' logarithms; in a group of near copies the text that the others come from has most.
    """
    values = sketches.select("node", "n_shingles", F.size("sketch").alias("width"), F.explode("sketch").alias("value"))
    counts = values.groupBy("value").agg(F.count("*").alias("n")).where("n > 1")
    own = values.join(counts, "value").groupBy("node", "n_shingles", "width").agg(F.sort_array(F.collect_list(F.struct("n", "value"))).alias("v"), F.sum(F.log2("n")).alias("common"))
    free = F.size("v") + 1 - F.ceil(F.col("width") * F.lit(least) - 1e-9).cast("int")
    prefix = own.withColumn("free", free).where("free > 0").select("node", "n_shingles", (F.col("common") / F.col("width")).cast("float").alias("common"), F.explode(F.slice("v", 1, F.col("free"))).alias("p"))
    prefix = materialise(spark, prefix.select(F.col("p.value").alias("key"), "node", "n_shingles", "common"), "prefixes")
    lists = materialise(spark, prefix.join(prefix.groupBy("key").agg(F.count("*").alias("members")).where("members > 1"), "key"), "lists")
    discard(spark, prefix)
    return lists


def candidate_pairs(lists: DataFrame, similar: tuple[int, int], list_limit: int) -> DataFrame:
    """Pairs (a < b): all of the short lists, and each member of the long ones with the first in the order of a hash and with the one of the most common values."""
    close = lambda x, y: F.least(x, y) * similar[1] >= F.greatest(x, y) * similar[0]
    small = lists.where(F.col("members") <= list_limit).groupBy("key").agg(F.sort_array(F.collect_list(F.struct("node", "n_shingles"))).alias("m"))
    both = F.explode(F.flatten(F.transform("m", lambda x: F.transform(F.filter("m", lambda y: (y["node"] > x["node"]) & close(x["n_shingles"], y["n_shingles"])), lambda y: F.struct(x["node"].alias("a"), y["node"].alias("b"))))))
    found = small.select(both.alias("p")).select("p.a", "p.b")
    long = lists.where(F.col("members") > list_limit)
    by = F.struct(F.xxhash64("node"), "node", "n_shingles")
    near = long.join(long.groupBy("key").agg(F.min(by).alias("low"), F.max(F.struct("common", "node", "n_shingles")).alias("high")), "key")
    centre = F.explode(F.array(*[F.struct(F.col(f"{c}.node").alias("node"), F.col(f"{c}.n_shingles").alias("n")) for c in ("low", "high")])).alias("c")
    met = near.select("node", "n_shingles", centre).where((F.col("node") != F.col("c.node")) & close(F.col("n_shingles"), F.col("c.n")))
    return found.unionByName(met.select(F.least("node", "c.node").alias("a"), F.greatest("node", "c.node").alias("b"))).distinct()


def overlaps(left: tuple[np.ndarray, np.ndarray, int], right: tuple[np.ndarray, np.ndarray, int], names: np.ndarray) -> np.ndarray:
    """How many of names (ascending) each row of left shares with each of right; a side is its values, the row of each, and the number of rows."""
    out = np.zeros((left[2], right[2]), np.float32)
    if not len(names):
        return out
    sides = []
    for values, rows, n in (left, right):
        at = np.minimum(np.searchsorted(names, values), len(names) - 1)
        known = np.flatnonzero(names[at] == values)
        known = known[np.argsort(at[known], kind="stable")]
        sides.append((at[known], rows[known], n))
    for start in range(0, len(names), NAMES_AT_ONCE):
        marks = []
        for at, rows, n in sides:
            lo, hi = np.searchsorted(at, (start, start + NAMES_AT_ONCE))
            mark = np.zeros((n, min(NAMES_AT_ONCE, len(names) - start)), np.float32)
            mark[rows[lo:hi], at[lo:hi] - start] = 1
            marks.append(mark)
        out += marks[0] @ marks[1].T
    return out


def forest(pairs: np.ndarray) -> np.ndarray:
    """Which rows (u, v) join two groups that no row before has joined."""
    up: dict[int, int] = {}

    def top(x: int) -> int:
        while (y := up.setdefault(x, x)) != x:
            up[x] = x = up[y]
        return x

    keep = []
    for k, (u, v) in enumerate(pairs.tolist()):
        u, v = top(u), top(v)
        if u != v:
            up[max(u, v)] = min(u, v)
            keep.append(k)
    return np.array(keep, np.int64)


def open_links(spark: SparkSession, docs: DataFrame, classes: DataFrame, long: DataFrame, parts: DataFrame, words: int, similar: tuple[int, int]) -> DataFrame | None:
    """a, b: links within long lists between sets of different components, as many as join what they join; None if no list has several components.

    The list's largest component is its main one. Blocks of the other members meet parts of the whole list, with their full sets, so a list that is settled
    but for a few members costs one reading of it. A pair is looked at in the first of the lists that it shares.
    """
    rows = long.join(parts.withColumnRenamed("id", "node"), "node", "left").select("key", "node", "n_shingles", F.coalesce("component_id", "node").alias("c"))
    of = rows.groupBy("key", "c").agg(F.sum("n_shingles").alias("n")).groupBy("key").agg(F.sum("n").alias("m"), F.max(F.struct("n", "c")).alias("top"), F.count("*").alias("several")).where("several > 1")
    of = of.select("key", F.col("top.c").alias("main"), F.ceil((F.col("m") - F.col("top.n")) / LEFT).alias("blocks"), F.ceil(F.col("m") / RIGHT).alias("stripes"))
    rows = materialise(spark, rows.join(of, "key"), "open")
    if rows.isEmpty():
        discard(spark, rows)
        return None
    texts = texts_of(spark, docs, classes, rows.select("node").distinct())

    def full(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b in slices(batch.column(1)):
                own = list(shingle_sets(words_of(batch.column(1)[a:b], lower=True), words))
                ends = np.cumsum([0, *map(len, own)]).astype(np.int32)
                yield pa.RecordBatch.from_arrays([batch.column(0)[a:b], pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(own).view(np.int64)))], ["node", "shingles"])

    sets = texts.mapInArrow(full, "node bigint, shingles array<bigint>")
    own = rows.groupBy("node").agg(F.collect_set("key").alias("keys")).join(sets, "node")
    cells = materialise(spark, rows.join(own, "node"), "open")
    discard(spark, rows, texts)
    h = F.xxhash64("node")
    one = cells.where("c <> main").select("*", F.pmod(h, "blocks").alias("i"), F.explode(F.sequence(F.lit(0), F.col("stripes") - 1)).alias("j"), F.lit(0).alias("side"))
    two = cells.select("*", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("i"), F.pmod(h, "stripes").alias("j"), F.lit(1).alias("side"))
    dealt = one.unionByName(two).select("key", "i", "j", "side", "node", "n_shingles", "c", (F.col("c") == F.col("main")).alias("in_main"), "keys", "shingles")

    def side_of(lists: pa.ListArray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, int]:
        some = lists.take(pa.array(rows))
        return some.flatten().to_numpy().view(np.uint64), np.repeat(np.arange(len(rows)), np.diff(some.offsets.to_numpy())), len(rows)

    def compare(t: pa.Table) -> pa.Table:
        side, ids, sizes, c, main = (t[x].to_numpy() for x in ("side", "node", "n_shingles", "c", "in_main"))
        x, y = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
        small, large = np.minimum(sizes[x][:, None], sizes[y][None]), np.maximum(sizes[x][:, None], sizes[y][None])
        allowed = (c[x][:, None] != c[y][None]) & (small * similar[1] >= large * similar[0]) & (main[y][None] | (ids[x][:, None] < ids[y][None]))
        keys = t["keys"].combine_chunks()
        left, right = side_of(keys, x), side_of(keys, y)
        names = np.intersect1d(left[0].view(np.int64), right[0].view(np.int64))
        allowed &= overlaps(left, right, np.sort(names[names < t["key"][0].as_py()].view(np.uint64))) == 0
        x, y, allowed = x[allowed.any(1)], y[allowed.any(0)], allowed[allowed.any(1)][:, allowed.any(0)]
        shingles = t["shingles"].combine_chunks()
        left, right = side_of(shingles, x), side_of(shingles, y)
        same = overlaps(left, right, np.intersect1d(left[0], right[0])).astype(np.int64)
        i, j = np.nonzero(allowed & (same > 0) & (similar[1] * same >= similar[0] * (sizes[x][:, None] + sizes[y][None] - same)))
        tree = forest(np.stack([c[x[i]], c[y[j]]], 1))
        p, q = ids[x[i[tree]]], ids[y[j[tree]]]
        return pa.table({"a": pa.array(np.minimum(p, q), pa.int64()), "b": pa.array(np.maximum(p, q), pa.int64())})

    found = materialise(spark, dealt.groupBy("key", "i", "j").applyInArrow(compare, "a bigint, b bigint").distinct(), "open")
    discard(spark, cells)
    return found


def estimated(pairs: DataFrame, sketches: DataFrame, least: float) -> DataFrame:
    """Pairs whose similarity on the union's sketch is `least` or more, with the estimate."""
    one = sketches.select(F.col("node").alias("a"), F.col("sketch").alias("sa"))
    two = sketches.select(F.col("node").alias("b"), F.col("sketch").alias("sb"))
    joined = pairs.join(one, "a").join(two, "b")
    union = F.slice(F.sort_array(F.array_union("sa", "sb")), 1, SKETCH)
    estimate = F.size(F.array_intersect(F.array_intersect(union, F.col("sa")), F.col("sb"))) / F.size(union)
    return joined.select("a", "b", estimate.alias("estimate")).where(F.col("estimate") >= least)


def confirmed(pairs: DataFrame, texts: DataFrame, n: int, similar: tuple[int, int]) -> DataFrame:
    """Pairs (a, b) whose full shingle sets have similar[1] * intersection >= similar[0] * union."""
    joined = pairs.select("a", "b").join(texts.select(F.col("node").alias("a"), F.col("text").alias("ta")), "a").join(texts.select(F.col("node").alias("b"), F.col("text").alias("tb")), "b")

    def confirm(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            good = np.zeros(batch.num_rows, bool)
            for at in range(0, batch.num_rows, 256):
                left, right = (batch.column(k)[at : at + 256] for k in (2, 3))
                for k, (x, y) in enumerate(zip(sets_of(left, n), sets_of(right, n))):
                    same = len(np.intersect1d(x, y, assume_unique=True))
                    good[at + k] = same > 0 and similar[1] * same >= similar[0] * (len(x) + len(y) - same)
            keep = pa.array(good)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(keep), batch.column(1).filter(keep)], ["a", "b"])

    return joined.select("a", "b", "ta", "tb").mapInArrow(confirm, "a bigint, b bigint")


def texts_of(spark: SparkSession, docs: DataFrame, classes: DataFrame, ends: DataFrame) -> DataFrame:
    """node, text of the nodes in ends; classes: node, doc_id, h (the row that stands for the set)."""
    ends = materialise(spark, classes.select("node", F.col("doc_id").alias("e_id"), F.col("h").alias("e_h")).join(ends, "node", "left_semi"), "ends")
    asked = F.broadcast(ends) if ends.count() <= BROADCAST_IDS else ends  # else both sides are dealt by doc_id
    text = F.col("text").cast("string")
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.xxhash64(text).alias("h"), text.alias("text"))
    found = rows.join(asked, (F.col("doc_id") == F.col("e_id")) & (F.col("h") == F.col("e_h"))).select("node", "text").dropDuplicates(["node"])
    found = materialise(spark, found, "texts")
    discard(spark, ends)
    return found


def set_classes(spark: SparkSession, every: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Rows with shingles (doc_id, h, node), and the sets (node, doc_id, h, n_shingles): equal sets are one node before any pair is made.

    A set's smallest (doc_id, h) stands for it, and its doc_id names it, unless one doc_id stands for several sets: then hashes name all.
    """
    name = ["n_shingles", "key_a", "key_b"]
    known = every.where("n_shingles > 0 and doc_id is not null").select("doc_id", "h", *name).distinct()
    classes = known.groupBy(*name).agg(F.min(F.struct("doc_id", "h")).alias("at"))
    apart = classes.groupBy("at.doc_id").agg(F.count("*").alias("n")).where("n > 1").isEmpty()
    classes = classes.withColumn("node", F.col("at.doc_id") if apart else F.xxhash64("at.doc_id", "at.h"))
    rows = materialise(spark, known.join(classes, name).select("doc_id", "h", "node"), "rows")
    return rows, materialise(spark, classes.select("node", "at.doc_id", "at.h", "n_shingles"), "classes")


def near_groups(spark: SparkSession, docs: DataFrame, words: int, similar: tuple[int, int], margin: float, list_limit: int) -> DataFrame:
    """doc_id, h, n_shingles, component_id (smallest doc_id of the component), first (is (doc_id, h) the component's smallest?) of every row; see near_duplicates()."""
    least = max(0.0, similar[0] / similar[1] - margin)
    every = materialise(spark, sketch_documents(docs, words), "sketches")
    rows, classes = set_classes(spark, every)
    sketches = every.drop("n_shingles").join(classes, ["doc_id", "h"]).dropDuplicates(["node"]).select("node", "n_shingles", "sketch")
    sketches = materialise(spark, sketches, "reps")
    lists = prefix_lists(spark, sketches, least)
    pairs = materialise(spark, estimated(candidate_pairs(lists, similar, list_limit), sketches, least), "pairs")
    ends = pairs.select(F.col("a").alias("node")).unionByName(pairs.select(F.col("b").alias("node"))).distinct()
    texts = texts_of(spark, docs, classes, ends)
    # First each set with its likeliest partner; then only pairs that these links leave in different components.
    best = pairs.groupBy("b").agg(F.max_by("a", F.struct("estimate", F.negate("a"))).alias("a")).select("a", "b")
    links = materialise(spark, confirmed(best, texts, words, similar), "links")
    parts = connected_components(spark, links)
    left = pairs.join(best, ["a", "b"], "left_anti")
    left = left.join(parts.select(F.col("id").alias("a"), F.col("component_id").alias("ca")), "a", "left").join(parts.select(F.col("id").alias("b"), F.col("component_id").alias("cb")), "b", "left")
    rest = left.where(F.coalesce("ca", "a") != F.coalesce("cb", "b")).select("a", "b")
    more = materialise(spark, confirmed(rest, texts, words, similar), "links")
    parts = merged_components(spark, parts, more)
    discard(spark, texts, links, more)
    # Then members of long lists in different components: no such pair is left out.
    found = open_links(spark, docs, classes, lists.where(F.col("members") > list_limit), parts, words, similar)
    if found is not None:
        parts = merged_components(spark, parts, found)
    named = materialise(spark, classes.select("node", "doc_id", "h").join(parts.withColumnRenamed("id", "node"), "node", "left").select("node", F.coalesce("component_id", "node").alias("c"), "doc_id", "h"), "named")
    smallest = named.groupBy("c").agg(F.min(F.struct("doc_id", "h")).alias("at"))
    of = rows.join(named.select("node", "c").join(smallest, "c"), "node").select(F.col("doc_id").alias("o_id"), F.col("h").alias("o_h"), "at")
    out = every.select("doc_id", "h", "n_shingles").join(of, (F.col("doc_id") == F.col("o_id")) & (F.col("h") == F.col("o_h")), "left")
    first = F.coalesce((F.col("doc_id") == F.col("at.doc_id")) & (F.col("h") == F.col("at.h")), F.lit(True))
    out = materialise(spark, out.select("doc_id", "h", "n_shingles", F.coalesce("at.doc_id", "doc_id").alias("component_id"), first.alias("first")), "groups")
    discard(spark, every, rows, classes, sketches, lists, pairs, named)
    return out


def near_duplicates(spark: SparkSession, docs: DataFrame, words: int = 5, similar: tuple[int, int] = (80, 100), margin: float = 0.22, list_limit: int = 12) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest doc_id reachable by links), kept (is it its own component_id?).

    Links: similar[1] * |A and B| >= similar[0] * |A or B| on sets of `words`-word shingles of the A-Z lower-cased whole texts. Null and
    empty texts have no shingles, link with nothing and are kept. Equal sets are one class before any pair is made, so ties and repeated rows make no pairs. Rows with equal doc_id
    are one document only if their texts are equal; else each has its own row and component. A null doc_id takes no part (component_id null, kept true); an
    empty table gives no rows; other columns are ignored. margin: how far the sketch's estimate may lie under the threshold before a pair is given up (over four standard deviations).
    """
    out = near_groups(spark, docs, words, similar, margin, list_limit)
    return out.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, words: int = 5, similar: tuple[int, int] = (80, 100), margin: float = 0.22, list_limit: int = 12) -> DataFrame:
    """One document of each group of near duplicates, the one with the smallest doc_id, with all columns; repeated rows become one.

    Rows without text, without words or without doc_id stay, once each.
    """
    found = near_groups(spark, docs, words, similar, margin, list_limit)
    k_id, k_h, k_rows, h = fresh(docs, "k_id", "k_h", "k_rows", "h")
    kept = materialise(spark, found.where("first").groupBy(F.col("doc_id").alias(k_id), F.col("h").alias(k_h)).agg(F.count("*").alias(k_rows)), "kept")
    discard(spark, found)
    rows = docs.withColumn(h, F.xxhash64(F.col("text").cast("string")))
    out = rows.join(kept, F.col("doc_id").cast("bigint").eqNullSafe(F.col(k_id)) & (F.col(h) == F.col(k_h)))
    if not kept.where(F.col(k_rows) > 1).isEmpty():
        out = out.where(F.col(k_rows) == 1).unionByName(out.where(F.col(k_rows) > 1).dropDuplicates(["doc_id", h]))
    return out.select(*[F.col(c) for c in docs.columns])
