"""Repeated phrases: words covered by a window of words that also starts earlier in the corpus.

Every window of `window` words chooses the smallest-hashed phrase of PHRASE words in it. Equal windows choose equal phrases at the same place,
so windows can only repeat where their phrases do: phrases that two texts or two places share are found first, and only the stretches of
text around them move on, to shards by phrase. A shard confirms which passages recur, compiles them into one Aho-Corasick automaton
over its words, streams all its stretches through it, and takes the earliest occurrence of each passage.
"""

from __future__ import annotations

from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import discard, materialise
from .words import Words, run_ok, runs, slices, words_of

PHRASE = 8
NO_ID = -(1 << 63)


def chosen(words: Words, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Phrases that windows choose, in text order: first and last window start, place of the phrase, its hash."""
    ok = run_ok(words, window)
    if not ok.any():
        none = np.zeros(0, np.int64)
        return none, none, none, np.zeros(0, np.uint64)
    h = runs(words.hashes(), PHRASE)
    n = len(ok)
    best, at = h[:n].copy(), np.arange(n)
    for k in range(1, window - PHRASE + 1):
        less = h[k : k + n] < best
        best[less] = h[k : k + n][less]
        at[less] = np.flatnonzero(less) + k
    starts = np.flatnonzero(ok)
    at = at[starts]
    new = np.ones(len(starts), bool)
    new[1:] = (at[1:] != at[:-1]) | (starts[1:] != starts[:-1] + 1)
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(starts)) - 1
    return starts[first], starts[last], at[first], h[at[first]]


def keyed(docs: DataFrame) -> DataFrame:
    """pos (doc_id, nulls first), h and g (two hashes of the text) and text; null texts left out. (pos, h) names a document, (h, g) a text."""
    pos, text = F.coalesce(F.col("doc_id").cast("bigint"), F.lit(NO_ID)), F.col("text").cast("string")
    return docs.select(pos.alias("pos"), F.xxhash64(text).alias("h"), F.xxhash64(F.lit(9), text).alias("g"), text.alias("text")).where("text is not null")


def phrases(rows: DataFrame, window: int) -> DataFrame:
    """phrase, h: each phrase that a text's windows choose; one that they choose at two places has a second row, with ~h."""

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            name = batch.column(0).to_numpy()
            for a, b in slices(batch.column(1)):
                words = words_of(batch.column(1)[a:b])
                _, _, at, hashes = chosen(words, window)
                doc = words.doc[at]
                order = np.lexsort((hashes, doc))
                doc, hashes = doc[order], hashes[order]
                same = (doc[1:] == doc[:-1]) & (hashes[1:] == hashes[:-1])
                once, twice = np.append(True, ~same)[: len(doc)], np.append(False, same)[: len(doc)]
                own = name[a:b][doc]
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([hashes[once], hashes[twice]]).view(np.int64)), pa.array(np.concatenate([own[once], ~own[twice]]))], ["phrase", "h"])

    return rows.select("h", "text").mapInArrow(find, "phrase bigint, h bigint")


def stretches(rows: DataFrame, window: int) -> DataFrame:
    """pos, h, phrase, place (of the phrase in the stretch), lo (its first window's start), n_windows, stretch; rows: pos, h, text, wanted (phrases)."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            pos, name, wanted = batch.column(0).to_numpy(), batch.column(1).to_numpy(), batch.column(3)
            for a, b in slices(batch.column(2)):
                words = words_of(batch.column(2)[a:b])
                lo, hi, at, hashes = chosen(words, window)
                doc = words.doc[lo]
                own = wanted[a:b]
                pairs = np.stack([np.repeat(np.arange(b - a), np.diff(own.offsets.to_numpy())).astype(np.int64), own.flatten().to_numpy().astype(np.int64)], 1)
                asked = {}
                for d, p in pairs.tolist():
                    asked.setdefault(d, set()).add(p)
                signed = hashes.view(np.int64)
                take = np.array([p in asked.get(d, ()) for d, p in zip(doc.tolist(), signed.tolist())], bool)
                lo, hi, at, doc, signed = lo[take], hi[take], at[take], doc[take], signed[take]
                text = [words.text(x, y + window) for x, y in zip(lo.tolist(), hi.tolist())]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(pos[a:b][doc]), pa.array(name[a:b][doc]), pa.array(signed), pa.array((at - lo).astype(np.int32)), pa.array((lo - words.first[doc]).astype(np.int32)), pa.array((hi - lo + 1).astype(np.int32)), pa.array(text, pa.binary())],
                    ["pos", "h", "phrase", "place", "lo", "n_windows", "stretch"],
                )

    return rows.select("pos", "h", "text", "wanted").mapInArrow(cut, "pos bigint, h bigint, phrase bigint, place int, lo int, n_windows int, stretch binary")


def locate(classes: list[tuple], window: int) -> Iterator[tuple[int, int, int, int]]:
    """(pos, h, first start, last start) of repeated windows at each class's first place.

    classes: (phrase, place, stretch, copies, (pos, h, lo)) of one shard, every class of a phrase included. Passages: a whole stretch if it is
    its phrase's only class, else each of its windows; those that occur once are dropped. All others form the automaton.
    """
    numbers: dict[bytes, int] = {}
    texts = [tuple([numbers.setdefault(w, len(numbers)) for w in c[2].split(b" ")]) for c in classes]
    members: dict[int, list[int]] = {}
    for k, c in enumerate(classes):
        members.setdefault(c[0], []).append(k)
    times: dict[tuple, int] = {}
    for own in members.values():
        for k in own:
            size = len(texts[k]) if len(own) == 1 else window
            for s in range(len(texts[k]) - size + 1):
                passage = texts[k][s : s + size]
                times[passage] = times.get(passage, 0) + classes[k][3]
    automaton = ahocorasick.Automaton(ahocorasick.STORE_ANY, ahocorasick.KEY_SEQUENCE)
    passages = [p for p, n in times.items() if n > 1]
    if not passages:
        return
    for number, passage in enumerate(passages):
        automaton.add_word(passage, (number, len(passage)))
    automaton.make_automaton()
    earliest: dict[int, tuple[int, int, int]] = {}
    found: list[tuple[int, int, int]] = []
    for k, text in enumerate(texts):
        pos, h, lo = classes[k][4]
        for end, (number, size) in automaton.iter(text):
            at = (pos, h, lo + end - size + 1)
            found.append((k, number, end - size + 1))
            if number not in earliest or at < earliest[number]:
                earliest[number] = at
    for k, number, s in found:
        pos, h, lo = classes[k][4]
        if earliest[number] != (pos, h, lo + s):
            yield pos, h, lo + s, lo + s + len(passages[number]) - window


def windows_of(places: DataFrame, window: int) -> DataFrame:
    """w1, w2 (128 bits of a window's words), pos, h, at (its start) of every window of stretches."""
    words = F.split(F.col("stretch").cast("string"), " ")
    each = places.select("pos", "h", "lo", words.alias("words"), F.explode(F.sequence(F.lit(0), F.col("n_windows") - 1)).alias("s"))
    own = F.array_join(F.slice("words", F.col("s") + 1, window), " ")
    return each.select(F.xxhash64(own).alias("w1"), F.xxhash64(F.lit(1), own).alias("w2"), "pos", "h", (F.col("lo") + F.col("s")).alias("at"))


def repeated_windows(spark: SparkSession, docs: DataFrame, window: int = 20, shard_classes: int = 6_000, hot_classes: int = 4_000) -> DataFrame:
    """pos, h, spans (array of first and last start) of windows that also start earlier, for first copies of texts only.

    Equal stretches are one class, which goes through an automaton once. A phrase that more than hot_classes different stretches hold would fill one shard's automaton
    alone; its windows are dealt one by one instead, by 128 bits of their words.
    """
    rows = keyed(docs)
    found = phrases(rows, window)
    shared = found.groupBy("phrase").agg(F.min("h").alias("a"), F.max("h").alias("b")).where("a <> b").select("phrase")
    wanted = found.join(shared, "phrase").where(F.col("h").isNotNull())
    wanted = materialise(spark, wanted.groupBy("h").agg(F.collect_set("phrase").alias("wanted")), "phrases")  # of one text: bounded by its length
    firsts = rows.groupBy("h", "g").agg(F.min("pos").alias("pos"))
    asked = firsts.join(wanted, "h").withColumnsRenamed({"pos": "p", "h": "i", "g": "j"})
    joined = rows.join(asked, (F.col("pos") == F.col("p")) & (F.col("h") == F.col("i")) & (F.col("g") == F.col("j")))
    written = materialise(spark, stretches(joined, window), "stretches")
    discard(spark, wanted)
    places = written.withColumn("k1", F.xxhash64("place", "stretch")).withColumn("k2", F.xxhash64(F.lit(1), "stretch", "place"))
    classes = places.groupBy("phrase", "k1", "k2").agg(F.min(F.struct("pos", "h", "lo", "n_windows", "place", "stretch")).alias("f"), F.count("*").alias("copies"))
    classes = materialise(spark, classes, "classes")
    groups = materialise(spark, classes.groupBy("phrase").agg(F.sum("copies").alias("n"), F.count("*").alias("different")).where("n > 1"), "groups")
    hot = groups.where(F.col("different") > hot_classes).select("phrase")
    n_shards = max(1, -(-classes.count() // shard_classes))
    some = groups.where(F.col("different") <= hot_classes).select("phrase")
    sent = classes.join(some, "phrase", "left_semi").select(F.pmod(F.xxhash64("phrase"), F.lit(n_shards)).alias("shard"), "phrase", "f.place", "f.stretch", "copies", "f.pos", "f.h", "f.lo")

    def shard(table: pa.Table) -> pa.Table:
        cols = [table.column(x).to_pylist() for x in ("phrase", "place", "stretch", "copies", "pos", "h", "lo")]
        out = list(locate([(p, r, s, n, (d, h, lo)) for p, r, s, n, d, h, lo in zip(*cols)], window))
        parts = list(zip(*out)) or [[]] * 4
        return pa.Table.from_arrays([pa.array(x, t) for x, t in zip(parts, (pa.int64(), pa.int64(), pa.int32(), pa.int32()))], ["pos", "h", "a", "b"])

    first = sent.groupBy("shard").applyInArrow(shard, "pos bigint, h bigint, a int, b int")
    several = classes.where("copies > 1").select("phrase", "k1", "k2", F.col("f.pos").alias("fp"), F.col("f.h").alias("fh"), F.col("f.lo").alias("fl"))
    later = places.select("phrase", "k1", "k2", "pos", "h", "lo", "n_windows").join(several, ["phrase", "k1", "k2"]).where("pos <> fp or h <> fh or lo <> fl")
    spans = first.unionByName(later.select("pos", "h", F.col("lo").alias("a"), (F.col("lo") + F.col("n_windows") - 1).alias("b")))
    if not hot.isEmpty():
        # First places of the hot phrases' classes; later copies are in `later` already.
        each = windows_of(classes.join(hot, "phrase", "left_semi").select("f.pos", "f.h", "f.lo", "f.n_windows", "f.stretch"), window)
        early = each.groupBy("w1", "w2").agg(F.min(F.struct("pos", "h", "at")).alias("e"), F.count("*").alias("n")).where("n > 1").select("w1", "w2", "e")
        again = each.join(early, ["w1", "w2"]).where("pos <> e.pos or h <> e.h or at <> e.at")
        spans = spans.unionByName(again.select("pos", "h", F.col("at").alias("a"), F.col("at").alias("b")))
    spans = materialise(spark, spans.groupBy("pos", "h").agg(F.collect_list(F.struct("a", "b")).alias("spans")), "spans")  # of one text
    discard(spark, written, classes, groups)
    return spans


def remove_repeats(spark: SparkSession, docs: DataFrame, window: int = 20) -> DataFrame:
    """doc_id, n_words, n_removed, kept_text for every row of docs.

    Removes each word covered by a window of `window` words that also starts earlier (smaller doc_id, nulls first; rows with equal doc_id by a
    hash of their texts; then smaller start), judged on the input. Equal rows (doc_id and text) count as one document. A copy of an
    earlier text loses all its words if it has a window at all. Null and empty texts have no words; an empty table gives no rows; other columns are ignored.
    """
    spans = repeated_windows(spark, docs, window)
    rows = keyed(docs).select("pos", "h", "g")
    firsts = rows.groupBy("h", "g").agg(F.min("pos").alias("first"), F.max("pos").alias("last")).where("first <> last").select(F.col("h").alias("c_h"), F.col("g").alias("c_g"), "first")
    copies = rows.join(firsts, (F.col("h") == F.col("c_h")) & (F.col("g") == F.col("c_g"))).where("pos <> first").select(F.col("pos").alias("s_pos"), F.col("h").alias("s_h"), F.lit(True).alias("copy")).distinct()
    marked = spans.select(F.col("pos").alias("s_pos"), F.col("h").alias("s_h"), "spans", F.lit(False).alias("copy")).unionByName(copies.withColumn("spans", F.lit(None).cast("array<struct<a:int,b:int>>")))
    text = F.col("text").cast("string")
    every = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text.alias("text"), F.coalesce(F.col("doc_id").cast("bigint"), F.lit(NO_ID)).alias("pos"), F.xxhash64(text).alias("h"))
    joined = every.join(marked, (every.pos == marked.s_pos) & (every.h == marked.s_h), "left").select("doc_id", "text", "spans", F.coalesce("copy", F.lit(False)).alias("copy"))

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            spans, copy = batch.column(2), batch.column(3).to_pylist()
            total, gone, texts = [], [], []
            for a, b in slices(batch.column(1)):
                words = words_of(batch.column(1)[a:b])
                for k, (x, y) in enumerate(zip(words.first[:-1].tolist(), words.first[1:].tolist())):
                    n = y - x
                    total.append(n)
                    own = spans[a + k].as_py()
                    if copy[a + k]:
                        gone.append(n if n >= window else 0)
                        texts.append(b"" if n >= window else words.text(x, y))
                    elif own is None:
                        gone.append(0)
                        texts.append(words.text(x, y))
                    else:
                        edge = np.zeros(n + 1, np.int64)
                        for s in own:
                            edge[s["a"]] += 1
                            edge[s["b"] + window] -= 1
                        left = np.flatnonzero(np.cumsum(edge[:-1]) == 0)
                        gone.append(n - len(left))
                        data = words.data
                        texts.append(b" ".join([data[s:e].tobytes() for s, e in zip(words.starts[x + left].tolist(), words.ends[x + left].tolist())]))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(total, pa.int64()), pa.array(gone, pa.int64()), pa.array(texts, pa.binary()).cast(pa.string())], ["doc_id", "n_words", "n_removed", "kept_text"])

    return joined.mapInArrow(keep, "doc_id bigint, n_words bigint, n_removed bigint, kept_text string")
