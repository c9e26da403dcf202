"""Importance resampling: hashed n-gram models of target and raw text, their ratio as weight, and a Gumbel top-k sample."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import materialise
from .words import Words, mix, run_ok, runs, slices, words_of

BUCKETS = 1 << 14


def ngram_buckets(words: Words) -> tuple[np.ndarray, np.ndarray]:
    """(document, bucket) of all words and neighbouring pairs of a batch."""
    h = words.hashes()
    doc = words.doc
    pairs, ok = runs(h, 2), run_ok(words, 2)
    m = np.uint64(BUCKETS)
    return np.concatenate([doc, doc[: len(pairs)][ok]]), np.concatenate([h % m, pairs[ok] % m]).astype(np.int64)


def count_ngrams(docs: DataFrame) -> DataFrame:
    """Counts by bucket over all documents, and over those with target = true: (bucket, raw, target)."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        raw, target = np.zeros(BUCKETS, np.int64), np.zeros(BUCKETS, np.int64)
        for batch in batches:
            wanted = np.asarray(batch.column(1).to_pylist(), bool)
            for a, b in slices(batch.column(0)):
                doc, bucket = ngram_buckets(words_of(batch.column(0)[a:b], lower=True))
                raw += np.bincount(bucket, minlength=BUCKETS)
                target += np.bincount(bucket[wanted[a:b][doc]], minlength=BUCKETS)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(BUCKETS, dtype=np.int32)), pa.array(raw), pa.array(target)], ["bucket", "raw", "target"])

    counts = docs.select(F.col("text").cast("string"), F.col("target")).mapInArrow(count, "bucket int, raw bigint, target bigint")
    return counts.groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target"))


def fit_ratio(docs: DataFrame, prior: float = 1.0) -> np.ndarray:
    """log(target model / raw model) of each bucket; docs has text and target. BUCKETS rows reach the driver."""
    raw, target = np.zeros(BUCKETS), np.zeros(BUCKETS)
    for r in count_ngrams(docs).collect():
        raw[r.bucket], target[r.bucket] = r.raw, r.target
    scale = (raw.sum() + 1) / (target.sum() + 1)
    # The raw model also smooths the target's: rare buckets lean to a ratio of one.
    p = (target + prior * (raw + 1) / scale) / (target.sum() + prior * (raw.sum() + BUCKETS) / scale)
    return np.log(p) - np.log((raw + 1) / (raw.sum() + BUCKETS))


def log_weights(docs: DataFrame, ratio: np.ndarray, pseudo_words: int | None = None) -> DataFrame:
    """doc_id, n_grams, log_ratio (sum over all n-grams of the whole text: the logarithm of the two models' ratio), log_weight.

    log_weight is the log ratio; with pseudo_words the mean over n-grams, as of so many of them, which keeps long texts from drowning the Gumbel
    noise. Null and empty texts have no n-gram and a ratio of 1 (logarithm 0).
    """
    cols = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            total, number = np.zeros(batch.num_rows), np.zeros(batch.num_rows, np.int64)
            for a, b in slices(batch.column(1)):
                doc, bucket = ngram_buckets(words_of(batch.column(1)[a:b], lower=True))
                total[a:b] = np.bincount(doc, ratio[bucket], minlength=b - a)
                number[a:b] = np.bincount(doc, minlength=b - a)
            weight = total if pseudo_words is None else pseudo_words * total / np.maximum(number, 1)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(number), pa.array(total), pa.array(weight)], ["doc_id", "n_grams", "log_ratio", "log_weight"])

    return cols.mapInArrow(score, "doc_id bigint, n_grams bigint, log_ratio double, log_weight double")


def gumbel_top_k(spark: SparkSession, weighted: DataFrame, k: int, seed: int = 7) -> DataFrame:
    """Adds gumbel_key = log_weight + Gumbel noise from a hash of (seed, doc_id), and kept: is it among the k largest?

    Exactly k rows are kept (all, if fewer). The k-th key is found by counting keys in ever narrower bins, so no task sorts all rows; equal
    keys are told apart by doc_id's hash and doc_id, repeated equal rows by a rank among themselves.
    """
    noise = (F.pmod(F.xxhash64(F.lit(seed), "doc_id"), F.lit((1 << 52) - 1)) + 0.5) / float(1 << 52)
    rows = materialise(spark, weighted.withColumn("gumbel_key", F.col("log_weight") - F.log(-F.log(noise))), "weights")
    n, lo, hi = rows.agg(F.count("*"), F.min("gumbel_key"), F.max("gumbel_key")).first()
    if k >= n or k <= 0:
        return rows.withColumn("kept", F.lit(k > 0))
    above, bins = 0, 1024
    for _ in range(8):  # rows over `lo` number k at least; rows over `hi` are `above`
        width = (hi - lo) / bins
        if not width > 0 or not math.isfinite(width) or lo + width == lo:
            break
        at = F.least(F.lit(bins - 1), F.floor((F.col("gumbel_key") - lo) / width)).cast("int")
        binned = rows.where(F.col("gumbel_key").between(lo, hi)).groupBy(at.alias("b")).agg(F.count("*").alias("n"), F.min("gumbel_key").alias("lo"), F.max("gumbel_key").alias("hi"))
        counts = {r.b: (r.n, r.lo, r.hi) for r in binned.collect()}  # a row for each bin
        for b in sorted(counts, reverse=True):
            if above + counts[b][0] >= k:
                break
            above += counts[b][0]
        _, lo, hi = counts[b]
        if counts[b][0] == 1 or lo == hi or above + counts[b][0] == k:
            break
    level = rows.where(F.col("gumbel_key").between(lo, hi)).count()
    if above + level == k:
        return rows.withColumn("kept", F.col("gumbel_key") >= lo)
    # The last bin holds more rows than are wanted: whole groups of equal key and doc_id by the order of keys, and the first rows of the group at the edge.
    tie = rows.where(F.col("gumbel_key").between(lo, hi))
    groups = tie.groupBy("gumbel_key", "doc_id").agg(F.count("*").alias("n"))  # few: equal keys of different ids need equal hashes
    before = F.sum("n").over(Window.orderBy(F.desc("gumbel_key"), "doc_id").rowsBetween(Window.unboundedPreceding, 0)) - F.col("n")
    groups = materialise(spark, groups.select("gumbel_key", "doc_id", "n", F.least("n", F.greatest(F.lit(0), F.lit(k - above) - before)).alias("wanted")), "ties")
    edge = groups.where("wanted > 0 and wanted < n").first()
    known = groups.select(F.col("gumbel_key").alias("t_key"), F.col("doc_id").alias("t_id"), F.col("n").alias("t_n"), "wanted")
    tied = tie.join(known, (F.col("gumbel_key") == F.col("t_key")) & F.col("doc_id").eqNullSafe(F.col("t_id")))
    out = rows.where(~F.col("gumbel_key").between(lo, hi)).withColumn("kept", F.col("gumbel_key") > hi)
    out = out.unionByName(tied.where("wanted = 0 or wanted = t_n").withColumn("kept", F.col("wanted") > 0).select(*out.columns))
    if edge is None:
        return out
    # Rows of one group are equal, so any of them will do: numbered within each task's share of the written table.
    equal = materialise(spark, tied.where("wanted > 0 and wanted < t_n").select(*rows.columns, F.spark_partition_id().alias("share")), "ties")
    shares, left = [], edge.wanted
    for share, n in sorted((r.share, r.n) for r in equal.groupBy("share").agg(F.count("*").alias("n")).collect()):  # a row for each task
        shares.append((share, min(n, left)))
        left -= shares[-1][1]
    of = F.broadcast(spark.createDataFrame(shares, "s_share int, take bigint"))
    numbered = equal.join(of, F.col("share") == F.col("s_share")).withColumn("no", F.row_number().over(Window.partitionBy("share").orderBy("doc_id")))
    return out.unionByName(numbered.withColumn("kept", F.col("no") <= F.col("take")).select(*out.columns))


def importance_resample(spark: SparkSession, docs: DataFrame, labels: DataFrame, k: int | None = None, max_target: int = 20_000, seed: int = 7, pseudo_words: int | None = None) -> DataFrame:
    """Scores every document by how much more like good text than like raw text it is, and samples k of them.

    The target model is fitted on at most max_target documents with quality = 1 (the first by a hash of doc_id); the raw model
    counts all documents. k: the sample's size; by default the share of quality = 1 among labelled rows, of all documents.
    Returns doc_id, n_grams, log_ratio, log_weight, gumbel_key, kept, a row for every row of docs. The weight is the ratio of the two models, or by pseudo_words its mean over n-grams, see
    log_weights(). Without any target document all ratios are about 0. Null and empty texts weigh 1. Rows with equal doc_id share their noise, so repeated rows are ties, of which as
    many are kept as are still wanted; an empty table gives no rows; other columns are ignored.
    """
    good = labels.where("quality is not null and doc_id is not null").groupBy(F.col("doc_id").alias("l_id")).agg(F.max("quality").alias("quality"))
    chosen = good.where("quality = 1").orderBy(F.xxhash64(F.lit(seed), "l_id"), "l_id").limit(max_target).withColumn("target", F.lit(True))
    chosen = F.broadcast(materialise(spark, chosen.select("l_id", "target"), "target"))  # max_target rows at most
    marked = docs.select(F.col("doc_id").cast("bigint").alias("m_id"), "text").join(chosen, F.col("m_id") == F.col("l_id"), "left").select("text", F.coalesce("target", F.lit(False)).alias("target"))
    ratio = fit_ratio(marked)
    scored = materialise(spark, log_weights(docs, ratio, pseudo_words), "scores")
    if k is None:
        share = good.agg(F.avg(F.when(F.col("quality") == 1, 1.0).otherwise(0.0))).first()[0] or 0.0
        k = round(share * scored.count())
    return gumbel_top_k(spark, scored, k, seed)
