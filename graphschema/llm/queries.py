"""Queries of the corpus operators, op<N>_<name>(spark, sf_dir), and the SQL that checks them where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from graphschema import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import embeddings, lines, media, minhash, mixing, packing, quality, repeats, simple8b, toxicity
from .common import table

TOKENIZER = "byte_bpe_50k.json"


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = lines.dedup_lines(spark, table(spark, sf_dir, "documents"))
    return kept.select(F.col("doc_id").cast("bigint").alias("doc_id"), "n_lines", "n_removed", F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))


def op2_itq_near_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embeddings.near_vectors(spark, table(spark, sf_dir, "embeddings"), least=0.98)


def op3_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_corpus(spark, table(spark, sf_dir, "documents"), _tokenizer_assets.path(TOKENIZER), capacity=2048, separator=0)


def op4_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = media.media_features(spark, table(spark, sf_dir, "documents"))
    spans = F.concat_ws(",", F.transform("keyframes", lambda x: F.concat_ws("+", x["offset"], x["length"])))
    feature = F.concat_ws("|", "codec", "handler", F.concat_ws("x", "width", "height"), F.concat_ws("/", "duration", "timescale"), "n_samples", F.sha2(spans, 256))
    return found.select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", feature.alias("feature"))


def op5_simple8b_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simple8b.encode_corpus(spark, table(spark, sf_dir, "documents"), _tokenizer_assets.path(TOKENIZER), end_id=2)


def op6_weak_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(spark, table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), threshold=0.3)


def op7_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_report(mixing.mix_documents(spark, table(spark, sf_dir, "documents"))).select("doc_id", "size", "source_size", "target", "taken")


def op8_importance_resampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.importance_resample(spark, table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op9_repeated_phrases(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = repeats.remove_repeats(spark, table(spark, sf_dir, "documents"), window=20)
    return kept.select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept_text").cast("binary"), 256).alias("kept_sha256"))


def op10_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(spark, table(spark, sf_dir, "documents"), words=3, similar=(85, 100))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_line_dedup, op2_itq_near_vectors, op3_best_fit_packing, op4_media_columns, op5_simple8b_ids, op6_weak_toxicity, op7_mix_sources, op8_importance_resampling, op9_repeated_phrases, op10_minhash_near_dedup)}


def oracle_sql() -> dict[str, str]:
    return {"op2_itq_near_vectors": embeddings.ORACLE_SQL, "op7_mix_sources": mixing.ORACLE_SQL}
