"""A training corpus from documents: reject toxic ones, drop repeated lines and near duplicates, mix sources, pack sequences."""

from __future__ import annotations

from graphschema import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphschema.llm import lines, minhash, mixing, packing, toxicity
from graphschema.llm.common import materialise, table

TOKENIZER = "byte_bpe_50k.json"


def _measured(docs: DataFrame) -> DataFrame:
    """n_chars follows the text."""
    return docs.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose score is under the threshold, unchanged. Null and empty texts have no entry of a lexicon and stay; repeated rows are scored one by
    one; an empty table stays empty; all columns, of whatever name, stay."""
    return toxicity.drop_toxic(spark, docs, table(spark, sf_dir, "labels"))


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the lines that an earlier line matches. Null texts stay null, texts whose lines all go become empty, lines without words stay;
    rows equal in doc_id and text are treated alike; n_chars follows; all columns stay."""
    return _measured(lines.dedup_lines(spark, docs).select(*docs.columns))


def dedup_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of the smallest doc_id, of each group of near duplicates, unchanged. Documents without words or without doc_id are in no group and stay; rows
    repeated in doc_id and text become one."""
    return minhash.drop_near_duplicates(spark, docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row for each time a shard draws a document, shard by shard in shuffled order; n_chars follows where a quota cuts a text. Documents without words are
    never drawn; a null source is a source; repeated rows are drawn one by one; an empty table stays empty."""
    return _measured(mixing.mixed_documents(spark, docs))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset of every piece of every row; a null or empty text is one piece with the separator."""
    return packing.pack_corpus(spark, docs, _tokenizer_assets.path(TOKENIZER))


STAGES = [
    ("toxicity", reject_toxic),
    ("line_dedup", dedup_lines),
    ("minhash_near_dedup", dedup_documents),
    ("mix_sources", mix_sources),
    ("best_fit_packing", pack_sequences),
]

#: Sketches, a trained classifier and a tokenizer have no SQL form; the tests compare every stage with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, each written to the shared folder and read again before the next."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(spark, stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
