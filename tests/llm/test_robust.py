"""Extra columns of any name stay, and never meet an operator's own names."""

import pytest
from pyspark.sql import functions as F

from graphschema.llm import lines, media, minhash, mixing, packing, quality, repeats, simple8b, toxicity

from .conftest import prose
from .test_tokens import PATH

NAMES = (
    "_pos _h _lines _kept keep every kept k_pos k_h n_lines n_removed pos h g line_no line k1 words k_id k_rows component_id node first members common "
    "_id _source _size _no _words times t_id t_source t_h t_no one no row size source_size target taken shard place begin epoch l_id l_toxic toxic m_id label "
    "chunk _chunk _row _rank rank base n length piece start sequence_id offset p_length rank_from rank_to copies spans copy s_pos s_h c_h c_g quality gumbel_key log_weight"
).split()


@pytest.fixture(scope="module")
def clash(spark, odd_docs):
    docs = odd_docs.select("doc_id", "text", "lang", "source", "n_chars").unionByName(spark.createDataFrame([(100 + i, prose(i // 2, 60) + "\n" + prose(i, 9), "en", "a", 1) for i in range(20)], "doc_id bigint, text string, lang string, source string, n_chars bigint"))
    for k, name in enumerate(NAMES):
        docs = docs.withColumn(name, F.lit(f"x{k}"))
    return docs.cache()


def plain(docs):
    return docs.select("doc_id", "text", "lang", "source", "n_chars")


def rows(df, *names):
    return sorted(map(str, (tuple(r[c] for c in names) for r in df.collect())))


def test_rows_keep_their_columns(spark, clash):
    labels = spark.createDataFrame([(i, int(i % 2), int(i % 3 == 0)) for i in range(100, 120)], "doc_id bigint, quality int, toxic int")
    lined = lines.dedup_lines(spark, clash)
    assert rows(lined, "doc_id", "text", "n_lines", "n_removed") == rows(lines.dedup_lines(spark, plain(clash)), "doc_id", "text", "n_lines", "n_removed")
    assert sorted(lined.columns) == sorted(clash.columns)
    for f in (minhash.drop_near_duplicates, mixing.mixed_documents, lambda s, d: toxicity.drop_toxic(s, d, labels)):
        out = f(spark, clash)
        assert out.columns == clash.columns and rows(out, "doc_id", "text") == rows(f(spark, plain(clash)), "doc_id", "text")
        assert out.where(f"k_rows <> 'x{NAMES.index('k_rows')}'").count() == 0


def test_results_ignore_other_columns(spark, clash):
    labels = spark.createDataFrame([(i, int(i % 2), int(i % 3 == 0)) for i in range(100, 120)], "doc_id bigint, quality int, toxic int")
    for f in (
        lambda d: minhash.near_duplicates(spark, d),
        lambda d: mixing.mix_report(mixing.mix_documents(spark, d)),
        lambda d: toxicity.toxicity(spark, d, labels),
        lambda d: quality.importance_resample(spark, d, labels, k=9),
        lambda d: repeats.remove_repeats(spark, d),
        lambda d: simple8b.encode_corpus(spark, d, PATH),
        lambda d: packing.pack_corpus(spark, d, PATH),
        lambda d: media.media_features(spark, d).drop("keyframes", "samples"),
    ):
        a, b = f(clash), f(plain(clash))
        assert a.columns == b.columns and rows(a, *a.columns) == rows(b, *a.columns)


def test_pieces_keep_their_columns(spark):
    pieces = spark.createDataFrame([(i, 0, 100 + i, "x", "y", "z") for i in range(30)], "doc_id bigint, piece int, length bigint, rank string, chunk string, p_length string")
    out = packing.pack_pieces(spark, pieces, 512)
    assert out.columns == [*pieces.columns, "sequence_id", "offset"] and out.where("rank = 'x' and chunk = 'y' and p_length = 'z'").count() == 30
