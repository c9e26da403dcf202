import pytest
from pyspark.sql import functions as F

import corpus_pipeline as P

from .test_text_dedup import brute_lines, components, shingles


def test_stages_follow_each_other(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    for k, (name, stage) in enumerate(P.STAGES):
        out = stage(spark, docs, sf).cache()
        if name == "toxicity":
            assert 0 < out.count() <= docs.count() and out.exceptAll(docs).count() == 0
        elif name == "line_dedup":
            want = brute_lines(docs.collect())
            assert all(r.text == want[r.doc_id][2] and r.n_chars == len(r.text) for r in out.collect())
        elif name == "minhash_near_dedup":
            sets = {r.doc_id: shingles(r.text, 5) for r in docs.collect()}
            ids = sorted(sets)
            links = [(a, b) for i, a in enumerate(ids) for b in ids[:i] if sets[a] & sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])]
            kept = {i for i, c in components(links, ids).items() if i == c}
            assert {r.doc_id for r in out.collect()} == kept
        elif name == "mix_sources":
            n = F.coalesce(F.regexp_count("text", F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0))
            assert out.agg(F.sum(n)).first()[0] == pytest.approx(1.5 * docs.agg(F.sum(n)).first()[0], abs=20)
        else:
            assert out.groupBy("sequence_id").agg(F.sum("length").alias("n"), F.max(F.col("offset") + F.col("length")).alias("e")).where("n <> e or n > 2048").count() == 0
        if k < len(P.STAGES) - 1:
            assert out.columns == columns
        docs = out


def test_run_is_the_stages(spark, sf):
    assert P.run(spark, sf).count() > 0
