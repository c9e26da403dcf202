import math
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from graphschema.llm import embeddings, mixing, quality, toxicity
from graphschema.llm.common import connected_components, merged_components
from graphschema.llm.words import words_of

from .conftest import prose


def test_components_of_a_long_path(spark):
    n = 300
    links = spark.createDataFrame([(i + 1, i) for i in range(n)] + [(1000, 1001), (7, 7)], "a bigint, b bigint")
    got = {r.id: r.component_id for r in connected_components(spark, links).collect()}
    assert all(got[i] == 0 for i in range(n + 1)) and got[1001] == 1000


def test_components_grow_by_more_links(spark):
    frame = lambda rows: spark.createDataFrame(rows, "a bigint, b bigint")
    parts = connected_components(spark, frame([(5, 6), (7, 8), (20, 21)]))
    more = merged_components(spark, parts, frame([(6, 8), (30, 31), (31, 3), (21, 40), (5, 6)]))
    assert {r.id: r.component_id for r in more.collect()} == {5: 5, 6: 5, 7: 5, 8: 5, 20: 20, 21: 20, 40: 20, 30: 3, 31: 3, 3: 3}
    assert merged_components(spark, more, frame([(7, 5)])).count() == 10


def test_targets_are_the_filled_level():
    t = mixing.targets({"b": 100, "a": 1000, None: 10, "c": 500})
    assert sum(t.values()) == pytest.approx(1.5 * 1610) and t[None] <= 20 and t["b"] <= 200
    free = [s for s, w in (("a", 3), ("c", 2)) if t[s] < 2 * {"a": 1000, "c": 500}[s]]
    assert free and mixing.targets({}) == {} and mixing.targets({"a": 0}) == {"a": 0}


def test_tree_sums_are_exact():
    out = mixing.split_tree([100, 3, 57, 0], 7, 5)
    assert out.sum(0).tolist() == [100, 3, 57, 0] and max(out.sum(1)) - min(out.sum(1)) <= 1 and (out == mixing.split_tree([100, 3, 57, 0], 7, 5)).all()


def words_in(c):
    return F.coalesce(F.regexp_count(c, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0))


def test_mix_meets_targets(spark, odd_docs, no_docs):
    rows = [(i, prose(i, 5 + 7 * i % 90), f"s{i % 4 if i % 3 else 0}") for i in range(300)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, source string").unionByName(odd_docs.select("doc_id", "text", "source"))
    report = mixing.mix_report(mixing.mix_documents(spark, docs, block=64, shard_words=2000)).cache()
    assert report.count() == docs.count()
    by = {r.source: r for r in report.groupBy("source").agg(F.sum("taken").alias("taken"), F.first("target").alias("target"), F.sum("size").alias("size"), F.first("source_size").alias("s")).collect()}
    assert all(r.taken == math.floor(r.target + 0.5) and r.size == r.s for r in by.values())
    assert report.where("taken > 2 * size").count() == 0
    again = mixing.mix_report(mixing.mix_documents(spark, docs.repartition(9), block=64, shard_words=2000))
    assert again.exceptAll(report).count() == 0
    draws = mixing.mix_documents(spark, docs, block=64, shard_words=2000).where("words > 0")
    assert draws.groupBy("source", "doc_id", "row", "epoch").agg(F.count("*").alias("n")).where("n > 1").count() == 0
    assert draws.groupBy("source", "place").agg(F.count_distinct("shard").alias("n")).where("n > 1").count() == 0 and draws.select("shard").distinct().count() > 3
    partly = draws.where("words < size").groupBy("source").agg(F.count("*").alias("n"))
    assert partly.where("n > 1").count() == 0  # one document a source is cut
    mixed = mixing.mixed_documents(spark, docs, shard_words=2000)
    assert mixed.agg(F.sum(words_in("text"))).first()[0] == report.agg(F.sum("taken")).first()[0] and mixed.columns == docs.columns
    assert mixing.mix_report(mixing.mix_documents(spark, no_docs)).count() == 0 and mixing.mixed_documents(spark, no_docs).count() == 0


def test_the_shards_draws_decide_the_mix(spark, monkeypatch):
    docs = spark.createDataFrame([(i, prose(i, 40), f"s{i % 3}") for i in range(200)], "doc_id bigint, text string, source string")
    whole = mixing.mix_documents(spark, docs, block=64, shard_words=1000).where("words > 0").collect()
    deal = mixing.shard_draws
    monkeypatch.setattr(mixing, "shard_draws", lambda *a: deal(*a).where("shard <> 2"))
    less = mixing.mix_documents(spark, docs, block=64, shard_words=1000).where("words > 0").collect()
    assert sorted((r.doc_id, r.epoch) for r in less) == sorted((r.doc_id, r.epoch) for r in whole if r.shard != 2) and len(less) < len(whole)


def test_documents_come_shard_by_shard_in_shuffled_order(spark):
    docs = spark.createDataFrame([(i, f"d{i} " + prose(i, 40), f"s{i % 3}") for i in range(200)], "doc_id bigint, text string, source string")
    order = {(r.doc_id, r.epoch): (r.shard, r.place, r.begin) for r in mixing.mix_documents(spark, docs, shard_words=1000).where("words > 0").collect()}
    rows = mixing.mixed_documents(spark, docs, shard_words=1000).select("doc_id", F.spark_partition_id().alias("p")).collect()
    for p in {r.p for r in rows}:
        own, seen = [], set()
        for r in (r for r in rows if r.p == p):
            own.append(min(v for (d, _), v in order.items() if d == r.doc_id and v not in seen and (not own or v > own[-1])))
            seen.add(own[-1])
        assert own == sorted(own) and len({x[0] for x in own}) >= 1
    assert len(rows) == len(order) and [r.doc_id for r in rows] != sorted(r.doc_id for r in rows)


def test_draws_of_very_many_blocks():
    have = np.array([3_000_000_000, 1_000_000_000, 5])
    left = mixing.draw_left(np.random.default_rng(1), have, 2_000_000_000)
    assert left.sum() == 2_000_000_000 and (left <= have).all() and abs(left[0] - 1_500_000_000) < 300_000


def vectors(spark):
    rng = np.random.default_rng(0)
    base = rng.standard_normal((300, 64))
    near = base[:80] + 0.02 * rng.standard_normal((80, 64))
    hub = base[0] + 0.03 * rng.standard_normal((60, 64))
    rows = np.concatenate([base, near, hub, base[:20]]).astype(np.float32)
    return [(i, x.tolist(), int(i % 3) if i < 300 else int((i - 300) % 80 % 3) if i < 380 else 0) for i, x in enumerate(rows)]


def test_vectors_link_as_all_pairs(spark):
    rows = vectors(spark)
    odd = [(900, None, 1), (901, [0.0] * 64, 1), (902, rows[0][1], None), (903, [float("nan")] + [1.0] * 63, 1), (904, [1.0, 0.0, 0.0], 1), (905, [2.0, 0.0, 0.0], 1), (906, [None] + [1.0] * 63, 1), (None, rows[0][1], 0)]
    df = spark.createDataFrame(rows + odd, "vec_id bigint, embedding array<float>, label int")
    got = {r.vec_id: r for r in embeddings.near_vectors(spark, df).collect()}
    x = np.array([r[1] for r in rows], np.float32).astype(float)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    label = np.array([r[2] for r in rows])
    hit = (x @ x.T >= 0.98) & (label[:, None] == label[None])
    np.fill_diagonal(hit, False)
    assert sum(got[i].n_links for i in range(len(rows))) == hit.sum() > 1000
    up = list(range(len(rows)))
    for _ in rows:
        new = [min([up[i], *(up[j] for j in np.flatnonzero(hit[i]))]) for i in range(len(rows))]
        if new == up:
            break
        up = new
    assert [got[i].component_id for i in range(len(rows))] == up
    assert got[904].n_links == 1 and got[905].component_id == 904 and all(got[i].n_links == 0 and got[i].kept for i in (900, 901, 902, 903, 906, None))
    assert embeddings.near_vectors(spark, df.limit(0)).count() == 0


@pytest.mark.parametrize("part", [21, 32])
def test_wider_keys_find_the_same_links(spark, monkeypatch, part):
    rows = vectors(spark)
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, label int")
    want = sorted(map(tuple, embeddings.near_vectors(spark, df).select("vec_id", "n_links", "component_id").collect()))
    monkeypatch.setattr(embeddings, "PARTS", (part,))
    assert sorted(map(tuple, embeddings.near_vectors(spark, df).select("vec_id", "n_links", "component_id").collect())) == want


def test_dimensions_are_coded_apart(spark):
    rng = np.random.default_rng(5)
    rows = []
    for d in (8, 64, 100):
        base = rng.standard_normal((40, d))
        for x in np.concatenate([base, base + 0.01 * rng.standard_normal((40, d))]):
            rows.append((len(rows), x.tolist(), 1))
    tight = rng.standard_normal(48)
    rows += [(1000 + i, (tight + 0.1 * rng.standard_normal(48)).tolist(), 1) for i in range(60)]  # one narrow cone
    got = {r.vec_id: r.n_links for r in embeddings.near_vectors(spark, spark.createDataFrame(rows, "vec_id bigint, embedding array<double>, label int")).collect()}
    for i, x, _ in rows:
        want = sum(1 for j, y, _ in rows if j != i and len(y) == len(x) and np.dot(x, y) / np.linalg.norm(x) / np.linalg.norm(y) >= 0.98)
        assert got[i] == want


def test_toxic_texts_score_high_on_held_out_rows(spark, odd_docs, no_docs):
    rows = [(i, prose(i, 40) + (" you moron idiot scum" if i % 5 == 0 else "") + " " + prose(i + 7000, 20), "en", "a", 1) for i in range(600)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint").unionByName(odd_docs.select("doc_id", "text", "lang", "source", "n_chars").withColumn("doc_id", F.col("doc_id") + 5000))
    labels = spark.createDataFrame([(i, 1, int(i % 5 == 0)) for i in range(0, 600, 2)] + [(None, 1, 1), (3, None, None)], "doc_id bigint, quality int, toxic int")
    got = toxicity.toxicity(spark, docs, labels).collect()
    assert len(got) == docs.count() and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in got)
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in got if r.doc_id is not None)
    assert np.mean([r.predicted == int(r.doc_id % 5 == 0) for r in got if r.doc_id is not None and r.doc_id < 600]) > 0.98
    kept = toxicity.drop_toxic(spark, docs, labels)
    assert kept.columns == docs.columns and 470 < kept.where("doc_id < 600").count() < 490
    assert toxicity.toxicity(spark, odd_docs, labels.limit(0)).count() == odd_docs.count() and toxicity.toxicity(spark, no_docs, labels).count() == 0


def test_the_classifier_learns_from_voters_alone(spark, monkeypatch):
    rows = [(i, prose(i, 40) + (" you moron idiot scum" if i % 5 == 0 else "")) for i in range(400)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    wrong = {10, 11, 30, 31}  # of which the labels say the contrary
    labels = spark.createDataFrame([(i, int((i % 5 == 0) != (i in wrong))) for i in range(400)], "doc_id bigint, toxic int")
    seen, fit = [], toxicity.fit_linear
    monkeypatch.setattr(toxicity, "fit_linear", lambda doc, entry, y, prior: (seen.append((doc, entry, y)), fit(doc, entry, y, prior))[1])
    toxicity.train(spark, docs, labels)
    doc, entry, y = seen[0]
    by = {}
    for k in range(len(y)):
        by.setdefault(tuple(sorted(entry[doc == k])), set()).add(round(float(y[k]), 9))
    assert all(len(v) == 1 for v in by.values()) and len(by) > 1 and len(y) > 250


def test_label_model_finds_accuracies():
    rng = np.random.default_rng(2)
    y = rng.random(4000) < 0.2
    v = np.stack([np.where(rng.random(4000) < a, y, ~y) for a in (0.95, 0.9, 0.85, 0.8)] + [np.zeros(4000, bool)] * 12, 1).astype(np.uint8)
    v[:, 4] = v[:, 3]  # a voter that repeats another
    key, n = np.unique(v, axis=0, return_counts=True)
    m = toxicity.fit_label_model(key, n, v[:200], y[:200].astype(int))
    assert m.accuracies()[:4] == pytest.approx([0.95, 0.9, 0.85, 0.8], abs=0.04) and (3, 4) in {(i, j) for i, j, _ in m.edges}
    assert np.mean((m.log_odds(v) > 0) == y) > 0.93


def test_weights_are_the_ratio_of_the_two_models(spark):
    """Counts, models and sums by dictionaries; the bucket of an n-gram is all that is shared."""
    rows = [(0, "a b a c"), (1, "B c d"), (2, None), (3, ""), (4, "a\tB\na"), (5, "z")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    labels = spark.createDataFrame([(0, 1), (4, 1), (1, 0)], "doc_id bigint, quality int")

    def grams(text):
        words = (text or "").lower().split()
        spans = words + [" ".join(x) for x in zip(words, words[1:])]
        out = []
        for x in spans:
            _, bucket = quality.ngram_buckets(words_of(pa.array([x])))
            out.append(int(bucket[-1]))  # of a pair: after those of its words
        return out

    raw, good = Counter(g for _, t in rows for g in grams(t)), Counter(g for i, t in rows if i in (0, 4) for g in grams(t))
    n_raw, n_good, m = sum(raw.values()), sum(good.values()), quality.BUCKETS
    scale = (n_raw + 1) / (n_good + 1)
    ratio = lambda g: math.log((good[g] + (raw[g] + 1) / scale) / (n_good + (n_raw + m) / scale)) - math.log((raw[g] + 1) / (n_raw + m))
    got = {r.doc_id: r for r in quality.importance_resample(spark, docs, labels, k=3).collect()}
    for i, text in rows:
        own = grams(text)
        assert got[i].n_grams == len(own) and got[i].log_weight == got[i].log_ratio == pytest.approx(sum(map(ratio, own)), abs=1e-9)
    keys = sorted((r.gumbel_key for r in got.values()), reverse=True)
    assert all(r.kept == (r.gumbel_key >= keys[2]) for r in got.values())
    mean = {r.doc_id: r for r in quality.importance_resample(spark, docs, labels, k=3, pseudo_words=100).collect()}
    assert all(mean[i].log_weight == pytest.approx(100 * got[i].log_ratio / max(1, got[i].n_grams)) for i in got)


def test_resampling_prefers_the_target(spark, odd_docs, no_docs):
    rows = [(i, prose(i, 60) if i % 3 else " ".join(f"junk{(i * j) % 40}###" for j in range(60))) for i in range(600)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    labels = spark.createDataFrame([(i, int(i % 3 > 0)) for i in range(0, 600, 2)], "doc_id bigint, quality int")
    got = quality.importance_resample(spark, docs, labels, k=400).cache()
    assert got.count() == 600 and got.where("kept").count() == 400
    assert got.where("kept and doc_id % 3 > 0").count() > 390
    low, high = got.where("not kept").agg(F.max("gumbel_key")).first()[0], got.where("kept").agg(F.min("gumbel_key")).first()[0]
    assert low <= high
    assert quality.importance_resample(spark, odd_docs, labels).count() == odd_docs.count() and quality.importance_resample(spark, no_docs, labels).count() == 0


def test_exactly_k_among_equal_rows(spark):
    rows = spark.createDataFrame([(1, 0.5)] * 10 + [(i, 0.1 * (i % 7)) for i in range(2, 40)], "doc_id bigint, log_weight double")
    for k in (0, 1, 5, 20, 47, 48, 99):
        assert quality.gumbel_top_k(spark, rows, k).where("kept").count() == min(k, 48)
