import hashlib
import re
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from graphschema.llm import lines, minhash, repeats

from .conftest import prose


def words(text):
    return (text or "").encode().split()


def order(r):
    return (r.doc_id is not None, r.doc_id or 0)


def variants(spark, n=60):
    """Groups of near copies with shared and own passages."""
    rows, doc = [], 0
    for k in range(n):
        base = prose(k, 60 + 3 * (k % 20)).split(" ")
        for v in range(1 + k % 5):
            own = list(base)
            for j in range(v * (k % 4)):
                own[(7 * j + k) % len(own)] = f"edit{v}x{j}"
            if k % 6 == 0:
                own = own[:20] + prose(999, 30).split(" ") + own[20:]
            rows.append((doc, ("\n" if k % 3 == 0 else " ").join([" ".join(own[:25]), " ".join(own[25:])]), f"s{k % 3}"))
            doc += 1
    return spark.createDataFrame(rows, "doc_id bigint, text string, source string")


def components(links, ids):
    up = {i: i for i in ids}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def shingles(text, n):
    w = [bytes(x).translate(bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))) for x in words(text)]
    return {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if len(w) >= n else ({tuple(w)} if w else set())


@pytest.mark.parametrize("n,similar", [(3, (85, 100)), (5, (80, 100)), (3, (50, 100))])
def test_near_duplicates_are_those_of_all_pairs(spark, n, similar):
    docs = variants(spark)
    sets = {r.doc_id: shingles(r.text, n) for r in docs.collect()}
    links = [(a, b) for a, b in combinations(sets, 2) if sets[a] & sets[b] and similar[1] * len(sets[a] & sets[b]) >= similar[0] * len(sets[a] | sets[b])]
    want = components(links, sets)
    got = {r.doc_id: r for r in minhash.near_duplicates(spark, docs, n, similar).collect()}
    assert links and {i: r.component_id for i, r in got.items()} == want
    assert all(r.n_shingles == len(sets[i]) and r.kept == (want[i] == i) for i, r in got.items())


def test_a_large_group_of_near_copies_is_one_component(spark):
    base = prose(5, 120).split(" ")
    rows = [(i, " ".join(base[: i % 100] + [f"own{i}"] + base[i % 100 + 1 :])) for i in range(200)]
    got = minhash.near_duplicates(spark, spark.createDataFrame(rows, "doc_id bigint, text string"), 3, (85, 100)).collect()
    assert {r.component_id for r in got} == {0}


def test_a_star_of_copies_is_that_of_all_pairs(spark, monkeypatch):
    """Each copy links with the original, hardly ever with another copy."""
    import random

    monkeypatch.setattr(minhash, "LEFT", 6_000)
    monkeypatch.setattr(minhash, "RIGHT", 15_000)
    monkeypatch.setattr(minhash, "NAMES_AT_ONCE", 100)
    r, base = random.Random(7), prose(77, 100).split(" ")
    rows = [(200, " ".join(base))]
    for i in range(400):
        own = list(base)
        for k in r.sample(range(100), 2 + i % 2):
            own[k] = f"own{i}x{k}"
        rows.append((i + (i >= 200), " ".join(own)))
    sets = {d: shingles(text, 3) for d, text in rows}
    links = [(a, b) for a, b in combinations(sets, 2) if 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b])]
    want = components(links, sets)
    got = minhash.near_duplicates(spark, spark.createDataFrame(rows, "doc_id bigint, text string"), 3, (85, 100)).collect()
    assert len(set(want.values())) > 1 and max(map(list(want.values()).count, want.values())) > 150
    assert {x.doc_id: x.component_id for x in got} == want


def test_pairs_that_share_boilerplate_all_link(spark):
    """Every document is near one other, and less near all others, so lists are long and nothing settles them at once."""
    shared = prose(3, 180)
    rows = []
    for k in range(120):
        own = prose(1000 + k, 17)
        rows += [(2 * k, f"{shared} {own}"), (2 * k + 1, f"{shared} {own} end{k}")]
    sets = {d: shingles(text, 3) for d, text in rows}
    links = [(a, b) for a, b in combinations(sets, 2) if 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b])]
    want = components(links, sets)
    got = minhash.near_duplicates(spark, spark.createDataFrame(rows, "doc_id bigint, text string"), 3, (85, 100)).collect()
    assert len(set(want.values())) > 100 and {x.doc_id: x.component_id for x in got} == want


def test_equal_ids_with_other_texts_stay_apart(spark):
    a, b, c = prose(11, 80), prose(12, 80), prose(13, 80)
    near = lambda t: t + " more"
    rows = [(1, a), (1, b), (2, near(a)), (3, near(b)), (4, c), (4, c), (2, c)]
    got = sorted((r.doc_id, r.component_id) for r in minhash.near_duplicates(spark, spark.createDataFrame(rows, "doc_id bigint, text string")).collect())
    assert got == [(1, 1), (1, 1), (2, 1), (2, 2), (3, 1), (4, 2), (4, 2)]
    kept = minhash.drop_near_duplicates(spark, spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    assert sorted(map(tuple, kept)) == sorted([(1, a), (1, b), (2, c)])


def test_near_duplicates_of_odd_rows(spark, odd_docs, no_docs):
    got = {(r.doc_id, r.n_shingles): r for r in minhash.near_duplicates(spark, odd_docs).collect()}
    by = {d: r for (d, _), r in got.items()}
    assert by[2].component_id == 1 and by[3].component_id == 1 and not by[2].kept and by[4].kept and by[5].kept and by[None].kept
    assert minhash.near_duplicates(spark, no_docs).count() == 0
    kept = minhash.drop_near_duplicates(spark, odd_docs)
    assert kept.columns == odd_docs.columns and sorted(map(str, (r.doc_id for r in kept.collect()))) == sorted(map(str, [1, 4, 5, None, 6, 7, 8, 9, 10, 11]))


def brute_lines(rows, t=(80, 100)):
    seen, out = [], {}
    for r in sorted(rows, key=order):
        if r.text is None:
            continue
        kept, gone, parts = [], 0, r.text.split("\n")
        for line in parts:
            s = {w for w in re.split(r"[\x20\x09-\x0d]+", line) if w}
            hit = bool(s) and any(len(s & o) * t[1] >= t[0] * len(s | o) for o in seen)
            if s:
                seen.append(s)
            gone += hit
            kept += [] if hit else [line]
        out[r.doc_id] = (len(parts), gone, "\n".join(kept))
    return out


def test_lines_are_those_of_all_pairs(spark, odd_docs, no_docs):
    for docs in (variants(spark), odd_docs.where("doc_id is not null").dropDuplicates(["doc_id"])):
        want = brute_lines(docs.collect())
        for r in lines.dedup_lines(spark, docs).collect():
            assert (r.n_lines, r.n_removed, r.text) == want.get(r.doc_id, (0, 0, None))
    got = lines.dedup_lines(spark, odd_docs)
    assert got.count() == odd_docs.count() and got.columns[:2] == ["doc_id", "lang"] and got.where("doc_id = 2 and n_removed = 1").count() == 2
    assert lines.dedup_lines(spark, no_docs).count() == 0


def test_members_of_a_settled_group_meet_no_further(spark):
    docs = spark.createDataFrame([(i, prose(1, 30) + f" own{i}") for i in range(30)], "doc_id bigint, text string")
    classes = lines.line_classes(spark, docs, (80, 100)).localCheckpoint()
    pairs = lambda settled: sum(lines.remaining_pairs(classes.withColumn("matched", (F.col("pos") > settled).cast("int")), (80, 100), k).count() for k in range(lines.PASSES))
    assert pairs(29) >= 435 and pairs(0) == 0
    assert 1 <= pairs(1) <= lines.PASSES  # the second line alone still asks


def test_lines_stay_in_the_jvm(spark, odd_docs):
    plan = lines.dedup_lines(spark, odd_docs)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan)


def brute_repeats(rows, window=20):
    seen, out = set(), {}
    for r in sorted(rows, key=order):
        w = words(r.text)
        gone = [False] * len(w)
        for i in range(len(w) - window + 1):
            k = tuple(w[i : i + window])
            if k in seen:
                gone[i : i + window] = [True] * window
            seen.add(k)
        out[r.doc_id] = (len(w), sum(gone), b" ".join(x for x, g in zip(w, gone) if not g).decode())
    return out


def test_repeats_are_those_of_all_windows(spark, odd_docs, no_docs):
    loop = " ".join(["again and again the same words come back to the start of this text"] * 12)
    more = spark.createDataFrame([(1000, loop, "x"), (1001, prose(4, 15) + " " + loop, "x")], "doc_id bigint, text string, source string")
    for docs in (variants(spark).unionByName(more), odd_docs.where("doc_id is not null").dropDuplicates(["doc_id"])):
        want = brute_repeats(docs.collect())
        got = {r.doc_id: (r.n_words, r.n_removed, r.kept_text) for r in repeats.remove_repeats(spark, docs).collect()}
        assert got == want
    assert repeats.remove_repeats(spark, odd_docs).where("doc_id = 2 and n_removed = n_words").count() == 2
    assert repeats.remove_repeats(spark, no_docs).count() == 0


def test_hot_phrases_go_window_by_window(spark):
    docs = variants(spark, 40)
    want = brute_repeats(docs.collect())
    spans = lambda hot: {(r.pos, i) for r in repeats.repeated_windows(spark, docs, hot_classes=hot).collect() for x in r.spans for i in range(x.a, x.b + 1)}
    assert spans(0) == spans(2) == spans(4000) and any(n for _, n, _ in want.values())


def test_digest_of_kept_words(spark, odd_docs):
    r = repeats.remove_repeats(spark, odd_docs).withColumn("s", F.sha2(F.col("kept_text").cast("binary"), 256)).where("doc_id = 7").first()
    assert r.s == hashlib.sha256(b"one").hexdigest()
