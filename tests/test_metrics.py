import math
from itertools import combinations

import numpy as np
import pytest

from graphschema.operators import metrics
from graphschema.operators.baselines import density
from graphschema.operators.hierarchy import depth_of
from graphschema.operators.signature import signatures


def table(spark, a, b):
    rows = {}
    for x, y in zip(a, b):
        rows[x, y] = rows.get((x, y), 0) + 1
    return spark.createDataFrame([(str(x), str(y), n) for (x, y), n in rows.items()], "a string, b string, n bigint")


def test_indices_by_hand(spark):
    a, b = [0, 0, 0, 1, 1, 1, 2], [0, 0, 1, 1, 2, 2, 2]
    ct = table(spark, a, b)
    pairs = list(combinations(range(7), 2))
    agree = sum((a[i] == a[j]) == (b[i] == b[j]) for i, j in pairs)
    assert metrics.rand_index(ct).first().value == pytest.approx(agree / len(pairs))
    joint = sum(a[i] == a[j] and b[i] == b[j] for i, j in pairs)
    one, two = sum(a[i] == a[j] for i, j in pairs), sum(b[i] == b[j] for i, j in pairs)
    e = one * two / len(pairs)
    assert metrics.adjusted_rand(ct).first().value == pytest.approx((joint - e) / ((one + two) / 2 - e))
    assert metrics.pair_prf(ct).first().precision == pytest.approx(joint / one)


def test_equal_and_unrelated_clusterings(spark):
    rng = np.random.default_rng(1)
    same = table(spark, [0, 0, 1, 1, 2], [5, 5, 6, 6, 7])
    assert metrics.adjusted_rand(same).first().value == pytest.approx(1) and metrics.adjusted_mutual_info(same).first().value == pytest.approx(1)
    other = table(spark, rng.integers(0, 5, 3000).tolist(), rng.integers(0, 4, 3000).tolist())
    assert abs(metrics.adjusted_rand(other).first().value) < 0.02 and abs(metrics.adjusted_mutual_info(other).first().value) < 0.02


def test_expected_information_by_permutations(spark):
    a, b = [0, 0, 0, 1, 1, 2], [0, 0, 1, 1, 1, 2]
    rng = np.random.default_rng(0)

    def mi(x, y):
        out = 0.0
        for u in set(x):
            for v in set(y):
                n = sum(p == u and q == v for p, q in zip(x, y))
                if n:
                    out += n / 6 * math.log(6 * n / (x.count(u) * y.count(v)))
        return out

    mean = np.mean([mi(a, list(rng.permutation(b))) for _ in range(6000)])
    assert metrics.expected_mutual_info(table(spark, a, b)).first().emi == pytest.approx(mean, abs=0.01)


def test_type_scores_without_types(spark):
    none = spark.createDataFrame([], "labels array<string>, keys array<string>")
    row = metrics.type_prf(none, none).first()
    assert row.precision is None and row.recall is None and row.f1 is None


def test_density_finds_plain_groups():
    points = np.concatenate([np.linspace(0, 0.1, 8), np.linspace(5, 5.1, 8), [20.0]])
    d = np.abs(points[:, None] - points[None])
    w = np.ones(len(points))
    label, strength = density.extract(density.spanning_tree(d, density.core_distances(d, w, 3)), w, 4)
    assert len(set(label[:8])) == 1 and len(set(label[8:16])) == 1 and label[0] != label[8] and label[16] == -1
    assert ((strength >= 0) & (strength <= 1)).all()


def test_density_on_signatures(spark, sf):
    from graphschema.sources.graphs import graph

    sig = signatures(graph(spark, sf, "g3"))
    a = {r.sig_id: r.cluster for r in density.hdbscan(sig).collect()}
    b = {r.sig_id: r.cluster for r in density.hdbscan(sig.repartition(5)).collect()}
    assert a == b and len(a) == sig.count()


def test_hdbscan_beyond_the_limit_is_that_of_all_signatures(spark, monkeypatch):
    rows = [(g * 10 + k, [f"L{g}"], [f"rare{g}x{j}" for j in range(6) if j != k], 1 + (g < 3) * 100) for g in range(8) for k in range(7)]
    sig = spark.createDataFrame(rows, "sig_id bigint, labels array<string>, keys array<string>, cnt bigint")
    for metric in ("dice", "jaccard", "hamming"):
        want = {r.sig_id: (r.cluster, r.strength) for r in density.hdbscan(sig, metric=metric).collect()}
        with monkeypatch.context() as m:
            m.setattr(density, "DENSE_LIMIT", 20)
            assert {r.sig_id: (r.cluster, r.strength) for r in density.hdbscan(sig, metric=metric).collect()} == want
    assert len({c for c, _ in want.values()} - {-1}) > 3


def test_expected_cells_equal_the_sum_of_terms():
    lg = math.lgamma
    for a, b, total in ((3, 4, 9), (50, 70, 200), (700, 900, 1500), (1, 1, 1)):
        want = 0.0
        for n in range(max(1, a + b - total), min(a, b) + 1):
            want += n / total * math.log(total * n / (a * b)) * math.exp(lg(a + 1) + lg(b + 1) + lg(total - a + 1) + lg(total - b + 1) - lg(total + 1) - lg(n + 1) - lg(a - n + 1) - lg(b - n + 1) - lg(total - a - b + n + 1))
        assert metrics.expected_cell(a, b, total) == pytest.approx(want, rel=1e-9)


def test_depth_of_chains_and_circles(spark):
    """Chains have a depth; a circle of types has none, wherever it hangs."""
    of = lambda pairs: depth_of(spark.createDataFrame(pairs, "child string, parent string")).first().depth
    assert of([("c", "b"), ("b", "a"), ("c", "a"), ("x", "a")]) == 2
    assert of([("b", "a"), ("a", "b"), ("c", "b")]) is None
    assert depth_of(spark.createDataFrame([], "child string, parent string")).first().depth == 0
