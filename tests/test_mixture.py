import numpy as np
import pytest

from graphschema.operators.mixture import choose_k, fit_mixture, predict


@pytest.mark.parametrize("weights", [(1, 1), (257, 14743), (1, 10**9)])
def test_two_atoms_end_on_the_atoms(weights):
    m = fit_mixture([0.6, 2 / 3], weights, tol=0, max_iter=100)
    assert np.allclose(np.sort(m.means[:, 0]), [0, 1], atol=1e-6)
    side, r = predict(m, np.array([0.6, 2 / 3]))
    assert side[0] != side[1] and np.allclose(r.sum(1), 1)


def test_known_rounds_of_three_atoms():
    m = fit_mixture([0.8, 0.888889, 1.0], [39, 75, 52], tol=0, max_iter=30)
    assert m.weights[0] == pytest.approx(0.686759, abs=2e-5)
    assert m.means[:, 0] == pytest.approx([0.292410, 1.0], abs=2e-5)
    assert m.covariances[:, 0, 0] == pytest.approx([0.044467, 1e-6], abs=2e-5)
    side, _ = predict(m, np.array([0.8, 0.888889, 1.0]))
    assert side[0] == side[1] != side[2]


def test_likelihood_never_falls_and_weights_are_repeats():
    rng = np.random.default_rng(0)
    x, w = np.round(rng.random(20), 2), rng.integers(1, 9, 20)
    m = fit_mixture(x, w, tol=0, max_iter=60)
    assert (np.diff(m.history) > -1e-9).all()
    long = fit_mixture(np.repeat(x, w), np.ones(w.sum()), tol=0, max_iter=60)
    assert np.allclose(m.means, long.means) and np.allclose(m.weights, long.weights)
    scaled = fit_mixture(3 * x - 7, w, tol=0, max_iter=60)
    assert np.allclose(m.means, scaled.means)


def test_two_features_and_more_components():
    x = np.array([[0, 0], [0.1, 0], [1, 1], [0.9, 1], [0, 1], [0.05, 0.95]])
    side, _ = predict(fit_mixture(x, np.ones(6), 2, 0, 50), x)
    assert side[0] == side[1] and side[2] == side[3] and side[0] != side[2]
    assert 2 <= choose_k(np.array([0.0, 0.5, 1.0]), np.array([50, 50, 50]), 5) <= 3


def test_level_rounds_equal_the_kernel(spark):
    from graphschema.operators.mixture import level_em

    rows = [("a", 0.0, 39), ("a", 0.444445, 75), ("a", 1.0, 52), ("b", 0.0, 5), ("b", 1.0, 7)]
    got = {r.cluster: r for r in level_em(spark.createDataFrame(rows, "cluster string, x double, cnt bigint"), 12).collect()}
    for c in "ab":
        m = fit_mixture([r[1] for r in rows if r[0] == c], [r[2] for r in rows if r[0] == c], tol=0, max_iter=12)
        assert [got[c].w1, got[c].m1, got[c].m2, got[c].v1, got[c].v2] == pytest.approx([m.weights[0], *m.means[:, 0], *m.covariances[:, 0, 0]], abs=1e-9)


def test_features_on_a_line_have_a_regular_covariance():
    x = np.array([[0.0, 0.0], [0.5, 0.5], [1.0, 1.0]])
    m = fit_mixture(x, np.array([5.0, 1.0, 4.0]), 2)
    side, r = predict(m, x)
    assert side[0] != side[2] and np.isfinite(m.log_likelihood) and np.allclose(r.sum(1), 1)
    three = fit_mixture(np.concatenate([x, x[:, :1]], 1), np.ones(3), 2)
    assert all(np.linalg.eigvalsh(c).min() > 0 for c in three.covariances)
