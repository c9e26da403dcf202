"""Gaussian mixtures on weighted points: EM in NumPy for one cluster, and as DataFrame rounds for all clusters of a level at once."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.sets import gaussian_log_density
from ..lineage import cut

FLOOR = 1e-6


@dataclass
class Mixture:
    """On the axis rescaled to [0, 1]: x = (value - low) / (high - low), per feature. covariances: [k, f, f]."""

    weights: np.ndarray
    means: np.ndarray
    covariances: np.ndarray
    low: np.ndarray
    high: np.ndarray
    iterations: int = 0
    log_likelihood: float = 0.0
    history: list[float] | None = None

    def scaled(self, x: np.ndarray) -> np.ndarray:
        x = np.atleast_2d(x.T).T.astype(float)
        return (x - self.low) / np.where(self.high > self.low, self.high - self.low, 1)

    def log_densities(self, x: np.ndarray) -> np.ndarray:
        """[point, component], weights included."""
        x, f = self.scaled(x), self.means.shape[1]
        out = np.empty((len(x), len(self.weights)))
        for c, (w, m, s) in enumerate(zip(self.weights, self.means, self.covariances)):
            d = x - m
            if f == 1:
                q, log_det = d[:, 0] ** 2 / s[0, 0], np.log(s[0, 0])
            else:
                low = np.linalg.cholesky(s)
                q, log_det = (np.linalg.solve(low, d.T) ** 2).sum(0), 2 * np.log(np.diag(low)).sum()
            out[:, c] = np.log(max(w, 1e-300)) - 0.5 * (f * np.log(2 * np.pi) + log_det + q)
        return out

    def responsibilities(self, x: np.ndarray) -> np.ndarray:
        log = self.log_densities(x)
        top = log.max(1, keepdims=True)
        p = np.exp(log - top)
        return p / p.sum(1, keepdims=True)


def _regular(s: np.ndarray, floor: float) -> np.ndarray:
    """A positive definite covariance: a variance has a floor, a matrix a ridge of its size."""
    return np.maximum(s, floor) if len(s) == 1 else s + floor * np.eye(len(s))


def fit_mixture(x: np.ndarray, w: np.ndarray, k: int = 2, tol: float = 1e-6, max_iter: int = 100, floor: float = FLOOR) -> Mixture:
    """Deterministic EM: means start evenly between the smallest and the largest value, all with the pooled variance.

    x: values or rows of features; w: weights. A component that loses all weight keeps its place. Stops when the mean log-likelihood
    gains less than tol (never, if tol is 0) or after max_iter rounds.
    """
    x = np.atleast_2d(np.asarray(x, float).T).T
    w = np.asarray(w, float)
    low, high = x.min(0), x.max(0)
    z = (x - low) / np.where(high > low, high - low, 1)
    f, total = z.shape[1], w.sum()
    centre = w @ z / total
    pooled = np.einsum("p,pi,pj->ij", w, z - centre, z - centre) / total if f > 1 else np.array([[w @ (z[:, 0] - centre[0]) ** 2 / total]])
    pooled = _regular(pooled, floor)
    means = np.linspace(0, 1, k)[:, None] * np.ones(f)
    model = Mixture(np.full(k, 1 / k), means, np.repeat(pooled[None], k, 0), low, high, history=[])
    before = -np.inf
    for t in range(1, max_iter + 1):
        log = model.log_densities(x)
        top = log.max(1, keepdims=True)
        p = np.exp(log - top)
        norm = p.sum(1, keepdims=True)
        model.log_likelihood = float(w @ (np.log(norm) + top)[:, 0] / total)
        model.history.append(model.log_likelihood)
        r = w[:, None] * p / norm
        mass = r.sum(0)
        alive = mass > total * 1e-12
        model.weights = mass / total
        for c in np.flatnonzero(alive):
            m = r[:, c] @ z / mass[c]
            d = z - m
            s = np.einsum("p,pi,pj->ij", r[:, c], d, d) / mass[c]
            model.means[c], model.covariances[c] = m, _regular(s, floor)
        model.iterations = t
        if tol and model.log_likelihood - before < tol and t > 1:
            break
        before = model.log_likelihood
    return model


def predict(model: Mixture, x: np.ndarray, contiguous: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Likelier component of every point (ties: the higher mean) and responsibilities. contiguous: 1-D halves cut between the means instead."""
    r = model.responsibilities(x)
    order = np.argsort(model.means.sum(1), kind="stable")[::-1]
    side = order[np.argmax(r[:, order] >= r.max(1, keepdims=True) - 1e-12, axis=1)]
    if contiguous and model.means.shape[1] == 1:
        z, mids = model.scaled(x)[:, 0], np.sort(model.means[:, 0])
        side = np.argsort(model.means[:, 0])[np.searchsorted((mids[1:] + mids[:-1]) / 2, z, side="left")]
    return side, r


def bic(model: Mixture, total: float) -> float:
    k, f = model.means.shape
    free = k - 1 + k * f + k * f * (f + 1) / 2
    return free * np.log(max(total, 2)) - 2 * total * model.log_likelihood


def choose_k(x: np.ndarray, w: np.ndarray, most: int = 5) -> int:
    """Number of components with the least BIC, up to the number of distinct points."""
    distinct = len(np.unique(np.atleast_2d(np.asarray(x).T).T, axis=0))
    return min(range(2, max(2, min(most, distinct)) + 1), key=lambda k: bic(fit_mixture(x, w, k), float(np.sum(w))))


def level_em(points: DataFrame, rounds: int, tol: float = 0.0, floor: float = FLOOR) -> DataFrame:
    """EM with two components for every cluster of a level at once: points cluster, x (in [0, 1]), cnt -> cluster, w1, m1, v1, m2, v2, it (rounds).

    Each round is one aggregation by cluster; a task sends one partial row for each cluster, so a cluster that holds most points is
    spread over all tasks. A cluster whose mean log-likelihood gains less than tol keeps its mixture, as in fit_mixture(). Lineage is cut every five rounds by a table in the shared folder.
    """
    x, c = F.col("x"), F.col("cnt").cast("double")
    first = points.groupBy("cluster").agg(F.sum(c).alias("n"), F.sum(c * x).alias("sx"), F.sum(c * x * x).alias("sxx"))
    pooled = F.greatest(F.lit(floor), F.col("sxx") / F.col("n") - F.pow(F.col("sx") / F.col("n"), F.lit(2.0)))
    state = first.select("cluster", F.lit(0.5).alias("w1"), F.lit(0.0).alias("m1"), pooled.alias("v1"), F.lit(1.0).alias("m2"), pooled.alias("v2"), F.lit(-1e300).alias("ll"), F.lit(False).alias("done"), F.lit(0).alias("it"))
    kept = ["w1", "m1", "v1", "m2", "v2", "ll", "done", "it"]
    for t in range(1, rounds + 1):
        near = F.ln("w1") + gaussian_log_density(x, F.col("m1"), F.col("v1"))
        far = F.ln(1 - F.col("w1")) + gaussian_log_density(x, F.col("m2"), F.col("v2"))
        both = points.join(state, "cluster").withColumn("near", near).withColumn("far", far).withColumn("r", 1 / (1 + F.exp(F.col("far") - F.col("near"))))
        gain = F.sum(c * (F.greatest("near", "far") + F.log1p(F.exp(-F.abs(F.col("near") - F.col("far"))))))
        sums = [F.sum(c).alias("n"), gain.alias("gain")]
        for name, share in (("1", F.col("r")), ("2", 1 - F.col("r"))):
            sums += [F.sum(c * share).alias("n" + name), F.sum(c * share * x).alias("sx" + name), F.sum(c * share * x * x).alias("sxx" + name)]
        part = both.groupBy("cluster", *kept).agg(*sums)
        mean = lambda k: F.col(f"sx{k}") / F.greatest(F.col(f"n{k}"), F.lit(1e-300))
        spread = lambda k: F.greatest(F.lit(floor), F.col(f"sxx{k}") / F.greatest(F.col(f"n{k}"), F.lit(1e-300)) - mean(k) * mean(k))
        now = F.col("gain") / F.col("n")
        new = {"w1": F.col("n1") / F.col("n"), "m1": mean("1"), "v1": spread("1"), "m2": mean("2"), "v2": spread("2"), "ll": now, "done": F.lit(bool(tol and t > 1)) & (now - F.col("ll") < tol), "it": F.col("it") + 1}
        state = part.select("cluster", *[F.when(F.col("done"), F.col(k)).otherwise(v).alias(k) for k, v in new.items()])
        if t % 5 == 0 and t < rounds:
            state = cut(state)
            if tol and state.where(~F.col("done")).isEmpty():
                break
    return state.select("cluster", "w1", "m1", "v1", "m2", "v2", "it")


def mllib_mixture(values: DataFrame, k: int = 2, seed: int = 1):
    """Spark ML's own mixture on un-aggregated values (column x): a comparator only, as it needs a row for each node to split."""
    from pyspark.ml.clustering import GaussianMixture
    from pyspark.ml.functions import array_to_vector

    vectors = values.select(array_to_vector(F.array(F.col("x").cast("double"))).alias("features"))
    return GaussianMixture(k=k, seed=seed, maxIter=100).fit(vectors)
