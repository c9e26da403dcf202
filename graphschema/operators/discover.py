"""Mixture-split discovery: every label's cluster of signatures is split in two by a mixture over similarities, again and again."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import DiscoveryResult, PropertyGraph
from .mixture import choose_k, fit_mixture, predict
from .signature import checked, root_clusters, signatures

SPLITS = (
    "root string, cluster_id string, parent_id string, depth int, n_used int, n_sigs int, cnt bigint, reason string, iterations int, weights array<double>, means array<double>, variances array<double>, "
    "sigs array<bigint>, labels_union array<string>, labels_common array<string>, keys_all array<string>, keys_any array<string>"
)
MEMBERS = "root string, cluster_id string, sig_id bigint, weight double, similarity double"


@dataclass(frozen=True)
class Options:
    """n: most frequent keys in a reference type. n_policy: fixed, or auto (the least n from there on that tells any two apart). k: components of a split, or 0 to
    choose by BIC. features: dice (one value), dice_split (labels and keys apart). use: what is compared. similarity: dice, jaccard, overlap, weighted
    (Dice with inverse document frequencies). exact_leaf: a cluster that no similarity splits goes on by exact signature. contiguous: cut at a threshold.
    parent_from: what a split cluster's type has for keys: those common to its members (keys), or, as the algorithm's listing literally says, the labels that both halves have, or
    the reference type's keys if they have none in common (labels)."""

    n: int = 2
    n_policy: str = "fixed"
    k: int = 2
    features: str = "dice"
    use: tuple[str, ...] = ("labels", "keys")
    similarity: str = "dice"
    exact_leaf: bool = False
    contiguous: bool = False
    max_depth: int = 64
    min_size: int = 1
    tol: float = 1e-6
    max_iter: int = 100
    unlabeled: str = "bucket"
    parent_from: str = "keys"


@dataclass
class Root:
    """Incidence of one root's signatures, and how to compare them."""

    labels: np.ndarray
    keys: np.ndarray
    weights: np.ndarray
    label_names: list[str]
    key_names: list[str]
    options: Options
    idf: np.ndarray = field(default_factory=lambda: np.zeros(0))

    def reference(self, rows: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """All labels of the cluster; its n most frequent keys, ties by name (columns are in name order)."""
        count = self.weights[rows] @ self.keys[rows]
        first = np.lexsort((np.arange(len(count)), -count))[:n]
        keys = np.zeros(self.keys.shape[1], bool)
        keys[first[count[first] > 0]] = True
        return self.labels[rows].any(0), keys

    def _similar(self, a: np.ndarray, b: np.ndarray, weight: np.ndarray) -> np.ndarray:
        both, left, right = (a & b) @ weight, a @ weight, float(b @ weight)
        kind = self.options.similarity
        if kind == "jaccard":
            top, under = both, left + right - both
        elif kind == "overlap":
            top, under = both, np.minimum(left, right)
        else:
            top, under = 2 * both, left + right
        return np.where(under > 0, top / np.where(under > 0, under, 1), 1.0)

    def similarity(self, rows: np.ndarray, n: int) -> np.ndarray:
        """[signature, feature]"""
        ref_labels, ref_keys = self.reference(rows, n)
        parts = []
        if "labels" in self.options.use:
            parts.append((self.labels[rows], ref_labels))
        if "keys" in self.options.use:
            parts.append((self.keys[rows], ref_keys))
        weight = [np.ones(len(ref)) if self.options.similarity != "weighted" else self.idf[: len(ref)] if ref is ref_labels else self.idf[len(ref_labels) :] for _, ref in parts]
        if self.options.features == "dice_split":
            return np.stack([self._similar(a, b, w) for (a, b), w in zip(parts, weight)], 1)
        return self._similar(np.concatenate([a for a, _ in parts], 1), np.concatenate([b for _, b in parts]), np.concatenate(weight))[:, None]


def cluster_id(sigs: np.ndarray) -> str:
    """A name by content: a cluster is the set of its signatures, in whatever root it comes up."""
    return hashlib.sha1(",".join(sorted(str(int(x)) for x in sigs)).encode()).hexdigest()[:20]


def split_root(name: str, sig_ids: np.ndarray, labels: list[list[str]], keys: list[list[str]], counts: np.ndarray, options: Options) -> tuple[list[tuple], list[tuple]]:
    """All splits of one root, with a work list instead of recursion; signatures in the order of their ids, so results don't depend on partitioning."""
    order = np.argsort(sig_ids)
    sig_ids, counts = np.asarray(sig_ids)[order], np.asarray(counts, float)[order]
    labels, keys = [list(labels[i]) for i in order], [list(keys[i]) for i in order]
    label_names, key_names = sorted({x for s in labels for x in s}), sorted({x for s in keys for x in s})

    def incidence(sets: list[list[str]], names: list[str]) -> np.ndarray:
        at = {x: k for k, x in enumerate(names)}
        out = np.zeros((len(sets), len(names)), bool)
        for r, s in enumerate(sets):
            out[r, [at[x] for x in s]] = True
        return out

    root = Root(incidence(labels, label_names), incidence(keys, key_names), counts, label_names, key_names, options)
    if options.similarity == "weighted":
        root.idf = np.log1p(counts.sum() / np.maximum(1, counts @ np.concatenate([root.labels, root.keys], 1)))
    pick = lambda names, mask: [names[i] for i in np.flatnonzero(mask)]
    splits: list[tuple] = []
    members: list[tuple] = []
    known: set[str] = set()
    work: list[tuple[np.ndarray, str | None, int, np.ndarray]] = [(np.arange(len(sig_ids)), None, 0, np.ones(len(sig_ids)))]
    while work:
        rows, parent, depth, share = work.pop()
        own = cluster_id(sig_ids[rows])
        known.add(own)
        n, d, halves, reason, model = options.n, None, [], "", None
        if len(rows) == 1:
            reason = "one signature"
        elif depth >= options.max_depth:
            reason = "depth"
        elif counts[rows].sum() < options.min_size:
            reason = "size"
        else:
            d = root.similarity(rows, n)
            while options.n_policy == "auto" and n < len(key_names) and len(np.unique(np.round(d, 12), axis=0)) == 1:
                n += 1
                d = root.similarity(rows, n)
            if len(np.unique(np.round(d, 12), axis=0)) == 1:
                if options.exact_leaf:
                    halves, reason = [(np.array([r]), np.ones(1)) for r in rows], "exact"
                else:
                    reason = "equal similarities"
            else:
                k = options.k or choose_k(d, counts[rows])
                model = fit_mixture(d, counts[rows], k, options.tol, options.max_iter)
                side, r = predict(model, d, options.contiguous)
                halves = [(rows[side == c], share[side == c] * r[side == c, c]) for c in range(k) if (side == c).any()]
                reason = "split"
                if len(halves) < 2:
                    halves = [(np.array([r]), np.ones(1)) for r in rows] if options.exact_leaf else []
                    reason = "exact" if halves else "one side empty"
        keys_all = pick(key_names, root.keys[rows].all(0))
        if reason == "split" and options.parent_from == "labels":
            keys_all = pick(label_names, np.logical_and.reduce([root.labels[h].any(0) for h, _ in halves])) or pick(key_names, root.reference(rows, n)[1])
        fitted = ([float(x) for x in model.weights], [float(x) for x in model.means[:, 0]], [float(x) for x in model.covariances[:, 0, 0]]) if model else ([], [], [])
        splits.append((name, own, parent, depth, n, len(rows), int(counts[rows].sum()), reason, model.iterations if model else 0, *fitted, [int(x) for x in sig_ids[rows]], pick(label_names, root.labels[rows].any(0)), pick(label_names, root.labels[rows].all(0)), keys_all, pick(key_names, root.keys[rows].any(0))))
        if not halves:
            value = d[:, 0] if d is not None else np.ones(len(rows))
            members += [(name, own, int(sig_ids[r]), float(s), float(v)) for r, s, v in zip(rows, share, value)]
        for part, weight in reversed(halves):
            if cluster_id(sig_ids[part]) not in known:
                work.append((part, own, depth + 1, weight))
    return splits, members


def discover(g: PropertyGraph | DataFrame, backend: str = "local", local_limit: int = 50_000, **options) -> DiscoveryResult:
    """Splits every label's signatures; g is a graph or its histogram.

    One pass over the nodes makes the histogram; the recursion then runs inside one task for each root. Roots with more than local_limit signatures,
    or all with backend="level", are split level by level with DataFrame rounds instead: the same splits, for the options that
    split_levels() knows; others raise an error, and need a larger local_limit.
    """
    chosen = Options(**options)
    sig = checked(signatures(g) if isinstance(g, PropertyGraph) else g)
    roots = root_clusters(sig, chosen.unlabeled)
    if backend not in ("local", "level"):
        raise ValueError("backend is local or level")
    if backend == "level":
        from .levels import split_levels

        return split_levels(sig, roots, chosen)
    large = roots.groupBy("root").agg(F.count("*").alias("n")).where(F.col("n") > local_limit).select("root")
    some = not large.isEmpty()
    small = roots.join(large, "root", "left_anti") if some else roots
    both = small.groupBy("root").applyInPandas(lambda pdf: _split_frame(pdf, chosen), f"{SPLITS}, m_sig array<bigint>, m_weight array<double>, m_similarity array<double>").cache()
    members = both.select("root", "cluster_id", F.explode(F.arrays_zip("m_sig", "m_weight", "m_similarity")).alias("m"))
    members = members.select("root", "cluster_id", F.col("m.m_sig").alias("sig_id"), F.col("m.m_weight").alias("weight"), F.col("m.m_similarity").alias("similarity"))
    splits = both.drop("m_sig", "m_weight", "m_similarity")
    if some:
        from .levels import split_levels

        rest = split_levels(sig, roots.join(large, "root", "left_semi"), chosen)
        splits, members = splits.unionByName(rest.splits), members.unionByName(rest.members)
    return DiscoveryResult(sig, splits, members, vars(chosen) | {"backend": backend})


def _split_frame(pdf: pd.DataFrame, options: Options) -> pd.DataFrame:
    splits, members = split_root(pdf.root.iloc[0], pdf.sig_id.to_numpy(), list(pdf.labels), list(pdf["keys"]), pdf.cnt.to_numpy(), options)
    own: dict[str, tuple[list, list, list]] = {}
    for _, cluster, sig, weight, value in members:
        for out, x in zip(own.setdefault(cluster, ([], [], [])), (sig, weight, value)):
            out.append(x)
    names = [x.strip().split(" ")[0] for x in SPLITS.split(",")] + ["m_sig", "m_weight", "m_similarity"]
    return pd.DataFrame([(*s, *own.get(s[1], ([], [], []))) for s in splits], columns=names)


def counters(result: DiscoveryResult) -> DataFrame:
    """One row: roots, clusters, fits, EM iterations, deepest split, unresolved leaves, signatures."""
    leaf = F.col("reason").isin("equal similarities", "one side empty", "depth", "size") & (F.col("n_sigs") > 1)
    return result.splits.agg(
        F.count_distinct("root").alias("roots"),
        F.count_distinct("cluster_id").alias("clusters"),
        F.count_if(F.col("iterations") > 0).alias("fits"),
        F.sum("iterations").alias("iterations"),
        F.max("depth").alias("depth"),
        F.max("n_used").alias("n_used"),
        F.count_if(leaf).alias("unresolved"),
    ).join(result.signatures.agg(F.count("*").alias("signatures")))


def split_once(sig: DataFrame, n: int, rounds: int = 30) -> DataFrame:
    """root, side (low, high), sigs, cnt, keys (common to the side) after one split of every root with more than one similarity."""

    def once(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("dice", kind="stable")
        d, w = pdf.dice.to_numpy(float), pdf.cnt.to_numpy(float)
        # one weighted point for each distinct similarity: the fit is the same and sums have a fixed order
        at, where = np.unique(np.round(d, 12), return_inverse=True)
        if len(at) < 2:
            return pd.DataFrame(columns=["root", "side", "sigs", "cnt", "keys"], dtype=object)
        side, _ = predict(fit_mixture(at, np.bincount(where, w), 2, 0.0, rounds), at)
        high = side[where] == side[-1]
        out = []
        for name, mask in (("low", ~high), ("high", high)):
            part = pdf[mask]
            if len(part):
                common = sorted(set.intersection(*[set(k) for k in part["keys"]]))
                out.append((pdf.root.iloc[0], name, len(part), int(part.cnt.sum()), common))
        return pd.DataFrame(out, columns=["root", "side", "sigs", "cnt", "keys"])

    from .profile import similarities

    return similarities(root_clusters(sig), n).select("root", "keys", "cnt", "dice").groupBy("root").applyInPandas(once, "root string, side string, sigs bigint, cnt bigint, keys array<string>")


def exact_types(sig: DataFrame) -> DataFrame:
    """One type for each distinct pair of sets: the finest answer, and the truth that nodes' own rules give."""
    return sig.select("labels", "keys", "cnt")

