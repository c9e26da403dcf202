"""Agreement of clusterings, accuracy of types, and structural counts. Clusterings are compared at the level of weighted signatures."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .hierarchy import depth_of


def contingency(a: DataFrame, b: DataFrame, on: str = "sig_id", weight: str | None = "cnt") -> DataFrame:
    """a, b, n: nodes in every pair of clusters. a: on, cluster[, weight]; b: on, cluster."""
    both = a.select(on, F.col("cluster").alias("a"), *([weight] if weight else [])).join(b.select(on, F.col("cluster").alias("b")), on)
    return both.groupBy("a", "b").agg((F.sum(weight) if weight else F.count("*")).alias("n"))


def _pairs(n: Column) -> Column:
    n = n.cast("double")
    return n * (n - 1) / 2


def pair_counts(ct: DataFrame) -> DataFrame:
    """One row: joint (pairs together in both), first, second (together in one), every, total."""
    rows = ct.groupBy("a").agg(F.sum("n").alias("n")).agg(F.sum(_pairs(F.col("n"))).alias("first"))
    cols = ct.groupBy("b").agg(F.sum("n").alias("n")).agg(F.sum(_pairs(F.col("n"))).alias("second"))
    cells = ct.agg(F.sum(_pairs(F.col("n"))).alias("joint"), F.sum("n").alias("total"))
    return cells.join(rows).join(cols).withColumn("every", _pairs(F.col("total")))


def rand_index(ct: DataFrame) -> DataFrame:
    p = pair_counts(ct)
    return p.select(F.when(F.col("every") > 0, (F.col("every") + 2 * F.col("joint") - F.col("first") - F.col("second")) / F.col("every")).otherwise(F.lit(1.0)).alias("value"))


def adjusted_rand(ct: DataFrame) -> DataFrame:
    p = pair_counts(ct).withColumn("e", F.when(F.col("every") > 0, F.col("first") * F.col("second") / F.col("every")).otherwise(0.0))
    top, under = F.col("joint") - F.col("e"), (F.col("first") + F.col("second")) / 2 - F.col("e")
    return p.select(F.when(F.abs(under) < 1e-12, F.lit(1.0)).otherwise(top / under).alias("value"))


def _shares(ct: DataFrame) -> DataFrame:
    rows = ct.groupBy("a").agg(F.sum("n").alias("na"))
    cols = ct.groupBy("b").agg(F.sum("n").alias("nb"))
    return ct.where("n > 0").join(rows, "a").join(cols, "b").join(ct.agg(F.sum("n").alias("total")))


def _entropy(ct: DataFrame, side: str, name: str) -> DataFrame:
    total = ct.agg(F.sum("n").alias("t"))
    p = F.col("n") / F.col("t")
    return ct.groupBy(side).agg(F.sum("n").alias("n")).where("n > 0").join(total).agg(F.coalesce(-F.sum(p * F.ln(p)), F.lit(0.0)).alias(name))


def mutual_info(ct: DataFrame) -> DataFrame:
    """mi, h_a, h_b (nats), nmi (by the arithmetic mean)."""
    p = F.col("n") / F.col("total")
    mi = _shares(ct).agg(F.coalesce(F.sum(p * F.ln(F.col("n") * F.col("total") / (F.col("na").cast("double") * F.col("nb")))), F.lit(0.0)).alias("mi"))
    both = mi.join(_entropy(ct, "a", "h_a")).join(_entropy(ct, "b", "h_b"))
    mean = (F.col("h_a") + F.col("h_b")) / 2
    return both.withColumn("nmi", F.when(mean > 0, F.col("mi") / mean).otherwise(F.lit(1.0)))


_FACTORIALS = np.array([math.lgamma(k + 1) for k in range(64)])


def log_factorial(n: np.ndarray) -> np.ndarray:
    """ln n! of whole numbers: a table, and from 64 on the asymptotic series, whose error is under 1e-13 there."""
    x = np.maximum(n, 1.0)
    series = x * np.log(x) - x + 0.5 * np.log(2 * np.pi * x) + 1 / (12 * x) - 1 / (360 * x**3) + 1 / (1260 * x**5)
    return np.where(n < 64, _FACTORIALS[np.minimum(n, 63).astype(np.int64)], series)


def expected_cell(a: int, b: int, total: int, exact_limit: int = 1_000_000) -> float:
    """Expected contribution to MI of a row of a and a column of b nodes under the hypergeometric law; beyond exact_limit terms only
    those within 12 standard deviations of the mean count."""
    low, high = max(1, a + b - total), min(a, b)
    if high - low > exact_limit:
        mean = a * b / total
        sd = math.sqrt(max(1e-9, mean * (1 - a / total) * (total - b) / max(1, total - 1)))
        low, high = max(low, int(mean - 12 * sd)), min(high, int(mean + 12 * sd) + 1)
    n = np.arange(low, high + 1, dtype=np.float64)
    if not len(n):
        return 0.0
    fixed = float(log_factorial(np.array([a, b, total - a, total - b, total], float)) @ np.array([1, 1, 1, 1, -1.0]))
    p = np.exp(fixed - log_factorial(n) - log_factorial(a - n) - log_factorial(b - n) - log_factorial(total - a - b + n))
    return float((n / total * np.log(total * n / (float(a) * b)) * p).sum())


def expected_mutual_info(ct: DataFrame) -> DataFrame:
    """emi. Rows and columns of equal size are one class with a count, so cells are few; each class is summed by one Python call."""
    total = ct.agg(F.sum("n").alias("total"))
    rows = ct.groupBy("a").agg(F.sum("n").alias("na")).groupBy("na").agg(F.count("*").alias("ka"))
    cols = ct.groupBy("b").agg(F.sum("n").alias("nb")).groupBy("nb").agg(F.count("*").alias("kb"))
    cells = rows.join(cols).join(total).where("na > 0 and nb > 0")

    def expect(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            yield pd.DataFrame({"e": [ka * kb * expected_cell(int(a), int(b), int(t)) for a, ka, b, kb, t in zip(f.na, f.ka, f.nb, f.kb, f.total)]})

    return cells.select("na", "ka", "nb", "kb", "total").mapInPandas(expect, "e double").agg(F.coalesce(F.sum("e"), F.lit(0.0)).alias("emi"))


def adjusted_mutual_info(ct: DataFrame, average: str = "arithmetic") -> DataFrame:
    both = mutual_info(ct).join(expected_mutual_info(ct))
    mean = F.greatest("h_a", "h_b") if average == "max" else (F.col("h_a") + F.col("h_b")) / 2
    under = mean - F.col("emi")
    return both.select(F.when(F.abs(under) < 1e-12, F.lit(1.0)).otherwise((F.col("mi") - F.col("emi")) / under).alias("value"))


def pair_prf(ct: DataFrame) -> DataFrame:
    """precision, recall, f1 over node pairs: a is found, b is true; null where undefined."""
    p = pair_counts(ct)
    precision, recall = F.when(F.col("first") > 0, F.col("joint") / F.col("first")), F.when(F.col("second") > 0, F.col("joint") / F.col("second"))
    return _prf(p.select(precision.alias("precision"), recall.alias("recall")))


def type_prf(found: DataFrame, truth: DataFrame) -> DataFrame:
    """precision, recall, f1 over types given as columns labels, keys; an empty side gives nulls."""
    f, t = found.select("labels", "keys").distinct(), truth.select("labels", "keys").distinct()
    hit = f.intersect(t).agg(F.count("*").alias("hit"))
    both = hit.join(f.agg(F.count("*").alias("nf"))).join(t.agg(F.count("*").alias("nt")))
    return _prf(both.select(F.when(F.col("nf") > 0, F.col("hit") / F.col("nf")).alias("precision"), F.when(F.col("nt") > 0, F.col("hit") / F.col("nt")).alias("recall")))


def _prf(p: DataFrame) -> DataFrame:
    total = F.col("precision") + F.col("recall")
    return p.select("precision", "recall", F.when(total > 0, 2 * F.col("precision") * F.col("recall") / total).when(total == 0, F.lit(0.0)).alias("f1"))


def schema_characteristics(types: DataFrame, subtypes: DataFrame, edge_types: DataFrame | None = None) -> DataFrame:
    """node_types, edge_types, subtype_edges, depth: one row; subtypes has child, parent."""
    n = types.agg(F.count("*").alias("node_types"))
    e = edge_types.agg(F.count("*").alias("edge_types")) if edge_types is not None else n.select(F.lit(None).cast("bigint").alias("edge_types"))
    s = subtypes.agg(F.count("*").alias("subtype_edges"))
    return n.join(e).join(s).join(depth_of(subtypes)).select("node_types", "edge_types", "subtype_edges", "depth")


def compare_schemas(a: DataFrame, b: DataFrame) -> DataFrame:
    """metric, a, b, ratio (a / b; null where b is 0) of two rows of schema_characteristics()."""
    names = ["node_types", "edge_types", "subtype_edges", "depth"]
    long = lambda df, name: df.select(F.expr("stack(4, " + ", ".join(f"'{c}', cast({c} as bigint)" for c in names) + f") as (metric, {name})"))
    both = long(a, "a").join(long(b, "b"), "metric")
    return both.select("metric", "a", "b", F.when(F.col("b") != 0, F.col("a") / F.col("b")).alias("ratio"))
