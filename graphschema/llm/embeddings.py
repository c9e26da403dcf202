"""Near-duplicate vectors: codes by iterative quantisation, multi-index Hamming tables, and a rerank with the vectors themselves."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import connected_components, materialise

BITS = 64
PARTS = (16, 21, 32)  # bits of a table's key
PER_KEY = 4
MISSED = 3e-5
FAR_MEAN = 0.2


@dataclass(frozen=True)
class Layout:
    """part: bits of a table's key, so many that a key has few classes; rotations: codes of BITS bits, for so many tables that few pairs are missed by all; most_bits: bits in which a pair may differ."""

    part: int
    rotations: int
    most_bits: int

    @property
    def per_code(self) -> int:
        return BITS // self.part

    @property
    def tables(self) -> int:
        return self.rotations * self.per_code


def layout(classes: int, least: float) -> Layout:
    """For the number of classes in the largest group of equal label and dimension, and the least cosine: a bit differs with the chance angle / pi."""
    part = next((p for p in PARTS if classes <= PER_KEY << p), PARTS[-1])
    flip = float(np.arccos(min(1.0, max(-1.0, least))) / np.pi)
    hit = min(1 - 1e-9, (1 - flip) ** part + part * flip * (1 - flip) ** (part - 1))
    rotations = max(1, -(-int(np.ceil(np.log(MISSED) / np.log(1 - hit))) // (BITS // part)))
    bits = rotations * BITS
    return Layout(part, rotations, int(np.ceil(bits * flip + 8 * np.sqrt(bits * flip * (1 - flip)))))


@dataclass
class Quantiser:
    mean: np.ndarray
    planes: np.ndarray  # [dimension, rotations * BITS]

    def codes(self, unit: np.ndarray) -> np.ndarray:
        """One signed 64-bit code for each rotation and row."""
        bits = (unit - self.mean) @ self.planes > 0
        return np.packbits(bits, axis=1, bitorder="little").view("<i8")


def fit_quantiser(unit: np.ndarray, rotations: int = 2, rounds: int = 40, seed: int = 3) -> Quantiser:
    """Principal axes of a sample, then rotations that bring each projection near its sign pattern (balanced, hardly correlated bits).

    Fewer dimensions than BITS take several rotations for one code. Without rows the rotations stay random. Vectors whose mean lies far from the origin
    are not centred: then the mean would be most of each vector, and what is left of two near ones need not be near.
    """
    rng = np.random.default_rng(seed)
    d = unit.shape[1]
    mean = unit.mean(0) if len(unit) else np.zeros(d)
    if np.linalg.norm(mean) > FAR_MEAN:
        mean = np.zeros(d)
    centred = unit - mean
    values, axes = np.linalg.eigh(centred.T @ centred / max(1, len(unit)) + 1e-12 * np.eye(d))
    axes = axes[:, np.argsort(values)[::-1][: min(d, BITS)]]
    flat = centred @ axes
    planes = []
    while sum(p.shape[1] for p in planes) < rotations * BITS:
        turn, _ = np.linalg.qr(rng.standard_normal((axes.shape[1], axes.shape[1])))
        for _ in range(rounds if len(unit) else 0):
            u, _, v = np.linalg.svd(np.sign(flat @ turn).T @ flat)
            turn = v.T @ u.T
        planes.append(axes @ turn)
    return Quantiser(mean, np.concatenate(planes, 1)[:, : rotations * BITS])


def code_rows(column: pa.ListArray, quantisers: dict[int, Quantiser], rotations: int) -> np.ndarray:
    """Codes of every row, by the quantiser of its dimension; dimensions that the sample lacks have random rotations."""
    sizes, starts = np.diff(column.offsets.to_numpy()), column.offsets.to_numpy()[:-1] - column.offsets[0].as_py()
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    out = np.zeros((len(sizes), rotations), np.int64)
    for d in np.unique(sizes).tolist():
        at = np.flatnonzero(sizes == d)
        rows = flat[starts[at][:, None] + np.arange(d)]
        if d not in quantisers:
            quantisers[d] = fit_quantiser(np.zeros((0, d)), rotations)
        out[at] = quantisers[d].codes(rows / np.linalg.norm(rows, axis=1, keepdims=True))
    return out


def usable(vectors: DataFrame) -> DataFrame:
    """vec_id, label, embedding (double) of vectors that may link: none null, zero or with null or non-finite components."""
    e = F.col("embedding").cast("array<double>")
    fine = F.forall(e, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(e, lambda x: x != 0)
    rows = vectors.select(F.col("vec_id").cast("bigint").alias("vec_id"), F.col("label").alias("label"), e.alias("embedding"))
    return rows.where(F.col("vec_id").isNotNull() & F.col("label").isNotNull() & F.coalesce(fine, F.lit(False)))


def candidates(classes: DataFrame, quantisers: dict[int, Quantiser], plan: Layout) -> DataFrame:
    """Pairs a < b of classes with equal label and dimension whose codes agree up to one bit in some table, each once."""
    names = [f"c{k}" for k in range(plan.rotations)]

    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            codes = code_rows(batch.column(2), quantisers, plan.rotations)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *(pa.array(codes[:, k].copy()) for k in range(plan.rotations))], ["rep", "grp", *names])

    group = F.xxhash64("label", F.size("embedding"))
    coded = classes.select("rep", group.alias("grp"), "embedding").mapInArrow(code, "rep bigint, grp bigint, " + ", ".join(f"{c} bigint" for c in names))
    mask = (1 << plan.part) - 1
    key = lambda c, t: F.shiftrightunsigned(F.col(c), plan.part * (t % plan.per_code)).bitwiseAND(F.lit(mask).cast("bigint"))
    parts = F.posexplode(F.array(*[key(names[t // plan.per_code], t) for t in range(plan.tables)])).alias("t", "k")
    stored = coded.select("rep", "grp", *names, parts)
    flips = F.explode(F.array(*[F.lit(x).cast("bigint") for x in (0, *(1 << b for b in range(plan.part)))])).alias("flip")
    asked = stored.select(F.col("rep").alias("q"), F.col("grp").alias("q_grp"), F.col("t").alias("q_t"), *[F.col(c).alias(f"q_{c}") for c in names], "k", flips)
    asked = asked.withColumn("k", F.col("k").bitwiseXOR(F.col("flip"))).drop("flip").withColumnRenamed("k", "q_k")
    met = stored.join(asked, (F.col("grp") == F.col("q_grp")) & (F.col("t") == F.col("q_t")) & (F.col("k") == F.col("q_k")) & (F.col("rep") < F.col("q")))
    differ = [F.col(c).bitwiseXOR(F.col(f"q_{c}")) for c in names]
    near = F.lit(False)
    for t in range(plan.tables - 1):  # tables before this one have not found the pair yet
        part = F.bit_count(F.shiftrightunsigned(differ[t // plan.per_code], plan.part * (t % plan.per_code)).bitwiseAND(F.lit(mask).cast("bigint")))
        near = near | ((F.col("t") > t) & (part <= 1))
    return met.where(sum((F.bit_count(x) for x in differ), F.lit(0)) <= plan.most_bits).where(~near).select(F.col("rep").alias("a"), F.col("q").alias("b"))


def reranked(pairs: DataFrame, classes: DataFrame, least: float) -> DataFrame:
    """Pairs with cosine >= least in double precision: a, b, cosine."""
    own = classes.select("rep", "embedding")
    joined = pairs.join(own.select(F.col("rep").alias("a"), F.col("embedding").alias("ea")), "a").join(own.select(F.col("rep").alias("b"), F.col("embedding").alias("eb")), "b")

    def rerank(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ends = batch.column(2).offsets.to_numpy()
            x, y = (batch.column(k).flatten().to_numpy(zero_copy_only=False) for k in (2, 3))
            at = (ends[:-1] - ends[0]).astype(np.int64)
            total = (lambda v: np.add.reduceat(v, at) if len(at) else np.zeros(0))
            cosine = total(x * y) / np.sqrt(total(x * x)) / np.sqrt(total(y * y))
            keep = pa.array(cosine >= least)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(keep), batch.column(1).filter(keep), pa.array(cosine).filter(keep)], ["a", "b", "cosine"])

    return joined.select("a", "b", "ea", "eb").mapInArrow(rerank, "a bigint, b bigint, cosine double")


def near_vectors(spark: SparkSession, vectors: DataFrame, least: float = 0.98, max_fit: int = 20_000) -> DataFrame:
    """vec_id, n_links, component_id, kept for every row of vectors.

    Links join vectors with equal non-null labels and cosine >= least; those that usable() leaves out, and null ids, link with nothing.
    Equal vectors of one label are one class with a count, so copies and repeated rows make no pairs. Quantisers, one for each dimension, are fitted on at most max_fit classes (first by a
    hash); every class is indexed, in tables whose keys widen with the number of classes. A pair at the threshold is missed by all tables with a chance of about 3 in 100,000.
    Rows with equal vec_id each have their own row, with the most links and the smallest component of the vectors of that id. An empty table gives no rows; other columns are ignored.
    """
    rows = usable(vectors).distinct()
    member = materialise(spark, rows, "vectors")
    classes = materialise(spark, member.groupBy("label", "embedding").agg(F.min("vec_id").alias("rep"), F.count("*").alias("copies")), "classes")
    sample = classes.select("embedding").orderBy(F.xxhash64("rep"), "rep").limit(max_fit).collect()  # max_fit at most
    out = vectors.select(F.col("vec_id").cast("bigint").alias("vec_id"))
    if not sample:
        return out.select("vec_id", F.lit(0).cast("bigint").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    most = classes.groupBy("label", F.size("embedding")).agg(F.count("*").alias("n")).agg(F.max("n")).first()[0]
    plan, quantisers = layout(most, least), {}
    for d in sorted({len(r.embedding) for r in sample}):
        fitted = np.array([r.embedding for r in sample if len(r.embedding) == d])
        quantisers[d] = fit_quantiser(fitted / np.linalg.norm(fitted, axis=1, keepdims=True), plan.rotations)
    links = materialise(spark, reranked(candidates(classes, quantisers, plan), classes, least), "links")
    size = classes.select(F.col("rep").alias("r"), "copies")
    ends = links.select(F.col("a").alias("rep"), F.col("b").alias("r")).unionByName(links.select(F.col("b").alias("rep"), F.col("a").alias("r")))
    degree = ends.join(size, "r").groupBy("rep").agg(F.sum("copies").alias("others"))
    parts = connected_components(spark, links.select("a", "b")).withColumnRenamed("id", "rep")
    known = classes.join(degree, "rep", "left").join(parts, "rep", "left")
    known = known.select(F.col("label").alias("k_label"), F.col("embedding").alias("k_embedding"), (F.col("copies") - 1 + F.coalesce("others", F.lit(0))).alias("n_links"), F.coalesce("component_id", "rep").alias("component_id"))
    found = member.join(known, (F.col("label") == F.col("k_label")) & (F.col("embedding") == F.col("k_embedding"))).groupBy(F.col("vec_id").alias("f_id")).agg(F.max("n_links").alias("n_links"), F.min("component_id").alias("component_id"))
    joined = out.join(found, out.vec_id == found.f_id, "left")
    component = F.coalesce("component_id", "vec_id")
    return joined.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("bigint").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(True)).alias("kept"))


#: DuckDB: all pairs of one label, then the smallest reachable id.
ORACLE_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND vec_id IS NOT NULL),
n AS (SELECT vec_id, label, e, sqrt(list_dot_product(e, e)) AS norm FROM v),
p AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM n a JOIN n b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE a.norm > 0 AND b.norm > 0 AND list_dot_product(a.e, b.e) / a.norm / b.norm >= 0.98),
r AS (SELECT a, b FROM p UNION SELECT r.a, p.b FROM r JOIN p ON r.b = p.a)
SELECT vec_id, coalesce((SELECT count(*) FROM p WHERE p.a = vec_id), 0)::BIGINT AS n_links,
       least(vec_id, coalesce((SELECT min(b) FROM r WHERE r.a = vec_id), vec_id)) AS component_id,
       vec_id <= coalesce((SELECT min(b) FROM r WHERE r.a = vec_id), vec_id) AS kept
FROM embeddings
"""
