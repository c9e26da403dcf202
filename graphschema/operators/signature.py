"""The signature histogram: nodes with equal labels and keys are one weighted point, so all later work is free of the graph's size."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..lineage import cut
from ..model import PropertyGraph

UNLABELLED = "<unlabelled>"


def signature_id() -> Column:
    return F.xxhash64("labels", "keys")


def signatures(g: PropertyGraph) -> DataFrame:
    """sig_id, labels, keys, cnt. Grouping is on the sets themselves, so equal hashes never merge signatures; partial aggregation leaves at most
    one row for each signature and task to the only shuffle."""
    return g.nodes.groupBy("labels", "keys").agg(F.count("*").alias("cnt")).select(signature_id().alias("sig_id"), "labels", "keys", "cnt")


def kept_nodes(g: PropertyGraph) -> PropertyGraph:
    """The graph with its nodes written once (ids and two sets): for runs that need the histogram and joins of single nodes, so sources are scanned once."""
    return replace(g, nodes=cut(g.nodes))


def checked(sig: DataFrame) -> DataFrame:
    """The histogram, cached; raises if two signatures share an id (then ids must come from a longer hash)."""
    sig = sig.cache()
    n, ids = sig.agg(F.count("*"), F.count_distinct("sig_id")).first()
    if n != ids:
        raise ValueError("two signatures share a 64-bit id")
    return sig


def with_sig_id(nodes: DataFrame) -> DataFrame:
    """Adds sig_id map-side, without a join."""
    return nodes.withColumn("sig_id", signature_id())


def root_clusters(sig: DataFrame, unlabeled: str = "bucket") -> DataFrame:
    """root, sig_id, labels, keys, cnt: a signature for each of its labels; without labels in a bucket of its own, or left out ("skip")."""
    if unlabeled == "skip":
        return sig.select(F.explode("labels").alias("root"), "*")
    if unlabeled != "bucket":
        raise ValueError("unlabeled is bucket or skip")
    return sig.select(F.explode_outer("labels").alias("root"), "*").withColumn("root", F.coalesce("root", F.lit(UNLABELLED)))


def merge_signatures(old: DataFrame, delta: DataFrame, sign: int = 1) -> DataFrame:
    """Histogram after adding (sign = 1) or taking away (-1) another one; signatures that no node has any more go."""
    both = old.select("labels", "keys", "cnt").unionByName(delta.select("labels", "keys", (F.col("cnt") * sign).alias("cnt")))
    return both.groupBy("labels", "keys").agg(F.sum("cnt").alias("cnt")).where("cnt <> 0").select(signature_id().alias("sig_id"), "labels", "keys", "cnt")


def changed_roots(old: DataFrame, new: DataFrame) -> DataFrame:
    """Roots whose histogram differs: only these need clustering again."""
    a, b = (root_clusters(x).select("root", "sig_id", "cnt") for x in (old, new))
    return a.exceptAll(b).unionByName(b.exceptAll(a)).select("root").distinct()


def rare_keys_folded(sig: DataFrame, least: float) -> tuple[DataFrame, DataFrame]:
    """Bounds signatures of free-form keys: keys on a smaller share of all nodes than `least` leave the signature for a side table (key, cnt)."""
    total = sig.agg(F.sum("cnt").alias("total"))
    per_key = sig.select(F.explode("keys").alias("key"), "cnt").groupBy("key").agg(F.sum("cnt").alias("cnt")).join(F.broadcast(total))
    rare = per_key.where(F.col("cnt") < least * F.col("total")).select("key", "cnt")
    kept = sig.select("sig_id", "labels", "cnt", F.explode_outer("keys").alias("key")).join(rare.select("key"), "key", "left_anti")
    whole = sig.select("sig_id", "labels", "cnt").join(kept.groupBy("sig_id").agg(F.array_sort(F.collect_list("key")).alias("keys")), "sig_id", "left")
    whole = whole.withColumn("keys", F.coalesce("keys", F.array().cast("array<string>")))
    return whole.groupBy("labels", "keys").agg(F.sum("cnt").alias("cnt")).select(signature_id().alias("sig_id"), "labels", "keys", "cnt"), rare


def histogram_for(spark: SparkSession, g: PropertyGraph, path: str) -> DataFrame:
    """Writes the histogram and reads it again: later steps never go back to the nodes."""
    signatures(g).write.mode("overwrite").parquet(path)
    return spark.read.parquet(path)
