"""Statistics before discovery, all from the histogram."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.sets import dice_of_parts
from ..model import PropertyGraph
from .signature import root_clusters, signatures


def label_counts(sig: DataFrame) -> DataFrame:
    return root_clusters(sig, "skip").groupBy(F.col("root").alias("label")).agg(F.sum("cnt").alias("n"))


def label_universe(sig: DataFrame) -> DataFrame:
    return sig.select(F.explode("labels").alias("label")).distinct()


def label_key_stats(sig: DataFrame) -> DataFrame:
    """label, key, n, ratio: how many of a label's nodes have a key."""
    rows = root_clusters(sig, "skip")
    total = rows.groupBy("root").agg(F.sum("cnt").alias("total"))
    per_key = rows.select("root", "cnt", F.explode("keys").alias("key")).groupBy("root", "key").agg(F.sum("cnt").alias("n"))
    return per_key.join(total, "root").select(F.col("root").alias("label"), "key", "n", (F.col("n") / F.col("total")).alias("ratio"))


def key_presence(sig: DataFrame) -> DataFrame:
    return label_key_stats(sig).select("label", "key", F.col("ratio").alias("presence"), (F.col("ratio") == 1.0).alias("is_mandatory"))


def reference_type(clusters: DataFrame, n: int) -> DataFrame:
    """root, ref_labels, ref_keys of every cluster: all labels that occur in it, and its n most frequent keys (ties by name)."""
    labels = clusters.groupBy("root").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_set("labels")))).alias("ref_labels"))
    often = clusters.select("root", "cnt", F.explode("keys").alias("key")).groupBy("root", "key").agg(F.sum("cnt").alias("c"))
    first = often.withColumn("r", F.row_number().over(Window.partitionBy("root").orderBy(F.desc("c"), "key"))).where(F.col("r") <= n)
    keys = first.groupBy("root").agg(F.array_sort(F.collect_list("key")).alias("ref_keys"))
    return labels.join(keys, "root", "left").withColumn("ref_keys", F.coalesce("ref_keys", F.array().cast("array<string>")))


def similarities(clusters: DataFrame, n: int) -> DataFrame:
    """clusters with dice: each signature against its cluster's reference type."""
    ref = reference_type(clusters, n)
    return clusters.join(ref, "root").withColumn("dice", dice_of_parts(F.col("labels"), F.col("keys"), F.col("ref_labels"), F.col("ref_keys")))


def graph_characteristics(g: PropertyGraph, sig: DataFrame | None = None) -> DataFrame:
    """nodes, edges, node_labels, edge_labels, unlabelled: one row."""
    sig = signatures(g) if sig is None else sig
    nodes = sig.agg(F.sum("cnt").alias("nodes"), F.coalesce(F.sum(F.when(F.size("labels") == 0, F.col("cnt"))), F.lit(0)).alias("unlabelled"))
    labels = sig.select(F.explode("labels").alias("x")).agg(F.count_distinct("x").alias("node_labels"))
    kinds = g.edges.groupBy("labels").agg(F.count("*").alias("n"))
    edges = kinds.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("edges"), F.count_distinct(F.concat_ws(",", "labels")).alias("_k"))
    edge_labels = kinds.select(F.explode("labels").alias("x")).agg(F.count_distinct("x").alias("edge_labels"))
    return nodes.join(labels).join(edges).join(edge_labels).select("nodes", "edges", "node_labels", "edge_labels", "unlabelled")
