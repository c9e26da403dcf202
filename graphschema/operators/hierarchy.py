"""From splits to node types, their subtype edges, and the hard and soft assignment of nodes."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..lineage import cut
from ..model import DiscoveryResult, PropertyGraph
from .signature import with_sig_id


def type_id(labels: Column, keys: Column) -> Column:
    """A name by content: unchanged types keep it from run to run."""
    return F.substring(F.sha1(F.concat(F.concat_ws(",", labels), F.lit("|"), F.concat_ws(",", keys)).cast("binary")), 1, 16)


def typed_clusters(result: DiscoveryResult) -> DataFrame:
    """splits with type_id: a cluster's type has the labels and the keys that all its members have, so extending it is sound."""
    return result.splits.withColumn("type_id", type_id(F.col("labels_common"), F.col("keys_all")))


def node_types(result: DiscoveryResult) -> DataFrame:
    """type_id, labels, labels_union, mandatory, optional, own_keys, cnt, depth, has_instances.

    Clusters with equal labels and keys are one type, from whatever root or level: a parent whose keys are those of a child with instances is
    that child's type. optional: keys that some member has; own_keys: mandatory keys that no supertype has.
    """
    clusters = typed_clusters(result)
    own = clusters.groupBy("type_id").agg(F.first("labels_common").alias("labels"), F.array_sort(F.array_distinct(F.flatten(F.collect_set("labels_union")))).alias("labels_union"), F.first("keys_all").alias("mandatory"), F.array_distinct(F.flatten(F.collect_set("keys_any"))).alias("keys_any"), F.max("cnt").alias("cnt"), F.min("depth").alias("depth"))
    above = subtype_edges(result).join(own.select(F.col("type_id").alias("parent"), F.col("mandatory").alias("p_keys")), "parent").groupBy(F.col("child").alias("type_id")).agg(F.array_distinct(F.flatten(F.collect_set("p_keys"))).alias("inherited"))
    some = result.signatures.select(type_id(F.col("labels"), F.col("keys")).alias("type_id")).distinct().withColumn("has_instances", F.lit(True))
    none = F.array().cast("array<string>")
    out = own.join(above, "type_id", "left").join(some, "type_id", "left")
    return out.select("type_id", "labels", "labels_union", "mandatory", F.array_sort(F.array_except("keys_any", "mandatory")).alias("optional"), F.array_except("mandatory", F.coalesce("inherited", none)).alias("own_keys"), "cnt", "depth", F.coalesce("has_instances", F.lit(False)).alias("has_instances"))


def subtype_edges(result: DiscoveryResult) -> DataFrame:
    """child, parent (type ids), each once; a cluster and its parent of one type give none."""
    clusters = typed_clusters(result)
    up = clusters.select(F.col("root").alias("p_root"), F.col("cluster_id").alias("p_cluster"), F.col("type_id").alias("parent")).distinct()
    both = clusters.select("root", "parent_id", F.col("type_id").alias("child")).join(up, (F.col("root") == F.col("p_root")) & (F.col("parent_id") == F.col("p_cluster")))
    return both.where("child <> parent").select("child", "parent").distinct()


def leaf_types(result: DiscoveryResult) -> DataFrame:
    """Node types that no type extends."""
    return node_types(result).join(subtype_edges(result).select(F.col("parent").alias("type_id")), "type_id", "left_anti")


def cluster_tree(result: DiscoveryResult) -> DataFrame:
    """The tree as split, nothing collapsed: a row for each cluster of each root, also where its type equals its parent's or another root's."""
    return typed_clusters(result).select("root", "cluster_id", "parent_id", "type_id", "depth", "n_sigs", "cnt", "reason")


def root_links(result: DiscoveryResult) -> DataFrame:
    """child, parent between top types of roots whose label sets include each other: what roots that never split would otherwise not show."""
    tops = typed_clusters(result).where("parent_id is null").select("type_id", "labels_common", "keys_all").distinct()
    a, b = tops.select([F.col(c).alias("a_" + c) for c in tops.columns]), tops.select([F.col(c).alias("b_" + c) for c in tops.columns])
    wider = (F.size("b_labels_common") < F.size("a_labels_common")) & (F.size(F.array_except("b_labels_common", "a_labels_common")) == 0) & (F.size(F.array_except("b_keys_all", "a_keys_all")) == 0)
    return a.join(b, wider).select(F.col("a_type_id").alias("child"), F.col("b_type_id").alias("parent"))


def _view(edges: DataFrame) -> str:
    """A view of its own for every caller, so that lazy results live side by side."""
    name = f"subtypes_{uuid.uuid4().hex}"
    cut(edges.select("child", "parent")).createOrReplaceTempView(name)
    return name


def depth_of(edges: DataFrame) -> DataFrame:
    """depth: edges on the longest chain; null where types extend each other in a circle, as no chain is the longest then.

    Rounds drop the edges whose child has no children: as many as the depth, or until a round drops none, so neither
    circles nor deep chains run into a limit of recursion.
    """
    spark = edges.sparkSession
    left, before, depth = cut(edges.select("child", "parent").distinct()), -1, 0
    while (n := left.count()) and n != before:
        left, before, depth = cut(left.join(left.select(F.col("parent").alias("child")).distinct(), "child", "left_semi")), n, depth + 1
    return spark.range(1).select(F.lit(None if n else depth).cast("bigint").alias("depth"))


def ancestors(edges: DataFrame) -> DataFrame:
    """type, ancestor: the transitive closure."""
    name = _view(edges)
    return edges.sparkSession.sql(
        f"WITH RECURSIVE up(node, above) AS (SELECT child, parent FROM {name} UNION ALL SELECT up.node, s.parent FROM up JOIN {name} s ON s.child = up.above) SELECT DISTINCT node AS type, above AS ancestor FROM up"
    )


def signature_types(result: DiscoveryResult, how: str = "hard") -> DataFrame:
    """sig_id, type_id, weight. soft: every leaf; hard: the deepest, then the most similar, then by name."""
    leaves = result.members.join(typed_clusters(result).select("root", "cluster_id", "type_id", "depth").distinct(), ["root", "cluster_id"])
    if how == "soft":
        return leaves.groupBy("sig_id", "type_id").agg(F.max("weight").alias("weight"))
    order = Window.partitionBy("sig_id").orderBy(F.desc("depth"), F.desc("similarity"), "type_id")
    return leaves.withColumn("r", F.row_number().over(order)).where("r = 1").select("sig_id", "type_id", "weight")


def assign(g: PropertyGraph, result: DiscoveryResult, how: str = "hard", broadcast_limit: int = 2_000_000) -> DataFrame:
    """node_id, type_id, weight. The table of signatures is broadcast if it is small; nodes then never move."""
    types = signature_types(result, how)
    if result.signatures.count() <= broadcast_limit:
        types = F.broadcast(types)
    return with_sig_id(g.nodes).join(types, "sig_id").select("node_id", "type_id", "weight")


def validate(g: PropertyGraph, types: DataFrame) -> DataFrame:
    """Nodes that fit no type: none has exactly their labels, all its mandatory keys among theirs, and all theirs among its keys. Checked once a signature."""
    sig = g.nodes.select("labels", "keys").distinct()
    t = types.select(F.col("labels").alias("t_labels"), "mandatory", "optional")
    fits = sig.join(t, (F.col("labels") == F.col("t_labels")) & (F.size(F.array_except("mandatory", "keys")) == 0) & (F.size(F.array_except("keys", F.concat("mandatory", "optional"))) == 0), "left_semi")
    return g.nodes.join(fits.select(F.col("labels").alias("f_labels"), F.col("keys").alias("f_keys")), (F.col("labels") == F.col("f_labels")) & (F.col("keys") == F.col("f_keys")), "left_anti")
