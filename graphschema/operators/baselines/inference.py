"""Type inference by label sets alone and by key sets alone: map each element to its own type, then merge equal ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ...functions.sets import subset
from ...model import PropertyGraph


def labelset_types(sig: DataFrame) -> DataFrame:
    """labels, mandatory, optional, cnt: one type for each label set; keys that not all nodes have are optional."""
    total = sig.groupBy("labels").agg(F.sum("cnt").alias("cnt"))
    per_key = sig.select("labels", "cnt", F.explode("keys").alias("key")).groupBy("labels", "key").agg(F.sum("cnt").alias("n"))
    marked = per_key.join(total, "labels").groupBy("labels").agg(
        F.array_sort(F.collect_list(F.when(F.col("n") == F.col("cnt"), F.col("key")))).alias("mandatory"),
        F.array_sort(F.collect_list(F.when(F.col("n") < F.col("cnt"), F.col("key")))).alias("optional"),
    )
    none = F.array().cast("array<string>")
    return total.join(marked, "labels", "left").select("labels", F.coalesce("mandatory", none).alias("mandatory"), F.coalesce("optional", none).alias("optional"), "cnt")


def keyset_types(sig: DataFrame) -> DataFrame:
    """keys, labels (united), cnt: one type for each key set."""
    return sig.groupBy("keys").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_set("labels")))).alias("labels"), F.sum("cnt").alias("cnt"))


def inclusions(sets: DataFrame, column: str, reduction: str = "hasse") -> DataFrame:
    """child, parent (sets): proper inclusions, the smaller set above; hasse drops those that follow from others.

    Candidates share an element: an inverted list joins every set with those that hold its rarest element, so no pair of sets without a common
    element is made; the empty set is above all others.
    """
    s = sets.select(F.col(column).alias("s")).distinct()
    element = s.select("s", F.explode("s").alias("e"))
    often = element.groupBy("e").agg(F.count("*").alias("c"))
    rarest = element.join(often, "e").groupBy("s").agg(F.min_by("e", F.struct("c", "e")).alias("e"))
    holders = element.select(F.col("s").alias("child"), "e")
    pairs = rarest.select(F.col("s").alias("parent"), "e").join(holders, "e").where(subset(F.col("parent"), F.col("child"))).select("child", "parent")
    below = s.where(F.size("s") > 0).select(F.col("s").alias("child"))
    pairs = pairs.unionByName(below.join(s.where(F.size("s") == 0).select(F.col("s").alias("parent"))))
    if reduction == "all":
        return pairs
    if reduction != "hasse":
        raise ValueError("reduction is hasse or all")
    a, b = pairs.alias("a"), pairs.alias("b")
    longer = a.join(b, F.col("a.parent") == F.col("b.child")).select(F.col("a.child").alias("child"), F.col("b.parent").alias("parent")).distinct()
    return pairs.join(longer, ["child", "parent"], "left_anti")


def named(pairs: DataFrame) -> DataFrame:
    """child, parent as text."""
    return pairs.select(F.concat_ws(",", "child").alias("child"), F.concat_ws(",", "parent").alias("parent"))


def edge_types_by(edge_sig: DataFrame, sig: DataFrame, by: str, with_keys: bool) -> DataFrame:
    """src, labels[, keys], dst, cnt: edge types between the label sets or key sets of the ends."""
    a = sig.select(F.col("sig_id").alias("src_sig"), F.concat_ws(",", by).alias("src"))
    b = sig.select(F.col("sig_id").alias("dst_sig"), F.concat_ws(",", by).alias("dst"))
    keys = ["src", "labels", *(["keys"] if with_keys else []), "dst"]
    return edge_sig.join(a, "src_sig").join(b, "dst_sig").groupBy(*keys).agg(F.sum("cnt").alias("cnt"))


def json_round_trip(spark: SparkSession, g: PropertyGraph, path: str) -> PropertyGraph:
    """Writes nodes and edges as JSON lines and reads them back: the detour that the inference baselines take before they start."""
    g.nodes.write.mode("overwrite").json(f"{path}/nodes")
    g.edges.write.mode("overwrite").json(f"{path}/edges")
    return PropertyGraph(spark.read.schema(g.nodes.schema).json(f"{path}/nodes"), spark.read.schema(g.edges.schema).json(f"{path}/edges"), g.key_types, g.name)
