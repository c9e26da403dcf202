"""Edge types: two joins of the edges with the nodes' signatures, once; everything later works on the histogram of edge signatures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..lineage import cut
from ..model import DiscoveryResult, PropertyGraph
from .hierarchy import ancestors, signature_types, subtype_edges
from .signature import with_sig_id


def edge_signatures(g: PropertyGraph) -> DataFrame:
    """src_sig, labels, keys, dst_sig, cnt. Both joins shuffle on node ids (AQE splits hubs); edges with an unknown end are left out, see dangling_edges()."""
    ids = with_sig_id(g.nodes)
    a = ids.select(F.col("node_id").alias("src"), F.col("sig_id").alias("src_sig"))
    b = ids.select(F.col("node_id").alias("dst"), F.col("sig_id").alias("dst_sig"))
    return g.edges.join(a, "src").join(b, "dst").groupBy("src_sig", "labels", "keys", "dst_sig").agg(F.count("*").alias("cnt"))


def dangling_edges(g: PropertyGraph) -> DataFrame:
    ids = g.nodes.select("node_id")
    no_src = g.edges.join(ids, g.edges.src == ids.node_id, "left_anti")
    no_dst = g.edges.join(ids, g.edges.dst == ids.node_id, "left_anti").join(ids, g.edges.src == ids.node_id, "left_semi")
    return no_src.unionByName(no_dst)


def named_edge_signatures(edge_sig: DataFrame, sig: DataFrame) -> DataFrame:
    """src_labels, src_keys, labels, keys, dst_labels, dst_keys, cnt"""
    s = sig.select("sig_id", "labels", "keys")
    a = s.select(F.col("sig_id").alias("src_sig"), F.col("labels").alias("src_labels"), F.col("keys").alias("src_keys"))
    b = s.select(F.col("sig_id").alias("dst_sig"), F.col("labels").alias("dst_labels"), F.col("keys").alias("dst_keys"))
    return edge_sig.join(a, "src_sig").join(b, "dst_sig").select("src_labels", "src_keys", "labels", "keys", "dst_labels", "dst_keys", "cnt")


def edge_types(edge_sig: DataFrame, result: DiscoveryResult, mode: str = "observed", how: str = "hard", with_keys: bool = False) -> DataFrame:
    """labels, [keys | mandatory, optional,] src_type, dst_type, cnt.

    observed: between the types of the ends; inherited: each edge type rises to the nearest common supertype of all the subtypes that show it, and subtypes
    take it over from there (a subtype keeps its parent's connections).
    """
    types = signature_types(result, how).select("sig_id", "type_id")
    a, b = types.select(F.col("sig_id").alias("src_sig"), F.col("type_id").alias("src_type")), types.select(F.col("sig_id").alias("dst_sig"), F.col("type_id").alias("dst_type"))
    typed = edge_sig.join(a, "src_sig").join(b, "dst_sig")
    if mode == "inherited":
        typed = cut(typed)
        src, dst = (nearest_supertypes(typed.select("labels", F.col(c).alias("type")).distinct(), result) for c in ("src_type", "dst_type"))
        typed = typed.join(src.withColumnsRenamed({"type": "src_type", "nearest": "src_up"}), ["labels", "src_type"]).join(dst.withColumnsRenamed({"type": "dst_type", "nearest": "dst_up"}), ["labels", "dst_type"])
        typed = typed.select("labels", "keys", F.col("src_up").alias("src_type"), F.col("dst_up").alias("dst_type"), "cnt")
    elif mode != "observed":
        raise ValueError("mode is observed or inherited")
    by = ["labels", *(["keys"] if with_keys else []), "src_type", "dst_type"]
    total = typed.groupBy(*by).agg(F.sum("cnt").alias("cnt"))
    if with_keys:
        return total
    per_key = typed.select(*by, "cnt", F.explode("keys").alias("key")).groupBy(*by, "key").agg(F.sum("cnt").alias("c"))
    marked = per_key.join(total, by).groupBy(*by).agg(F.array_sort(F.collect_list(F.when(F.col("c") == F.col("cnt"), F.col("key")))).alias("mandatory"), F.array_sort(F.collect_list(F.when(F.col("c") < F.col("cnt"), F.col("key")))).alias("optional"))
    none = F.array().cast("array<string>")
    return total.join(marked, by, "left").select("labels", F.coalesce("mandatory", none).alias("mandatory"), F.coalesce("optional", none).alias("optional"), "src_type", "dst_type", "cnt")


def nearest_supertypes(shown: DataFrame, result: DiscoveryResult) -> DataFrame:
    """labels, type, nearest: for the types that show an edge type (labels, type), the nearest type that all of them in one hierarchy are or extend.

    A hierarchy is named by its highest type; a type below several belongs to the first by name. One type alone is its own nearest.
    """
    edges = cut(subtype_edges(result))
    up = cut(ancestors(edges))
    top = up.join(edges.select(F.col("child").alias("ancestor")).distinct(), "ancestor", "left_anti").groupBy("type").agg(F.min("ancestor").alias("top"))
    deep = up.groupBy("type").agg(F.count("*").alias("above"))
    of = cut(shown.join(top, "type", "left").select("labels", "type", F.coalesce("top", "type").alias("top")))
    reach = of.join(up, "type").unionByName(of.withColumn("ancestor", F.col("type")))
    size = of.groupBy("labels", "top").agg(F.count("*").alias("n"))
    common = reach.groupBy("labels", "top", "ancestor").agg(F.count("*").alias("c")).join(size, ["labels", "top"]).where("c = n")
    best = common.join(deep.withColumnRenamed("type", "ancestor"), "ancestor", "left").groupBy("labels", "top").agg(F.max_by("ancestor", F.struct(F.coalesce("above", F.lit(0)), "ancestor")).alias("nearest"))
    return of.join(best, ["labels", "top"]).select("labels", "type", "nearest")


def edge_cardinality(g: PropertyGraph) -> DataFrame:
    """edge_label, min_out, max_out, min_in, max_in over the nodes that have such edges."""
    e = g.edges.select(F.concat_ws(",", "labels").alias("edge_label"), "src", "dst")
    out = e.groupBy("edge_label", "src").agg(F.count("*").alias("n")).groupBy("edge_label").agg(F.min("n").alias("min_out"), F.max("n").alias("max_out"))
    into = e.groupBy("edge_label", "dst").agg(F.count("*").alias("n")).groupBy("edge_label").agg(F.min("n").alias("min_in"), F.max("n").alias("max_in"))
    return out.join(into, "edge_label").select("edge_label", "min_out", "max_out", "min_in", "max_in")


def end_cardinality(g: PropertyGraph) -> DataFrame:
    """edge_label, side (out, in), node_labels, least, most: edges of a node, over all nodes of each label set that has such edges at all; least is 0 if some node has none."""
    kind = F.concat_ws(",", "labels")
    of = g.nodes.select("node_id", kind.alias("node_labels"))
    total = of.groupBy("node_labels").agg(F.count("*").alias("nodes"))
    e = g.edges.select(kind.alias("edge_label"), F.explode(F.array(F.struct(F.lit("out").alias("side"), F.col("src").alias("node_id")), F.struct(F.lit("in").alias("side"), F.col("dst").alias("node_id")))).alias("end"))
    per = e.groupBy("edge_label", "end.side", "end.node_id").agg(F.count("*").alias("n")).join(of, "node_id")
    some = per.groupBy("edge_label", "side", "node_labels").agg(F.count("*").alias("have"), F.min("n").alias("low"), F.max("n").alias("most")).join(total, "node_labels")
    return some.select("edge_label", "side", "node_labels", F.when(F.col("have") < F.col("nodes"), F.lit(0)).otherwise(F.col("low")).cast("bigint").alias("least"), "most")
