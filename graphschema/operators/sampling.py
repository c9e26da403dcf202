"""Samplers of nodes. The histogram is exact, so discovery needs none; they serve exploration and the comparison of costs."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import PropertyGraph
from .signature import signature_id


def sample_nodes(g: PropertyGraph, how: str = "none", fraction: float = 0.1, seed: int = 1, cap: int = 100, fractions: dict[str, float] | None = None) -> PropertyGraph:
    """none; bernoulli (fraction, by a hash of the id: reruns and any partitioning agree); stratified (fractions by first label); per_signature (at
    most cap nodes of each signature, the first by hash)."""
    nodes = g.nodes
    share = F.pmod(F.xxhash64(F.lit(seed), "node_id"), F.lit(1_000_000)) / 1_000_000
    if how == "bernoulli":
        nodes = nodes.where(share < fraction)
    elif how == "stratified":
        wanted = F.lit(fraction)
        for label, f in sorted((fractions or {}).items()):
            wanted = F.when(F.array_contains("labels", label), F.lit(f)).otherwise(wanted)
        nodes = nodes.where(share < wanted)
    elif how == "per_signature":
        nodes = capped(nodes, cap, seed)
    elif how != "none":
        raise ValueError("how is none, bernoulli, stratified or per_signature")
    return PropertyGraph(nodes, g.edges, g.key_types, g.name)


def capped(nodes: DataFrame, cap: int, seed: int = 1) -> DataFrame:
    """At most cap nodes of each signature. First within salted groups, so a signature that most nodes share is no single task's."""
    order = [F.xxhash64(F.lit(seed), "node_id"), F.col("node_id")]
    salted = nodes.withColumn("_sig", signature_id()).withColumn("_salt", F.pmod(F.xxhash64("node_id"), F.lit(64)))
    some = salted.withColumn("_r", F.row_number().over(Window.partitionBy("_sig", "_salt").orderBy(*order))).where(F.col("_r") <= cap)
    return some.withColumn("_r", F.row_number().over(Window.partitionBy("_sig").orderBy(*order))).where(F.col("_r") <= cap).drop("_sig", "_salt", "_r")
