"""Stage times of a run: pre-processing, sampling, clustering, total; and of the inference baseline with its detour over files."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .lineage import scratch
from .model import PropertyGraph
from .operators import discover as D
from .operators.baselines import inference as B
from .operators.edgetypes import edge_signatures
from .operators.hierarchy import node_types, subtype_edges
from .operators.sampling import sample_nodes
from .operators.signature import signatures

ROWS = "graph string, method string, run int, stage string, seconds double"


class StageTimer:
    def __init__(self) -> None:
        self.rows: list[tuple[str, float]] = []

    def run(self, stage: str, work: Callable[[], object]) -> object:
        start = time.perf_counter()
        out = work()
        self.rows.append((stage, time.perf_counter() - start))
        return out


def force(df: DataFrame) -> None:
    """Runs a plan in full without a sink."""
    df.write.format("noop").mode("overwrite").save()


def time_discovery(spark: SparkSession, g: PropertyGraph, runs: int = 1, sampler: str = "none", **options) -> DataFrame:
    """graph, method, run, stage, seconds: histogram of the nodes (pre-processing), sampling, clustering and types, and their total."""
    out = []
    for run in range(runs):
        t = StageTimer()
        sampled = t.run("sampling", lambda: sample_nodes(g, sampler))
        sig = t.run("pre-processing", lambda: _kept(signatures(sampled)))
        result = t.run("clustering", lambda: D.discover(sig, **options))
        t.run("clustering", lambda: (force(node_types(result)), force(subtype_edges(result))))
        spent: dict[str, float] = {}
        for stage, s in t.rows:
            spent[stage] = spent.get(stage, 0) + s
        out += [(g.name, "mixture-split", run, stage, s) for stage, s in spent.items()] + [(g.name, "mixture-split", run, "total", sum(spent.values()))]
        sig.unpersist()
    return spark.createDataFrame(out, ROWS)


def time_baseline(spark: SparkSession, g: PropertyGraph, runs: int = 1, folder: str | None = None) -> DataFrame:
    """The key-set baseline with its pre-processing: all nodes and edges to JSON and back, then types, inclusions and edge types."""
    out = []
    for run in range(runs):
        t = StageTimer()
        path = folder or scratch(spark, "dump")
        back = t.run("pre-processing", lambda: B.json_round_trip(spark, g, path))
        sig = t.run("inference", lambda: _kept(signatures(back)))
        t.run("inference", lambda: (force(B.keyset_types(sig)), force(B.inclusions(B.keyset_types(sig), "keys")), force(B.edge_types_by(edge_signatures(back), sig, "keys", True))))
        spent: dict[str, float] = {}
        for stage, s in t.rows:
            spent[stage] = spent.get(stage, 0) + s
        out += [(g.name, "key-set", run, stage, s) for stage, s in spent.items()] + [(g.name, "key-set", run, "total", sum(spent.values()))]
        sig.unpersist()
    return spark.createDataFrame(out, ROWS)


def _kept(df: DataFrame) -> DataFrame:
    df = df.cache()
    df.count()
    return df


def scaled(g: PropertyGraph, fraction: float = 1.0, copies: int = 1) -> PropertyGraph:
    """A graph of another size: a share of its nodes by hash, or several copies with ids of their own."""
    if fraction < 1:
        return sample_nodes(g, "bernoulli", fraction)
    from pyspark.sql import functions as F

    n = g.nodes.sparkSession.range(copies).select(F.col("id").cast("string").alias("_copy"))
    nodes = g.nodes.join(n).withColumn("node_id", F.concat_ws("/", "node_id", "_copy")).drop("_copy")
    edges = g.edges.join(n).withColumn("src", F.concat_ws("/", "src", "_copy")).withColumn("dst", F.concat_ws("/", "dst", "_copy")).drop("_copy")
    return PropertyGraph(nodes, edges, g.key_types, g.name)
