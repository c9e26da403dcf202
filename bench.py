"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

from pyspark.sql import SparkSession

sys.path.insert(0, str(Path(__file__).resolve().parent))

from graphschema.operators import discover as D  # noqa: E402
from graphschema.operators.edgetypes import edge_signatures, edge_types  # noqa: E402
from graphschema.operators.hierarchy import assign, node_types, subtype_edges  # noqa: E402
from graphschema.operators.signature import kept_nodes, signatures  # noqa: E402
from graphschema.plans.graph_queries import characteristics, quality  # noqa: E402
from graphschema.sources.graphs import GRAPHS_IN_ORDER, graph  # noqa: E402


def forced(df) -> None:
    df.write.format("noop").mode("overwrite").save()


def discovery(spark: SparkSession, folder: str, g: str) -> None:
    """Histogram of all nodes, all splits, types and subtype edges: the method's total time."""
    result = D.discover(graph(spark, folder, g))
    forced(node_types(result))
    forced(subtype_edges(result))


def edges(spark: SparkSession, folder: str, g: str) -> None:
    whole = kept_nodes(graph(spark, folder, g))
    forced(edge_types(edge_signatures(whole), D.discover(whole)))


def assignment(spark: SparkSession, folder: str, g: str) -> None:
    whole = kept_nodes(graph(spark, folder, g))
    forced(assign(whole, D.discover(whole)))


def main() -> None:
    folder = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    work = {f"discover_{g}": (lambda g=g: discovery(spark, folder, g)) for g in GRAPHS_IN_ORDER}
    work |= {f"histogram_{g}": (lambda g=g: forced(signatures(graph(spark, folder, g)))) for g in GRAPHS_IN_ORDER}
    work |= {f"edge_types_{g}": (lambda g=g: edges(spark, folder, g)) for g in ("g1", "g3")}
    work["assign_g4"] = lambda: assignment(spark, folder, "g4")
    work["keyset_baseline_g2"] = lambda: forced(characteristics(spark, folder, "g2", "keys"))
    work["labelset_baseline_g2"] = lambda: forced(characteristics(spark, folder, "g2", "labels"))
    work["quality_g3"] = lambda: forced(quality(spark, folder, "g3"))
    discovery(spark, folder, "g2")  # starts the workers and compiles
    times = {}
    for name, f in work.items():
        start = time.perf_counter()
        f()
        times[name] = round(time.perf_counter() - start, 3)
        spark.catalog.clearCache()
    total = round(sum(times.values()), 3)
    print(json.dumps({"metric": "graph schema discovery, total of headline queries", "value": total, "unit": "sec", "queries": times, "sf": Path(folder).name.removeprefix("sf")}))


if __name__ == "__main__":
    main()
