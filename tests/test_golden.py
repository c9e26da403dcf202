import pytest
from pyspark.sql import functions as F

from graphschema.operators import discover as D
from graphschema.operators import metrics
from graphschema.operators.baselines import inference as B
from graphschema.operators.hierarchy import depth_of, node_types, subtype_edges
from graphschema.operators.profile import graph_characteristics
from graphschema.operators.signature import signatures
from graphschema.sources.graphs import graph

NODES = {"g1": (7890, 9), "g2": (397, 22), "g3": (2650, 27), "g4": (9874, 365)}
LABELSETS = {"g1": (7, 0, 0), "g2": (9, 2, 1), "g3": (9, 2, 1), "g4": (316, 315, 2)}
KEYSETS = {"g1": (9, 2, 1), "g2": (16, 17, 4), "g3": (17, 20, 3), "g4": (32, 25, 3)}


@pytest.mark.parametrize("g", sorted(NODES))
def test_counts_and_baselines(spark, sf, g):
    sig = signatures(graph(spark, sf, g)).cache()
    assert tuple(sig.agg(F.sum("cnt"), F.count("*")).first()) == NODES[g]
    for types, by, want in ((B.labelset_types(sig), "labels", LABELSETS[g]), (B.keyset_types(sig), "keys", KEYSETS[g])):
        pairs = B.named(B.inclusions(types, by))
        assert (types.count(), pairs.count(), depth_of(pairs).first().depth) == want


def test_literal_method_is_right_on_commerce(spark, sf):
    r = D.discover(graph(spark, sf, "g1"))
    assert node_types(r).count() == 9 and subtype_edges(r).count() == 2
    found = node_types(r).where("has_instances").select("labels", F.col("mandatory").alias("keys"))
    assert tuple(metrics.type_prf(found, r.signatures).first()) == (1.0, 1.0, 1.0)


def test_exact_leaves_are_the_signatures(spark, sf):
    for g in ("g2", "g3"):
        r = D.discover(graph(spark, sf, g), n_policy="auto", exact_leaf=True)
        found = node_types(r).where("has_instances").select("labels", F.col("mandatory").alias("keys"))
        assert found.exceptAll(r.signatures.select("labels", "keys")).count() == 0 and found.count() == r.signatures.count()


def test_characteristics_before(spark, sf):
    row = graph_characteristics(graph(spark, sf, "g1")).first()
    assert (row.nodes, row.edges, row.node_labels, row.edge_labels, row.unlabelled) == (7890, 19685, 7, 5, 0)


def test_histogram_reads_only_what_it_needs(spark, sf):
    plan = signatures(graph(spark, sf, "g1"))._jdf.queryExecution().executedPlan().toString()
    items = next(x for x in plan.split("ReadSchema: ") if "l_discount" in x.split("\n")[0])
    assert "l_orderkey" not in items.split("\n")[0] and "Window" not in plan
