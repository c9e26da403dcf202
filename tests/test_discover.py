import pytest
from pyspark.sql import functions as F

from graphschema.export import schema_graph, to_dict, to_dot, to_json, to_text
from graphschema.model import PropertyGraph
from graphschema.operators import discover as D
from graphschema.operators.datatypes import struct_of
from graphschema.operators.hierarchy import assign, depth_of, node_types, root_links, signature_types, subtype_edges, validate
from graphschema.operators.profile import similarities
from graphschema.operators.signature import merge_signatures, root_clusters, signatures

COMMON = ["browser", "creationDate", "length", "locationIP"]


def graph_of(spark, rows):
    """rows: labels, keys, how many"""
    data = [(f"{k}-{i}", sorted(labels), sorted(keys)) for k, (labels, keys, n) in enumerate(rows) for i in range(n)]
    nodes = spark.createDataFrame(data, "node_id string, labels array<string>, keys array<string>")
    edges = nodes.select(F.col("node_id").alias("src"), F.lit("0-0").alias("dst"), F.array(F.lit("LIKES")).alias("labels"), F.array().cast("array<string>").alias("keys"))
    return PropertyGraph(nodes, edges, {k: "string" for k in COMMON})


@pytest.fixture(scope="module")
def posts(spark):
    return graph_of(spark, [(["Post"], COMMON + ["language", "content"], 100), (["Post"], COMMON + ["imageFile"], 40)])


@pytest.mark.parametrize("n,values", [(2, (0.6, 2 / 3)), (4, (10 / 12, 10 / 11)), (6, (1.0, 10 / 13))])
def test_worked_example(spark, posts, n, values):
    d = {r.cnt: r.dice for r in similarities(root_clusters(signatures(posts)), n).collect()}
    assert (d[100], d[40]) == pytest.approx(values)
    result = D.discover(posts, n=n)
    types = {tuple(r.mandatory): r for r in node_types(result).collect()}
    assert set(types) == {tuple(COMMON), tuple(sorted(COMMON + ["language", "content"])), tuple(sorted(COMMON + ["imageFile"]))}
    parent = types[tuple(COMMON)]
    assert parent.cnt == 140 and not parent.has_instances and parent.optional == ["content", "imageFile", "language"]
    assert {(r.child, r.parent) for r in subtype_edges(result).collect()} == {(t.type_id, parent.type_id) for t in types.values() if t is not parent}
    assert depth_of(subtype_edges(result)).first().depth == 1
    assert assign(posts, result).groupBy("type_id").count().count() == 2


def test_equal_similarities_need_a_larger_n(spark):
    g = graph_of(spark, [(["L"], ["a", "b", "x"], 60), (["L"], ["a", "b", "y"], 40)])
    assert D.discover(g, n=2).splits.count() == 1
    r = D.discover(g, n=2, n_policy="auto")
    assert r.splits.count() == 3 and r.splits.where("depth = 0").first().n_used == 3
    assert D.discover(g, n=2, exact_leaf=True).splits.count() == 3


@pytest.mark.parametrize("option", [{"similarity": "jaccard"}, {"similarity": "overlap"}, {"similarity": "weighted"}, {"features": "dice_split"}, {"k": 3}, {"k": 0}, {"contiguous": True}, {"use": ("keys",)}, {"parent_from": "labels"}])
def test_variants_keep_every_node(spark, sf, option):
    from graphschema.sources.graphs import graph

    sig = signatures(graph(spark, sf, "g2"))
    r = D.discover(sig, n_policy="auto", exact_leaf=True, **option)
    assert signature_types(r).count() == sig.count()
    assert r.members.where("weight > 1.000001 or weight < 0").count() == 0


def test_order_and_partitions_do_not_matter(spark, sf):
    from graphschema.sources.graphs import graph

    sig = signatures(graph(spark, sf, "g3"))
    a = D.discover(sig).splits.select("root", "cluster_id", "depth")
    b = D.discover(sig.orderBy(F.rand(3)).repartition(13)).splits.select("root", "cluster_id", "depth")
    assert a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0


COLUMNS = ["root", "cluster_id", "parent_id", "depth", "n_sigs", "cnt", "reason", "iterations", "keys_all"]


def same_splits(a, b):
    rows = lambda r, cols: sorted(map(str, r.select(cols).collect()))
    close = F.round("weight", 6).alias("weight"), F.round("similarity", 9).alias("similarity")
    assert rows(a.splits, COLUMNS) == rows(b.splits, COLUMNS)
    assert rows(a.members.select("root", "cluster_id", "sig_id", *close), ["*"]) == rows(b.members.select("root", "cluster_id", "sig_id", *close), ["*"])


@pytest.mark.parametrize("option", [{"max_iter": 6}, {"exact_leaf": True, "contiguous": True, "tol": 0.05}, {"parent_from": "labels", "min_size": 30, "max_depth": 2, "tol": 0.01}])
def test_level_backend_splits_alike(spark, option):
    rows = [(["A"], ["a", "b"], 50), (["A"], ["a", "b", "c"], 20), (["A", "B"], ["a", "c", "d", "e"], 35), (["B"], ["d"], 10), (["B", "C"], ["d", "e", "f"], 25), (["A"], ["a", "x"], 5), (["A"], ["a", "y"], 5)]
    sig = signatures(graph_of(spark, rows)).cache()
    same_splits(D.discover(sig, **option), D.discover(sig, backend="level", **option))


def test_only_large_roots_change_their_backend(spark):
    rows = [(["A"], ["a", "b", *x], 10 + 3 * len(x)) for x in ([], ["c"], ["c", "d"], ["c", "d", "e"])] + [(["B"], ["k"], 4), (["B"], ["k", "l"], 9)]
    sig = signatures(graph_of(spark, rows)).cache()
    same_splits(D.discover(sig, tol=0.01), D.discover(sig, local_limit=3, tol=0.01))
    with pytest.raises(ValueError):
        D.discover(sig, local_limit=3, n_policy="auto")


def test_literal_parents_hold_labels(spark):
    g = graph_of(spark, [(["Post"], COMMON + ["language", "content"], 100), (["Post"], COMMON + ["imageFile"], 40)])
    by = {v: {r.depth: r.keys_all for r in D.discover(g, parent_from=v).splits.collect()} for v in ("keys", "labels")}
    assert by["keys"][0] == COMMON and by["labels"][0] == ["Post"] and by["keys"][1] == by["labels"][1]


def test_edges_rise_to_the_nearest_common_supertype(spark):
    """base <- middle <- {left, right}, base <- other: edges of left and right rise to middle, of left and other to base, of left alone nowhere."""
    from graphschema.model import DiscoveryResult
    from graphschema.operators.edgetypes import nearest_supertypes

    def row(name, parent, depth, keys):
        return ("L", name, parent, depth, 2, 1, 1, "x", 0, [], [], [], [1], ["L"], ["L"], keys, keys)

    splits = spark.createDataFrame([row("b", None, 0, ["k"]), row("m", "b", 1, ["k", "m"]), row("l", "m", 2, ["k", "m", "l"]), row("r", "m", 2, ["k", "m", "r"]), row("o", "b", 1, ["k", "o"])], D.SPLITS)
    result = DiscoveryResult(splits.limit(0), splits, splits.limit(0), {})
    from graphschema.operators.hierarchy import typed_clusters

    ids = {r.cluster_id: r.type_id for r in typed_clusters(result).collect()}
    shown = spark.createDataFrame([(["ONE"], ids["l"]), (["ONE"], ids["r"]), (["TWO"], ids["l"]), (["TWO"], ids["o"]), (["THREE"], ids["l"]), (["FOUR"], ids["m"]), (["FOUR"], ids["r"])], "labels array<string>, type string")
    got = {(r.labels[0], r.nearest) for r in nearest_supertypes(shown, result).collect()}
    assert got == {("ONE", ids["m"]), ("TWO", ids["b"]), ("THREE", ids["l"]), ("FOUR", ids["m"])}


def test_unlabelled_nodes_and_root_links(spark):
    g = graph_of(spark, [([], ["a"], 3), (["T", "U"], ["a", "b"], 2), (["T"], ["a"], 4)])
    assert D.discover(g).splits.where("root = '<unlabelled>'").count() == 1
    assert D.discover(g, unlabeled="skip").splits.where("root = '<unlabelled>'").count() == 0
    assert root_links(D.discover(g, unlabeled="skip")).count() >= 1


def test_upkeep_and_validity(spark, posts):
    sig = signatures(posts)
    more = signatures(graph_of(spark, [(["Post"], ["odd"], 2)]))
    back = merge_signatures(merge_signatures(sig, more), more, -1)
    assert back.exceptAll(sig).count() == 0 and sig.exceptAll(back).count() == 0
    types = node_types(D.discover(posts))
    assert validate(posts, types).count() == 0
    assert validate(graph_of(spark, [(["Post"], ["odd"], 2)]), types).count() == 2


def test_export(spark, posts, monkeypatch):
    r = D.discover(posts)
    schema = schema_graph(posts, r, "inherited")
    d = to_dict(schema)
    assert len(d["node_types"]) == 3 and d["edge_types"][0]["labels"] == ["LIKES"]
    child = next(t for t in to_dict(schema, delta_as_optional=True)["node_types"] if t["extends"])
    assert child["mandatory"] == COMMON
    assert "EXTENDS" in to_text(schema) and to_dot(schema).startswith("digraph") and '"node_types"' in to_json(schema)
    monkeypatch.setattr("graphschema.export.LIMIT", 2)
    with pytest.raises(ValueError):
        to_dict(schema)
    parent = next(t for t in d["node_types"] if not t["extends"])
    s = struct_of(r, posts.key_types, parent["id"])
    assert not s["browser"].nullable and s["content"].nullable
