"""Queries of the methods, variants, baselines and measures on the four graphs, each with its DuckDB form where there is one."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.sets import dice, text
from ..lineage import cut
from ..operators import discover as D
from ..operators import edgetypes, metrics, profile
from ..operators.baselines import density
from ..operators.baselines import inference as B
from ..operators.datatypes import type_keys
from ..operators.hierarchy import assign, cluster_tree, leaf_types, node_types, signature_types, subtype_edges
from ..operators.mixture import fit_mixture
from ..operators.signature import checked, kept_nodes, root_clusters, signatures
from ..sources.graphs import graph
from . import oracle as O

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE: dict[str, str] = {}
GRAPHS = ("g1", "g2", "g3", "g4")
N = 2
ROUNDS = 30


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLE[name] = sql


def _sig(g: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, folder: signatures(graph(spark, folder, g))


def sixth(c: str):
    return F.round(F.col(c), 6).alias(c)


def partitions(sig: DataFrame) -> DataFrame:
    """Contingency of the label-set and the key-set clustering."""
    a = sig.select("sig_id", F.concat_ws(",", "labels").alias("cluster"), "cnt")
    return metrics.contingency(a, sig.select("sig_id", F.concat_ws(",", "keys").alias("cluster")))


def characteristics(spark: SparkSession, folder: str, g: str, by: str) -> DataFrame:
    """Structure that the label-set or key-set baseline finds: edge types have edge keys and key sets, or labels alone."""
    whole = kept_nodes(graph(spark, folder, g))
    sig = checked(signatures(whole))
    types = B.labelset_types(sig) if by == "labels" else B.keyset_types(sig)
    edges = B.edge_types_by(edgetypes.edge_signatures(whole), sig, by, with_keys=by == "keys")
    return metrics.schema_characteristics(types, B.named(B.inclusions(types, by)), edges)


def discovered_characteristics(spark: SparkSession, folder: str, g: str, **options) -> DataFrame:
    whole = kept_nodes(graph(spark, folder, g))
    result = D.discover(whole, **options)
    return metrics.schema_characteristics(node_types(result), subtype_edges(result), edgetypes.edge_types(edgetypes.edge_signatures(whole), result))


def quality(spark: SparkSession, folder: str, g: str, **options) -> DataFrame:
    """reference, measure, value: agreement with density clustering, and with the rules' own types (null for g4, whose truth is withheld)."""
    whole = graph(spark, folder, g)
    result = D.discover(whole, **options)
    sig = result.signatures
    own = signature_types(result).select("sig_id", F.col("type_id").alias("cluster")).join(sig.select("sig_id", "cnt"), "sig_id")
    other = density.hdbscan(sig).select("sig_id", F.col("cluster").cast("string").alias("cluster"))
    ct = cut(metrics.contingency(own, other))
    rows = [metrics.adjusted_rand(ct).select(F.lit("hdbscan").alias("reference"), F.lit("ari").alias("measure"), "value"), metrics.adjusted_mutual_info(ct).select(F.lit("hdbscan").alias("reference"), F.lit("ami").alias("measure"), "value")]
    leaves = node_types(result).where("has_instances").select("labels", F.col("mandatory").alias("keys"))
    prf = metrics.type_prf(leaves, sig)
    rows.append(prf.select(F.lit("truth").alias("reference"), F.expr("stack(3, 'precision', precision, 'recall', recall, 'f1', f1) as (measure, value)")).withColumn("value", F.lit(None).cast("double") if g == "g4" else F.col("value")))
    truth = cut(metrics.contingency(own, sig.select("sig_id", F.col("sig_id").cast("string").alias("cluster"))))
    rows.append(metrics.adjusted_rand(truth).select(F.lit("signatures").alias("reference"), F.lit("ari").alias("measure"), "value"))
    out = rows[0]
    for x in rows[1:]:
        out = out.unionByName(x)
    return out


def em_trace(spark: SparkSession, sig: DataFrame, root: str, n: int, rounds: int) -> DataFrame:
    """The mixture of one root after every round."""
    rows = profile.similarities(root_clusters(sig).where(F.col("root") == root), n).groupBy(F.round("dice", 12).alias("x")).agg(F.sum("cnt").alias("w")).orderBy("x").collect()  # one row a similarity
    x, w = [r.x for r in rows], [r.w for r in rows]
    out = []
    for t in range(1, rounds + 1):
        m = fit_mixture(x, w, 2, 0.0, t)
        out.append((t, *[round(float(v), 6) for v in (m.weights[0], m.means[0, 0], m.covariances[0, 0, 0], m.means[1, 0], m.covariances[1, 0, 0])]))
    return spark.createDataFrame(out, "round int, w1 double, mu1 double, var1 double, mu2 double, var2 double")


def _register(g: str) -> None:
    sig = _sig(g)
    add(f"signature_histogram_{g}", lambda s, d: sig(s, d).select(lt_(), kt_(), "cnt"), f"WITH {O.histogram(g)} SELECT lt AS labels, kt AS keys, cnt FROM s")
    add(f"exact_types_{g}", lambda s, d: D.exact_types(sig(s, d)).select(lt_(), kt_(), "cnt"), f"WITH {O.nodes(g)} SELECT array_to_string(labels, ',') AS labels, array_to_string(keys, ',') AS keys, count(*)::BIGINT AS cnt FROM n GROUP BY ALL")
    stats = f"WITH {O.histogram(g)}, r AS (SELECT unnest(labels) AS label, keys, cnt FROM s), t AS (SELECT label, sum(cnt) AS total FROM r GROUP BY label), k AS (SELECT label, key, sum(cnt) AS n FROM (SELECT label, cnt, unnest(keys) AS key FROM r) GROUP BY label, key) "
    add(f"label_key_stats_{g}", lambda s, d: profile.label_key_stats(sig(s, d)).select("label", "key", "n", sixth("ratio")), stats + "SELECT k.label, key, n::BIGINT AS n, round(n / total, 6) AS ratio FROM k JOIN t ON k.label = t.label")
    add(f"key_presence_{g}", lambda s, d: profile.key_presence(sig(s, d)).select("label", "key", sixth("presence"), "is_mandatory"), stats + "SELECT k.label, key, round(n / total, 6) AS presence, n = total AS is_mandatory FROM k JOIN t ON k.label = t.label")
    add(f"label_counts_{g}", lambda s, d: profile.label_counts(sig(s, d)), f"WITH {O.nodes(g)} SELECT label, count(*)::BIGINT AS n FROM (SELECT unnest(labels) AS label FROM n) GROUP BY label")
    add(f"reference_type_{g}", lambda s, d: profile.reference_type(root_clusters(sig(s, d)), N).select("root", F.lit(N).alias("n"), text("ref_labels").alias("ref_labels"), text("ref_keys").alias("ref_keys")), f"WITH {O.similarities(g, N)} SELECT root, {N} AS n, array_to_string(ref_labels, ',') AS ref_labels, array_to_string(list_sort(ref_keys), ',') AS ref_keys FROM ref")
    add(f"dice_root_{g}", lambda s, d: profile.similarities(root_clusters(sig(s, d)), N).select("root", lt_(), kt_(), "cnt", sixth("dice")), f"WITH {O.similarities(g, N)} SELECT root, lt AS labels, kt AS keys, cnt, round(dice, 6) AS dice FROM d")
    sides = f"""WITH RECURSIVE {O.similarities(g, N)}{O.em(ROUNDS)}, fin AS (SELECT * FROM em WHERE i = {ROUNDS}),
side AS (SELECT pts.root, q, ln(w1) - 0.5 * (ln(v1) + (x - m1) * (x - m1) / v1) AS a, ln(1 - w1) - 0.5 * (ln(v2) + (x - m2) * (x - m2) / v2) AS b, m1, m2 FROM pts JOIN fin ON pts.root = fin.root),
comp AS (SELECT root, q, CASE WHEN abs(a - b) < 1e-12 THEN m1 > m2 ELSE a > b END AS first FROM side),
top AS (SELECT root, arg_max(first, q) AS high FROM comp GROUP BY root),
z AS (SELECT d.*, CASE WHEN comp.first = top.high THEN 'high' ELSE 'low' END AS side FROM d JOIN comp ON d.root = comp.root AND round(d.dice, 12) = comp.q JOIN top ON d.root = top.root),
cs AS (SELECT root, side, count(*)::BIGINT AS sigs, sum(cnt)::BIGINT AS cnt FROM z GROUP BY root, side),
ck AS (SELECT root, side, key, count(*) AS n FROM (SELECT root, side, unnest(keys) AS key FROM z) GROUP BY root, side, key)"""
    add(f"split_once_{g}", lambda s, d: D.split_once(sig(s, d), N, ROUNDS).select("root", "side", "sigs", "cnt"), sides + " SELECT root, side, sigs, cnt FROM cs")
    halves = lambda s, d: D.split_once(sig(s, d), N, ROUNDS)
    add(
        f"parent_keys_once_{g}",
        lambda s, d: halves(s, d).groupBy("root").agg(F.count("*").alias("halves"), F.array_intersect(F.min_by("keys", "side"), F.max_by("keys", "side")).alias("k")).where("halves = 2").select("root", text("k").alias("parent_keys")),
        sides + ", two AS (SELECT root FROM cs GROUP BY root HAVING count(*) = 2), common AS (SELECT ck.root, key FROM ck JOIN cs ON ck.root = cs.root AND ck.side = cs.side AND ck.n = cs.sigs GROUP BY ck.root, key HAVING count(*) = 2) "
        "SELECT two.root, coalesce(string_agg(key, ',' ORDER BY key), '') AS parent_keys FROM two LEFT JOIN common ON two.root = common.root GROUP BY two.root",
    )
    lab = f"WITH {O.histogram(g)}, t AS (SELECT labels, sum(cnt)::BIGINT AS cnt FROM s GROUP BY labels), k AS (SELECT labels, key, sum(cnt) AS n FROM (SELECT labels, cnt, unnest(keys) AS key FROM s) GROUP BY labels, key) "
    add(
        f"labelset_types_{g}",
        lambda s, d: B.labelset_types(sig(s, d)).select(lt_(), text("mandatory").alias("mandatory"), text("optional").alias("optional"), "cnt"),
        lab + "SELECT array_to_string(t.labels, ',') AS labels, coalesce(string_agg(key, ',' ORDER BY key) FILTER (WHERE n = cnt), '') AS mandatory, coalesce(string_agg(key, ',' ORDER BY key) FILTER (WHERE n < cnt), '') AS optional, cnt FROM t LEFT JOIN k ON t.labels = k.labels GROUP BY t.labels, cnt",
    )
    add(
        f"keyset_types_{g}",
        lambda s, d: B.keyset_types(sig(s, d)).select(kt_(), lt_(), "cnt"),
        f"WITH {O.histogram(g)} SELECT kt AS keys, array_to_string(list_sort(list_distinct(flatten(list(labels)))), ',') AS labels, sum(cnt)::BIGINT AS cnt FROM s GROUP BY kt",
    )
    for by, col in (("labelset", "labels"), ("keyset", "keys")):
        sets = f"x AS (SELECT DISTINCT {col} AS v, array_to_string({col}, ',') AS t FROM s), p AS (SELECT a.v AS cv, a.t AS child, b.v AS pv, b.t AS parent FROM x a JOIN x b ON len(b.v) < len(a.v) AND len(list_intersect(a.v, b.v)) = len(b.v)), h AS (SELECT child, parent FROM p WHERE NOT EXISTS (SELECT 1 FROM p q JOIN p r ON q.parent = r.child WHERE q.child = p.child AND r.parent = p.parent))"
        add(f"{by}_subtypes_{g}", lambda s, d, col=col: B.named(B.inclusions(sig(s, d), col)), f"WITH {O.histogram(g)}, {sets} SELECT child, parent FROM h")
        add(f"{by}_inclusions_{g}", lambda s, d, col=col: B.named(B.inclusions(sig(s, d), col, "all")), f"WITH {O.histogram(g)}, {sets} SELECT child, parent FROM p")
        walk = "w AS (SELECT DISTINCT parent AS node, 0 AS d FROM h UNION ALL SELECT h.child, d + 1 FROM w JOIN h ON h.parent = w.node)"
        add(f"{by}_depth_{g}", lambda s, d, col=col: _depth(B.named(B.inclusions(sig(s, d), col))), f"WITH RECURSIVE {O.histogram(g)}, {sets}, {walk} SELECT coalesce(max(d), 0)::BIGINT AS depth FROM w")
        ends = f"i AS (SELECT node_id, array_to_string({col}, ',') AS v FROM n), et AS (SELECT DISTINCT a.v AS src, label, b.v AS dst FROM e JOIN i a ON e.src = a.node_id JOIN i b ON e.dst = b.node_id)"
        char = f"WITH RECURSIVE {O.histogram(g)}, {O.edges(g)}, {sets}, {walk}, {ends} SELECT (SELECT count(*) FROM x)::BIGINT AS node_types, (SELECT count(*) FROM et)::BIGINT AS edge_types, (SELECT count(*) FROM h)::BIGINT AS subtype_edges, (SELECT coalesce(max(d), 0) FROM w)::BIGINT AS depth"
        add(f"schema_characteristics_{by}_{g}", lambda s, d, col=col: characteristics(s, d, g, col), char)
        found = f"WITH {O.histogram(g)}, " + (
            "f AS (SELECT labels, list_filter(list_distinct(flatten(list(keys))), lambda y: y IS NOT NULL) AS any_keys, count(*) AS c, list(keys) AS all_keys FROM s GROUP BY labels), ft AS (SELECT array_to_string(labels, ',') AS l, array_to_string(list_sort(any_keys), ',') AS k FROM f)" if by == "labelset" else "ft AS (SELECT array_to_string(list_sort(list_distinct(flatten(list(labels)))), ',') AS l, kt AS k FROM s GROUP BY kt)"
        )
        prf = ", m AS (SELECT (SELECT count(*) FROM (SELECT DISTINCT l, k FROM ft INTERSECT SELECT lt, kt FROM s)) AS hit, (SELECT count(*) FROM (SELECT DISTINCT l, k FROM ft)) AS nf, (SELECT count(*) FROM s) AS nt) SELECT round(hit / nf, 6) AS precision, round(hit / nt, 6) AS recall, round(CASE WHEN hit = 0 THEN 0.0 ELSE 2 * (hit / nf) * (hit / nt) / (hit / nf + hit / nt) END, 6) AS f1 FROM m"

        def accuracy(s: SparkSession, d: str, by: str = by) -> DataFrame:
            h = sig(s, d)
            t = B.labelset_types(h).select("labels", F.array_sort(F.concat("mandatory", "optional")).alias("keys")) if by == "labelset" else B.keyset_types(h)
            return metrics.type_prf(t, h).select(sixth("precision"), sixth("recall"), sixth("f1"))

        add(f"type_prf_{by}_{g}", accuracy, found + prf)
    add(
        f"graph_characteristics_{g}",
        lambda s, d: profile.graph_characteristics(graph(s, d, g)),
        f"WITH {O.nodes(g)}, {O.edges(g)} SELECT (SELECT count(*) FROM n)::BIGINT AS nodes, (SELECT count(*) FROM e)::BIGINT AS edges, (SELECT count(DISTINCT x) FROM (SELECT unnest(labels) AS x FROM n))::BIGINT AS node_labels, (SELECT count(DISTINCT label) FROM e)::BIGINT AS edge_labels, (SELECT count(*) FROM n WHERE len(labels) = 0)::BIGINT AS unlabelled",
    )
    ct = f"WITH {O.histogram(g)}, ct AS (SELECT lt AS a, kt AS b, sum(cnt)::BIGINT AS n FROM s GROUP BY ALL), ra AS (SELECT a, sum(n)::DOUBLE AS n FROM ct GROUP BY a), rb AS (SELECT b, sum(n)::DOUBLE AS n FROM ct GROUP BY b), tot AS (SELECT sum(n)::DOUBLE AS t FROM ct), q AS (SELECT (SELECT sum(n::DOUBLE * (n - 1) / 2) FROM ct) AS j, (SELECT sum(n * (n - 1) / 2) FROM ra) AS f, (SELECT sum(n * (n - 1) / 2) FROM rb) AS o, t * (t - 1) / 2 AS e, t FROM tot)"
    add(f"contingency_labelset_keyset_{g}", lambda s, d: partitions(sig(s, d)), ct + " SELECT a, b, n FROM ct")
    add(f"rand_{g}", lambda s, d: metrics.rand_index(partitions(sig(s, d))).select(sixth("value")), ct + " SELECT round((e + 2 * j - f - o) / e, 6) AS value FROM q")
    add(f"ari_{g}", lambda s, d: metrics.adjusted_rand(partitions(sig(s, d))).select(sixth("value")), ct + " SELECT round((j - f * o / e) / ((f + o) / 2 - f * o / e), 6) AS value FROM q")
    mi = ", mi AS (SELECT sum(ct.n / t * ln(ct.n * t / (ra.n * rb.n))) AS mi FROM ct JOIN ra ON ct.a = ra.a JOIN rb ON ct.b = rb.b, tot), ha AS (SELECT -sum(n / t * ln(n / t)) AS h_a FROM ra, tot), hb AS (SELECT -sum(n / t * ln(n / t)) AS h_b FROM rb, tot)"
    add(f"mi_{g}", lambda s, d: metrics.mutual_info(partitions(sig(s, d))).select(sixth("mi"), sixth("h_a"), sixth("h_b"), sixth("nmi")), ct + mi + " SELECT round(mi, 6) AS mi, round(h_a, 6) AS h_a, round(h_b, 6) AS h_b, round(mi / ((h_a + h_b) / 2), 6) AS nmi FROM mi, ha, hb")
    emi = """, cl AS (SELECT x.n AS na, x.k AS ka, y.n AS nb, y.k AS kb, t FROM (SELECT n, count(*) AS k FROM ra GROUP BY n) x, (SELECT n, count(*) AS k FROM rb GROUP BY n) y, tot),
term AS (SELECT na, ka, nb, kb, t, unnest(range(greatest(1, na + nb - t)::BIGINT, least(na, nb)::BIGINT + 1)) AS m FROM cl),
em AS (SELECT sum(ka * kb * m / t * ln(t * m / (na * nb)) * exp(lgamma(na + 1) + lgamma(nb + 1) + lgamma(t - na + 1) + lgamma(t - nb + 1) - lgamma(t + 1) - lgamma(m + 1) - lgamma(na - m + 1) - lgamma(nb - m + 1) - lgamma(t - na - nb + m + 1))) AS emi FROM term)"""
    ami = ct + mi + emi + " SELECT round((mi - emi) / ((h_a + h_b) / 2 - emi), 6) AS value FROM mi, ha, hb, em"
    add(f"ami_{g}", lambda s, d: metrics.adjusted_mutual_info(partitions(sig(s, d))).select(sixth("value")), ami if g in ("g2", "g3") else None)
    add(f"pair_prf_{g}", lambda s, d: metrics.pair_prf(partitions(sig(s, d))).select(sixth("precision"), sixth("recall"), sixth("f1")), ct + " SELECT round(j / f, 6) AS precision, round(j / o, 6) AS recall, round(2 * (j / f) * (j / o) / (j / f + j / o), 6) AS f1 FROM q")
    if g != "g4":
        add(
            f"edge_signatures_{g}",
            lambda s, d: _edges(s, d, g),
            f"WITH {O.nodes(g)}, {O.edges(g)}, i AS (SELECT node_id, array_to_string(labels, ',') AS l, array_to_string(keys, ',') AS k FROM n) SELECT a.l AS src_labels, a.k AS src_keys, label AS edge_labels, b.l AS dst_labels, b.k AS dst_keys, count(*)::BIGINT AS cnt FROM e JOIN i a ON e.src = a.node_id JOIN i b ON e.dst = b.node_id GROUP BY ALL",
        )
        card = "SELECT o.edge_label, min_out, max_out, min_in, max_in FROM (SELECT label AS edge_label, min(n)::BIGINT AS min_out, max(n)::BIGINT AS max_out FROM (SELECT label, src, count(*) AS n FROM e GROUP BY label, src) GROUP BY label) o JOIN (SELECT label AS edge_label, min(n)::BIGINT AS min_in, max(n)::BIGINT AS max_in FROM (SELECT label, dst, count(*) AS n FROM e GROUP BY label, dst) GROUP BY label) i ON o.edge_label = i.edge_label"
        add(f"edge_cardinality_{g}", lambda s, d: edgetypes.edge_cardinality(graph(s, d, g)), f"WITH {O.edges(g)} {card}")
    add(f"discover_{g}", lambda s, d: _types(D.discover(graph(s, d, g))), O.discovery(g) + O.TYPES)
    add(f"discover_auto_exact_{g}", lambda s, d: _types(D.discover(graph(s, d, g), n_policy="auto", exact_leaf=True)))
    add(f"discover_subtypes_{g}", lambda s, d: subtype_edges(D.discover(graph(s, d, g))), O.discovery(g) + O.SUBTYPES)
    add(f"discover_counters_{g}", lambda s, d: D.counters(D.discover(graph(s, d, g))), O.discovery(g) + O.COUNTERS.format(n=N))
    add(f"type_prf_discovered_{g}", lambda s, d: _accuracy(D.discover(graph(s, d, g))), O.discovery(g) + O.ACCURACY + " SELECT round(precision, 6) AS precision, round(recall, 6) AS recall, round(f1, 6) AS f1 FROM pr")
    add(f"schema_characteristics_discovered_{g}", lambda s, d: discovered_characteristics(s, d, g), O.discovered_structure(g))
    add(f"leaf_types_{g}", lambda s, d: leaf_types(D.discover(graph(s, d, g))).select("type_id", "cnt"), O.discovery(g) + " SELECT tid AS type_id, cnt FROM tn WHERE tid NOT IN (SELECT parent FROM su)")
    add(f"cluster_tree_{g}", lambda s, d: cluster_tree(D.discover(graph(s, d, g))).select("root", "type_id", "depth", "n_sigs", "cnt", (F.col("reason") == "split").alias("is_split")), O.discovery(g) + " SELECT root, tid AS type_id, depth, n_sigs::INT AS n_sigs, cnt, split AS is_split FROM cs")
    presence = " , ip AS (SELECT DISTINCT tid, cl.lt, cl.kt, cl.keys, cl.cnt FROM cl JOIN cs ON cl.path = cs.path), it AS (SELECT tid, sum(cnt) AS total FROM ip GROUP BY tid) SELECT ip.tid AS type_id, key, round(sum(cnt) / any_value(total), 6) AS presence FROM (SELECT tid, cnt, unnest(keys) AS key FROM ip) ip JOIN it ON ip.tid = it.tid GROUP BY ip.tid, key"
    add(f"type_keys_{g}", lambda s, d: _presence(s, d, g), O.discovery(g) + presence)
    if g != "g4":
        ends = " UNION ALL ".join(f"SELECT label, '{side}' AS side, {c} AS node_id FROM e" for side, c in (("out", "src"), ("in", "dst")))
        add(
            f"end_cardinality_{g}",
            lambda s, d: edgetypes.end_cardinality(kept_nodes(graph(s, d, g))),
            f"WITH {O.nodes(g)}, {O.edges(g)}, i AS (SELECT node_id, array_to_string(labels, ',') AS l FROM n), x AS ({ends}), p AS (SELECT label, side, node_id, count(*) AS c FROM x GROUP BY ALL), t AS (SELECT l, count(*) AS nodes FROM i GROUP BY l) "
            "SELECT label AS edge_label, side, i.l AS node_labels, CASE WHEN count(*) < any_value(nodes) THEN 0 ELSE min(c) END::BIGINT AS least, max(c)::BIGINT AS most FROM p JOIN i ON p.node_id = i.node_id JOIN t ON i.l = t.l GROUP BY label, side, i.l",
        )
    add(f"hdbscan_{g}", lambda s, d: density.hdbscan(sig(s, d)))
    add(f"quality_literal_{g}", lambda s, d: quality(s, d, g))
    add(f"quality_auto_exact_{g}", lambda s, d: quality(s, d, g, n_policy="auto", exact_leaf=True))
    add(f"compare_keyset_labelset_{g}", lambda s, d: metrics.compare_schemas(characteristics(s, d, g, "keys"), characteristics(s, d, g, "labels")), _ratios(g))
    add(f"compare_discovered_keyset_{g}", lambda s, d: metrics.compare_schemas(discovered_characteristics(s, d, g), characteristics(s, d, g, "keys")), _ratios(g, "discovered", "keyset"))


def _ratios(g: str, a: str = "keyset", b: str = "labelset") -> str:
    one = lambda by: ORACLE[f"schema_characteristics_{by}_{g}"]
    return f"SELECT metric, a, b, CASE WHEN b <> 0 THEN a / b END AS ratio FROM (SELECT unnest(['node_types', 'edge_types', 'subtype_edges', 'depth']) AS metric, unnest([x.node_types, x.edge_types, x.subtype_edges, x.depth]) AS a, unnest([y.node_types, y.edge_types, y.subtype_edges, y.depth]) AS b FROM ({one(a)}) x, ({one(b)}) y)"


def _presence(spark: SparkSession, folder: str, g: str) -> DataFrame:
    whole = graph(spark, folder, g)
    return type_keys(D.discover(whole), whole.key_types).select("type_id", "key", sixth("presence"))


def _accuracy(result) -> DataFrame:
    found = node_types(result).where("has_instances").select("labels", F.col("mandatory").alias("keys"))
    return metrics.type_prf(found, result.signatures).select(sixth("precision"), sixth("recall"), sixth("f1"))


def lt_():
    return text("labels").alias("labels")


def kt_():
    return text("keys").alias("keys")


def _depth(pairs: DataFrame) -> DataFrame:
    from ..operators.hierarchy import depth_of

    return depth_of(pairs)


def _edges(spark: SparkSession, folder: str, g: str) -> DataFrame:
    whole = graph(spark, folder, g)
    named = edgetypes.named_edge_signatures(edgetypes.edge_signatures(whole), signatures(whole))
    return named.select(text("src_labels").alias("src_labels"), text("src_keys").alias("src_keys"), text("labels").alias("edge_labels"), text("dst_labels").alias("dst_labels"), text("dst_keys").alias("dst_keys"), "cnt")


def _types(result) -> DataFrame:
    t = node_types(result)
    return t.select("type_id", lt_(), text("mandatory").alias("mandatory"), text("optional").alias("optional"), text("own_keys").alias("own_keys"), "cnt", "depth", "has_instances")


def _g1_types(spark: SparkSession, folder: str) -> DataFrame:
    return node_types(D.discover(graph(spark, folder, "g1"))).select(lt_(), text("mandatory").alias("mandatory"), text("optional").alias("optional"), "cnt")


def _g1_subtypes(spark: SparkSession, folder: str) -> DataFrame:
    result = D.discover(graph(spark, folder, "g1"))
    t = node_types(result).select("type_id", text("mandatory").alias("m"))
    e = subtype_edges(result)
    e = e.join(t.select(F.col("type_id").alias("child"), F.col("m").alias("child_keys")), "child").join(t.select(F.col("type_id").alias("parent"), F.col("m").alias("parent_keys")), "parent")
    return e.select("child_keys", "parent_keys")


def _g1_assigned(spark: SparkSession, folder: str, how: str = "hard") -> DataFrame:
    g = kept_nodes(graph(spark, folder, "g1"))
    result = D.discover(g)
    names = F.broadcast(node_types(result).select("type_id", lt_(), text("mandatory").alias("keys")))
    more = [F.round("weight", 3).alias("weight")] if how == "soft" else []
    return assign(g, result, how).join(names, "type_id").select("node_id", F.col("labels").alias("type_labels"), F.col("keys").alias("type_keys"), *more)


def _g1_edge_types(spark: SparkSession, folder: str, mode: str) -> DataFrame:
    g = kept_nodes(graph(spark, folder, "g1"))
    result = D.discover(g)
    t = node_types(result).select("type_id", F.concat_ws("|", text("labels"), text("mandatory")).alias("name"))
    e = edgetypes.edge_types(edgetypes.edge_signatures(g), result, mode)
    e = e.join(t.select(F.col("type_id").alias("src_type"), F.col("name").alias("src")), "src_type").join(t.select(F.col("type_id").alias("dst_type"), F.col("name").alias("dst")), "dst_type")
    return e.select("src", text("labels").alias("edge_label"), "dst", "cnt")


for _g in GRAPHS:
    _register(_g)

_nested = f"WITH {O.histogram('g1')}, u AS (SELECT a.lt, a.kt, a.keys AS own, b.keys AS other, b.cnt FROM s a JOIN s b ON a.lt = b.lt AND len(list_intersect(a.keys, b.keys)) = len(a.keys)) "
add("types_g1", _g1_types, _nested + "SELECT lt AS labels, kt AS mandatory, array_to_string(list_sort(list_filter(list_distinct(flatten(list(other))), lambda x: NOT list_contains(own, x))), ',') AS optional, sum(cnt)::BIGINT AS cnt FROM u GROUP BY lt, kt, own")
add("subtype_edges_g1", _g1_subtypes, f"WITH {O.histogram('g1')} SELECT a.kt AS child_keys, b.kt AS parent_keys FROM s a JOIN s b ON a.lt = b.lt AND len(b.keys) < len(a.keys) AND len(list_intersect(a.keys, b.keys)) = len(b.keys)")
add("assign_soft_g1", lambda s, d: _g1_assigned(s, d, "soft"), f"WITH {O.nodes('g1')} SELECT node_id, array_to_string(labels, ',') AS type_labels, array_to_string(keys, ',') AS type_keys, 1.0::DOUBLE AS weight FROM n")
add("assign_hard_g1", _g1_assigned, f"WITH {O.nodes('g1')} SELECT node_id, array_to_string(labels, ',') AS type_labels, array_to_string(keys, ',') AS type_keys FROM n")
_ends = f"WITH {O.nodes('g1')}, {O.edges('g1')}, i AS (SELECT node_id, array_to_string(labels, ',') AS l, array_to_string(labels, ',') || '|' || array_to_string(keys, ',') AS name, array_to_string(keys, ',') AS k, len(keys) AS w FROM n), base AS (SELECT l, arg_min(name, w) AS top FROM i GROUP BY l) "
add("edge_types_observed_g1", lambda s, d: _g1_edge_types(s, d, "observed"), _ends + "SELECT a.name AS src, label AS edge_label, b.name AS dst, count(*)::BIGINT AS cnt FROM e JOIN i a ON e.src = a.node_id JOIN i b ON e.dst = b.node_id GROUP BY ALL")
_up = lambda side: f"{side}_up AS (SELECT label, i.l, CASE WHEN count(DISTINCT i.name) = 1 THEN min(i.name) ELSE min(base.top) END AS up FROM e JOIN i ON e.{side} = i.node_id JOIN base ON i.l = base.l GROUP BY label, i.l)"
add("edge_types_inherited_g1", lambda s, d: _g1_edge_types(s, d, "inherited"), _ends.rstrip() + f", {_up('src')}, {_up('dst')} SELECT x.up AS src, e.label AS edge_label, y.up AS dst, count(*)::BIGINT AS cnt FROM e JOIN i a ON e.src = a.node_id JOIN i b ON e.dst = b.node_id JOIN src_up x ON a.l = x.l AND x.label = e.label JOIN dst_up y ON b.l = y.l AND y.label = e.label GROUP BY ALL")
_trace = "WITH RECURSIVE " + O.similarities("g2", 3) + O.em(ROUNDS)
add("em_rounds_secure_pages", lambda s, d: em_trace(s, signatures(graph(s, d, "g2")), "Secure", 3, ROUNDS), _trace + " SELECT i AS round, round(w1, 6) AS w1, round(m1, 6) AS mu1, round(v1, 6) AS var1, round(m2, 6) AS mu2, round(v2, 6) AS var2 FROM em WHERE root = 'Secure' AND i > 0")


def em_trace_2d(spark: SparkSession, sig: DataFrame, root: str, n: int, rounds: int) -> DataFrame:
    """The two-component mixture over both similarities, of labels and of keys, after every round."""
    clusters = root_clusters(sig).where(F.col("root") == root)
    both = clusters.join(profile.reference_type(clusters, n), "root").select(F.round(dice(F.col("labels"), F.col("ref_labels")), 12).alias("a"), F.round(dice(F.col("keys"), F.col("ref_keys")), 12).alias("b"), "cnt")
    rows = both.groupBy("a", "b").agg(F.sum("cnt").alias("w")).orderBy("a", "b").collect()  # one row a pair of similarities
    x, w = np.array([(r.a, r.b) for r in rows], float), [r.w for r in rows]
    out = []
    for t in range(1, rounds + 1):
        m = fit_mixture(x, w, 2, 0.0, t)
        out.append((t, *[round(float(v), 5) for v in (m.weights[0], *m.means[0], *m.covariances[0].flat, *m.means[1], *m.covariances[1].flat)]))
    return spark.createDataFrame(out, "round int, w1 double, ma1 double, mb1 double, saa1 double, sab1 double, sba1 double, sbb1 double, ma2 double, mb2 double, saa2 double, sab2 double, sba2 double, sbb2 double")


add("em_rounds_2d_g2", lambda s, d: em_trace_2d(s, signatures(graph(s, d, "g2")), "Document", 5, 20), O.em_2d("g2", "Document", 5, 20))


def _dice_by_n(spark: SparkSession, folder: str) -> DataFrame:
    rows = root_clusters(signatures(graph(spark, folder, "g2"))).where(F.col("root").isin("Page", "Secure", "Document", "Turn"))
    out = None
    for n in range(1, 7):
        one = profile.similarities(rows, n).groupBy("root").agg(F.lit(n).alias("n"), F.count_distinct(F.round("dice", 9)).alias("distinct_dice"), F.count("*").alias("signatures"))
        out = one if out is None else out.unionByName(one)
    return out


add("dice_by_n_pages", _dice_by_n, " UNION ALL ".join(f"SELECT * FROM (WITH {O.similarities('g2', n)} SELECT root, {n} AS n, count(DISTINCT round(dice, 9))::BIGINT AS distinct_dice, count(*)::BIGINT AS signatures FROM d WHERE root IN ('Page', 'Secure', 'Document', 'Turn') GROUP BY root)" for n in range(1, 7)))


def _sweep(spark: SparkSession, folder: str, g: str, name: str, values: list, **fixed) -> DataFrame:
    """One row for each value of an option: precision, recall, f1, clusters, fits, iterations, unresolved leaves."""
    sig = signatures(graph(spark, folder, g)).cache()
    out = None
    for v in values:
        r = D.discover(sig, **{name: v} | fixed)
        found = node_types(r).where("has_instances").select("labels", F.col("mandatory").alias("keys"))
        one = D.counters(r).join(metrics.type_prf(found, sig)).select(F.lit(name).alias("option"), F.lit(str(v)).alias("setting"), "precision", "recall", "f1", "clusters", "fits", "iterations", "unresolved")
        out = one if out is None else out.unionByName(one)
    return out


def _sweep_sql(g: str, name: str, values: list) -> str:
    """The sweep's rows by the recursive SQL; options that it knows only."""
    parts = []
    for v in values:
        said = {"option": name, "setting": str(v)}
        n = v if name == "n" else N
        parts.append(f"SELECT * FROM ({O.discovery(g, **{name: v})}{O.ACCURACY}, co AS ({O.COUNTERS.format(n=n)}) SELECT '{said['option']}' AS option, '{said['setting']}' AS setting, precision, recall, f1, clusters, fits, iterations, unresolved FROM pr, co)")
    return " UNION ALL ".join(parts)


def _parents(spark: SparkSession, folder: str, g: str) -> DataFrame:
    """Types, subtype edges and depth by what the parent of two halves gets in its key slot."""
    sig = signatures(graph(spark, folder, g)).cache()
    out = None
    for v in ("keys", "labels"):
        r = D.discover(sig, parent_from=v)
        one = metrics.schema_characteristics(node_types(r), subtype_edges(r)).select(F.lit(v).alias("setting"), "node_types", "subtype_edges", "depth")
        out = one if out is None else out.unionByName(one)
    return out


for _g in ("g2", "g3"):
    add(f"sweep_n_{_g}", lambda s, d, g=_g: _sweep(s, d, g, "n", [1, 2, 3, 4, 6, 9]), _sweep_sql(_g, "n", [1, 2, 3, 4, 6, 9]))
    add(f"sweep_k_{_g}", lambda s, d, g=_g: _sweep(s, d, g, "k", [2, 3, 4, 5, 0]))
    add(f"sweep_similarity_{_g}", lambda s, d, g=_g: _sweep(s, d, g, "similarity", ["dice", "jaccard", "overlap", "weighted"]))
    add(f"ablation_use_{_g}", lambda s, d, g=_g: _sweep(s, d, g, "use", [("labels",), ("keys",), ("labels", "keys")], n_policy="auto"))
    add(f"features_2d_{_g}", lambda s, d, g=_g: _sweep(s, d, g, "features", ["dice", "dice_split"]))
    _by_parent = " UNION ALL ".join(f"SELECT * FROM ({O.discovery(_g, parent_from=v)}{O.WALK} SELECT '{v}' AS setting, (SELECT count(*) FROM tn)::BIGINT AS node_types, (SELECT count(*) FROM su)::BIGINT AS subtype_edges, (SELECT coalesce(max(d), 0) FROM wk)::BIGINT AS depth)" for v in ("keys", "labels"))
    add(f"parent_from_{_g}", lambda s, d, g=_g: _parents(s, d, g), _by_parent)
    add(f"contiguous_{_g}", lambda s, d, g=_g: _sweep(s, d, g, "contiguous", [False, True]), _sweep_sql(_g, "contiguous", [False, True]))
add("unlabeled_g4", lambda s, d: _sweep(s, d, "g4", "unlabeled", ["bucket", "skip"]), _sweep_sql("g4", "unlabeled", ["bucket", "skip"]))


def _levels(spark: SparkSession, folder: str) -> DataFrame:
    """Clusters of the level backend that the local one also has, and how many each has."""
    sig = signatures(graph(spark, folder, "g2")).cache()
    a = D.discover(sig, tol=0.0, max_iter=30).splits.select("root", "cluster_id")
    b = D.discover(sig, backend="level", tol=0.0, max_iter=30).splits.select("root", "cluster_id")
    return a.agg(F.count("*").alias("local")).join(b.agg(F.count("*").alias("level"))).join(a.intersect(b).agg(F.count("*").alias("both")))


add("level_backend_g2", _levels)
