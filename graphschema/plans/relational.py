"""Operators around the methods: sources, joins, aggregates, windows, sets, functions and subqueries that a graph profile is made of."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.sets import dice, gaussian_log_density, jaccard, log_sum_exp, overlap, subset, text
from ..functions.types import json_type, lub_column
from ..lineage import cut, scratch
from ..operators import datatypes, edgetypes, profile
from ..operators.baselines import inference as B
from ..operators.discover import discover
from ..operators.hierarchy import node_types, validate
from ..operators.sampling import sample_nodes
from ..operators.signature import changed_roots, merge_signatures, rare_keys_folded, root_clusters, signature_id, signatures
from ..sources.files import graph_from_files, round_trip
from ..sources.graphs import documents, graph, items
from ..sources.mapping import table
from ..streaming import histogram as S
from . import oracle as O

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE: dict[str, str] = {}


def query(sql: str | None = None) -> Callable[[Query], Query]:
    def register(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            ORACLE[f.__name__] = " ".join(sql.split("\n"))
        return f

    return register


def _scratch(s: SparkSession) -> str:
    return scratch(s, "files")


def _events(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "events")


# Sources and sinks


@query("SELECT 'customer:' || c_custkey AS node_id, 'Customer' AS label, c_acctbal AS acctbal FROM customer")
def scan_parquet_nodes(s, d):
    return table(s, d, "customer").select(F.concat(F.lit("customer:"), F.col("c_custkey").cast("string")).alias("node_id"), F.lit("Customer").alias("label"), F.col("c_acctbal").alias("acctbal"))


@query("SELECT event_id, user_id, event_type, props FROM events")
def scan_json_roundtrip(s, d):
    return round_trip(_events(s, d).select("event_id", "user_id", "event_type", "props"), "json", _scratch(s))


@query("SELECT n_nationkey, n_name, n_regionkey FROM nation")
def scan_csv_roundtrip(s, d):
    return round_trip(table(s, d, "nation").select("n_nationkey", "n_name", "n_regionkey"), "csv", _scratch(s))


@query("SELECT r_regionkey, r_name FROM region")
def scan_orc_roundtrip(s, d):
    return round_trip(table(s, d, "region").select("r_regionkey", "r_name"), "orc", _scratch(s))


@query(f"WITH {O.histogram('g2')} SELECT lt AS labels, kt AS keys, cnt FROM s")
def graph_from_json_files(s, d):
    g, path = graph(s, d, "g2"), _scratch(s)
    props = F.map_from_arrays("keys", F.transform("keys", lambda k: F.lit("x")))
    g.nodes.select(F.col("node_id").alias("id"), "labels", props.alias("properties")).write.json(f"{path}/n")
    g.edges.select(F.col("src").alias("start"), F.col("dst").alias("end"), F.element_at("labels", 1).alias("label")).write.json(f"{path}/e")
    return signatures(graph_from_files(s, f"{path}/n", f"{path}/e")).select(text("labels").alias("labels"), text("keys").alias("keys"), "cnt")


@query(f"WITH {O.histogram('g3')} SELECT lt AS labels, kt AS keys, cnt FROM s")
def json_dump_roundtrip(s, d):
    return signatures(B.json_round_trip(s, graph(s, d, "g3"), _scratch(s))).select(text("labels").alias("labels"), text("keys").alias("keys"), "cnt")


@query(f"WITH {O.nodes('g2')} SELECT node_id FROM n WHERE labels[1] = 'Document'")
def partitioned_node_store(s, d):
    path = _scratch(s)
    nodes = graph(s, d, "g2").nodes.withColumn("first_label", F.coalesce(F.try_element_at("labels", F.lit(1)), F.lit("none")))
    nodes.write.partitionBy("first_label").parquet(path)
    return s.read.parquet(path).where(F.col("first_label") == "Document").select("node_id")


@query("SELECT o_orderstatus AS status, count(*)::BIGINT AS n FROM orders GROUP BY o_orderstatus")
def sink_append_overwrite(s, d):
    path, o = _scratch(s), table(s, d, "orders").select("o_orderkey", "o_orderstatus")
    o.where("o_orderstatus = 'F'").write.mode("overwrite").parquet(path)
    o.where("o_orderstatus <> 'F'").write.mode("append").parquet(path)
    return s.read.parquet(path).groupBy(F.col("o_orderstatus").alias("status")).agg(F.count("*").alias("n"))


# Projections and filters

_g2 = f"WITH {O.nodes('g2')} "


@query(_g2 + "SELECT node_id, array_to_string(keys, ',') AS keys FROM n WHERE starts_with(node_id, 'document:')")
def keys_of_row(s, d):
    return graph(s, d, "g2").nodes.where(F.col("node_id").startswith("document:")).select("node_id", text("keys").alias("keys"))


@query("SELECT p_partkey, array_to_string(list_sort(['Part', p_brand, 'PType_' || p_type]), ',') AS labels FROM part")
def labels_of_row(s, d):
    return table(s, d, "part").select("p_partkey", text(F.array(F.lit("Part"), F.col("p_brand"), F.concat(F.lit("PType_"), "p_type"))).alias("labels"))


@query(_g2 + "SELECT node_id FROM n WHERE list_contains(labels, 'Flagged')")
def nodes_with_label(s, d):
    return graph(s, d, "g2").nodes.where(F.array_contains("labels", "Flagged")).select("node_id")


@query(_g2 + "SELECT node_id FROM n WHERE list_contains(keys, 'email')")
def nodes_with_key(s, d):
    return graph(s, d, "g2").nodes.where(F.exists("keys", lambda k: k == "email")).select("node_id")


@query(_g2 + "SELECT node_id FROM n WHERE list_contains(labels, 'Page') AND NOT list_contains(keys, 'query')")
def nodes_missing_key(s, d):
    return graph(s, d, "g2").nodes.where(F.array_contains("labels", "Page") & ~F.array_contains("keys", "query")).select("node_id")


@query("SELECT 'mark:' || doc_id AS node_id FROM labels")
def unlabelled_nodes(s, d):
    return graph(s, d, "g4").nodes.where(F.size("labels") == 0).select("node_id")


# Joins


@query("SELECT c_mktsegment AS segment, o_orderpriority AS priority, count(*)::BIGINT AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL")
def edge_endpoint_labels(s, d):
    o, c = table(s, d, "orders"), table(s, d, "customer").hint("shuffle_hash")
    return o.join(c, o.o_custkey == c.c_custkey).groupBy(F.col("c_mktsegment").alias("segment"), F.col("o_orderpriority").alias("priority")).agg(F.count("*").alias("n"))


@query(_g2 + "SELECT node_id, array_to_string(labels, ',') || '|' || array_to_string(keys, ',') AS type FROM n")
def assign_types(s, d):
    g = graph(s, d, "g2")
    types = F.broadcast(signatures(g).select(F.col("labels").alias("l"), F.col("keys").alias("k"), F.concat_ws("|", text("labels"), text("keys")).alias("type")))
    return g.nodes.join(types, (F.col("labels") == F.col("l")) & (F.col("keys") == F.col("k"))).select("node_id", "type")


@query("SELECT d.doc_id, quality, toxic FROM documents d LEFT JOIN labels m ON d.doc_id = m.doc_id")
def documents_with_labels(s, d):
    return documents(s, d).select("doc_id", "quality", "toxic")


@query("SELECT coalesce(c_custkey, user_id)::BIGINT AS id, c_custkey IS NOT NULL AS known, n FROM customer FULL JOIN (SELECT user_id, count(*)::BIGINT AS n FROM events GROUP BY user_id) e ON c_custkey = user_id")
def customers_full_outer(s, d):
    e = _events(s, d).groupBy("user_id").agg(F.count("*").alias("n"))
    c = table(s, d, "customer").select("c_custkey")
    return c.join(e, c.c_custkey == e.user_id, "full").select(F.coalesce("c_custkey", "user_id").cast("bigint").alias("id"), F.col("c_custkey").isNotNull().alias("known"), "n")


@query("SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def orders_with_items(s, d):
    return table(s, d, "orders").join(table(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey")


@query("SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def orders_without_items(s, d):
    return table(s, d, "orders").join(table(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey")


@query("SELECT event_id FROM events WHERE user_id NOT IN (SELECT c_custkey FROM customer)")
def dangling_edges(s, d):
    loose = edgetypes.dangling_edges(graph(s, d, "g3")).where(F.array_contains("labels", "PERFORMED"))
    return loose.select(F.element_at(F.split("dst", ":"), 2).cast("bigint").alias("event_id"))


@query(f"WITH {O.histogram('g2')}, x AS (SELECT DISTINCT keys, kt FROM s) SELECT a.kt AS child, b.kt AS parent FROM x a JOIN x b ON len(b.keys) < len(a.keys) AND len(list_intersect(a.keys, b.keys)) = len(b.keys)")
def keyset_inclusion(s, d):
    x = signatures(graph(s, d, "g2")).select("keys").distinct()
    a, b = x.select(F.col("keys").alias("c")), x.select(F.col("keys").alias("p"))
    return a.join(b, subset(F.col("p"), F.col("c"))).select(text("c").alias("child"), text("p").alias("parent"))


@query("SELECT event_id, o_orderkey FROM events JOIN orders ON user_id = o_custkey AND ts >= o_orderdate AND ts < o_orderdate + INTERVAL 7 DAY")
def events_near_order(s, d):
    """A band join: events meet orders of the same user in the buckets of their own week and the one before, then the exact band decides."""
    week = lambda c: F.floor(F.unix_date(F.col(c).cast("date")) / 7)
    e = _events(s, d).select("event_id", "user_id", "ts", F.explode(F.array(week("ts"), week("ts") - 1)).alias("w"))
    o = table(s, d, "orders").select("o_orderkey", "o_custkey", "o_orderdate", week("o_orderdate").alias("v"))
    band = (F.col("ts") >= F.col("o_orderdate")) & (F.col("ts") < F.col("o_orderdate") + F.expr("INTERVAL 7 DAYS"))
    return e.join(o, (F.col("user_id") == F.col("o_custkey")) & (F.col("w") == F.col("v")) & band).select("event_id", "o_orderkey")


@query("SELECT event_id, (SELECT max(o_orderdate) FROM orders WHERE o_custkey = user_id AND o_orderdate <= ts) AS last_order FROM events")
def last_order_before_event(s, d):
    """An as-of join: both sides in one sorted stream by user, and the last order so far."""
    e = _events(s, d).select(F.col("user_id").alias("u"), F.col("ts").alias("t"), F.lit(1).alias("side"), "event_id", F.lit(None).cast("timestamp_ntz").alias("o"))
    o = table(s, d, "orders").select(F.col("o_custkey").alias("u"), F.col("o_orderdate").alias("t"), F.lit(0).alias("side"), F.lit(None).cast("bigint").alias("event_id"), F.col("o_orderdate").alias("o"))
    w = Window.partitionBy("u").orderBy("t", "side").rowsBetween(Window.unboundedPreceding, 0)
    return e.unionByName(o).withColumn("last_order", F.last("o", ignorenulls=True).over(w)).where("side = 1").select("event_id", "last_order")


@query(f"WITH {O.histogram('g2')} SELECT a.lt || '|' || a.kt AS a, b.lt || '|' || b.kt AS b, round(1 - 2.0::DOUBLE * (len(list_intersect(a.labels, b.labels)) + len(list_intersect(a.keys, b.keys))) / (len(a.labels) + len(b.labels) + len(a.keys) + len(b.keys)), 6) AS distance FROM s a, s b WHERE a.lt || '|' || a.kt < b.lt || '|' || b.kt")
def signature_pairs(s, d):
    """All pairs of signatures (a set of fixed, small size): the distances of density clustering."""
    x = signatures(graph(s, d, "g2")).select(F.concat_ws("|", text("labels"), text("keys")).alias("t"), "labels", "keys")
    a, b = x.select([F.col(c).alias("a_" + c) for c in x.columns]), x.select([F.col(c).alias("b_" + c) for c in x.columns])
    from ..functions.sets import dice_of_parts

    near = dice_of_parts(F.col("a_labels"), F.col("a_keys"), F.col("b_labels"), F.col("b_keys"))
    return a.join(b, F.col("a_t") < F.col("b_t")).select(F.col("a_t").alias("a"), F.col("b_t").alias("b"), F.round(1 - near, 6).alias("distance"))


# Aggregates


@query(f"WITH {O.nodes('g2')} SELECT count(DISTINCT labels)::BIGINT AS label_sets, count(DISTINCT keys)::BIGINT AS key_sets FROM n")
def distinct_label_sets(s, d):
    return graph(s, d, "g2").nodes.agg(F.count_distinct("labels").alias("label_sets"), F.count_distinct("keys").alias("key_sets"))


@query()
def approx_distinct_signatures(s, d):
    n = graph(s, d, "g4").nodes.select(F.xxhash64("labels", "keys").alias("x"))
    return n.agg(F.approx_count_distinct("x", 0.02).alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("x")).alias("sketch"))


@query("SELECT label, key, count(*)::BIGINT AS n FROM (SELECT event_type AS label, unnest(CASE WHEN event_type IN ('purchase', 'view') THEN ['ts', 'value'] ELSE ['ts'] END) AS key FROM events) GROUP BY CUBE (label, key)")
def label_key_cube(s, d):
    keys = F.when(F.col("event_type").isin("purchase", "view"), F.array(F.lit("ts"), F.lit("value"))).otherwise(F.array(F.lit("ts")))
    return _events(s, d).select(F.col("event_type").alias("label"), F.explode(keys).alias("key")).cube("label", "key").agg(F.count("*").alias("n"))


@query("SELECT event_type AS label, date_trunc('month', ts)::DATE AS month, count(*)::BIGINT AS n FROM events GROUP BY ROLLUP (event_type, date_trunc('month', ts)::DATE)")
def label_rollup(s, d):
    return _events(s, d).select(F.col("event_type").alias("label"), F.date_trunc("month", "ts").cast("date").alias("month")).rollup("label", "month").agg(F.count("*").alias("n"))


@query("SELECT event_type AS label, user_id % 10 AS part, grouping(event_type)::INT AS g_label, count(*)::BIGINT AS n FROM events GROUP BY GROUPING SETS ((event_type), (user_id % 10), ())")
def label_grouping_sets(s, d):
    _events(s, d).select(F.col("event_type").alias("label"), (F.col("user_id") % 10).alias("part")).createOrReplaceTempView("_gs_events")
    return s.sql("SELECT label, part, cast(grouping(label) AS int) AS g_label, count(*) AS n FROM _gs_events GROUP BY GROUPING SETS ((label), (part), ())")


@query(f"WITH {O.histogram('g2')}, r AS (SELECT unnest(labels) AS label, keys, cnt FROM s) SELECT label, sum(CASE WHEN list_contains(keys, 'text') THEN cnt END)::BIGINT AS text, sum(CASE WHEN list_contains(keys, 'url') THEN cnt END)::BIGINT AS url, sum(CASE WHEN list_contains(keys, 'quality') THEN cnt END)::BIGINT AS quality FROM r GROUP BY label")
def key_presence_matrix(s, d):
    rows = root_clusters(signatures(graph(s, d, "g2")), "skip").select(F.col("root").alias("label"), F.explode("keys").alias("key"), "cnt")
    return rows.groupBy("label").pivot("key", ["text", "url", "quality"]).agg(F.sum("cnt"))


@query(f"WITH {O.similarities('g3', 2)} SELECT root, round(quantile_cont(dice, 0.5), 6) AS median, round(quantile_cont(dice, 0.9), 6) AS p90 FROM d GROUP BY root")
def dice_quantiles(s, d):
    sim = profile.similarities(root_clusters(signatures(graph(s, d, "g3"))), 2)
    return sim.groupBy("root").agg(F.round(F.percentile("dice", 0.5), 6).alias("median"), F.round(F.percentile("dice", 0.9), 6).alias("p90"))


@query("SELECT l_returnflag AS flag, sum(l_quantity) AS quantity, round(avg(l_discount), 6) AS discount, round(stddev_samp(l_quantity), 6) AS spread, min(l_shipdate) AS first_day, count(*)::BIGINT AS n FROM lineitem WHERE l_shipdate <= TIMESTAMP '1998-09-02' GROUP BY l_returnflag")
def item_summary(s, d):
    i = table(s, d, "lineitem").where("l_shipdate <= timestamp_ntz'1998-09-02 00:00:00'")
    return i.groupBy(F.col("l_returnflag").alias("flag")).agg(F.sum("l_quantity").alias("quantity"), F.round(F.avg("l_discount"), 6).alias("discount"), F.round(F.stddev_samp("l_quantity"), 6).alias("spread"), F.min("l_shipdate").alias("first_day"), F.count("*").alias("n"))


@query("SELECT role, arg_max(turn, conv_id * 1000 + turn) AS last_turn, string_agg(DISTINCT role, ',') AS roles FROM conversations GROUP BY role")
def role_extremes(s, d):
    return table(s, d, "conversations").groupBy("role").agg(F.max_by("turn", F.col("conv_id") * 1000 + F.col("turn")).alias("last_turn"), F.concat_ws(",", F.collect_set("role")).alias("roles"))


# Windows


@query("SELECT conv_id, turn, lag(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS before, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS next_role FROM conversations")
def prev_turn(s, d):
    w = Window.partitionBy("conv_id").orderBy("turn")
    return table(s, d, "conversations").select("conv_id", "turn", F.lag("turn").over(w).alias("before"), F.lead("role").over(w).alias("next_role"))


@query(f"WITH {O.histogram('g3')}, r AS (SELECT unnest(labels) AS label, keys, cnt FROM s), k AS (SELECT label, key, sum(cnt)::BIGINT AS n FROM (SELECT label, cnt, unnest(keys) AS key FROM r) GROUP BY label, key) SELECT label, key, n, row_number() OVER (PARTITION BY label ORDER BY n DESC, key)::BIGINT AS place, rank() OVER (PARTITION BY label ORDER BY n DESC)::BIGINT AS rank, dense_rank() OVER (PARTITION BY label ORDER BY n DESC)::BIGINT AS dense FROM k QUALIFY place <= 3")
def top_n_keys_per_label(s, d):
    k = profile.label_key_stats(signatures(graph(s, d, "g3"))).select("label", "key", "n")
    by, tie = Window.partitionBy("label").orderBy(F.desc("n"), "key"), Window.partitionBy("label").orderBy(F.desc("n"))
    ranked = k.select("label", "key", "n", F.row_number().over(by).cast("bigint").alias("place"), F.rank().over(tie).cast("bigint").alias("rank"), F.dense_rank().over(tie).cast("bigint").alias("dense"))
    return ranked.where("place <= 3")


@query(f"WITH {O.roots('g3')} SELECT root, kt AS keys, lt AS labels, sum(cnt) OVER (PARTITION BY root ORDER BY cnt DESC, lt, kt ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)::BIGINT AS weight, round(percent_rank() OVER (PARTITION BY root ORDER BY cnt), 6) AS share, ntile(3) OVER (PARTITION BY root ORDER BY cnt, lt, kt)::INT AS third FROM c")
def cumulative_weight(s, d):
    c = root_clusters(signatures(graph(s, d, "g3"))).select("root", text("keys").alias("keys"), text("labels").alias("labels"), "cnt")
    run = Window.partitionBy("root").orderBy(F.desc("cnt"), "labels", "keys").rowsBetween(Window.unboundedPreceding, 0)
    up = Window.partitionBy("root")
    return c.select("root", "keys", "labels", F.sum("cnt").over(run).alias("weight"), F.round(F.percent_rank().over(up.orderBy("cnt")), 6).alias("share"), F.ntile(3).over(up.orderBy("cnt", "labels", "keys")).alias("third"))


@query("SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY epoch(ts) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW)::BIGINT AS last_hour FROM events")
def events_last_hour(s, d):
    w = Window.partitionBy("event_type").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)
    return _events(s, d).select("event_id", F.count("*").over(w).alias("last_hour"))


@query("SELECT conv_id, first_value(role) OVER w AS first_role, last_value(role) OVER w AS last_role FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def first_last_role(s, d):
    w = Window.partitionBy("conv_id").orderBy("turn").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(s, d, "conversations").select("conv_id", F.first("role").over(w).alias("first_role"), F.last("role").over(w).alias("last_role"))


# Sorting, limits, sets


@query(f"WITH {O.histogram('g4')} SELECT lt AS labels, kt AS keys, cnt FROM s ORDER BY cnt DESC, lt, kt LIMIT 20")
def top_types_by_size(s, d):
    h = signatures(graph(s, d, "g4")).select(text("labels").alias("labels"), text("keys").alias("keys"), "cnt")
    return h.orderBy(F.desc("cnt"), "labels", "keys").limit(20)


@query(f"WITH {O.histogram('g2')} SELECT lt AS labels, kt AS keys, cnt FROM s ORDER BY ALL")
def global_sort_types(s, d):
    return signatures(graph(s, d, "g2")).select(text("labels").alias("labels"), text("keys").alias("keys"), "cnt").orderBy("labels", "keys", "cnt")


def _key_names(s: SparkSession, d: str, g: str) -> DataFrame:
    return signatures(graph(s, d, g)).select(F.explode("keys").alias("key"))


def _sets(op: str) -> str:
    return f"WITH a AS (WITH {O.histogram('g2')} SELECT unnest(keys) AS key FROM s), b AS (WITH {O.histogram('g3')} SELECT unnest(keys) AS key FROM s) SELECT key FROM a {op} SELECT key FROM b"


for _name, _op, _call in (
    ("schema_union", "UNION", lambda a, b: a.union(b).distinct()),
    ("schema_union_all", "UNION ALL", lambda a, b: a.unionByName(b)),
    ("schema_intersect", "INTERSECT", lambda a, b: a.intersect(b)),
    ("schema_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)),
    ("schema_except", "EXCEPT", lambda a, b: a.subtract(b)),
    ("schema_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b)),
):
    QUERIES[_name] = lambda s, d, call=_call: call(_key_names(s, d, "g2"), _key_names(s, d, "g3"))
    ORACLE[_name] = _sets(_op)

# Functions

_ref = "['html', 'text', 'url']"


@query(f"WITH {O.histogram('g2')} SELECT kt AS keys, round(max(2.0::DOUBLE * len(list_intersect(keys, {_ref})) / (len(keys) + 3)), 6) AS dice, round(max(len(list_intersect(keys, {_ref}))::DOUBLE / len(list_distinct(list_concat(keys, {_ref})))), 6) AS jaccard, round(max(len(list_intersect(keys, {_ref}))::DOUBLE / least(3, len(keys))), 6) AS overlap FROM s GROUP BY kt")
def similarity_per_keyset(s, d):
    ref = F.array(*[F.lit(x) for x in ("html", "text", "url")])
    k = signatures(graph(s, d, "g2")).select("keys").distinct()
    return k.select(text("keys").alias("keys"), *[F.round(f(F.col("keys"), ref), 6).alias(n) for n, f in (("dice", dice), ("jaccard", jaccard), ("overlap", overlap))])


@query(f"WITH {O.histogram('g2')} SELECT array_to_string(list_sort(list_distinct(flatten(list(labels)))), ',') AS labels, array_to_string(list_sort(list_distinct(flatten(list(keys)))), ',') AS keys FROM s")
def label_union_fold(s, d):
    h = signatures(graph(s, d, "g2")).agg(F.collect_set("labels").alias("a"), F.collect_set("keys").alias("b"))
    fold = lambda c: F.array_sort(F.aggregate(c, F.array().cast("array<string>"), lambda out, x: F.array_union(out, x)))
    return h.select(F.concat_ws(",", fold("a")).alias("labels"), F.concat_ws(",", fold("b")).alias("keys"))


@query("SELECT user_id, string_agg(k || '=' || v, ',' ORDER BY k) AS props FROM (SELECT user_id, unnest(['n', 'value']) AS k, unnest([count(*), CASE WHEN bool_or(value > 90) THEN 1 END]) AS v FROM events GROUP BY user_id) WHERE v IS NOT NULL GROUP BY user_id")
def props_to_map(s, d):
    per = _events(s, d).groupBy("user_id").agg(F.count("*").alias("n"), F.when(F.bool_or(F.col("value") > 90), F.lit(1).cast("bigint")).alias("v"))
    m = F.map_filter(F.map_from_arrays(F.array(F.lit("n"), F.lit("value")), F.array("n", "v")), lambda k, v: v.isNotNull())
    pairs = F.transform(F.array_sort(F.map_keys(m)), lambda k: F.concat_ws("=", k, F.element_at(m, k).cast("string")))
    return per.select("user_id", F.concat_ws(",", pairs).alias("props"))


@query("SELECT event_id, array_to_string(json_keys(props), ',') AS keys, (props::JSON->>'$.k')::INT AS k FROM events")
def event_prop_keys(s, d):
    return _events(s, d).select("event_id", F.concat_ws(",", F.json_object_keys("props")).alias("keys"), F.from_json("props", "k int")["k"].alias("k"))


@query("SELECT event_id, (props::JSON->>'$.k')::BIGINT AS k FROM events WHERE (props::JSON->>'$.k')::BIGINT >= 50")
def event_prop_value(s, d):
    k = F.variant_get(F.parse_json("props"), "$.k", "bigint")
    return _events(s, d).select("event_id", k.alias("k")).where("k >= 50")


@query("SELECT event_type, 'k' AS key, 'int' AS dtype FROM events GROUP BY event_type")
def json_key_types(s, d):
    return datatypes.json_key_types(_events(s, d), "props", ["event_type"])


@query("SELECT page_id, contains(url, '?') AS has_query, contains(url, '#') AS has_fragment, split_part(split_part(url, '://', 2), '/', 1) AS host FROM pages")
def page_query_fragment(s, d):
    rest = F.element_at(F.split("url", "://"), 2)
    return table(s, d, "pages").select("page_id", (F.instr("url", "?") > 0).alias("has_query"), F.parse_url("url", F.lit("REF")).isNotNull().alias("has_fragment"), F.split_part(rest, F.lit("/"), F.lit(1)).alias("host"))


@query(f"SELECT doc_id, regexp_matches(text, '{O.EMAIL}') AS email, regexp_matches(text, '{O.PHONE}') AS phone, regexp_matches(text, '{O.LICENSE}') AS license FROM documents")
def doc_optional_keys(s, d):
    t = F.col("text")
    return table(s, d, "documents").select("doc_id", t.rlike(O.EMAIL).alias("email"), t.rlike(O.PHONE).alias("phone"), t.rlike(O.LICENSE).alias("license"))


@query("SELECT date_trunc('month', o_orderdate)::DATE AS month, count(*)::BIGINT AS n, max(date_diff('day', date_trunc('month', o_orderdate)::DATE, o_orderdate::DATE))::INT AS latest FROM orders GROUP BY 1")
def order_month_labels(s, d):
    month = F.date_trunc("month", "o_orderdate").cast("date")
    o = table(s, d, "orders").select(month.alias("month"), F.datediff(F.col("o_orderdate").cast("date"), month).alias("days"))
    return o.groupBy("month").agg(F.count("*").alias("n"), F.max("days").alias("latest"))


@query("SELECT hour(ts)::INT AS hour, count(*)::BIGINT AS n FROM events GROUP BY 1")
def event_hour(s, d):
    return _events(s, d).groupBy(F.hour("ts").alias("hour")).agg(F.count("*").alias("n"))


@query("SELECT event_id, round(-0.5 * (ln(2 * pi() * 4.0) + pow(value - 10.0, 2) / 4.0), 6) AS density FROM events WHERE value IS NOT NULL")
def gaussian_logpdf(s, d):
    return _events(s, d).where("value is not null").select("event_id", F.round(gaussian_log_density(F.col("value"), F.lit(10.0), F.lit(4.0)), 6).alias("density"))


@query("SELECT event_id, round(greatest(value / 10, 5.0) + ln(exp(value / 10 - greatest(value / 10, 5.0)) + exp(5.0 - greatest(value / 10, 5.0))), 6) AS total FROM events WHERE value IS NOT NULL")
def logsumexp(s, d):
    return _events(s, d).where("value is not null").select("event_id", F.round(log_sum_exp(F.col("value") / 10, F.lit(5.0)), 6).alias("total"))


_kinds = f"""SELECT user_id, unnest([{{'property': 'amount', 'kind': CASE WHEN value % 1 = 0 THEN 'int' ELSE 'decimal' END}}, {{'property': 'measure', 'kind': CASE WHEN value > 100 THEN 'double' ELSE 'int' END}},
{{'property': 'number', 'kind': CASE WHEN {O.PROP_K} < 50 THEN 'int' ELSE 'bigint' END}}, {{'property': 'when', 'kind': CASE WHEN hour(ts) < 12 THEN 'date' ELSE 'timestamp' END}},
{{'property': 'mark', 'kind': CASE WHEN event_type = 'error' THEN 'boolean' ELSE 'int' END}}, {{'property': 'name', 'kind': 'string'}}], recursive := true) FROM events"""


@query(
    f"""WITH k AS (SELECT DISTINCT user_id, property, kind, list_position(['int', 'bigint', 'decimal', 'double', 'date', 'timestamp'], kind) AS place FROM ({_kinds}))
SELECT user_id, property, string_agg(kind, ',' ORDER BY kind) AS kinds, CASE WHEN count(*) = 1 THEN max(kind) WHEN count(place) = count(*) AND (max(place) <= 4 OR min(place) > 4) THEN arg_max(kind, place) ELSE 'string' END AS lub FROM k GROUP BY ALL"""
)
def type_lattice_lub(s, d):
    """Kinds that each user's events show for six properties, and the least type that holds them."""
    either = lambda test, yes, no: F.when(test, F.lit(yes)).otherwise(F.lit(no))
    k = F.get_json_object("props", "$.k").cast("int")
    kinds = {
        "amount": either(F.col("value") % 1 == 0, "int", "decimal"),
        "measure": either(F.col("value") > 100, "double", "int"),
        "number": either(k < 50, "int", "bigint"),
        "when": either(F.hour("ts") < 12, "date", "timestamp"),
        "mark": either(F.col("event_type") == "error", "boolean", "int"),
        "name": F.lit("string"),
    }
    shown = _events(s, d).select("user_id", F.explode(F.array(*[F.struct(F.lit(p).alias("property"), c.alias("kind")) for p, c in kinds.items()])).alias("p"))
    sets = shown.groupBy("user_id", F.col("p.property").alias("property")).agg(F.collect_set("p.kind").alias("k"))
    return sets.select("user_id", "property", text("k").alias("kinds"), lub_column(F.col("k")).alias("lub"))


@query("SELECT 'int' AS dtype, count(*)::BIGINT AS n FROM events")
def json_scalar_types(s, d):
    return _events(s, d).select(json_type(F.get_json_object("props", "$.k")).alias("dtype")).groupBy("dtype").agg(F.count("*").alias("n"))


# Subqueries and recursion


@query(f"WITH {O.nodes('g3')}, c AS (SELECT label, count(*)::BIGINT AS n FROM (SELECT unnest(labels) AS label FROM n) GROUP BY label) SELECT label, n FROM c WHERE n > (SELECT avg(n) FROM c)")
def labels_above_avg_size(s, d):
    profile.label_counts(signatures(graph(s, d, "g3"))).createOrReplaceTempView("_label_counts")
    return s.sql("SELECT label, n FROM _label_counts WHERE n > (SELECT avg(n) FROM _label_counts)")


@query(_g2 + ", t AS (SELECT labels, keys, count(*) AS c FROM n GROUP BY ALL ORDER BY c DESC LIMIT 1) SELECT node_id FROM n WHERE (labels, keys) IN (SELECT (labels, keys) FROM t)")
def nodes_in_largest_type(s, d):
    g = graph(s, d, "g2")
    g.nodes.createOrReplaceTempView("_nodes")
    signatures(g).orderBy(F.desc("cnt")).limit(1).createOrReplaceTempView("_largest")
    return s.sql("SELECT node_id FROM _nodes WHERE EXISTS (SELECT 1 FROM _largest WHERE _largest.labels = _nodes.labels AND _largest.keys = _nodes.keys)")


@query(f"WITH RECURSIVE {O.histogram('g3')}, x AS (SELECT DISTINCT keys AS v, kt AS t FROM s), p AS (SELECT a.t AS child, b.t AS parent FROM x a JOIN x b ON len(b.v) < len(a.v) AND len(list_intersect(a.v, b.v)) = len(b.v)) SELECT DISTINCT child AS type, parent AS ancestor FROM p")
def type_ancestors(s, d):
    from ..operators.hierarchy import ancestors

    return ancestors(B.named(B.inclusions(signatures(graph(s, d, "g3")), "keys"))).select("type", "ancestor")


# User functions


@query(f"WITH {O.similarities('g2', 2)} SELECT root, lt AS labels, kt AS keys, round(dice, 6) AS dice FROM d")
def dice_pandas_udf(s, d):
    """The Dice similarity once more as a vectorised Python function: a check on the built-in form."""

    @F.pandas_udf("double")
    def similar(a: pd.Series, b: pd.Series, c: pd.Series, e: pd.Series) -> pd.Series:
        one = lambda l, k, rl, rk: 2 * (len(set(l) & set(rl)) + len(set(k) & set(rk))) / (len(l) + len(k) + len(rl) + len(rk))  # noqa: E731, E741
        return pd.Series([one(*x) for x in zip(a, b, c, e)], dtype=float)

    sim = profile.similarities(root_clusters(signatures(graph(s, d, "g2"))), 2)
    return sim.select("root", text("labels").alias("labels"), text("keys").alias("keys"), F.round(similar("labels", "keys", "ref_labels", "ref_keys"), 6).alias("dice"))


@query(f"WITH {O.histogram('g2')} SELECT lt AS labels, array_to_string(list_sort(list_distinct(flatten(list(keys)))), ',') AS keys FROM s GROUP BY lt")
def merge_type_udaf(s, d):
    """The reduce step of key-set inference as a grouped aggregate function: keys of the merged types."""

    @F.pandas_udf("string")
    def merged(keys: pd.Series) -> str:
        return ",".join(sorted({k for x in keys for k in x.split(",") if k}))

    return signatures(graph(s, d, "g2")).select(text("labels").alias("labels"), text("keys").alias("k")).groupBy("labels").agg(merged("k").alias("keys"))


@query(f"WITH {O.histogram('g2')} SELECT DISTINCT unnest(list_concat(list_transform(labels, lambda x: 'l:' || x), list_transform(keys, lambda x: 'k:' || x))) AS element FROM s")
def explode_type(s, d):
    @F.udtf(returnType="element string")
    class Elements:
        def eval(self, labels: list, keys: list):
            for x in labels:
                yield ("l:" + x,)
            for x in keys:
                yield ("k:" + x,)

    s.udtf.register("type_elements", Elements)
    signatures(graph(s, d, "g2")).createOrReplaceTempView("_sig_rows")
    return s.sql("SELECT DISTINCT e.element FROM _sig_rows, LATERAL type_elements(labels, keys) e")


# Upkeep, validity, samples


@query(f"WITH {O.histogram('g3')} SELECT lt AS labels, kt AS keys, cnt FROM s")
def incremental_histogram(s, d):
    g = graph(s, d, "g3")
    half = F.pmod(F.xxhash64("node_id"), F.lit(2)) == 0
    parts = [signatures(type(g)(g.nodes.where(c), g.edges)) for c in (half, ~half)]
    twice = merge_signatures(merge_signatures(parts[0], parts[1]), parts[1])
    return merge_signatures(twice, parts[1], -1).select(text("labels").alias("labels"), text("keys").alias("keys"), "cnt")


@query("SELECT unnest(['Flagged', 'Document']) AS root")
def changed_roots_after_update(s, d):
    """Roots to cluster again after all flagged documents lose a key."""
    g = graph(s, d, "g2")
    new = g.nodes.withColumn("keys", F.when(F.array_contains("labels", "Flagged"), F.array_remove("keys", "quality")).otherwise(F.col("keys")))
    return changed_roots(signatures(g), signatures(type(g)(new, g.edges)))


@query(f"WITH {O.nodes('g2')} SELECT node_id FROM n WHERE list_contains(labels, 'Flagged')")
def validate_nodes(s, d):
    """Nodes that fit no type of a schema without the flagged label."""
    g = graph(s, d, "g2")
    types = B.labelset_types(signatures(g)).where(~F.array_contains("labels", "Flagged"))
    return validate(g, types).select("node_id")


@query(f"WITH {O.histogram('g3')} SELECT lt AS labels, kt AS keys, least(cnt, 5)::BIGINT AS n FROM s")
def sample_per_signature(s, d):
    return signatures(sample_nodes(graph(s, d, "g3"), "per_signature", cap=5)).select(text("labels").alias("labels"), text("keys").alias("keys"), F.col("cnt").alias("n"))


@query()
def sample_bernoulli(s, d):
    return signatures(sample_nodes(graph(s, d, "g3"), "bernoulli", fraction=0.1)).select(text("labels").alias("labels"), text("keys").alias("keys"), "cnt")


@query()
def sample_stratified(s, d):
    g = sample_nodes(graph(s, d, "g3"), "stratified", fraction=0.05, fractions={"Customer": 1.0})
    return profile.label_counts(signatures(g))


@query(f"WITH {O.nodes('g2')}, k AS (SELECT key, count(*)::BIGINT AS cnt FROM (SELECT unnest(keys) AS key FROM n) GROUP BY key) SELECT key, cnt FROM k WHERE cnt < 0.05 * (SELECT count(*) FROM n)")
def rare_keys(s, d):
    return rare_keys_folded(signatures(graph(s, d, "g2")), 0.05)[1]


@query("SELECT count(*)::BIGINT AS items, count(DISTINCT l_orderkey || ':' || n)::BIGINT AS ids FROM " + O.ITEMS)
def item_ids_unique(s, d):
    return items(s, d).agg(F.count("*").alias("items"), F.count_distinct(F.concat_ws(":", "l_orderkey", "n")).alias("ids"))


# Windows of the stream, on the table; the same expressions run on streams


_event_sig = "(SELECT ts, array_to_string(list_sort(['Event', upper(event_type[1]) || event_type[2:]]), ',') AS labels FROM events)"


@query(f"SELECT date_trunc('day', ts) AS start, labels, count(*)::BIGINT AS cnt FROM {_event_sig} GROUP BY ALL")
def window_tumbling(s, d):
    w = S.windowed(S.event_nodes(_events(s, d)), "1 day").groupBy("window.start", text("labels").alias("labels")).agg(F.sum("cnt").alias("cnt"))
    return w.select(F.col("start").cast("timestamp_ntz").alias("start"), "labels", "cnt")


@query(f"SELECT date_trunc('day', ts) - to_days(o::INT) AS start, labels, count(*)::BIGINT AS cnt FROM {_event_sig}, range(7) r(o) GROUP BY ALL")
def window_sliding(s, d):
    w = S.windowed(S.event_nodes(_events(s, d)), "7 days", "1 day").groupBy("window.start", text("labels").alias("labels")).agg(F.sum("cnt").alias("cnt"))
    return w.select(F.col("start").cast("timestamp_ntz").alias("start"), "labels", "cnt")


@query("WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), n AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS s FROM g) SELECT user_id, min(ts) AS start, count(*)::BIGINT AS cnt FROM n GROUP BY user_id, s")
def window_session(s, d):
    w = S.sessions(S.event_nodes(_events(s, d)).withColumn("ts", F.col("ts").cast("timestamp")))
    return w.select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "cnt")


def _stream_folder(s: SparkSession, d: str, late_share: int = 0) -> str:
    """Events as ten files by day blocks; with late_share, one row in that many moves to the last file."""
    path = _scratch(s)
    e = _events(s, d)
    day = F.least(F.lit(9), F.floor((F.dayofmonth("ts") - 1) / 3)).cast("int")
    part = F.when(F.col("event_id") % late_share == 0, F.lit(9)).otherwise(day) if late_share else day
    marked = e.withColumn("p", part)
    for k in range(10):
        marked.where(F.col("p") == k).drop("p").coalesce(1).write.mode("append").parquet(path)
    return path


def _drained(s: SparkSession, stream: DataFrame, mode: str) -> DataFrame:
    """All that the stream gives, in a table of its own name."""
    name = f"stream_{uuid.uuid4().hex}"
    S.drain(stream, name, mode, _scratch(s))
    return s.table(name)


@query(f"WITH {O.histogram('g3')} SELECT lt AS labels, kt AS keys, cnt FROM s WHERE list_contains(labels, 'Event')")
def stream_signature_histogram(s, d):
    nodes = S.event_nodes(S.event_stream(s, _stream_folder(s, d), 3))
    out = _drained(s, S.running_histogram(nodes), "complete")
    return out.select(text("labels").alias("labels"), text("keys").alias("keys"), "cnt")


@query()
def stream_late_rows(s, d):
    """Rows that the watermark drops: day, cnt of what is kept."""
    nodes = S.event_nodes(S.event_stream(s, _stream_folder(s, d, 100), 1))
    out = _drained(s, S.windowed(nodes, "1 day", late="1 day"), "append")
    return out.groupBy("window.start").agg(F.sum("cnt").alias("cnt"))


@query(f"WITH {O.nodes('g3')} SELECT DISTINCT unnest(labels) AS root, array_to_string(keys, ',') AS keys FROM n WHERE list_contains(labels, 'Event')")
def stream_first_seen(s, d):
    nodes = S.event_nodes(S.event_stream(s, _stream_folder(s, d), 2))
    out = _drained(s, S.first_seen_with_state(nodes), "append")
    names = S.event_nodes(_events(s, d)).select(F.xxhash64("labels", "keys").alias("sig_id"), text("keys").alias("keys")).distinct()
    return out.join(names, "sig_id").select("root", "keys").distinct()


@query("SELECT 'event:' || event_id AS node_id FROM events")
def stream_deduplicated(s, d):
    folder = _stream_folder(s, d)
    _events(s, d).where("event_id % 7 = 0").coalesce(1).write.mode("append").parquet(folder)
    nodes = S.event_nodes(S.event_stream(s, folder, 100))
    return S.drain_to_files(S.deduplicated(nodes, "60 days").select("node_id"), _scratch(s), _scratch(s))


@query(f"WITH {O.nodes('g3')} SELECT node_id, array_to_string(keys, ',') AS type_keys FROM n WHERE list_contains(labels, 'Event')")
def stream_static_types(s, d):
    from ..operators.signature import signature_id

    types = S.event_nodes(_events(s, d)).select(signature_id().alias("sig_id"), text("keys").alias("type_id")).distinct()
    nodes = S.event_nodes(S.event_stream(s, _stream_folder(s, d), 5))
    return S.drain_to_files(S.typed(nodes, types).select("node_id", F.col("type_id").alias("type_keys")), _scratch(s), _scratch(s))


@query("SELECT count(*)::BIGINT AS kept_and_dropped FROM events")
def stream_dropped_rows(s, d):
    """Rows of closed windows, of windows still open at the end, and dropped by the watermark: together all rows. Counted by window and file, as the progress
    counts dropped groups, not their rows."""
    folder = _stream_folder(s, d, 100)
    group = [F.window("ts", "1 day").alias("window"), F.col("_metadata.file_path").alias("file")]
    name = f"stream_{uuid.uuid4().hex}"
    counted = S.event_stream(s, folder, 1).withWatermark("ts", "1 day").groupBy(*group).agg(F.count("*").alias("cnt"))
    q = S.drain(counted, name, "update", _scratch(s))
    arrived = s.read.schema(S.EVENTS).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp")).groupBy(*group).agg(F.count("*").alias("cnt"))
    return S.kept_and_dropped(q, s.table(name), arrived, ["window", "file"]).select((F.col("kept") + F.col("dropped")).alias("kept_and_dropped"))


@query("SELECT count(DISTINCT event_type)::BIGINT AS roots, count(*)::BIGINT AS nodes FROM events")
def stream_recluster(s, d):
    """Discovery after every batch; its last result: roots besides the common one, and nodes."""
    seen: list[DataFrame] = []

    def each(histogram: DataFrame, batch: int) -> None:
        sig = cut(histogram.select(signature_id().alias("sig_id"), "labels", "keys", "cnt"))
        seen.append(cut(discover(sig).splits.where("depth = 0").select("root", "cnt")))

    nodes = S.event_nodes(S.event_stream(s, _stream_folder(s, d), 4))
    S.recluster(nodes, each, _scratch(s)).awaitTermination()
    return seen[-1].agg(F.count_if(F.col("root") != "Event").alias("roots"), F.max(F.when(F.col("root") == "Event", F.col("cnt"))).alias("nodes"))


@query("SELECT doc_id, list_filter(['quality', 'toxic'], lambda k: CASE k WHEN 'quality' THEN quality IS NOT NULL ELSE toxic IS NOT NULL END)::VARCHAR AS keys FROM (SELECT d.doc_id, quality, toxic FROM documents d LEFT JOIN labels m ON d.doc_id = m.doc_id)")
def map_filter_null(s, d):
    props = F.create_map(F.lit("quality"), F.col("quality"), F.lit("toxic"), F.col("toxic"))
    kept = F.map_keys(F.map_filter(props, lambda k, v: v.isNotNull()))
    return documents(s, d).select("doc_id", F.concat(F.lit("["), F.array_join(F.array_sort(kept), ", "), F.lit("]")).alias("keys"))


@query("SELECT event_id, (props::JSON->>'$.k')::INT AS k, json_type(props::JSON->'$.k') IS NOT NULL AS has_k FROM events")
def variant_key(s, d):
    v = F.parse_json("props")
    return _events(s, d).select("event_id", F.variant_get(v, "$.k", "int").alias("k"), F.variant_get(v, "$.k", "string").isNotNull().alias("has_k"))


def _schema_sink(s: SparkSession, d: str, kind: str) -> DataFrame:
    types = node_types(discover(graph(s, d, "g2"))).select("type_id", "labels", "mandatory", "optional", "cnt")
    path = _scratch(s)
    types.write.format(kind).save(path)
    back = s.read.schema(types.schema).format(kind).load(path)
    return back.select("type_id", text("labels").alias("labels"), text("mandatory").alias("mandatory"), text("optional").alias("optional"), "cnt")


_sunk = O.discovery("g2") + " SELECT type_id, labels, mandatory, optional, cnt FROM (" + O.TYPES + ")"


@query(_sunk)
def sink_schema_parquet(s, d):
    return _schema_sink(s, d, "parquet")


@query(_sunk)
def sink_schema_json(s, d):
    return _schema_sink(s, d, "json")
