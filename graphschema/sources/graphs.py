"""Four property graphs over the given tables: commerce (g1), content (g2), activity (g3) and their union (g4)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import PropertyGraph
from .mapping import EdgeRule, GraphMapping, NodeRule, node_id, table

EMAIL, PHONE, LICENSE = r"[a-zA-Z0-9._]+@[a-z0-9.]+", r"[0-9]{3}[- ][0-9]{3,4}", r"(?i)licen[sc]e|copyright"
ITEM = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]

QUOTES_LIMIT = 10_000  # items up to which every document meets every item


def _of(name: str):
    return lambda spark, folder: table(spark, folder, name)


def _columns(prefix: str, *names: str) -> dict[str, str]:
    return {n: f"{prefix}_{n}" for n in names}


def customers(spark: SparkSession, folder: str) -> DataFrame:
    seen = table(spark, folder, "events").groupBy(F.col("user_id").alias("e_user")).agg(F.max("ts").alias("last_event_ts"), F.count("*").alias("n_events"))
    c = table(spark, folder, "customer")
    return c.join(seen, c.c_custkey == seen.e_user, "left")


def orders(spark: SparkSession, folder: str) -> DataFrame:
    shipped = table(spark, folder, "lineitem").groupBy(F.col("l_orderkey").alias("i_order")).agg(F.min("l_shipdate").alias("first_ship_date"))
    o = table(spark, folder, "orders")
    return o.join(shipped, o.o_orderkey == shipped.i_order, "left")


def items(spark: SparkSession, folder: str) -> DataFrame:
    """Line items with a number of their own within the order: the table has no key."""
    return table(spark, folder, "lineitem").withColumn("n", F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*ITEM[1:])))


def documents(spark: SparkSession, folder: str) -> DataFrame:
    d = table(spark, folder, "documents")
    marks = table(spark, folder, "labels").select(F.col("doc_id").alias("m_id"), "quality", "toxic")
    return d.join(marks, d.doc_id == marks.m_id, "left")


def conversations(spark: SparkSession, folder: str) -> DataFrame:
    return table(spark, folder, "conversations").groupBy("conv_id").agg(F.count("*").alias("n_turns"), F.max(F.when(F.col("role") == "system", F.col("text"))).alias("system_prompt"))


def following_turns(spark: SparkSession, folder: str) -> DataFrame:
    w = Window.partitionBy("conv_id").orderBy("turn")
    return table(spark, folder, "conversations").withColumn("before", F.lag("turn").over(w)).where("before is not null")


def following_events(spark: SparkSession, folder: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, folder, "events").withColumn("after", F.lead("event_id").over(w)).where("after is not null")


def quotes(spark: SparkSession, folder: str) -> DataFrame:
    """Documents that hold a benchmark item's whole text, at every number of items.

    Many items meet documents by three whole words in a row that have white space on both sides within the item, which any document
    that holds the item has too; items without such words are looked for in every document.
    """
    items = table(spark, folder, "benchmark").where("length(text) > 0").select("item_id", F.col("text").alias("item"))
    docs = table(spark, folder, "documents")
    within = F.expr("contains(text, item)")
    if items.count() <= QUOTES_LIMIT:
        return docs.join(F.broadcast(items), within)
    keyed = items.withColumn("k", F.regexp_extract("item", r"\s(\S+\s+\S+\s+\S+)\s", 1))
    words = docs.withColumn("k", F.explode(F.array_distinct(F.regexp_extract_all("text", F.lit(r"(?=(?:^|\s)(\S+\s+\S+\s+\S+))"), 1))))
    long = words.join(keyed.where("k <> ''"), "k").where(within).drop("k")
    return long.unionByName(docs.join(F.broadcast(keyed.where("k = ''").drop("k")), within))


def _event_keys() -> dict[str, Column]:
    k = F.get_json_object("props", "$.k").cast("int")
    kind = F.col("event_type")
    return {"value": kind.isin("purchase", "view"), "severity": kind == "error", "k": k < 50, "flag": (k < 50) & (F.col("value") > 100)}


def _region() -> list[NodeRule]:
    return [
        NodeRule(_of("region"), node_id("region", "r_regionkey"), ("Region",), _columns("r", "name", "regionkey")),
        NodeRule(_of("nation"), node_id("nation", "n_nationkey"), ("Nation",), _columns("n", "name", "nationkey")),
    ]


CUSTOMER = _columns("c", "acctbal", "mktsegment", "name") | {"last_event_ts": "last_event_ts", "n_events": "n_events"}
DOCUMENT = {"lang": "lang", "n_chars": "n_chars", "source": "source", "text": "text"}


def _personal() -> dict[str, Column]:
    return {"email": F.col("text").rlike(EMAIL), "phone": F.col("text").rlike(PHONE), "license": F.col("text").rlike(LICENSE)}


def _item_id() -> Column:
    return node_id("item", "l_orderkey", "n")


def commerce_edges() -> list[EdgeRule]:
    return [
        EdgeRule(_of("nation"), node_id("nation", "n_nationkey"), node_id("region", "n_regionkey"), ("IN",)),
        EdgeRule(_of("customer"), node_id("customer", "c_custkey"), node_id("nation", "c_nationkey"), ("IN",)),
        EdgeRule(_of("supplier"), node_id("supplier", "s_suppkey"), node_id("nation", "s_nationkey"), ("IN",)),
        EdgeRule(_of("orders"), node_id("order", "o_orderkey"), node_id("customer", "o_custkey"), ("PLACED_BY",)),
        EdgeRule(items, _item_id(), node_id("order", "l_orderkey"), ("OF",)),
        EdgeRule(items, _item_id(), node_id("part", "l_partkey"), ("FOR",)),
        EdgeRule(items, _item_id(), node_id("supplier", "l_suppkey"), ("FROM",)),
    ]


def content_nodes() -> list[NodeRule]:
    url = F.col("url")
    return [
        NodeRule(_of("pages"), node_id("page", "page_id"), ("Page", F.when(url.startswith("https:"), F.lit("Secure"))), {"html": "html", "url": "url"}, {"query": F.instr(url, "?") > 0, "fragment": F.instr(url, "#") > 0}),
        NodeRule(conversations, node_id("conversation", "conv_id"), ("Conversation",), {"n_turns": "n_turns", "system_prompt": "system_prompt"}),
        NodeRule(_of("conversations"), node_id("turn", "conv_id", "turn"), ("Turn", F.initcap("role")), {"text": "text", "turn": "turn"}),
        NodeRule(_of("benchmark"), node_id("benchmark", "item_id"), ("BenchmarkItem",), {"text": "text"}),
    ]


def content_edges() -> list[EdgeRule]:
    return [
        EdgeRule(_of("conversations"), node_id("turn", "conv_id", "turn"), node_id("conversation", "conv_id"), ("PART_OF",)),
        EdgeRule(following_turns, node_id("turn", "conv_id", "turn"), node_id("turn", "conv_id", "before"), ("FOLLOWS",)),
        EdgeRule(quotes, node_id("document", "doc_id"), node_id("benchmark", "item_id"), ("QUOTES",)),
    ]


def activity_edges() -> list[EdgeRule]:
    return [
        EdgeRule(_of("events"), node_id("customer", "user_id"), node_id("event", "event_id"), ("PERFORMED",)),
        EdgeRule(_of("orders"), node_id("customer", "o_custkey"), node_id("order", "o_orderkey"), ("PLACED",)),
        EdgeRule(following_events, node_id("event", "event_id"), node_id("event", "after"), ("PRECEDES",)),
    ]


def _events() -> NodeRule:
    return NodeRule(_of("events"), node_id("event", "event_id"), ("Event", F.initcap("event_type")), {"ts": "ts"}, _event_keys())


def commerce() -> GraphMapping:
    return GraphMapping(
        [
            *_region(),
            NodeRule(_of("supplier"), node_id("supplier", "s_suppkey"), ("Supplier",), _columns("s", "acctbal", "name", "suppkey")),
            NodeRule(_of("part"), node_id("part", "p_partkey"), ("Part",), _columns("p", "brand", "name", "partkey", "retailprice", "size", "type")),
            NodeRule(customers, node_id("customer", "c_custkey"), ("Customer",), CUSTOMER | {"custkey": "c_custkey"}),
            NodeRule(orders, node_id("order", "o_orderkey"), ("Order",), _columns("o", "orderdate", "orderkey", "orderpriority", "orderstatus", "totalprice") | {"first_ship_date": "first_ship_date"}),
            NodeRule(items, _item_id(), ("LineItem",), _columns("l", "discount", "extendedprice", "linenumber", "linestatus", "quantity", "returnflag", "shipdate", "tax")),
        ],
        commerce_edges(),
        "g1",
    )


def content() -> GraphMapping:
    flagged = F.when(F.col("toxic") == 1, F.lit("Flagged"))
    document = NodeRule(documents, node_id("document", "doc_id"), ("Document", flagged), DOCUMENT | {"quality": "quality", "toxic": "toxic"}, _personal())
    return GraphMapping([document, *content_nodes()], content_edges(), "g2")


def activity() -> GraphMapping:
    urgent, status = F.col("o_orderpriority") == "1-URGENT", F.col("o_orderstatus")
    return GraphMapping(
        [
            _events(),
            NodeRule(customers, node_id("customer", "c_custkey"), ("Customer", F.when(F.col("n_events").isNotNull(), F.lit("Active"))), CUSTOMER),
            NodeRule(orders, node_id("order", "o_orderkey"), ("Order", F.when(urgent, F.lit("Urgent"))), _columns("o", "orderdate", "totalprice") | {"first_ship_date": "first_ship_date"}, {"pending_note": status == "P", "closed_by": urgent & (status == "F")}),
        ],
        activity_edges(),
        "g3",
    )


def _named(prefix: str, column: str) -> Column:
    return F.concat(F.lit(prefix + "_"), F.col(column).cast("string"))


def everything() -> GraphMapping:
    return GraphMapping(
        [
            *_region(),
            NodeRule(_of("supplier"), node_id("supplier", "s_suppkey"), ("Supplier", _named("In", "s_nationkey")), _columns("s", "acctbal", "name")),
            NodeRule(_of("part"), node_id("part", "p_partkey"), ("Part", F.col("p_brand"), _named("PType", "p_type")), _columns("p", "brand", "name", "partkey", "retailprice", "size", "type")),
            NodeRule(customers, node_id("customer", "c_custkey"), ("Customer", _named("Seg", "c_mktsegment"), _named("In", "c_nationkey")), CUSTOMER),
            NodeRule(orders, node_id("order", "o_orderkey"), ("Order", _named("St", "o_orderstatus"), _named("Pr", "o_orderpriority")), _columns("o", "orderdate", "totalprice") | {"first_ship_date": "first_ship_date"}),
            NodeRule(items, _item_id(), ("LineItem", _named("Rf", "l_returnflag"), _named("Ls", "l_linestatus")), _columns("l", "discount", "extendedprice", "linenumber", "quantity", "shipdate", "tax")),
            NodeRule(_of("documents"), node_id("document", "doc_id"), ("Document", _named("Src", "source"), _named("Lang", "lang")), DOCUMENT, _personal()),
            *content_nodes(),
            _events(),
            NodeRule(_of("embeddings"), node_id("vector", "vec_id"), ("Vector", _named("Cl", "label")), {"embedding": "embedding"}),
            NodeRule(_of("labels"), node_id("mark", "doc_id"), (), {"quality": "quality", "toxic": "toxic"}),
        ],
        [*commerce_edges(), *content_edges(), *activity_edges(), EdgeRule(_of("labels"), node_id("mark", "doc_id"), node_id("document", "doc_id"), ("ANNOTATES",))],
        "g4",
    )


GRAPHS_IN_ORDER = ("g1", "g2", "g3", "g4")
MAPPINGS = {"g1": commerce, "g2": content, "g3": activity, "g4": everything}


def graph(spark: SparkSession, folder: str, name: str) -> PropertyGraph:
    return MAPPINGS[name]().build(spark, folder)
