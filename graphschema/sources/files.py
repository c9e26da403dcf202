"""File sources and sinks of graphs and schemas: explicit schemas on every read, no inference passes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import EDGE, NODE, PropertyGraph


def round_trip(df: DataFrame, kind: str, path: str) -> DataFrame:
    """Writes and reads a frame as csv, json, orc or parquet with its own schema."""
    writer = df.write.mode("overwrite")
    if kind == "csv":
        writer = writer.option("header", True)
    writer.format(kind).save(path)
    reader = df.sparkSession.read.schema(df.schema)
    if kind == "csv":
        reader = reader.option("header", True).option("enforceSchema", False)
    return reader.format(kind).load(path)


def graph_from_files(spark: SparkSession, nodes: str, edges: str, kind: str = "json") -> PropertyGraph:
    """Exports of a property-graph database. json: one object a line with id, labels, properties (edges: start, end, label, properties); csv: the
    same columns, with labels joined by ";" and properties as a JSON object."""
    if kind == "json":
        n = spark.read.schema("id string, labels array<string>, properties map<string,string>").json(nodes)
        e = spark.read.schema("start string, end string, label string, properties map<string,string>").json(edges)
        label_set, props, e_props = F.col("labels"), F.col("properties"), F.col("properties")
    elif kind == "csv":
        n = spark.read.option("header", True).schema("id string, labels string, properties string").csv(nodes, escape='"')
        e = spark.read.option("header", True).schema("start string, end string, label string, properties string").csv(edges, escape='"')
        label_set = F.filter(F.split(F.coalesce("labels", F.lit("")), ";"), lambda x: x != "")
        props = e_props = F.from_json("properties", "map<string,string>")
    else:
        raise ValueError("kind is json or csv")
    none = F.array().cast("array<string>")
    keys = lambda m: F.coalesce(F.array_sort(F.map_keys(F.map_filter(m, lambda k, v: v.isNotNull()))), none)
    return PropertyGraph(
        n.select(F.col("id").alias("node_id"), F.array_sort(F.array_distinct(F.coalesce(label_set, none))).alias("labels"), keys(props).alias("keys")),
        e.select(F.col("start").alias("src"), F.col("end").alias("dst"), F.array_compact(F.array("label")).alias("labels"), keys(e_props).alias("keys")),
    )


def write_node_store(g: PropertyGraph, table: str, buckets: int = 64) -> None:
    """Nodes partitioned by their first label and bucketed by id: label scans prune folders, and joins on ids with the same buckets need no shuffle."""
    nodes = g.nodes.withColumn("first_label", F.coalesce(F.try_element_at("labels", F.lit(1)), F.lit("none")))
    nodes.write.mode("overwrite").partitionBy("first_label").bucketBy(buckets, "node_id").sortBy("node_id").saveAsTable(table)


def read_node_store(spark: SparkSession, table: str, label: str | None = None) -> DataFrame:
    nodes = spark.table(table)
    return nodes.where(F.col("first_label") == label) if label else nodes


def write_partitioned_by_type(g: PropertyGraph, assigned: DataFrame, path: str) -> None:
    """Nodes in folders by type, so that later scans of one type skip all others."""
    g.nodes.join(assigned.select("node_id", "type_id"), "node_id").write.mode("overwrite").partitionBy("type_id").parquet(path)


def flat_struct(schema: T.StructType, prefix: str = "") -> list[str]:
    """Dotted names of nested fields, as keys of a document."""
    out: list[str] = []
    for f in schema.fields:
        if isinstance(f.dataType, T.StructType):
            out += flat_struct(f.dataType, f"{prefix}{f.name}.")
        else:
            out.append(prefix + f.name)
    return out


NODE_SCHEMA, EDGE_SCHEMA = NODE, EDGE
