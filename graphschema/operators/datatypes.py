"""Presence and data type of every key of a type."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.types import json_type, lub_column
from ..model import DiscoveryResult
from .hierarchy import node_types, typed_clusters


def type_keys(result: DiscoveryResult, key_types: dict[str, str]) -> DataFrame:
    """type_id, key, presence (share of the type's nodes that have it), dtype (from the source's columns; null if unknown)."""
    clusters = typed_clusters(result)
    inside = clusters.select("type_id", F.explode("sigs").alias("sig_id")).distinct().join(result.signatures, "sig_id")
    total = inside.groupBy("type_id").agg(F.sum("cnt").alias("total"))
    per_key = inside.select("type_id", "cnt", F.explode("keys").alias("key")).groupBy("type_id", "key").agg(F.sum("cnt").alias("n"))
    known = result.signatures.sparkSession.createDataFrame(sorted(key_types.items()) or [("", "string")], "key string, dtype string")
    return per_key.join(total, "type_id").join(F.broadcast(known), "key", "left").select("type_id", "key", (F.col("n") / F.col("total")).alias("presence"), "dtype")


def json_key_types(rows: DataFrame, column: str, by: list[str]) -> DataFrame:
    """by..., key, dtype: least type that holds every scalar value of each key of JSON objects."""
    pairs = rows.select(*by, F.explode(F.from_json(column, "map<string,string>")).alias("key", "value"))
    return pairs.groupBy(*by, "key").agg(F.collect_set(json_type(F.col("value"))).alias("kinds")).select(*by, "key", lub_column(F.col("kinds")).alias("dtype"))


def struct_of(result: DiscoveryResult, key_types: dict[str, str], type_id: str):
    """A Spark schema of one type: mandatory keys are not nullable."""
    from pyspark.sql import types as T

    from ..functions.types import spark_type

    row = node_types(result).where(F.col("type_id") == type_id).first()
    if row is None:
        raise KeyError(type_id)
    fields = [T.StructField(k, spark_type(key_types.get(k, "string")), k in row.optional) for k in sorted([*row.mandatory, *row.optional])]
    return T.StructType(fields)
