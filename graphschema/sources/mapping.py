"""Graph views of tables: rules that say which rows are nodes and edges, which labels they have and which keys are present."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.types import name_of
from ..model import PropertyGraph

Frame = Callable[[SparkSession, str], DataFrame]


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def node_id(kind: str, *parts: str | Column) -> Column:
    return F.concat_ws(":", F.lit(kind), *[F.col(p).cast("string") if isinstance(p, str) else p.cast("string") for p in parts])


@dataclass(frozen=True)
class NodeRule:
    """labels: constants or columns (null: the node lacks it). keys: key -> presence (a boolean column, or a column whose nullness counts)."""

    frame: Frame
    id: Column
    labels: tuple[str | Column, ...]
    keys: dict[str, Column | str]
    conditional: dict[str, Column] = field(default_factory=dict)


@dataclass(frozen=True)
class EdgeRule:
    frame: Frame
    src: Column
    dst: Column
    labels: tuple[str, ...]
    keys: dict[str, Column | str] = field(default_factory=dict)


def present(keys: dict[str, Column | str], conditional: dict[str, Column] | None = None) -> Column:
    """Sorted names of the keys that a row has: only nullness is read, so the scan needs definition levels alone."""
    conditional = conditional or {}
    out = []
    for name in sorted({*keys, *conditional}):
        here = conditional[name] if name in conditional else (F.col(keys[name]) if isinstance(keys[name], str) else keys[name]).isNotNull()
        out.append(F.when(here, F.lit(name)))
    return F.array_compact(F.array(*out)) if out else F.array().cast("array<string>")


def label_set(labels: tuple[str | Column, ...]) -> Column:
    if not labels:
        return F.array().cast("array<string>")
    if all(isinstance(x, str) for x in labels):
        return F.array(*[F.lit(x) for x in sorted(set(labels))])
    return F.array_sort(F.array_distinct(F.array_compact(F.array(*[F.lit(x) if isinstance(x, str) else x for x in labels]))))


class GraphMapping:
    """build() is lazy; a histogram over its nodes reads only label columns and the columns whose nullness is asked for."""

    def __init__(self, nodes: list[NodeRule], edges: list[EdgeRule], name: str = ""):
        self.nodes, self.edges, self.name = nodes, edges, name

    def build(self, spark: SparkSession, folder: str) -> PropertyGraph:
        nodes = [r.frame(spark, folder).select(r.id.alias("node_id"), label_set(r.labels).alias("labels"), present(r.keys, r.conditional).alias("keys")) for r in self.nodes]
        edges = [r.frame(spark, folder).select(r.src.alias("src"), r.dst.alias("dst"), label_set(r.labels).alias("labels"), present(r.keys).alias("keys")) for r in self.edges]
        whole = nodes[0]
        for x in nodes[1:]:
            whole = whole.unionByName(x)
        links = edges[0] if edges else spark.createDataFrame([], "src string, dst string, labels array<string>, keys array<string>")
        for x in edges[1:]:
            links = links.unionByName(x)
        return PropertyGraph(whole, links, self.key_types(spark, folder), self.name)

    def key_types(self, spark: SparkSession, folder: str) -> dict[str, str]:
        """Data types that the columns fix: no pass over data."""
        from ..functions.types import lub

        out: dict[str, str] = {}
        for r in self.nodes:
            frame = r.frame(spark, folder)
            for key, source in r.keys.items():
                kind = name_of(frame.select(F.col(source) if isinstance(source, str) else source).schema[0].dataType)
                out[key] = lub(out.get(key), kind)
            for key in r.conditional:
                if key not in r.keys:
                    out[key] = lub(out.get(key), "boolean")
        return out
