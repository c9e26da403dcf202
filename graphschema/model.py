"""The property graph, and what discovery returns."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

NODE = "node_id string, labels array<string>, keys array<string>"
EDGE = "src string, dst string, labels array<string>, keys array<string>"
SIGNATURE = "sig_id bigint, labels array<string>, keys array<string>, cnt bigint"


@dataclass(frozen=True)
class PropertyGraph:
    """nodes: NODE; edges: EDGE. key_types: data type of each key where the source's columns fix it."""

    nodes: DataFrame
    edges: DataFrame
    key_types: dict[str, str] = field(default_factory=dict)
    name: str = ""


@dataclass(frozen=True)
class DiscoveryResult:
    """Tables of a run, all of the size of the set of signatures, not of the graph.

    signatures: SIGNATURE. splits: root, cluster_id, parent_id, depth, n_used, n_sigs, cnt, reason, iterations, sigs, labels_union, labels_common, keys_all
    (held by every member), keys_any. members: root, cluster_id, sig_id, weight, similarity: leaves with responsibilities along the way.
    """

    signatures: DataFrame
    splits: DataFrame
    members: DataFrame
    options: dict


@dataclass(frozen=True)
class SchemaGraph:
    """node_types: type_id, labels, mandatory, optional, own_keys, cnt, depth, has_instances. subtype_edges: child, parent.
    edge_types: labels, mandatory, optional, src_type, dst_type, cnt. type_keys: type_id, key, presence, dtype."""

    node_types: DataFrame
    subtype_edges: DataFrame
    edge_types: DataFrame | None = None
    type_keys: DataFrame | None = None
