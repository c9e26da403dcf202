"""A discovered schema as JSON, as text in the style of a schema language, and as a DOT drawing. Schemas have thousands of rows at most."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from .model import DiscoveryResult, PropertyGraph, SchemaGraph
from .operators import datatypes, edgetypes
from .operators.hierarchy import node_types, subtype_edges

LIMIT = 100_000


def schema_graph(g: PropertyGraph, result: DiscoveryResult, mode: str = "observed") -> SchemaGraph:
    return SchemaGraph(node_types(result), subtype_edges(result), edgetypes.edge_types(edgetypes.edge_signatures(g), result, mode), datatypes.type_keys(result, g.key_types))


def _few(df: DataFrame) -> list[Row]:
    """All rows; more than LIMIT are an error, as a text of them would serve nobody and fill the driver: write the tables themselves instead."""
    rows = df.limit(LIMIT + 1).collect()
    if len(rows) > LIMIT:
        raise ValueError(f"more than {LIMIT} rows; write the schema's tables instead")
    return rows


def to_dict(schema: SchemaGraph, delta_as_optional: bool = False) -> dict:
    """delta_as_optional: a subtype lists what it adds among its optional keys, and its mandatory keys are those it inherits."""
    rows = _few(schema.node_types.orderBy("type_id"))
    up: dict[str, list[str]] = {}
    for r in _few(schema.subtype_edges.orderBy("child", "parent")):
        up.setdefault(r.child, []).append(r.parent)
    kinds: dict[str, dict[str, str]] = {}
    for r in _few(schema.type_keys) if schema.type_keys is not None else []:
        kinds.setdefault(r.type_id, {})[r.key] = r.dtype
    types = []
    for r in rows:
        mandatory, optional = list(r.mandatory), list(r.optional)
        if delta_as_optional and r.type_id in up:
            mandatory, optional = [k for k in mandatory if k not in r.own_keys], sorted({*optional, *r.own_keys})
        types.append({"id": r.type_id, "labels": list(r.labels), "mandatory": mandatory, "optional": optional, "extends": up.get(r.type_id, []), "count": r.cnt, "dtypes": kinds.get(r.type_id, {})})
    edges = []
    if schema.edge_types is not None:
        edges = [{"labels": list(r.labels), "from": r.src_type, "to": r.dst_type, "mandatory": list(r.mandatory), "optional": list(r.optional), "count": r.cnt} for r in _few(schema.edge_types.orderBy(F.concat_ws(",", "labels"), "src_type", "dst_type"))]
    return {"node_types": types, "edge_types": edges}


def to_json(schema: SchemaGraph, **options) -> str:
    return json.dumps(to_dict(schema, **options), indent=1, sort_keys=True)


def to_text(schema: SchemaGraph) -> str:
    out, d = [], to_dict(schema)
    for t in d["node_types"]:
        keys = [f"{k} {t['dtypes'].get(k) or 'any'}" for k in t["mandatory"]] + [f"OPTIONAL {k} {t['dtypes'].get(k) or 'any'}" for k in t["optional"]]
        above = f" EXTENDS {', '.join(t['extends'])}" if t["extends"] else ""
        out.append(f"NODE TYPE {t['id']} ({' & '.join(t['labels']) or 'no label'}{above} {{{', '.join(keys)}}})")
    out += [f"EDGE TYPE ({e['from']}) -[{' & '.join(e['labels'])}]-> ({e['to']})" for e in d["edge_types"]]
    return "\n".join(out)


def to_dot(schema: SchemaGraph) -> str:
    d, out = to_dict(schema), ["digraph schema {"]
    quote = lambda s: json.dumps(s)
    for t in d["node_types"]:
        text = ":".join(t["labels"]) + "\n" + ", ".join([*t["mandatory"], *(f"{k}?" for k in t["optional"])])
        out.append(f"  {quote(t['id'])} [shape=box, label={quote(text)}];")
        out += [f"  {quote(t['id'])} -> {quote(p)} [arrowhead=empty, style=dashed];" for p in t["extends"]]
    out += [f"  {quote(e['from'])} -> {quote(e['to'])} [label={quote(','.join(e['labels']))}];" for e in d["edge_types"]]
    return "\n".join([*out, "}"])
