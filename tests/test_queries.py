import math

import pytest

from graphschema.plans import registry

#: A part of the queries that runs in a minute; the driver compares all of them.
NAMES = [
    *(n for n in registry.oracle_sql() if n.endswith("_g2") and not n.startswith(("compare", "schema_characteristics", "sweep", "contiguous"))),
    "em_rounds_secure_pages", "dice_by_n_pages", "types_g1", "subtype_edges_g1", "edge_types_observed_g1", "edge_types_inherited_g1",
    "events_near_order", "last_order_before_event", "label_key_cube", "label_grouping_sets", "top_n_keys_per_label", "window_sliding", "window_session",
    "incremental_histogram", "validate_nodes", "graph_from_json_files", "explode_type", "merge_type_udaf", "stream_signature_histogram", "stream_first_seen", "stream_dropped_rows", "stream_recluster", "variant_key", "map_filter_null", "discover_g3", "discover_counters_g4", "schema_characteristics_discovered_g1",
]


def norm(v):
    if v is None:
        return "null"
    if isinstance(v, float):
        return "nan" if math.isnan(v) else f"{v:.6f}"
    return str(v)


@pytest.mark.parametrize("name", NAMES)
def test_same_rows(spark, sf, duck, name):
    df = registry.queries()[name](spark, sf)
    cols = sorted(df.columns)
    got = sorted(tuple(norm(r[c]) for c in cols) for r in df.collect())
    cur = duck.execute(registry.oracle_sql()[name])
    names = [x[0] for x in cur.description]
    want = sorted(tuple(norm(r[names.index(c)]) for c in cols) for r in cur.fetchall())
    assert sorted(names) == cols and got == want


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0 and set(e.oracle_sql()) <= set(e.queries())
