from graphschema.plans import registry


def test_lattice_reads_events(spark, sf, duck):
    """Kinds come from a given table, and meet as its SQL says: within a chain, across chains, alone."""
    out = registry.queries()["type_lattice_lub"](spark, sf)
    assert [f.rsplit("/", 1)[-1] for f in out.inputFiles()] == ["events.parquet"]
    cols = ["user_id", "property", "kinds", "lub"]
    got = sorted(tuple(r[c] for c in cols) for r in out.collect())
    assert got == sorted(duck.execute(f"SELECT {', '.join(cols)} FROM ({registry.oracle_sql()['type_lattice_lub']})").fetchall())
    assert {("bigint,int", "bigint"), ("date,timestamp", "timestamp"), ("boolean,int", "string"), ("decimal,int", "decimal"), ("double,int", "double"), ("string", "string")} <= {r[2:] for r in got}
