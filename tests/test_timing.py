from graphschema.sources.graphs import graph
from graphschema.timing import scaled, time_baseline, time_discovery


def test_stages_are_timed(spark, sf):
    g = graph(spark, sf, "g2")
    rows = {r.stage: r.seconds for r in time_discovery(spark, g).collect()}
    assert set(rows) == {"pre-processing", "sampling", "clustering", "total"} and rows["total"] > 0
    assert {r.stage for r in time_baseline(spark, g).collect()} == {"pre-processing", "inference", "total"}
    assert scaled(g, copies=3).nodes.count() == 3 * g.nodes.count()
    assert 0 < scaled(g, 0.5).nodes.count() < g.nodes.count()
