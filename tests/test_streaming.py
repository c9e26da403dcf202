from datetime import datetime, timedelta

from graphschema.plans import registry
from graphschema.streaming import histogram as S


def events(spark, folder, days):
    rows = [(i, datetime(2024, 1, d, 12) + timedelta(seconds=i), i % 3, "view", 1.0, '{"k": 1}') for i, d in days]
    spark.createDataFrame(rows, S.EVENTS).coalesce(1).write.parquet(f"{folder}/events.parquet")


def test_late_rows_are_counted_one_by_one(spark, tmp_path):
    """Five late rows of one day come in one batch: one dropped group, five dropped rows."""
    late = [(100 * k, 1) for k in range(1, 6)]
    events(spark, tmp_path, [(i, 1 + i % 29) for i in range(1, 90)] + late)
    assert registry.queries()["stream_dropped_rows"](spark, str(tmp_path)).first().kept_and_dropped == 94


def test_rows_of_a_stream_stay_out_of_the_driver(spark, tmp_path, monkeypatch):
    def refuse(*_):
        raise AssertionError("rows go into a table of the driver")

    monkeypatch.setattr(S, "drain", refuse)
    events(spark, tmp_path, [(i, 1 + i % 29) for i in range(1, 90)])
    for name in ("stream_deduplicated", "stream_static_types"):
        got = sorted(r.node_id for r in registry.queries()[name](spark, str(tmp_path)).collect())
        assert got == sorted(f"event:{i}" for i in range(1, 90))
