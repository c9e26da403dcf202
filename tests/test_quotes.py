import pytest

from graphschema.sources import graphs

ITEMS = ["one", "two words", "a b c", "alpha beta gamma delta epsilon", " lead in words here now ", "x  y\tz w\nv u", "tail ends with comma", "é ü ö ä ß", "mid two three four fi", ""]
TEXTS = ["someone said (two words)", "a b c, and more", "\"alpha beta gamma delta epsilon\" quoted", "xalpha beta gamma delta epsilons", "to lead in words here now and", "x  y\tz w\nv u.", "a x y z w v u", "tail ends with comma, yes", "é ü ö ä ßx", "amid two three four five", "", "alpha beta gamma delta"]


@pytest.mark.parametrize("limit", [0, 10_000])
def test_quotes_are_those_of_containment(spark, tmp_path, monkeypatch, limit):
    monkeypatch.setattr(graphs, "QUOTES_LIMIT", limit, raising=False)
    spark.createDataFrame(list(enumerate(ITEMS)), "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.createDataFrame(list(enumerate(TEXTS)), "doc_id bigint, text string").write.parquet(f"{tmp_path}/documents.parquet")
    want = sorted((d, i) for d, t in enumerate(TEXTS) for i, x in enumerate(ITEMS) if x and x in t)
    assert sorted((r.doc_id, r.item_id) for r in graphs.quotes(spark, str(tmp_path)).collect()) == want
