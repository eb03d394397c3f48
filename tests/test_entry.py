import importlib.util
from collections import Counter
from pathlib import Path

import __spark_entry__ as entry

ROOT = Path(__file__).resolve().parent.parent


def test_queries_and_sql_go_together():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_nothing_else_imports_the_corpus_operators():
    for path in (ROOT / "quarrel").rglob("*.py"):
        if "llm" not in path.parts:
            assert "llm" not in path.read_text()


def test_flagship_query(spark):
    if not Path("/root/testdata/sf0.001").exists():
        return
    out = entry.entry(spark)
    assert out.columns == ["o", "l"] and out.count() > 0


def test_accuracy_measures(spark):
    from quarrel.quality import accuracy, relative_gain, speedup

    t = lambda *x: spark.createDataFrame([("r", i) for i in x], "rel string, tid string")
    row = accuracy(t("a", "b", "c", "c"), t("b", "c", "d", "e")).first()
    assert (row.found, row.true, row.hits, row.precision, row.recall) == (3, 4, 2, 0.666667, 0.5)
    assert accuracy(t("a").limit(0), t("b")).first().f_measure == 0
    assert round(relative_gain([0.83, 0.89, 0.83, 0.82], [0.65, 0.71, 0.66, 0.77]), 2) == 0.21
    assert speedup({1: 10.0, 4: 2.5}) == {1: 1.0, 4: 4.0}
    assert importlib.util.find_spec("quarrel")


def test_null_safe_join_takes_all_events(spark, tmp_path):
    kinds = ["view", "click", None, "buy"]
    rows = [(i, kinds[i * i % 7 % 4]) for i in range(2000)]
    spark.createDataFrame(rows, "event_id long, event_type string").write.parquet(f"{tmp_path}/events.parquet")
    keys = Counter(None if k == "view" else k for _, k in rows)
    assert entry.queries()["join_null_safe"](spark, str(tmp_path)).first().n == sum(n * n for n in keys.values())
    spark.createDataFrame([], "event_id long, event_type string").write.parquet(f"{tmp_path}/none/events.parquet")
    assert entry.queries()["join_null_safe"](spark, f"{tmp_path}/none").first().n == 0
