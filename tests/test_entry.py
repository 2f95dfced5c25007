import importlib
import sys


def test_registry_and_oracles_match():
    e = importlib.import_module("__spark_entry__")
    q, o = e.queries(), e.oracle_sql()
    assert set(o) <= set(q) and len(q) > 80


def test_library_works_without_the_corpus_operators(monkeypatch):
    monkeypatch.setitem(sys.modules, "corpus_pipeline", None)
    monkeypatch.delitem(sys.modules, "__spark_entry__", raising=False)
    e = importlib.import_module("__spark_entry__")
    assert "sets_f1" in e.queries() and "pipeline" not in e.queries()
    monkeypatch.delitem(sys.modules, "__spark_entry__", raising=False)


def test_whole_runs_go_on_until_a_level_is_empty(spark):
    from itertools import combinations

    q, d = importlib.import_module("__spark_entry__").queries(), "/root/testdata/sf0.01"
    rows = lambda name: {(r["k"], r["pattern"], r["support"]) for r in q[name](spark, d).collect()}
    found = rows("sets_all")
    assert found == rows("fpgrowth_check") == rows("baseline_cursor")
    known = {r[1]: r[2] for r in found}
    assert max(r[0] for r in found) > 4 and all(known["|".join(c)] >= n for k, p, n in found if k > 1 for c in combinations(p.split("|"), k - 1))


def test_queries_read_their_tables_each_time(spark, tmp_path):
    q = importlib.import_module("__spark_entry__").queries()
    small = "/root/testdata/sf0.001"
    for name in ("lineitem", "part", "orders"):
        spark.read.parquet(f"{small}/{name}.parquet").write.parquet(f"{tmp_path}/{name}.parquet")
    asked = ("combo_volume_plain", "extend_lineitem", "seq_f1")
    before = {name: q[name](spark, str(tmp_path)).count() for name in asked}
    assert q["combo_volume_plain"](spark, str(tmp_path)).where("combinations > 0").count() == 2
    spark.read.parquet(f"{small}/lineitem.parquet").limit(0).write.mode("overwrite").parquet(f"{tmp_path}/lineitem.parquet")
    assert q["combo_volume_plain"](spark, str(tmp_path)).where("combinations > 0").count() == 0
    assert all(before.values()) and q["extend_lineitem"](spark, str(tmp_path)).count() == 0 == q["seq_f1"](spark, str(tmp_path)).count()
