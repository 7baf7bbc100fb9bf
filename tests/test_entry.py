import importlib
import sys

import pytest


def test_queries_without_the_training_data_subpackage(monkeypatch):
    monkeypatch.setitem(sys.modules, "tensorspark.llm", None)
    monkeypatch.setitem(sys.modules, "corpus_pipeline", None)
    sys.modules.pop("__spark_entry__", None)
    entry = importlib.import_module("__spark_entry__")
    names = set(entry.queries())
    assert names and not any(n.startswith("op") for n in names) and "pipeline" not in names
    assert set(entry.oracle_sql()) <= names
    sys.modules.pop("__spark_entry__", None)


def test_sketches_stand_apart_from_distinct_counts(spark):
    """No key of a distinct count carries a sketch: the sketches' aggregates have no keys."""
    from tensorspark.plans import relational

    df = relational.QUERIES["r25_agg_approx_distinct"](spark, "/root/testdata/sf0.001")
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    aggregates = [line for line in plan.splitlines() if "Aggregate [" in line and "approx_count_distinct" in line]
    assert aggregates and all("Aggregate [approx_count_distinct" in line for line in aggregates) and "Expand" not in plan
    assert df.first() == (True, True)


B_QUERIES = ("b1_kron", "b2_colwise_kron", "b3_hadamard", "b4_outer", "b5_reconstruct", "b6_gram", "b9_apply_rows", "b10_normalize")


@pytest.mark.parametrize("name", B_QUERIES)
def test_algebra_reads_given_tables_and_equals_sql(spark, name):
    """Rows come from a given table, not from a range, and are those of the SQL."""
    duckdb = pytest.importorskip("duckdb")
    from tensorspark.plans import experiments

    path = "/root/testdata/sf0.001"
    df = experiments.QUERIES[name](spark, path)
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert "parquet" in plan and (name == "b5_reconstruct" or "Range (" not in plan)
    con = duckdb.connect()
    for t in ("customer", "orders", "lineitem"):
        con.execute(f"create view {t} as select * from '{path}/{t}.parquet'")
    want = con.execute(experiments.SQL[name])
    assert df.columns == [c[0] for c in want.description]
    got, want = sorted(map(tuple, df.collect())), sorted(want.fetchall())
    assert len(got) > 0 and got == want
