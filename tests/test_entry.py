"""The driver's contract, with and without the training-data operators."""

import importlib
import os
import sys

import pytest


def test_registry():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries()) and "w_best_leaf" in e.queries()


def test_imports_without_the_subpackage(monkeypatch):
    monkeypatch.setitem(sys.modules, "topictree.llm", None)
    monkeypatch.delitem(sys.modules, "__spark_entry__", raising=False)
    e = importlib.import_module("__spark_entry__")
    assert not any(k.startswith("op") for k in e.queries()) and len(e.queries()) > 60
    monkeypatch.delitem(sys.modules, "__spark_entry__", raising=False)


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.001"), reason="no tables here")
def test_flagship(spark):
    import __spark_entry__ as e

    rows = e.entry(spark).collect()
    assert rows and set(rows[0].asDict()) == {"truth", "judged", "docs", "row_pct"}


@pytest.mark.skipif(not os.path.isdir("/root/testdata/sf0.001"), reason="no tables here")
@pytest.mark.parametrize("name", ["w_stream_train", "w_topic_counts_window", "w_search_within", "w_contrast_periods", "w_axis_index"])
def test_against_sql(spark, name):
    import duckdb

    import __spark_entry__ as e

    d = "/root/testdata/sf0.001"
    c = duckdb.connect()
    for f in os.listdir(d):
        c.execute(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{d}/{f}'")
    want = c.execute(e.oracle_sql()[name]).fetchdf()
    got = e.queries()[name](spark, d).toPandas()
    assert len(got) == len(want) and sorted(got.columns) == sorted(want.columns)
    for col in got.select_dtypes("number").columns:
        assert got[col].sum() == pytest.approx(want[col].astype(float).sum(), rel=1e-6)
