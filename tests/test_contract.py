"""The driver's entry points, with and without the subpackage for training data."""

import __spark_entry__ as entry
from dagstore.plans import catalog


def test_names_agree():
    q, o = entry.queries(), entry.oracle_sql()
    assert set(o) <= set(q) and set(catalog.queries()) <= set(q)


def test_entry(spark):
    df = entry.entry(spark)
    assert df.columns == ["instance", "version", "upload", "within", "across", "both"] and df.count() > 0
