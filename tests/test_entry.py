"""The driver's contract."""

import __spark_entry__ as entry


def test_names_and_sql():
    queries, sql = entry.queries(), entry.oracle_sql()
    assert set(sql) <= set(queries) and len(queries) >= 150


def test_entry(spark):
    df = entry.entry(spark)
    assert df.columns == ["test_id", "best_pair", "score"] and df.count() > 0
