"""The entry module: keys, and the flagship query."""

import __spark_entry__ as entry


def test_queries_and_sql(spark):
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(entry.queries()) > 160


def test_flagship(spark):
    rows = entry.entry(spark).orderBy("component").collect()
    assert len(rows) == 10 and all(a["variance"] >= b["variance"] for a, b in zip(rows, rows[1:]))
