"""Registered queries against their SQL twins on the smallest tables."""

import duckdb
import pytest

from ngraph.plans import graph_queries, relational_queries, streaming_queries  # noqa: F401  (registers)

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def sql(data):
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{data}/{t}.parquet'")
    return con


def rows_of(frame):
    frame = frame[sorted(frame.columns)]
    return sorted((tuple(None if x != x or x is None else float(x) if isinstance(x, float) else str(x) for x in r) for r in frame.itertuples(index=False)), key=str)


@pytest.mark.parametrize("name", sorted(graph_queries.ORACLES))
def test_equals_its_sql(spark, sql, data, name):
    got = graph_queries.QUERIES[name](spark, data).toPandas()
    expected = sql.execute(graph_queries.ORACLES[name]).df()
    assert sorted(got.columns) == sorted(expected.columns)
    assert rows_of(got) == rows_of(expected)


def test_entry_point(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
