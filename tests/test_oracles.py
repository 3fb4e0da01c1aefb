"""Every core query runs; those with SQL agree with DuckDB on the smallest tables.

The queries in ``ELSEWHERE`` are run, with their values, by tests/test_workflow.py.
"""

import duckdb
import pytest
from pyspark.sql import DataFrame

from spark_er.sources.tables import TABLES
from spark_er.workloads import matchers, methods, operators, scenarios, streams  # noqa: F401

ELSEWHERE = {"m_learned_tree", "m_learned_logistic", "m_learned_forest", "m_learned_boosted", "m_cross_validation", "w_learned", "w_efficiency", "w_scalability_adaptive"}


def plain(v):
    if isinstance(v, float):
        return None if v != v else round(v, 5)
    if isinstance(v, bool):
        return v
    return v if v is None or isinstance(v, (int, str)) else str(v)


def rows_of(columns, rows):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    return sorted((tuple(plain(r[i]) for i in order) for r in rows), key=str)


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(set(methods.QUERIES) - ELSEWHERE))
def test_query(spark, sf, duck, name):
    df = methods.QUERIES[name](spark, sf)
    assert isinstance(df, DataFrame)
    got = rows_of(df.columns, [tuple(r) for r in df.collect()])
    if name in methods.SQL:
        rel = duck.sql(methods.SQL[name])
        assert sorted(df.columns) == sorted(rel.columns)
        assert got == rows_of(rel.columns, rel.fetchall())
    else:
        assert got
