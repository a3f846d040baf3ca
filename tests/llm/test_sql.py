"""Queries of the training-data operators against DuckDB on the same tables."""

from __future__ import annotations

import duckdb
import pytest

from reclink.llm import queries


@pytest.mark.parametrize("name", list(queries.ORACLES))
def test_query_equals_sql(spark, tiny, name):
    con = duckdb.connect()
    for t in ("documents", "embeddings"):
        con.execute(f"create view {t} as select * from '{tiny}/{t}.parquet'")
    df = queries.QUERIES[name](spark, tiny)
    r = con.execute(queries.ORACLES[name])
    names = [x[0] for x in r.description]
    assert sorted(names) == sorted(df.columns)
    assert sorted(tuple(row[names.index(c)] for c in df.columns) for row in r.fetchall()) == sorted(tuple(row) for row in df.collect())
