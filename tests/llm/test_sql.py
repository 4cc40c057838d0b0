"""The queries of the training-data operators against their SQL, on a small table."""

from __future__ import annotations

import duckdb
import pytest

from treesearch.llm import queries

FOLDER = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_query_gives_the_rows_of_its_sql(spark, name):
    base = duckdb.connect()
    for t in ("documents", "pages", "embeddings"):
        base.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{FOLDER}/{t}.parquet')")
    got = queries.queries()[name](spark, FOLDER)
    want = base.execute(queries.oracle_sql()[name])
    columns = [d[0] for d in want.description]
    assert sorted(columns) == sorted(got.columns)
    rows = [tuple(r) for r in got.select(*columns).collect()]
    assert sorted(map(str, rows)) == sorted(map(str, want.fetchall())) and len(rows) > 0
