"""The SQL function and the table functions over a given table."""

import duckdb
import pytest

from nestspark import ops


@pytest.mark.parametrize("name", ["ops_sql_contains", "ops_sql_shred"])
def test_given_lines(spark, sf, name):
    got = ops.queries()[name](spark, sf)
    assert any(f.endswith("lineitem.parquet") for f in got.inputFiles())
    with duckdb.connect() as db:
        db.execute(f"CREATE VIEW lineitem AS FROM '{sf}/lineitem.parquet'")
        want = db.execute(ops.oracle_sql()[name]).fetchall()
    assert len(want) > 2 and sorted(map(tuple, got.collect())) == sorted(want)
