"""Queries with a workload's number of pages over whole tables, with the oracles' results."""

import duckdb
import pytest

from pagesort import registry
from pagesort.operators import whole

SMALL = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", whole.registered())
def test_whole_table(spark, name):
    db = duckdb.connect()
    for t in ("orders", "events", "lineitem"):
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SMALL}/{t}.parquet'")
    want = db.execute(registry.oracle_sql()[name])
    cols = [c[0] for c in want.description]
    got = registry.queries()[name](spark, SMALL)
    assert sorted(map(tuple, got.select(*cols).collect())) == sorted(want.fetchall())
