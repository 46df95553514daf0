"""The band join over odd prices and over blocks of a few rows, against its SQL."""

import duckdb
import pytest

from pagesort import registry
from pagesort.functions import relational

ODD = [0.49999999999999994, 1.0, 0.5, 0.0, -0.0, -0.25, -0.5, 1e300, 1e300, -1e300, 1e18, 1e18, 1e19, float("inf"), float("inf"), float("-inf"), float("nan"), None]


@pytest.mark.parametrize("block", [3, 2_048])
def test_band_join(spark, tmp_path, monkeypatch, block):
    """0.49999999999999994 and 1.0 lie two cells apart, and their rounded difference is the width."""
    rows = [(i, x) for i, x in enumerate(ODD)] + [(100 + i, 900 + (i * 37 % 50) / 10) for i in range(150)] + [(200 + i, 902.0) for i in range(60)] + [(None, 902.0)]
    spark.createDataFrame(rows, "p_partkey long, p_retailprice double").write.parquet(f"{tmp_path}/part.parquet")
    monkeypatch.setattr(relational, "BAND_BLOCK", block)
    db = duckdb.connect()
    db.execute(f"CREATE VIEW part AS SELECT * FROM '{tmp_path}/part.parquet/*.parquet'")
    want = sorted(db.execute(registry.oracle_sql()["join_band_price"]).fetchall())
    got = registry.queries()["join_band_price"](spark, str(tmp_path))
    assert (0, 1) in want and sorted(map(tuple, got.select("a", "b").collect())) == want


def test_band_join_of_no_rows(spark, tmp_path):
    spark.createDataFrame([], "p_partkey long, p_retailprice double").write.parquet(f"{tmp_path}/part.parquet")
    assert registry.queries()["join_band_price"](spark, str(tmp_path)).count() == 0
