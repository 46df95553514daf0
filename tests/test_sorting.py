import pytest
from pyspark.sql import functions as F

from pagesort.operators import sorting as S
from pagesort.plans import networks
from pagesort.sources import tables

KEYS = S.spec("v", "i")


def ranks(df):
    return [r.i for r in df.orderBy("global_rank").collect()]


@pytest.mark.parametrize("rows", [[], [(0, 5)], [(i, 1) for i in range(7)], [(i, (i * 37) % 11) for i in range(103)], [(i, -i) for i in range(50)], [(i, None if i % 3 else i) for i in range(20)]])
@pytest.mark.parametrize("method", ["odd_even", "block_bitonic", "modified", "range"])
def test_every_method_sorts(spark, rows, method):
    d = spark.createDataFrame(rows, "i long, v long")
    want = [r[0] for r in sorted(rows, key=lambda r: (r[1] is None, r[1] or 0, r[0]))]
    got = S.parallel_sort(d, KEYS, method, procs=2, page_rows=3)
    assert ranks(got) == want
    assert [r.global_rank for r in got.orderBy("global_rank").collect()] == list(range(1, len(rows) + 1))


def test_kernels_agree_and_ragged_wires(spark):
    d = spark.createDataFrame([(i, (i * 7919) % 101) for i in range(45)], "i long, v long")
    a = S.network_sort(d, KEYS, networks.bitonic, 4, page_rows=4, kernel="merge")
    b = S.network_sort(d, KEYS, networks.bitonic, 4, page_rows=4, kernel="bitonic")
    assert ranks(a) == ranks(b)


def test_odd_buffers_are_refused(spark):
    with pytest.raises(ValueError):
        S.block_bitonic_sort(spark.range(4).select(F.col("id").alias("i"), F.col("id").alias("v")), KEYS, 2, buffers=3)


def test_a_sort_keeps_its_last_level_only(spark, monkeypatch, tmp_path):
    """Levels before the last one are deleted, and a sort that keeps all of them needs disk for each pass."""
    made = iter(range(1000))
    monkeypatch.setattr(tables, "shared_folder", lambda spark: f"{tmp_path}/{next(made)}")
    monkeypatch.setattr(S, "checkpoint", lambda d: pytest.fail("a level that stays"))
    d = spark.range(600).select(F.col("id").alias("i"), F.pmod(F.xxhash64("id"), F.lit(50)).alias("v"))
    got = S.block_bitonic_sort(d, KEYS, 4, page_rows=2)
    assert ranks(got) == [r.i for r in d.orderBy("v", "i").collect()]
    assert next(made) == 7 and [p.name for p in tmp_path.rglob("level")] == ["level"]
