"""What the sorts really execute: windows and exchanges of their plans, key encodings, kernels, runs that fences leave out."""

import math
import random
import re
import time

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from pagesort.operators import fences, kernels
from pagesort.operators import sorting as S
from pagesort.plans import networks, pipeline
from pagesort.sources import tables

KEYS = S.spec("v", "i")


def rows(spark, n):
    return spark.range(n).select(F.col("id").alias("i"), F.pmod(F.xxhash64("id"), F.lit(1 << 20)).alias("v"))


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def windows(df):
    return len(re.findall(r"\bWindow \[", plan(df)))


@pytest.mark.parametrize(("procs", "buffers", "pages"), [(4, 2, 8), (4, 2, 64), (4, 2, 128), (2, 4, 128), (4, 4, 512)])
def test_modified_sort_runs_its_internal_sorts_and_passes(spark, procs, buffers, pages):
    """Two windows for each exchange step of the internal sorts (pairs, local sorts) and one for the sort before them, one for each pass
    and merge step, one for the ranks."""
    d = rows(spark, pages * 4)
    lg, whole = int(math.log2(procs)), buffers * procs
    internal = 1 + lg * (lg + 1)
    want = pages // whole
    passes = len(S.pass_lengths(whole, want, buffers)) if pages > whole**2 else 0
    merges = 0 if pages <= whole else (lg + 1) * (lg + 2) // 2 + 1
    got = S.modified_bitonic_sort(d, KEYS, procs, buffers=buffers, page_rows=4, ordinal="i", write=False)
    assert windows(got) == internal + passes + merges
    plain = S.block_bitonic_sort(d, KEYS, procs, buffers=buffers, page_rows=4, ordinal="i", write=False)
    assert windows(plain) == 1 + len(S.pass_lengths(1, max(1, want), buffers)) + (lg + 1) * (lg + 2) // 2 + 1


def test_buffers_change_the_passes(spark):
    d = rows(spark, 4 * 256)
    counts = [windows(S.odd_even_sort(d, KEYS, 2, buffers=b, page_rows=4, ordinal="i", write=False)) for b in (2, 4, 8)]
    assert counts == [1 + p + 4 + 1 for p in (6, 3, 2)]  # 64, 32 and 16 pages a run


def test_runs_after_preprocessing_are_sorted_and_whole(spark):
    d = S.internal_runs(S.paginate(rows(spark, 403), 5, "i"), KEYS, 4, 80)
    for run, got in _by(d.select("run_id", "pos", "v", "i").collect(), "run_id").items():
        got.sort(key=lambda r: r.pos)
        assert [r.pos for r in got] == list(range(1, len(got) + 1)) and [(r.v, r.i) for r in got] == sorted((r.v, r.i) for r in got)
        assert {r.i // 80 for r in got} == {run}


def _by(rows, name):
    out = {}
    for r in rows:
        out.setdefault(r[name], []).append(r)
    return out


VALUES = {
    "double": [None, float("nan"), 0.0, -0.0, 1.5, -2.0, float("inf"), float("-inf"), 1e308],
    "long": [None, -(1 << 63), (1 << 63) - 1, 0, -1, 7],
    "string": [None, "", "a", "ab", "b", "é", "zz", "a\x00", "😀"],
    "boolean": [None, True, False],
    "array<int>": [None, [], [1], [1, 2], [2], [None], [1, None]],
    "struct<a:int,b:string>": [None, (1, "x"), (1, None), (None, "x"), (2, "")],
    "decimal(10,2)": [None, 1, -1, 0],
    "date": [None],
}


@pytest.mark.parametrize("kind", VALUES)
@pytest.mark.parametrize("ascending", [True, False])
@pytest.mark.parametrize("nulls_first", [True, False])
def test_encoded_keys_order_like_the_key(spark, kind, ascending, nulls_first):
    from decimal import Decimal

    vals = [Decimal(x) if kind.startswith("decimal") and x is not None else x for x in VALUES[kind]]
    d = spark.createDataFrame(list(enumerate(vals)), f"i int, v {kind}")
    key = S.Key("v", ascending, nulls_first)
    want = [r.i for r in d.orderBy(key.order(), "i").collect()]
    assert [r.i for r in d.orderBy(S.encoded(d, [key]), "i").collect()] == want
    both = [key, S.Key("i")]
    ranks = S.network_sort(d, both, networks.bitonic, 2, page_rows=2, ordinal="i", kernel="bitonic", write=False)
    assert [r.i for r in ranks.orderBy("global_rank").collect()] == want
    assert S.is_sorted(ranks, "global_rank", both).first().descents == 0


def test_threshold_and_fences_with_descending_keys(spark):
    vals = ["b", None, "a", "", "ab", "é", "b", "zz", "a"]
    d = spark.createDataFrame(list(enumerate(vals)), "i int, v string")
    keys = [S.Key("v", False, True), S.Key("i")]
    want = [r.i for r in d.orderBy(*S.ordering(keys)).collect()]
    for method in (fences.threshold_sort, fences.fenced_sort):
        assert [r.i for r in method(d, keys, 2, page_rows=2, ordinal="i").orderBy("global_rank").collect()] == want


def test_sortedness_counts_descents_in_the_keys_direction(spark):
    d = spark.createDataFrame([(1, 9), (2, 7), (3, 8), (4, None)], "r long, v long")
    assert S.is_sorted(d, "r", [S.Key("v", False)]).first().descents == 1
    assert S.is_sorted(d, "r", [S.Key("v")]).first().descents == 1
    assert S.is_sorted(d, "r", [S.Key("v", False, True)]).first().descents == 2


def test_exchange_kernel_stops_early_and_agrees(spark):
    rng = random.Random(4)
    for n in (0, 1, 7, 16, 19):
        vals = [rng.randrange(9) for _ in range(n)]
        d = spark.createDataFrame([(i, v, i // 8) for i, v in enumerate(vals)], "i long, v long, wire int")
        d = d.withColumn("pos", F.expr("row_number() over (partition by wire order by v, i)"))
        d = d.withColumn("wire", F.least("wire", F.lit(1)))
        if n > 16:
            d = d.withColumn("pos", F.expr("row_number() over (partition by wire order by v, i)"))
        a = {r.i: r.wire for r in kernels.exchange(d, [(1, 1, 0, 1)], 8, KEYS).collect()}
        b = {r.i: r.wire for r in S.merge_split(d, [(1, 1, 0, 1)], 8, KEYS).collect()}
        assert a == b
    d = spark.createDataFrame([(i, v, i // 2, i % 2 + 1) for i, v in enumerate((1, 9, 2, 3))], "i long, v long, wire int, pos int")
    assert kernels.exchange_counts(d, [(1, 1, 0, 1)], 2, KEYS).first()[2:] == (2, 1)


def test_exchange_kernel_deals_a_comparator_to_a_task_and_takes_columns(spark):
    """Every key type, both directions, several stretches; comparators don't share a task, and no record is turned into a Python object."""
    d = spark.range(160).select(F.col("id").alias("i"), F.floor(F.col("id") / 20).cast("int").alias("wire"), F.when(F.col("id") % 7 > 0, F.pmod(F.xxhash64("id"), F.lit(9))).alias("v"))
    v = F.col("v").cast("double")
    for c in (F.col("v"), F.when(v == 3, float("nan")).otherwise(v - 4), F.col("v").cast("string"), F.col("v") > 4, F.col("v").cast("decimal(9,2)"), F.timestamp_seconds("v"), F.array("v", "i"), F.struct("v", "wire")):
        x = d.withColumn("v", F.when(F.col("v").isNotNull(), c))
        for up in (True, False):
            keys = [S.Key("v", up), S.Key("i")]
            x = x.withColumn("pos", F.row_number().over(Window.partitionBy("wire").orderBy(*S.ordering(keys))))
            steps = [(1, 1, 0, 1), (1, 1, 3, 2), (1, 1, 4, 5)]
            got = kernels.exchange(x, steps, 20, keys)
            assert {r.i: r.wire for r in got.collect()} == {r.i: r.wire for r in S.merge_split(x, steps, 20, keys).collect()}
    assert got.rdd.getNumPartitions() == 3


def test_exchange_kernel_takes_large_memories_at_once():
    n = 400_000
    order = np.lexsort((np.arange(n) * 7919 % 1000, np.arange(n) % 2))
    code = pa.StructArray.from_arrays([pa.array(np.ones(n, np.int32)), pa.array(order * 7919 % 1000)], ["e0", "e1"])
    table = pa.table({"wire": pa.array(order % 2, pa.int32()), "pos": pa.array(np.arange(n) % (n // 2) + 1, pa.int32()), "__lo": np.zeros(n, np.int32), kernels.CODE: code})
    start = time.process_time()
    kernels._exchange(table, n // 2, True)
    assert time.process_time() - start < 0.6


def test_bitonic_sequences_are_sorted_from_their_ends():
    rng = random.Random(1)
    for _ in range(200):
        a, b = (sorted(rng.randrange(20) for _ in range(rng.randrange(6))) for _ in "ab")
        assert kernels.sort_bitonic(a + b[::-1]) == sorted(a + b)


def test_scans_prune_and_push_down(spark):
    d = tables.load(spark, "/root/testdata/sf0.001", "lineitem").where("l_quantity > 45").select("l_orderkey")
    text = d._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThan(l_quantity,45" in text and re.search(r"ReadSchema: struct<l_orderkey:bigint,l_quantity:\w+>", text)


def test_range_scan_reads_only_runs_whose_fences_reach_in(spark):
    path = f"{tables.shared_folder(spark)}/runs"
    d = S.assign_runs(S.paginate(rows(spark, 400), 10, "i"), 8, 400)
    tables.write_level(d.withColumn("pos", F.col("ord")), path, 0)
    got = tables.scan_level(spark, path, 0, tables.catalog(d, "i", 10), "i", 120, 160)
    assert sorted(r.i for r in got.collect()) == list(range(120, 161))
    assert len({f.split("run_id=")[1].split("/")[0] for f in got.inputFiles()}) == 2


def test_dataflow_of_the_pipeline_waits_for_upper_halves():
    """A merge emits its upper half only after its lower one: the four steps of K = 2 over runs of six pages end after 13.5 units at least."""
    last = max(x[3] for x in pipeline.dataflow(2, 6))
    assert 13.5 <= last < 24
