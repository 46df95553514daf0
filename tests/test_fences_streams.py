import random

from pyspark.sql import functions as F

from pagesort.operators import fences
from pagesort.operators import sorting as S
from pagesort.plans import networks
from pagesort.sources.tables import shared_folder
from pagesort.streaming import merging, streams

KEYS = S.spec("v", "i")


def ranks(df):
    return [r.i for r in df.orderBy("global_rank").collect()]


def test_fenced_and_threshold_sorts_on_ragged_and_tied_rows(spark):
    for rows in ([], [(0, 1)], [(i, (i * 31) % 5) for i in range(23)], [(i, None if i % 4 == 0 else -i) for i in range(19)]):
        d = spark.createDataFrame(rows, "i long, v long")
        want = [r[0] for r in sorted(rows, key=lambda r: (r[1] is None, r[1] or 0, r[0]))]
        assert ranks(fences.fenced_sort(d, KEYS, 2, page_rows=3)) == want
        assert ranks(fences.threshold_sort(d, KEYS, 2, page_rows=3)) == want


def test_sorted_input_moves_nothing(spark):
    d = spark.range(40).select(F.col("id").alias("i"), F.col("id").alias("v"), F.floor(F.col("id") / 10).cast("int").alias("wire"))
    _, done = fences.fenced_network(d, networks.odd_even(4), 10, KEYS)
    assert [m for _, _, m in done] == [0, 0, 0, 0]


def test_permutation_and_splits_see_faults(spark):
    a = spark.createDataFrame([(1, 2), (1, 2), (3, 4)], "i long, v long")
    assert fences.is_permutation(a, a.orderBy(F.desc("i")), ["i", "v"]).first().same
    assert not fences.is_permutation(a, a.distinct(), ["i", "v"]).first().same
    w = spark.createDataFrame([(0, 5, 1), (1, 3, 2)], "wire int, v long, i long")
    assert not fences.split_ok(w, [(1, 1, 0, 1)], KEYS).first().ok


def test_streamed_merge_equals_the_batch_merge(spark):
    rng = random.Random(3)
    rows, runs = [], [sorted((float(rng.randrange(9)), side * 100 + i) for i in range(12)) for side in (0, 1)]
    for side, run in enumerate(runs):
        rows += [(0, side, i // 4, i // 4 == 2, v, e) for i, (v, e) in enumerate(run)]
    source = f"{shared_folder(spark)}/pages"
    merging.write_pages(spark, spark.createDataFrame(rows, merging.PAGE), source, 3)
    got = merging.merge_stream(spark, source, shared_folder(spark), 12).orderBy("rank").collect()
    want = [e for _, e in sorted(runs[0] + runs[1])]
    assert [r.event_id for r in got] == want
    assert [r.wire for r in got] == [0] * 12 + [1] * 12


def test_late_rows_fall_behind_the_watermark_and_a_restart_goes_on(spark):
    source, out = f"{shared_folder(spark)}/in", shared_folder(spark)

    def put(*rows):
        spark.createDataFrame(rows, "event_id long, t string, user_id long, event_type string, value double").select("event_id", F.to_timestamp("t").alias("ts"), "user_id", "event_type", "value").coalesce(1).write.mode("append").parquet(source)

    def drain():
        s = spark.readStream.schema(streams.SCHEMA).option("maxFilesPerTrigger", 1).parquet(source).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n"))
        streams._drain(s.select(F.hour("w.start").alias("h"), "n"), lambda b, i: b.write.mode("overwrite").parquet(f"{out}/result/batch={i}"), out)

    put((1, "2024-01-01 00:10:00", 1, "a", 1.0))
    put((2, "2024-01-01 05:10:00", 1, "a", 1.0))
    drain()
    put((3, "2024-01-01 00:20:00", 1, "a", 1.0))
    put((4, "2024-01-01 09:10:00", 1, "a", 1.0))
    drain()
    got = {r.h: r.n for r in spark.read.schema("h int, n long").parquet(f"{out}/result/batch=*").collect()}
    assert got == {0: 1, 5: 1}
