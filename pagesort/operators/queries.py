"""Registered queries of the sorts and their building blocks, with oracles over the same tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans import networks
from ..plans.pipeline import dataflow, merge_steps
from ..sources.tables import catalog, load, scan_level, shared_folder, write_level
from . import fences
from . import sorting as S
from .sorting import Key, spec

LINE = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
PRICE = spec("o_totalprice", "o_orderkey")
EVENT = spec("value", "event_id")


def _rank_sql(table: str, order: str, cols: str, where: str = "true") -> str:
    return f"SELECT {cols}, row_number() OVER (ORDER BY {order}) AS global_rank FROM {table} WHERE {where}"


def _orders(method: Callable, n: int | None = None, page: int | None = None, k: int = 40, **kw) -> tuple[Callable, str]:
    """A sort of orders (or its first n) by price, against row_number; with ``page``, pages and slots too."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        o = load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")
        o = o if n is None else o.where(F.col("o_orderkey") < n)
        return method(o, PRICE, page_rows=k, **kw).select("o_orderkey", "o_totalprice", "global_rank", "page_id", "slot")

    where = "true" if n is None else f"o_orderkey < {n}"
    sql = f"SELECT *, (global_rank - 1) // {k} AS page_id, CAST((global_rank - 1) % {k} + 1 AS INTEGER) AS slot FROM ({_rank_sql('orders', 'o_totalprice, o_orderkey', 'o_orderkey, o_totalprice', where)})"
    return run, sql


def _typed(table: str, key: str, sql_key: str, tie: list[str], method: str, desc: bool = False, nulls_first: bool = False, where: str = "true", keep: list[str] | None = None) -> tuple[Callable, str]:
    keep = keep or tie[:1]
    placed = f"{'DESC' if desc else 'ASC'} NULLS {'FIRST' if nulls_first else 'LAST'}"

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        keys = [Key(key, not desc, nulls_first), *spec(*tie)]
        return S.parallel_sort(load(spark, sf_dir, table).where(where), keys, method).select(*keep, "global_rank")

    return run, _rank_sql(table, ", ".join([f"{sql_key} {placed}", *(f"{t} ASC NULLS LAST" for t in tie)]), ", ".join(keep), where)


def _schedule(make: Callable, size: int, sql: str) -> tuple[Callable, str]:
    return (lambda spark, sf_dir: networks.as_frame(spark, make(size))), sql


#: Neighbours from 0 in odd steps, from 1 in even ones.
ODD_EVEN_SQL = "SELECT 1 AS stage, CAST(s AS INTEGER) AS step, CAST(i AS INTEGER) AS lo, CAST(i + 1 AS INTEGER) AS hi FROM range(1, {w} + 1) t(s), range(0, {w} - 1) u(i) WHERE i % 2 = (s + 1) % 2"
#: In stage s distances halve from 2^(s - 1); a pair's lesser half goes up or down by bit s of its wires.
BITONIC_SQL = """SELECT CAST(s AS INTEGER) AS stage, CAST(s * (s + 1) // 2 - t AS INTEGER) AS step, CAST(CASE WHEN a // (1 << s) % 2 = 0 THEN a ELSE a + (1 << t) END AS INTEGER) AS lo,
CAST(CASE WHEN a // (1 << s) % 2 = 0 THEN a + (1 << t) ELSE a END AS INTEGER) AS hi FROM range(1, {lg} + 1) x(s), range(0, {lg}) y(t), range(0, 1 << {lg}) z(a) WHERE t < s AND a // (1 << t) % 2 = 0"""


def page_layout(spark, sf_dir):
    d = S.sort_pages(S.paginate(load(spark, sf_dir, "events"), 40, "event_id"), EVENT)
    return d.select("event_id", "page_id", "slot")


def ordinal_layout(spark, sf_dir):
    """Generated ordinals are dense: every page but the last is full."""
    d = S.paginate(load(spark, sf_dir, "lineitem"), 40)
    return d.groupBy("page_id").agg(F.count("*").alias("records"))


def run_assignment(spark, sf_dir):
    d = S.paginate(load(spark, sf_dir, "events"), 40, "event_id")
    return S.assign_runs(d, 7, d.count()).groupBy("run_id").agg(F.count("*").alias("records"), F.min("event_id").alias("first"))


def perfect_shuffle(spark, sf_dir):
    d = load(spark, sf_dir, "orders").select("o_orderkey").withColumn("proc", (F.col("o_orderkey") % 8).cast("int"))
    return d.withColumn("to_proc", networks.rotl_column(F.col("proc"), 3).cast("int"))


def net_partner(spark, sf_dir):
    w = spark.range(16).select(F.col("id").cast("int").alias("wire"))
    cols = [F.col("wire").bitwiseXOR(F.lit(1 << t)).alias(f"partner_{t}") for t in range(4)]
    return w.select("wire", *cols, networks.rotl_column(F.col("wire"), 4).cast("int").alias("shuffled"))


def zero_one(spark, sf_dir):
    """All 0-1 inputs of the internal shuffle sort on 8 processors: none is left unsorted."""
    bits = 3
    turns = {s[0][1]: s for s in networks.steps(networks.shuffle_exchange(8))}
    d = spark.range(1 << 8).select("id", *(F.shiftright("id", i).bitwiseAND(F.lit(1)).cast("int").alias(f"w{i}") for i in range(8)))
    for turn in range(1, bits * bits + 1):
        at = {networks.rotl(k, bits): F.col(f"w{k}") for k in range(8)}
        for _, _, lo, hi in turns.get(turn, []):
            at[lo], at[hi] = F.least(at[lo], at[hi]), F.greatest(at[lo], at[hi])
        d = d.select("id", *(at[k].alias(f"w{k}") for k in range(8)))
    fine = F.lit(True)
    for i in range(7):
        fine = fine & (F.col(f"w{i}") <= F.col(f"w{i + 1}"))
    return d.agg(F.count("*").alias("inputs"), F.count_if(~fine).alias("unsorted"))


def pipeline_schedule(spark, sf_dir):
    rows = [(s, w, i, float(t)) for s, w, i, t in dataflow(2, 6)]
    d = spark.createDataFrame(rows, "step int, wire int, page int, written double")
    return d.groupBy("step").agg(F.min("written").alias("first_written"), F.max("written").alias("last_written"))


def paper_schedule(method: str, k: int, n: int) -> Callable:
    """Start and end of each pipelined step in units: a step starts a unit after the one before."""
    return lambda spark, sf_dir: spark.range(1, merge_steps(method, k) + 1).select(F.col("id").alias("step"), (F.col("id") - 1).cast("double").alias("start"), (F.col("id") - 1 + F.lit(n / (2 * k))).cast("double").alias("finish"))


def run_steps(spark, sf_dir):
    """Steps that the executors really make, against the measures."""
    rows = [("odd_even", p, len(networks.steps(networks.odd_even(2 * p)))) for p in (2, 4, 8)]
    rows += [("bitonic", p, len(networks.steps(networks.bitonic(2 * p)))) for p in (2, 4, 8)]
    rows += [("internal", p, len(networks.steps(networks.shuffle_exchange(p)))) for p in (2, 4, 8, 16)]
    return spark.createDataFrame(rows, "method string, p int, steps int")


RUN_STEPS_SQL = """SELECT 'odd_even' AS method, p, 2 * p AS steps FROM (VALUES (2), (4), (8)) t(p)
UNION ALL SELECT 'bitonic', p, CAST(log2(2 * p) * (log2(2 * p) + 1) / 2 AS INTEGER) FROM (VALUES (2), (4), (8)) t(p)
UNION ALL SELECT 'internal', p, CAST(log2(p) * (log2(p) + 1) / 2 AS INTEGER) FROM (VALUES (2), (4), (8), (16)) t(p)"""


def kth_element(spark, sf_dir):
    d = S.range_sort(load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice"), PRICE)
    return d.where(F.col("global_rank").isin(1, 100, 1000)).select("global_rank", "o_orderkey")


def exact_quantiles(spark, sf_dir):
    d = S.range_sort(load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice"), PRICE)
    n = d.count()
    want = {str(q): -(-n * q // 100) for q in (25, 50, 75, 99)}
    return d.where(F.col("global_rank").isin(*map(int, want.values()))).select("global_rank", "o_totalprice")


def run_catalog(spark, sf_dir):
    d = S.assign_runs(S.paginate(load(spark, sf_dir, "events"), 40, "event_id"), 16, load(spark, sf_dir, "events").count())
    return catalog(d, "event_id", 40)


def fence_range(spark, sf_dir):
    """A range of keys from stored runs, of which only those that the fences let in are read."""
    path = f"{shared_folder(spark)}/runs"
    d = S.assign_runs(S.paginate(load(spark, sf_dir, "events"), 40, "event_id"), 16, load(spark, sf_dir, "events").count())
    write_level(d.withColumn("pos", F.col("ord")), path, 0)
    return scan_level(spark, path, 0, catalog(d, "event_id", 40), "event_id", 500, 1499).select("event_id", "value")


def dedup_by_sort(spark, sf_dir):
    """Duplicate elimination by neighbours in the order: hash partitions, each sorted, hold all equals side by side."""
    d = load(spark, sf_dir, "lineitem").select("l_partkey", "l_quantity")
    w = Window.partitionBy("l_partkey").orderBy("l_quantity")
    return d.withColumn("was", F.lag("l_quantity").over(w)).where(F.col("was").isNull() | (F.col("was") != F.col("l_quantity"))).drop("was")


def descents(spark, sf_dir):
    return S.is_sorted(S.range_sort(load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice"), PRICE), "global_rank", PRICE)


def count_descents(spark, sf_dir):
    e = load(spark, sf_dir, "events").select("event_id", "value").withColumn("r", F.col("event_id") + 1)
    return S.is_sorted(e, "r", spec("value"))


def permutation(spark, sf_dir):
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")
    return fences.is_permutation(o, S.block_bitonic_sort(o, PRICE, 2, ordinal="o_orderkey"), ["o_orderkey", "o_totalprice"])


def sorted_sink(spark, sf_dir):
    """A sorted table, a file a range, read back."""
    path = f"{shared_folder(spark)}/sorted"
    fences.write_sorted(load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice"), PRICE, path, 8)
    return spark.read.parquet(path)


def co_ranged_join(spark, sf_dir, ranges: int = 16):
    """Merge join of two relations cut at the same splitters: equal keys meet in the same range."""
    o, li = load(spark, sf_dir, "orders"), load(spark, sf_dir, "lineitem")
    # a fixed number of splitters, from a sketch of one side
    cuts = o.agg(F.percentile_approx("o_orderkey", [i / ranges for i in range(1, ranges)], 1000).alias("c")).first().c
    at = lambda c: F.size(F.filter(F.array(*(F.lit(x) for x in cuts)), lambda x: x < F.col(c)))
    a = o.select(at("o_orderkey").alias("r"), F.col("o_orderkey"), "o_orderpriority")
    b = li.select(at("l_orderkey").alias("r"), F.col("l_orderkey").alias("o_orderkey"), "l_quantity")
    return a.join(b.hint("merge"), ["r", "o_orderkey"]).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("qty"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = load(spark, sf_dir, "orders")
    return S.modified_bitonic_sort(o, PRICE, 4, buffers=2, page_rows=40, ordinal="o_orderkey")


def registered() -> dict[str, tuple[Callable, str | None]]:
    line_tie = [c for c in LINE if c != "l_quantity"]
    o = "o_orderkey"
    out = {
        "page_layout": (page_layout, "SELECT event_id, event_id // 40 AS page_id, CAST(row_number() OVER (PARTITION BY event_id // 40 ORDER BY value, event_id) AS INTEGER) AS slot FROM events"),
        "ordinal_layout": (ordinal_layout, "SELECT i // 40 AS page_id, count(*) AS records FROM range((SELECT count(*) FROM lineitem)) t(i) GROUP BY ALL"),
        "run_assignment": (run_assignment, "SELECT CAST(event_id // c AS INTEGER) AS run_id, count(*) AS records, min(event_id) AS first FROM events, (SELECT (count(*) + 6) // 7 AS c FROM events) GROUP BY ALL"),
        "perfect_shuffle": (perfect_shuffle, "SELECT o_orderkey, CAST(o_orderkey % 8 AS INTEGER) AS proc, CAST((o_orderkey % 8 * 2) % 8 + (o_orderkey % 8) // 4 AS INTEGER) AS to_proc FROM orders"),
        "net_schedule_odd_even": _schedule(networks.odd_even, 8, ODD_EVEN_SQL.format(w=8)),
        "net_schedule_bitonic": _schedule(networks.bitonic, 16, BITONIC_SQL.format(lg=4)),
        "shuffle_schedule_p4": _schedule(networks.shuffle_exchange, 4, "SELECT * FROM (VALUES (1, 2, 0, 1), (1, 2, 3, 2), (2, 3, 0, 1), (2, 3, 2, 3), (2, 4, 0, 1), (2, 4, 2, 3)) t(stage, step, lo, hi)"),
        "net_partner": (net_partner, "SELECT CAST(w AS INTEGER) AS wire, CAST(xor(w, 1) AS INTEGER) AS partner_0, CAST(xor(w, 2) AS INTEGER) AS partner_1, CAST(xor(w, 4) AS INTEGER) AS partner_2, CAST(xor(w, 8) AS INTEGER) AS partner_3, CAST((w * 2) % 16 + w // 8 AS INTEGER) AS shuffled FROM range(16) t(w)"),
        "shuffle_zero_one": (zero_one, "SELECT CAST(256 AS BIGINT) AS inputs, CAST(0 AS BIGINT) AS unsorted"),
        "internal_shuffle_sort_p4": _orders(S.shuffle_sort, procs=4, ordinal=o),
        "odd_even_sort_p2": _orders(S.odd_even_sort, procs=2, ordinal=o),
        "odd_even_sort_p4": _orders(S.odd_even_sort, procs=4, ordinal=o),
        "odd_even_sort_b4": _orders(S.odd_even_sort, procs=4, buffers=4, ordinal=o),
        "pipelined_odd_even_sort": _orders(S.pipelined_odd_even_sort, procs=6, ordinal=o),
        "pipeline_schedule_oe": (paper_schedule("odd_even", 2, 24), "SELECT * FROM (VALUES (CAST(1 AS BIGINT), CAST(0 AS DOUBLE), CAST(6 AS DOUBLE)), (2, 1, 7), (3, 2, 8), (4, 3, 9)) t(step, start, finish)"),
        "pipeline_schedule_bb": (paper_schedule("bitonic", 8, 1920), "SELECT s AS step, CAST(s - 1 AS DOUBLE) AS start, CAST(s + 119 AS DOUBLE) AS finish FROM range(1, 11) t(s)"),
        "pipeline_schedule_dataflow": (pipeline_schedule, None),
        "block_bitonic_sort_p4": _orders(S.block_bitonic_sort, procs=4, ordinal=o),
        "block_bitonic_sort_p8": _orders(S.block_bitonic_sort, procs=8, ordinal=o),
        "block_bitonic_sort_b8": _orders(S.block_bitonic_sort, procs=4, buffers=8, ordinal=o),
        "pipelined_block_bitonic_sort": _orders(S.pipelined_block_bitonic_sort, procs=6, ordinal=o),
        "sort_range": _orders(S.range_sort),
        "run_w3": (lambda spark, d: S.block_bitonic_sort(load(spark, d, "events").select("event_id", "value"), EVENT, 8, buffers=8, ordinal="event_id").select("event_id", "global_rank"), _rank_sql("events", "value, event_id", "event_id")),
        "run_steps": (run_steps, RUN_STEPS_SQL),
        "sort_int_ties": _typed("lineitem", "l_linenumber", "l_linenumber", [c for c in LINE if c != "l_linenumber"], "range", keep=LINE),
        "sort_double": _typed("orders", "o_totalprice", "o_totalprice", [o], "block_bitonic"),
        "sort_decimal": _typed("lineitem", "cast(l_extendedprice as decimal(12,2))", "cast(l_extendedprice as decimal(12,2))", LINE, "range", keep=LINE),
        "sort_string": _typed("part", "p_name", "p_name", ["p_partkey"], "odd_even"),
        "sort_long_string": _typed("documents", "text", "text", ["doc_id"], "block_bitonic"),
        "sort_timestamp": _typed("orders", "o_orderdate", "o_orderdate", [o], "modified"),
        "sort_date": _typed("events", "to_date(ts)", "cast(ts as date)", ["event_id"], "block_bitonic"),
        "sort_bool": _typed("labels", "toxic = 1", "toxic = 1", ["doc_id"], "odd_even"),
        "sort_struct": _typed("lineitem", "struct(l_shipdate, l_orderkey)", "(l_shipdate, l_orderkey)", LINE, "range", keep=LINE),
        "sort_array_key": _typed("embeddings", "embedding", "embedding", ["vec_id"], "block_bitonic"),
        "sort_multi_key": _typed("customer", "c_mktsegment", "c_mktsegment", ["c_nationkey", "c_custkey"], "modified", keep=["c_custkey"]),
        "sort_desc_nulls_last": _typed("events", "nullif(event_type, 'error')", "nullif(event_type, 'error')", ["event_id"], "block_bitonic", desc=True),
        "sort_nulls_first": _typed("events", "nullif(event_type, 'error')", "nullif(event_type, 'error')", ["event_id"], "odd_even", nulls_first=True),
        "sort_few_rows": _typed("region", "r_name", "r_name", ["r_regionkey"], "block_bitonic"),
        "sort_ties_lineitem": _typed("lineitem", "l_quantity", "l_quantity", line_tie, "block_bitonic", keep=LINE),
        "win_global_rank": _typed("customer", "c_acctbal", "c_acctbal", ["c_custkey"], "range"),
        "kth_element": (kth_element, f"SELECT global_rank, o_orderkey FROM ({_rank_sql('orders', 'o_totalprice, o_orderkey', 'o_orderkey')}) WHERE global_rank IN (1, 100, 1000)"),
        "agg_exact_quantiles": (exact_quantiles, f"SELECT global_rank, o_totalprice FROM ({_rank_sql('orders', 'o_totalprice, o_orderkey', 'o_totalprice')}), (SELECT count(*) AS n FROM orders) WHERE global_rank IN ((n * 25 + 99) // 100, (n * 50 + 99) // 100, (n * 75 + 99) // 100, (n * 99 + 99) // 100)"),
        "run_catalog": (run_catalog, "SELECT CAST(event_id // c AS INTEGER) AS run_id, count(*) AS n_records, CAST(ceil(count(*) / 40) AS BIGINT) AS n_pages, min(event_id) AS min_key, max(event_id) AS max_key FROM events, (SELECT (count(*) + 15) // 16 AS c FROM events) GROUP BY ALL"),
        "fence_pruned_range": (fence_range, "SELECT event_id, value FROM events WHERE event_id BETWEEN 500 AND 1499"),
        "dedup_by_sort": (dedup_by_sort, "SELECT DISTINCT l_partkey, l_quantity FROM lineitem"),
        "verify_sorted": (descents, "SELECT CAST(0 AS BIGINT) AS descents"),
        "count_descents": (count_descents, "SELECT count(*) FILTER (was > value) AS descents FROM (SELECT value, lag(value) OVER (ORDER BY event_id) AS was FROM events)"),
        "join_co_ranged": (co_ranged_join, "SELECT o_orderpriority, count(*) AS n, sum(l_quantity) AS qty FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL"),
        "block_bitonic_threshold_kernel": _orders(fences.threshold_sort, procs=4, ordinal=o),
        "odd_even_fenced_sort": (lambda spark, d: fences.fenced_sort(load(spark, d, "events").select("event_id", "ts"), spec("ts", "event_id"), 4, ordinal="event_id").select("event_id", "global_rank"), _rank_sql("events", "ts, event_id", "event_id")),
        "verify_permutation": (permutation, "SELECT true AS same"),
        "sorted_sink_readback": (sorted_sink, "SELECT o_orderkey, o_totalprice FROM orders"),
        "sort_map_key": _typed("events", "array_sort(map_entries(from_json(props, 'map<string,int>')))", "CAST(json_extract_string(props, '$.k') AS INTEGER)", ["event_id"], "range"),
        "sort_interval": _typed("events", "ts - timestamp_ntz '1990-01-01 00:00:00'", "ts", ["event_id"], "block_bitonic"),
    }
    return out
