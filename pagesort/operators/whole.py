"""Queries over whole tables whose number of pages and memories is a workload's: pages grow with the rows, their number stays."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans import networks
from ..sources.tables import checkpoint, load, read_level, shared_folder, write_level
from ..streaming.merging import merge_stream, write_pages
from . import fences, kernels
from . import sorting as S
from .queries import EVENT, PRICE, _rank_sql
from .sorting import spec


def _orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").select("event_id", "value")


def _part(df: DataFrame, n: int) -> int:
    """Rows in each of ``n`` equal parts, the last may have fewer."""
    return max(1, -(-df.count() // n))


def _part_sql(table: str, n: int) -> str:
    return f"(SELECT greatest(1, (count(*) + {n - 1}) // {n}) FROM {table})"


def _sort(method: Callable, pages: int | None = None, **kw) -> tuple[Callable, str]:
    """A sort of orders by price in pages of 40 rows, or in ``pages`` pages."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        o = _orders(spark, sf_dir)
        return method(o, PRICE, page_rows=_part(o, pages) if pages else 40, ordinal="o_orderkey", **kw).select("o_orderkey", "o_totalprice", "global_rank", "page_id", "slot")

    k = _part_sql("orders", pages) if pages else "40"
    return run, f"SELECT *, (global_rank - 1) // {k} AS page_id, CAST((global_rank - 1) % {k} + 1 AS INTEGER) AS slot FROM ({_rank_sql('orders', 'o_totalprice, o_orderkey', 'o_orderkey, o_totalprice')})"


def user_schedule(df, keys, **kw):
    return S.network_sort(df, keys, lambda w: [(1, s, i, i + 1) for s in range(1, w + 1) for i in range((s + 1) % 2, w - 1, 2)], 3, **kw)


def key_only(spark, sf_dir):
    return S.key_only(load(spark, sf_dir, "orders"), PRICE, "o_orderkey", ordinal="o_orderkey").select("o_orderkey", "o_orderstatus", "global_rank")


def odd_even_24_pages(spark, sf_dir):
    e = _events(spark, sf_dir)
    return S.pipelined_odd_even_sort(e, EVENT, 6, page_rows=_part(e, 24), ordinal="event_id").select("event_id", "global_rank")


def _split(step: Callable) -> tuple[Callable, str]:
    """One exchange of orders, a half on either side."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        o = _orders(spark, sf_dir)
        cap = _part(o, 2)
        return step(o.withColumn("wire", F.floor(F.col("o_orderkey") / cap).cast("int")), [(1, 1, 0, 1)], cap, PRICE).select("o_orderkey", "o_totalprice", "wire")

    return run, f"SELECT o_orderkey, o_totalprice, CAST(CASE WHEN row_number() OVER (ORDER BY o_totalprice, o_orderkey) <= {_part_sql('orders', 2)} THEN 0 ELSE 1 END AS INTEGER) AS wire FROM orders"


def exchange_count(spark, sf_dir):
    """Pairs that exchange, in the pairing of opposite ranks of two halves."""
    o = _orders(spark, sf_dir)
    cap = _part(o, 2)
    o = o.withColumn("side", F.floor(F.col("o_orderkey") / cap).cast("int"))
    up = F.row_number().over(Window.partitionBy("side").orderBy("o_totalprice", "o_orderkey"))
    o = o.withColumn("r", F.when(F.col("side") == 0, up).otherwise(cap + 1 - up))
    one = lambda side: F.max(F.when(F.col("side") == side, F.struct("o_totalprice", "o_orderkey")))
    swap = o.groupBy("r").agg(one(0).alias("a"), one(1).alias("b")).withColumn("swap", F.col("a") > F.col("b"))
    return swap.agg(F.count_if("swap").alias("exchanged"), F.coalesce(F.lit(cap) - F.max(F.when(~F.col("swap"), F.col("r"))), F.lit(cap)).cast("long").alias("prefix"))


EXCHANGE_SQL = f"""
WITH c AS (SELECT {_part_sql("orders", 2)} AS c),
o AS (SELECT o_totalprice AS t, o_orderkey AS k, o_orderkey // c AS side, c, row_number() OVER (PARTITION BY o_orderkey // c ORDER BY o_totalprice, o_orderkey) AS u FROM orders, c),
p AS (SELECT a.c, a.u AS r, (a.t, a.k) > (b.t, b.k) AS swap FROM o a JOIN o b ON a.u = a.c + 1 - b.u WHERE a.side = 0 AND b.side = 1)
SELECT count(*) FILTER (swap) AS exchanged, coalesce(max(c) - max(r) FILTER (NOT swap), max(c)) AS prefix FROM p
"""


def array_exchange(spark, sf_dir):
    """Bitonic exchange of memories of 50 records held as arrays."""
    k = F.col("o_orderkey")
    o = _orders(spark, sf_dir).groupBy(F.floor(k / 100).cast("int").alias("block")).agg(*(F.sort_array(F.collect_list(F.when(F.floor(k / 50) % 2 == side, F.struct("o_totalprice", "o_orderkey")))).alias(name) for side, name in ((0, "a"), (1, "b"))))
    # a short high side, in the last block, counts as filled up with records above all others
    pairs = lambda pick: F.filter(F.zip_with("a", F.reverse(F.concat("b", F.array_repeat(F.lit(None), F.size("a") - F.size("b")))), pick), lambda x: x.isNotNull())
    low, high = F.sort_array(pairs(lambda x, y: F.least(x, y))), F.sort_array(pairs(lambda x, y: F.when(y.isNotNull(), F.greatest(x, y))))
    return o.select("block", F.posexplode(F.concat(low, high)).alias("i", "x")).select("block", (F.col("i") + 1).alias("r"), F.col("x.o_orderkey").alias("o_orderkey"))


def _runs(fan_in: int, pages: int, levels: bool = False) -> tuple[Callable, str]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        d = S.iterated_merge(S.paginate(_events(spark, sf_dir), 40, "event_id"), EVENT, pages, fan_in, levels)
        return d.select(*(["level"] if levels else []), "event_id", "run_id", "pos")

    lengths = [1]
    while lengths[-1] < pages:
        lengths.append(min(lengths[-1] * fan_in, pages))
    one = lambda i, x: f"SELECT {f'{i} AS level, ' if levels else ''}event_id, CAST(event_id // {40 * x} AS INTEGER) AS run_id, CAST(row_number() OVER (PARTITION BY event_id // {40 * x} ORDER BY value, event_id) AS INTEGER) AS pos FROM events"
    return run, " UNION ALL ".join(one(i, x) for i, x in enumerate(lengths)) if levels else one(0, lengths[-1])


def _trace(schedule: str) -> tuple[Callable, str]:
    """The wire of each record after each step, over four wires."""
    comparators = networks.steps(getattr(networks, schedule)(4))

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        e, out = _events(spark, sf_dir), None
        cap = _part(e, 4)
        d = e.withColumn("wire", F.floor(F.col("event_id") / cap).cast("int"))
        for i, cs in enumerate(comparators, 1):
            d = checkpoint(S.merge_split(d, cs, cap, EVENT))
            row = d.select(F.lit(i).alias("step"), "event_id", "wire")
            out = row if out is None else out.union(row)
        return out

    cap = _part_sql("events", 4)
    ctes = [f"s0 AS (SELECT event_id, value, CAST(event_id // {cap} AS INTEGER) AS wire FROM events)"]
    for i, cs in enumerate(comparators, 1):
        lo, hi = ("CASE wire " + " ".join(f"WHEN {w} THEN {c[side]}" for c in cs for w in c[2:]) + " ELSE wire END" for side in (2, 3))
        ctes.append(f"s{i} AS (SELECT event_id, value, CAST(CASE WHEN row_number() OVER (PARTITION BY {lo} ORDER BY value, event_id) <= {cap} THEN {lo} ELSE {hi} END AS INTEGER) AS wire FROM s{i - 1})")
    return run, f"WITH {', '.join(ctes)} " + " UNION ALL ".join(f"SELECT {i} AS step, event_id, wire FROM s{i}" for i in range(1, len(comparators) + 1))


def step_trace(spark, sf_dir):
    """Records that each step of a network on four wires reads and moves."""
    e = _events(spark, sf_dir)
    t = [S.step_trace(e, EVENT, make(4), 4, page_rows=_part(e, 8), ordinal="event_id", method=name) for name, make in (("block_bitonic", networks.bitonic), ("odd_even", networks.odd_even))]
    return t[0].unionByName(t[1]).select("method", "step", "n_comparators", "rows_in", "rows_moved", "pages_read", "pages_written")


def _moves_sql() -> str:
    """Moves by chained steps: where a record stood, and where its rank among its comparator's records puts it. The comparators of four wires, as (low, high)."""
    steps = {"block_bitonic": (((0, 1), (3, 2)), ((0, 2), (1, 3)), ((0, 1), (2, 3))), "odd_even": (((0, 1), (2, 3)), ((1, 2),), ((0, 1), (2, 3)), ((1, 2),))}
    cap, ctes, rows = _part_sql("events", 4), [], []
    for name, every in steps.items():
        ctes.append(f"{name}0 AS (SELECT event_id, value, event_id // {cap} AS wire, 0 AS moved, 0 AS busy FROM events)")
        for i, cs in enumerate(every, 1):
            lo, hi = ("CASE wire " + " ".join(f"WHEN {w} THEN {c[side]}" for c in cs for w in c) + " ELSE wire END" for side in (0, 1))
            busy = ", ".join(str(w) for c in cs for w in c)
            ctes.append(f"{name}{i}r AS (SELECT *, {lo} AS lo, {hi} AS hi, row_number() OVER (PARTITION BY {lo} ORDER BY value, event_id) AS r FROM {name}{i - 1})")
            ctes.append(f"{name}{i} AS (SELECT event_id, value, CASE WHEN r <= {cap} THEN lo ELSE hi END AS wire, CAST(CASE WHEN r <= {cap} THEN lo ELSE hi END <> wire AS INTEGER) AS moved, CAST(wire IN ({busy}) AS INTEGER) AS busy FROM {name}{i}r)")
            rows.append(f"SELECT '{name}' AS method, {i} AS step, {len(cs)} AS n_comparators, CAST(sum(busy) AS BIGINT) AS rows_in, CAST(sum(moved) AS BIGINT) AS rows_moved, CAST(ceil(sum(busy) / {_part_sql('events', 8)}) AS BIGINT) AS pages_read, CAST(ceil(sum(busy) / {_part_sql('events', 8)}) AS BIGINT) AS pages_written FROM {name}{i}")
    return f"WITH {', '.join(ctes)} " + " UNION ALL ".join(rows)


COUNTERS = "method string, procs int, buffers int, phase string, step int, units int, rows_in long, pages_read long, pages_written long"


def counters(points: list[tuple[str, int, int]], pages: int) -> Callable:
    """Counters of real sorts of orders in ``pages`` pages, for points (method, procs, buffers): passes, steps, pages."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        o = _orders(spark, sf_dir)
        k, rows = _part(o, pages), []
        for method, procs, buffers in points:
            rows += S.sort_trace(o, PRICE, method, procs, buffers=buffers, page_rows=k, ordinal="o_orderkey")
        d = spark.createDataFrame(rows, COUNTERS)
        sums = lambda phase: F.sum(F.when(F.col("phase") == phase, F.col("pages_read")).otherwise(0)).alias(f"{phase}_pages")
        return d.groupBy("method", "procs", "buffers").agg(F.count_if(F.col("phase") == "internal").alias("internal_sorts"), F.count_if(F.col("phase") == "pass").alias("passes"), F.count_if(F.col("phase") == "merge").alias("merge_steps"), sums("internal"), sums("pass"), sums("merge"), F.sum("pages_written").alias("pages_written"))

    return run


def _counters_sql(points: list[tuple[str, int, int]], pages: int) -> str:
    """By the definitions: run lengths grow by the fan-in until there are as many runs as buffers in all; every step of the bitonic
    network reads all pages, an odd-even one those of the wires that have a neighbour."""
    rows = ", ".join(f"('{m}', {p}, {b})" for m, p, b in points)
    return f"""WITH RECURSIVE g AS (SELECT * FROM (VALUES {rows}) t(method, procs, buffers)),
o AS (SELECT count(*) AS n, {_part_sql("orders", pages)} AS k FROM orders), r AS (SELECT method, procs, buffers, n, k, (n + k - 1) // k AS pages FROM g, o),
w AS (SELECT *, greatest(1, (pages + procs * buffers - 1) // (procs * buffers)) AS want, CASE WHEN method <> 'modified' THEN 0 WHEN pages <= procs * buffers THEN 1 WHEN pages <= procs * buffers * procs * buffers THEN 2 ELSE 3 END AS kind FROM r),
h(method, procs, buffers, want, have, i) AS (SELECT method, procs, buffers, want, CASE kind WHEN 0 THEN 1 WHEN 3 THEN buffers * procs ELSE want END, 0 FROM w UNION ALL SELECT method, procs, buffers, want, least(have * buffers, want), i + 1 FROM h WHERE have < want),
q AS (SELECT method, procs, buffers, max(i) AS passes FROM h GROUP BY ALL),
s AS (SELECT w.*, passes, CASE WHEN kind = 1 THEN 0 WHEN method = 'odd_even' THEN 2 * procs ELSE CAST(log2(2 * procs) * (log2(2 * procs) + 1) / 2 AS BIGINT) END AS steps, want * k * buffers // 2 AS cap FROM w JOIN q USING (method, procs, buffers)),
e AS (SELECT *, CASE WHEN method = 'odd_even' THEN procs * ((n + k - 1) // k) + procs * greatest(0, (n - least(cap, n) - greatest(0, n - (2 * procs - 1) * cap) + k - 1) // k) ELSE steps * pages END AS merge_pages FROM s)
SELECT method, procs, buffers, CAST(kind > 0 AS BIGINT) AS internal_sorts, CAST(passes AS BIGINT) AS passes, CAST(steps AS BIGINT) AS merge_steps, CAST(CASE WHEN kind > 0 THEN pages ELSE 0 END AS BIGINT) AS internal_pages, CAST(passes * pages AS BIGINT) AS pass_pages,
CAST(merge_pages AS BIGINT) AS merge_pages, CAST(CASE WHEN kind > 0 THEN pages ELSE 0 END + passes * pages + merge_pages AS BIGINT) AS pages_written FROM e"""


def sweep(name: str, method: Callable, pages: int, points: list[dict]) -> tuple[Callable, str]:
    """Real sorts of orders in ``pages`` pages along one parameter: every point gives the same ranks."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        o, out = _orders(spark, sf_dir), None
        k = _part(o, pages)
        for at in points:
            d = method(o, PRICE, page_rows=k, ordinal="o_orderkey", **at).select(F.lit(at[name]).alias(name), "o_orderkey", "global_rank")
            out = d if out is None else out.union(d)
        return out

    values = ", ".join(f"({at[name]})" for at in points)
    return run, f"SELECT {name}, o_orderkey, global_rank FROM ({_rank_sql('orders', 'o_totalprice, o_orderkey', 'o_orderkey')}), (VALUES {values}) t({name})"


def both_in_memory(spark, sf_dir):
    """A relation that just fits the memories: with merge steps, and by one internal sort."""
    o = _orders(spark, sf_dir)
    k = _part(o, 64)
    a, b = (m(o, PRICE, 16, buffers=4, page_rows=k, ordinal="o_orderkey").select("o_orderkey", F.col("global_rank").alias(name)) for m, name in ((S.block_bitonic_sort, "block_bitonic_rank"), (S.modified_bitonic_sort, "modified_rank")))
    return a.join(b, "o_orderkey")


def internal_runs(spark, sf_dir):
    """The runs that internal sorts make of eight memories' records each."""
    d = S.paginate(_events(spark, sf_dir), 40, "event_id")
    return S.internal_runs(d, EVENT, 8, 8 * 80).select("event_id", "run_id", "pos")


def lineitem_2048_pages(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem").select(*SHIP)
    return S.modified_bitonic_sort(li, spec(*SHIP), 4, page_rows=_part(li, 2048), kernel="merge").select(*SHIP, "global_rank")


SHIP = ["l_shipdate", "l_orderkey", "l_linenumber", "l_extendedprice"]


def run_store(spark, sf_dir):
    path = f"{shared_folder(spark)}/runs"
    write_level(S.iterated_merge(S.paginate(_events(spark, sf_dir), 40, "event_id"), EVENT, 4, 2).drop("page_id", "ord"), path, 2)
    return read_level(spark, path, 2).select(F.col("run_id").cast("int").alias("run_id"), "pos", "event_id")


def fence_skips(spark, sf_dir):
    """Comparators that move records, where wires 2 and 3 of eight hold each other's records."""
    e = load(spark, sf_dir, "events").select("event_id")
    cap = _part(e, 8)
    wire = F.floor(F.col("event_id") / cap).cast("int")
    e = e.withColumn("wire", F.when(wire == 2, 3).when(wire == 3, 2).otherwise(wire))
    return spark.createDataFrame(fences.fenced_network(e, networks.odd_even(8), cap, spec("event_id"))[1], "step int, comparators int, moving int")


def splits_hold(spark, sf_dir):
    e = _events(spark, sf_dir)
    cap, step = _part(e, 4), networks.steps(networks.bitonic(4))[0]
    return fences.split_ok(S.merge_split(e.withColumn("wire", F.floor(F.col("event_id") / cap).cast("int")), step, cap, EVENT), step, EVENT)


def merge_runs(spark, sf_dir):
    """Nine sorted runs, dealt by turns, merged three at a time in two passes of the merge kernel."""
    run = F.pmod("event_id", F.lit(9)).cast("int")
    pos = F.row_number().over(Window.partitionBy("run_id").orderBy("value", "event_id"))
    d = _events(spark, sf_dir).withColumn("run_id", run).withColumn("pos", pos)
    for _ in range(2):
        d = kernels.merge_runs(d, EVENT, 3)
    return d.select("event_id", F.col("pos").cast("long").alias("global_rank"))


def _sixteen(spark, sf_dir):
    """Orders on sixteen sorted wires, and their capacity."""
    o = _orders(spark, sf_dir)
    cap = _part(o, 16)
    o = o.withColumn("wire", F.floor(F.col("o_orderkey") / cap).cast("int"))
    return o.withColumn("pos", F.row_number().over(Window.partitionBy("wire").orderBy("o_totalprice", "o_orderkey"))), cap


def arrow_exchange(spark, sf_dir):
    """All steps of the bitonic network by the exchange kernel that stops early."""
    o, cap = _sixteen(spark, sf_dir)
    for cs in networks.steps(networks.bitonic(16)):
        o = kernels.exchange(o, cs, cap, PRICE)
    return o.select("o_orderkey", (F.col("wire") * F.lit(cap) + F.col("pos")).cast("long").alias("global_rank"))


def early_stop_counts(spark, sf_dir):
    """Pairs that the first step's comparators compare and exchange: the first pair that rests is the last compared."""
    o, cap = _sixteen(spark, sf_dir)
    return kernels.exchange_counts(o, networks.steps(networks.bitonic(16))[0], cap, PRICE)


EARLY_SQL = f"""WITH o AS (SELECT o_orderkey // {_part_sql("orders", 16)} AS wire, o_totalprice AS t, o_orderkey AS k FROM orders),
m AS (SELECT wire, wire // 2 AS pair, row_number() OVER (PARTITION BY wire // 2 ORDER BY t, k) AS r FROM o),
e AS (SELECT pair, CAST(CASE WHEN pair % 2 = 0 THEN 2 * pair ELSE 2 * pair + 1 END AS INTEGER) AS lo, CAST(CASE WHEN pair % 2 = 0 THEN 2 * pair + 1 ELSE 2 * pair END AS INTEGER) AS hi, any_value(cap) AS cap,
count(*) FILTER (wire = CASE WHEN pair % 2 = 0 THEN 2 * pair + 1 ELSE 2 * pair END AND r <= cap) AS exchanged, count(*) FILTER (wire = CASE WHEN pair % 2 = 0 THEN 2 * pair + 1 ELSE 2 * pair END) AS high FROM m, (SELECT {_part_sql("orders", 16)} AS cap) GROUP BY pair)
SELECT lo, hi, least(exchanged + 1, high) AS compared, exchanged FROM e"""


def merge_join(spark, sf_dir):
    """Merge join of two relations that this engine sorted: runs are ranges between the same splitters, and meet range by range."""
    o, li = load(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority"), load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_linenumber", "l_quantity")
    # a fixed number of splitters, read from the sorted side by rank
    ranked = S.range_sort(o, spec("o_orderkey"))
    n = ranked.count()
    cuts = [r.o_orderkey for r in ranked.where(F.col("global_rank").isin([n * i // 16 for i in range(1, 16)])).orderBy("global_rank").collect()]
    at = F.lit(0)
    for c in cuts:
        at = at + (F.col("o_orderkey") > c).cast("int")
    a, b = (checkpoint(d.withColumn("run_id", at).repartition("run_id", "o_orderkey").sortWithinPartitions("run_id", "o_orderkey")) for d in (ranked.select("o_orderkey", "o_orderpriority"), li))
    return a.join(b.hint("merge"), ["run_id", "o_orderkey"]).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("qty"))


def stream_merge_split(spark, sf_dir):
    """Two comparators over four runs of at most four pages."""
    e = _events(spark, sf_dir)
    cap = _part(e, 4)
    e = e.withColumn("run", F.floor(F.col("event_id") / cap).cast("int"))
    pos = F.row_number().over(Window.partitionBy("run").orderBy("value", "event_id"))
    e = e.withColumn("page", F.floor((pos - 1) / -(-cap // 4)).cast("int")).withColumn("last", F.col("page") == F.max("page").over(Window.partitionBy("run")))
    e = e.select(F.floor(F.col("run") / 2).cast("int").alias("cmp"), (F.col("run") % 2).alias("side"), "page", "last", "value", "event_id")
    source, out = f"{shared_folder(spark)}/pages", shared_folder(spark)
    write_pages(spark, e, source, 4)
    return merge_stream(spark, source, out, cap)


#: Points (method, procs, buffers) of the counted sorts.
POINTS_N = [("block_bitonic", 4, 2), ("modified", 4, 2), ("odd_even", 4, 2), ("block_bitonic", 8, 2), ("modified", 16, 16)]
POINTS_B = [("odd_even", 4, 2), ("odd_even", 4, 8), ("block_bitonic", 4, 8), ("modified", 4, 8)]


def registered() -> dict[str, tuple[Callable, str | None]]:
    rank, quarter = _rank_sql("events", "value, event_id", "event_id"), _part_sql("events", 4)
    out = {
        "internal_shuffle_sort_p8": _sort(S.shuffle_sort, procs=8, kernel="merge"),
        "block_bitonic_exchange_kernel": _sort(S.block_bitonic_sort, procs=2, kernel="bitonic"),
        "network_user_schedule": _sort(user_schedule),
        "modified_bitonic_case1": _sort(S.modified_bitonic_sort, 64, procs=16, buffers=4),
        "modified_bitonic_case2": _sort(S.modified_bitonic_sort, 128, procs=4, buffers=4),
        "modified_bitonic_case3": _sort(S.modified_bitonic_sort, 64, procs=2, buffers=2),
        "modified_preprocess_runs": (internal_runs, "SELECT event_id, CAST(event_id // 640 AS INTEGER) AS run_id, CAST(row_number() OVER (PARTITION BY event_id // 640 ORDER BY value, event_id) AS INTEGER) AS pos FROM events"),
        "sort_key_only": (key_only, _rank_sql("orders", "o_totalprice, o_orderkey", "o_orderkey, o_orderstatus")),
        "run_w2": (odd_even_24_pages, rank),
        "run_w6": (both_in_memory, f"SELECT o_orderkey, global_rank AS block_bitonic_rank, global_rank AS modified_rank FROM ({_rank_sql('orders', 'o_totalprice, o_orderkey', 'o_orderkey')})"),
        "run_w9": sweep("procs", S.block_bitonic_sort, 256, [{"procs": p} for p in (2, 4, 8)]),
        "run_w10": (lineitem_2048_pages, _rank_sql("lineitem", ", ".join(SHIP), ", ".join(SHIP))),
        "run_w16": sweep("buffers", S.modified_bitonic_sort, 256, [{"procs": 16, "buffers": b} for b in (4, 16)]),
        "run_w7_counters": (counters(POINTS_N, 256), _counters_sql(POINTS_N, 256)),
        "run_w1_counters": (counters(POINTS_B, 1024), _counters_sql(POINTS_B, 1024)),
        "preprocess_runs_b2": _runs(2, 8),
        "preprocess_runs_b4": _runs(4, 16),
        "merge_pass_levels": _runs(2, 8, levels=True),
        "odd_even_trace_p2_n8": _trace("odd_even"),
        "block_bitonic_trace_p2_n8": _trace("bitonic"),
        "step_trace": (step_trace, _moves_sql()),
        "bitonic_merge_split": _split(S.bitonic_exchange),
        "two_way_merge_split": _split(S.merge_split),
        "bitonic_exchange_count": (exchange_count, EXCHANGE_SQL),
        "bitonic_exchange_arrays": (array_exchange, "SELECT CAST(o_orderkey // 100 AS INTEGER) AS block, CAST(row_number() OVER (PARTITION BY o_orderkey // 100 ORDER BY o_totalprice, o_orderkey) AS INTEGER) AS r, o_orderkey FROM orders"),
        "run_store_roundtrip": (run_store, "SELECT CAST(event_id // 160 AS INTEGER) AS run_id, CAST(row_number() OVER (PARTITION BY event_id // 160 ORDER BY value, event_id) AS INTEGER) AS pos, event_id FROM events"),
        "fence_skip_counts": (fence_skips, "SELECT CAST(s AS INTEGER) AS step, CAST(3 + s % 2 AS INTEGER) AS comparators, CAST(CASE WHEN s = 1 THEN 1 ELSE 0 END AS INTEGER) AS moving FROM range(1, 9) t(s)"),
        "verify_splits": (splits_hold, "SELECT * FROM (VALUES (0, 1, true), (3, 2, true)) t(lo, hi, ok)"),
        "block_bitonic_arrow_kernel": (arrow_exchange, _rank_sql("orders", "o_totalprice, o_orderkey", "o_orderkey")),
        "bitonic_exchange_early_stop": (early_stop_counts, EARLY_SQL),
        "join_merge_own_runs": (merge_join, "SELECT o_orderpriority, count(*) AS n, sum(l_quantity) AS qty FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL"),
        "merge_sorted_runs": (merge_runs, rank),
        "stream_merge_split": (stream_merge_split, f"SELECT CAST(run // 2 AS INTEGER) AS cmp, rank, CAST(2 * (run // 2) + CASE WHEN rank > {quarter} THEN 1 ELSE 0 END AS INTEGER) AS wire, event_id FROM (SELECT event_id // {quarter} AS run, row_number() OVER (PARTITION BY event_id // {quarter} // 2 ORDER BY value, event_id) AS rank, event_id FROM events)"),
    }
    return out
