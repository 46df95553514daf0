"""The relational, window, set and function surface around a sort: each query with its oracle.

Queries are SQL over the given tables, planned by Catalyst; the hints and the few that SQL does not state well use the DataFrame API.
"""

from __future__ import annotations

import re
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.tables import NAMES, checkpoint, load, roundtrip

Pair = tuple[Callable, str | None]


def both(text: str, duck: str | None = None) -> Pair:
    """A statement over {table} names, run by Spark on the tables; the oracle is the same text unless given."""
    names = sorted(set(re.findall(r"\{(\w+)\}", text)))

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return spark.sql(text, **{n: load(spark, sf_dir, n) for n in names})

    return run, re.sub(r"\{(\w+)\}", r"\1", duck or text)


def hinted(kind: str) -> Callable:
    def run(spark, sf_dir):
        o, li = load(spark, sf_dir, "orders"), load(spark, sf_dir, "lineitem")
        return o.join(li.hint(kind), o.o_orderkey == li.l_orderkey).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("qty"))

    return run


HINTED = "SELECT o_orderpriority, count(*) AS n, sum(l_quantity) AS qty FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL"


def broadcast_nation(spark, sf_dir):
    c, n = load(spark, sf_dir, "customer"), load(spark, sf_dir, "nation")  # 25 rows at any scale
    return c.join(F.broadcast(n), c.c_nationkey == n.n_nationkey).groupBy("n_name").agg(F.count("*").alias("n"))


#: Rows in a block of the band join, whose tasks open pairs of blocks, and rows of one that are opened together.
BAND_BLOCK, BAND_STRIP = 2_048, 16


def band_join(spark, sf_dir):
    """Band join of blocks: rows by price are cut into cells of the band's width and blocks of bounded size, so that no task holds a cell.

    Blocks that may reach each other meet as one row, dealt evenly, and only the task that has it opens the pairs. A rounded difference
    of two prices can reach the width across two cells, so that each block meets its own cell and the next two.
    """
    width = 0.5
    p = load(spark, sf_dir, "part").select(F.col("p_partkey").alias("k"), F.col("p_retailprice").alias("x"))
    p = p.where(F.col("k").isNotNull() & (F.abs("x") < float("inf")))  # nothing lies within the width of NaN or an infinity
    far = 2.0**61  # prices beyond share a cell
    cell = F.floor(F.greatest(F.lit(-far), F.least(F.lit(far), F.col("x") / width)))
    rows = p.repartitionByRange("x", "k").sortWithinPartitions("x", "k").select("*", cell.alias("g"), F.monotonically_increasing_id().alias("at"))
    blocks = rows.groupBy("g", F.floor(F.col("at") / BAND_BLOCK).alias("b")).agg(F.min("x").alias("low"), F.max("x").alias("high"), F.count("*").alias("n"), F.collect_list(F.struct("k", "x")).alias("rows"))
    blocks = checkpoint(blocks)
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), (blocks.agg(F.sum("n")).first()[0] or 0) // BAND_BLOCK)
    strips = F.transform(F.sequence(F.lit(1), F.col("n").cast("int"), F.lit(BAND_STRIP)), lambda i: F.slice("rows", i, F.lit(BAND_STRIP)))
    left = blocks.select(F.col("g").alias("lg"), F.col("b").alias("lb"), "high", strips.alias("l"), F.explode(F.sequence("g", F.col("g") + 2)).alias("g"))
    right = blocks.select("g", F.col("b").alias("rb"), "low", F.col("rows.k").alias("ks"), F.col("rows.x").alias("xs"))
    same = F.col("lg") == F.col("g")
    meet = left.join(right, "g").where((same & (F.col("lb") <= F.col("rb"))) | (~same & (F.col("low") - F.col("high") <= width)))
    meet = meet.repartition(tasks, "lg", "lb", "g", "rb").select((same & (F.col("lb") == F.col("rb"))).alias("own"), F.explode("l").alias("l"), "ks", "xs")
    # a compiled stage holds all that it makes of one row: the coalesce, which moves nothing, ends the stage at a strip
    pairs = meet.coalesce(tasks).select("own", F.explode("l").alias("l"), "ks", "xs")
    pairs = pairs.select("own", F.col("l.k").alias("k"), F.col("l.x").alias("x"), "xs", F.posexplode("ks").alias("i", "m"))
    k, m = F.col("k"), F.col("m")
    near = (F.abs(F.col("x") - F.get("xs", F.col("i"))) <= width) & F.when(F.col("own"), k < m).otherwise(k != m)  # a block meets itself in both directions
    return pairs.where(near).select(F.least(k, m).alias("a"), F.greatest(k, m).alias("b"))


def asof_join(spark, sf_dir):
    """As-of join without a join: both sides in one order, the last purchase before each error by user."""
    e = load(spark, sf_dir, "events")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    d = e.withColumn("prior", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w))
    return d.where(F.col("event_type") == "error").select("event_id", "prior")


def session_join(spark, sf_dir):
    """Interval join: the errors that fall into each user's sessions, by user and by bucket of hours, so that no user is one task."""
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    w, half = Window.partitionBy("user_id").orderBy("t", "event_id"), 1_800_000_000
    new = F.coalesce((F.col("t") - F.lag("t").over(w) > half).cast("int"), F.lit(1))
    s = e.withColumn("new", new).withColumn("s", F.sum("new").over(w)).groupBy("user_id", "s").agg(F.min("t").alias("a"), F.max("t").alias("b"))
    hour = 3_600_000_000
    s = s.withColumn("h", F.explode(F.sequence(F.floor(F.col("a") / hour), F.floor(F.col("b") / hour))))
    x = e.where(F.col("event_type") == "error").select("event_id", F.col("user_id"), "t", F.floor(F.col("t") / hour).alias("h"))
    return x.join(s, ["user_id", "h"]).where(F.col("t").between(F.col("a"), F.col("b"))).groupBy("user_id", "s").agg(F.count("*").alias("errors"))


SESSION_SQL = """WITH s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events))
SELECT user_id, CAST(s AS BIGINT) AS s, count(*) AS errors FROM s WHERE event_type = 'error' GROUP BY ALL"""


def lateral_topn(spark, sf_dir):
    return spark.sql("SELECT n_nationkey, t.c_custkey FROM {nation}, LATERAL (SELECT c_custkey FROM {customer} WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2) t", nation=load(spark, sf_dir, "nation"), customer=load(spark, sf_dir, "customer"))


def approx(spark, sf_dir):
    """Sketches beside the exact values that they stand for: each within its bound of error."""
    d = load(spark, sf_dir, "lineitem")
    parts, n = F.count_distinct("l_partkey"), F.count("*")
    off = lambda estimate: F.abs(estimate - parts) <= 0.1 * parts
    rank = lambda q, at: F.abs(F.count_if(F.col("l_extendedprice") <= F.col(at)) / n - q)
    at = d.agg(F.percentile_approx("l_extendedprice", 0.5, 10000).alias("half"), F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double("l_extendedprice"), F.lit(0.9)).alias("most"))
    d = d.crossJoin(F.broadcast(at))  # one row
    return d.agg(off(F.approx_count_distinct("l_partkey", 0.02)).alias("hll"), off(F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey"))).alias("hll_sketch"), off(F.theta_sketch_estimate(F.theta_sketch_agg("l_partkey"))).alias("theta"), (rank(0.5, "half") <= 0.01).alias("median"), (rank(0.9, "most") <= 0.03).alias("kll"))


def theta_band(spark, sf_dir):
    """Customers whose balance lies within 50 above a supplier's: buckets of that width, so that neither side is copied whole."""
    s, c, width = load(spark, sf_dir, "supplier"), load(spark, sf_dir, "customer"), 50
    a = s.select("s_suppkey", "s_acctbal", F.explode(F.array(F.floor(F.col("s_acctbal") / width), F.floor(F.col("s_acctbal") / width) + 1)).alias("g"))
    b = c.select("c_acctbal", F.floor(F.col("c_acctbal") / width).alias("g"))
    return a.join(b, "g").where(F.col("c_acctbal").between(F.col("s_acctbal"), F.col("s_acctbal") + width)).groupBy("s_suppkey").agg(F.count("*").alias("n"))


def sorted_groups(spark, sf_dir):
    """Aggregation over sorted runs: in each range of the order, groups are stretches of equal keys, told apart by their first records."""
    d = load(spark, sf_dir, "lineitem").select("l_shipdate", "l_returnflag")
    d = d.repartitionByRange("l_shipdate").sortWithinPartitions("l_shipdate")
    w = Window.partitionBy("l_shipdate").orderBy("l_returnflag")
    d = d.withColumn("r", F.row_number().over(w)).withColumn("after", F.lead("l_returnflag").over(w))
    # the last record of a stretch knows its length and its largest flag
    return d.where(F.col("after").isNull()).select("l_shipdate", F.col("l_returnflag").alias("flag"), F.col("r").cast("long").alias("n"))

def trip(fmt: str) -> Pair:
    return (lambda spark, sf_dir: roundtrip(load(spark, sf_dir, "orders"), fmt)), "SELECT * FROM orders"


def text_trip(spark, sf_dir):
    """A column of strings through text files."""
    return roundtrip(load(spark, sf_dir, "pages").select(F.col("url").alias("value")), "text")


def scan_counts(spark, sf_dir):
    out = None
    for t in NAMES:
        row = load(spark, sf_dir, t).agg(F.lit(t).alias("name"), F.count("*").alias("n"))
        out = row if out is None else out.union(row)
    return out


def schedule_udtf(spark, sf_dir):
    """A table function that emits a network's comparators."""
    from pyspark.sql.functions import lit, udtf

    from ..plans.networks import bitonic

    @udtf(returnType="stage int, step int, lo int, hi int")
    class Comparators:
        def eval(self, wires: int):
            yield from bitonic(wires)

    return Comparators(lit(4))


def array_sort_udf(spark, sf_dir):
    """A vectorised function for users: the sorted array; the built-in gives the same."""
    @F.pandas_udf("array<float>")
    def ordered(v: pd.Series) -> pd.Series:
        return v.map(sorted)

    d = load(spark, sf_dir, "embeddings").select("vec_id", ordered("embedding").alias("s"), F.array_sort("embedding").alias("t"))
    return d.select("vec_id", (F.col("s") == F.col("t")).alias("same"))


def trimmed_mean(spark, sf_dir):
    @F.pandas_udf("double")
    def trimmed(v: pd.Series) -> float:
        v = v.sort_values()
        k = len(v) // 10
        return round(float(v.iloc[k : len(v) - k].mean()), 6)

    return load(spark, sf_dir, "events").groupBy("event_type").agg(trimmed("value").alias("trimmed"))


def cost_source(spark, sf_dir):
    from ..sources.grid import CostGrid

    spark.dataSource.register(CostGrid)
    return spark.read.format("cost_grid").option("pages", "64,128").option("processors", "4,8").load()


def registered() -> dict[str, Pair]:
    rn = "row_number() OVER"
    return {
        "scan_count_all": (scan_counts, " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in NAMES)),
        "scan_pruned_filtered": both("SELECT l_orderkey, l_extendedprice FROM {lineitem} WHERE l_shipdate < timestamp '1996-01-01' AND l_quantity > 45"),
        "roundtrip_csv": trip("csv"),
        "roundtrip_json": trip("json"),
        "roundtrip_orc": trip("orc"),
        "roundtrip_text": (text_trip, "SELECT url AS value FROM pages"),
        "cost_grid_source": (cost_source, "SELECT n, p, n // p AS share FROM (VALUES (64), (128)) a(n), (VALUES (4), (8)) b(p)"),
        "proj_net_price": both("SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS net FROM {lineitem}"),
        "filter_compound": both("SELECT o_orderkey FROM {orders} WHERE (o_totalprice BETWEEN 1000 AND 50000 OR o_orderstatus IN ('F', 'P')) AND NOT o_orderpriority = '1-URGENT'"),
        "filter_like": both("SELECT p_partkey FROM {part} WHERE p_name LIKE '%1%' AND p_name RLIKE '[0-4]$'", "SELECT p_partkey FROM part WHERE p_name LIKE '%1%' AND regexp_matches(p_name, '[0-4]$')"),
        "filter_nulls": both("SELECT event_id FROM {events} WHERE nullif(event_type, 'error') <=> NULL", "SELECT event_id FROM events WHERE nullif(event_type, 'error') IS NOT DISTINCT FROM NULL"),
        "proj_case_band": both("SELECT o_orderkey, CASE WHEN o_totalprice < 50000 THEN 'low' WHEN o_totalprice < 150000 THEN 'mid' ELSE 'high' END AS band FROM {orders}"),
        "proj_distinct": both("SELECT DISTINCT p_brand, p_size FROM {part}"),
        "sample_mod": both("SELECT o_orderkey FROM {orders} WHERE o_orderkey % 10 = 3"),
        "join_sortmerge_orders_lineitem": (hinted("merge"), HINTED),
        "join_shuffle_hash": (hinted("shuffle_hash"), HINTED),
        "join_broadcast_nation": (broadcast_nation, "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY ALL"),
        "join_left": both("SELECT c_custkey, count(o_orderkey) AS n FROM {customer} LEFT JOIN {orders} ON o_custkey = c_custkey GROUP BY c_custkey"),
        "join_right": both("SELECT c_custkey, count(o_orderkey) AS n FROM {orders} RIGHT JOIN {customer} ON o_custkey = c_custkey GROUP BY c_custkey"),
        "join_full": both("SELECT s_nationkey, c_nationkey, count(*) AS n FROM (SELECT * FROM {supplier} WHERE s_nationkey < 12) FULL JOIN (SELECT * FROM {customer} WHERE c_nationkey > 8) ON s_nationkey = c_nationkey GROUP BY s_nationkey, c_nationkey"),
        "join_cross_region": both("SELECT a.r_name AS a, b.r_name AS b FROM {region} a CROSS JOIN {region} b"),
        "join_semi": both("SELECT c_custkey FROM {customer} WHERE EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_totalprice > 300000)"),
        "join_anti": both("SELECT c_custkey FROM {customer} WHERE NOT EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey)"),
        "join_theta_small": (theta_band, "SELECT s_suppkey, count(*) AS n FROM supplier JOIN customer ON c_acctbal BETWEEN s_acctbal AND s_acctbal + 50 GROUP BY s_suppkey"),
        "join_band_price": (band_join, "SELECT a.p_partkey AS a, b.p_partkey AS b FROM part a JOIN part b ON a.p_partkey < b.p_partkey AND abs(a.p_retailprice - b.p_retailprice) <= 0.5"),
        "join_asof_events": (asof_join, f"SELECT event_id, prior FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS prior FROM events) WHERE event_type = 'error'"),
        "join_interval_sessions": (session_join, SESSION_SQL),
        "fn_map": both("SELECT event_id, element_at(from_json(props, 'map<string,int>'), 'k') AS k, size(map_filter(from_json(props, 'map<string,int>'), (a, b) -> b >= 0)) AS n, array_join(map_keys(from_json(props, 'map<string,int>')), ',') AS names FROM {events}", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, CAST(1 AS INTEGER) AS n, 'k' AS names FROM events"),
        "fn_cast": both("SELECT c_custkey, CAST(c_acctbal AS decimal(12,2)) AS d, CAST(c_custkey AS string) AS s, try_cast(c_name AS int) AS i, CAST(c_nationkey AS double) AS f FROM {customer}"),
        "join_star_5way": both("SELECT r_name, count(*) AS n, round(sum(l_extendedprice), 2) AS total FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey JOIN {nation} ON c_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey GROUP BY r_name", "SELECT r_name, count(*) AS n, round(sum(l_extendedprice), 2) AS total FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name"),
        "join_lateral_topn": (lateral_topn, f"SELECT n_nationkey, c_custkey FROM (SELECT n_nationkey, c_custkey, {rn} (PARTITION BY n_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM nation JOIN customer ON c_nationkey = n_nationkey) WHERE r <= 2"),
        "agg_q1_like": both("SELECT l_returnflag, l_linestatus, sum(l_quantity) AS qty, CAST(sum(CAST(l_extendedprice AS decimal(18,2))) AS decimal(28,2)) AS price, count(*) AS n, round(avg(l_discount), 6) AS disc FROM {lineitem} GROUP BY l_returnflag, l_linestatus"),
        "agg_global": both("SELECT count(*) AS n, max(o_totalprice) AS hi, min(o_totalprice) AS lo FROM {orders}"),
        "agg_distinct": both("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, sum(DISTINCT l_quantity) AS qty FROM {lineitem} GROUP BY l_returnflag"),
        "agg_grouping_sets": both("SELECT p_brand, p_size, count(*) AS n FROM {part} GROUP BY GROUPING SETS ((p_brand), (p_size), ())"),
        "agg_cube": both("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM {orders} GROUP BY CUBE (o_orderstatus, o_orderpriority)"),
        "agg_rollup": both("SELECT n_regionkey, n_name, count(*) AS n FROM {nation} GROUP BY ROLLUP (n_regionkey, n_name)"),
        "agg_pivot": both("SELECT * FROM (SELECT l_returnflag, l_linestatus, l_quantity FROM {lineitem}) PIVOT (sum(l_quantity) FOR l_linestatus IN ('O' AS o, 'F' AS f))", "SELECT l_returnflag, sum(l_quantity) FILTER (l_linestatus = 'O') AS o, sum(l_quantity) FILTER (l_linestatus = 'F') AS f FROM lineitem GROUP BY l_returnflag"),
        "agg_unpivot": both("SELECT p_partkey, what, v FROM (SELECT p_partkey, CAST(p_size AS double) AS size, p_retailprice AS price FROM {part}) UNPIVOT (v FOR what IN (size, price))", "SELECT p_partkey, 'size' AS what, CAST(p_size AS DOUBLE) AS v FROM part UNION ALL SELECT p_partkey, 'price', p_retailprice FROM part"),
        "agg_having": both("SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY o_custkey HAVING count(*) > 12"),
        "agg_filter": both("SELECT event_type, count(*) FILTER (WHERE value > 50) AS big FROM {events} GROUP BY event_type"),
        "agg_argminmax": both("SELECT c_nationkey, max_by(c_custkey, struct(c_acctbal, c_custkey)) AS rich FROM {customer} GROUP BY c_nationkey", "SELECT c_nationkey, arg_max(c_custkey, (c_acctbal, c_custkey)) AS rich FROM customer GROUP BY c_nationkey"),
        "agg_collect": both("SELECT n_regionkey, array_join(sort_array(collect_list(n_name)), ',') AS names FROM {nation} GROUP BY n_regionkey", "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY n_regionkey"),
        "agg_stats": both("SELECT event_type, round(stddev_samp(value), 6) AS sd, round(var_pop(value), 4) AS var FROM {events} GROUP BY event_type"),
        "agg_sorted_runs": (sorted_groups, "SELECT l_shipdate, max(l_returnflag) AS flag, count(*) AS n FROM lineitem GROUP BY l_shipdate"),
        "agg_approx": (approx, "SELECT true AS hll, true AS hll_sketch, true AS theta, true AS median, true AS kll"),
        "agg_corr": both("SELECT l_returnflag, round(corr(l_quantity, l_extendedprice), 6) AS r, round(covar_pop(l_quantity, l_discount), 4) AS c, round(stddev_pop(l_tax), 6) AS sd FROM {lineitem} GROUP BY l_returnflag"),
        "win_rank_family": both("SELECT c_custkey, rank() OVER w AS r, dense_rank() OVER w AS d, round(percent_rank() OVER w, 6) AS p, round(cume_dist() OVER w, 6) AS c FROM {customer} WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_mktsegment)", "SELECT c_custkey, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS d, round(percent_rank() OVER w, 6) AS p, round(cume_dist() OVER w, 6) AS c FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_mktsegment)"),
        "win_ntile": both("SELECT c_custkey, CAST(ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS bigint) AS q FROM {customer}"),
        "win_lag_lead": both("SELECT event_id, lag(value) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS was, lead(value, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS next2 FROM {events}"),
        "win_first_last": both("SELECT event_id, first_value(event_id) OVER w AS f, nth_value(event_id, 2) OVER w AS s FROM {events} WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"),
        "win_rows_frame": both("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND 1 FOLLOWING) AS n, max(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND 1 FOLLOWING) AS m FROM {orders}"),
        "win_range_frame": both("SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 3 PRECEDING AND 3 FOLLOWING) AS n FROM {part}"),
        "win_share": both("SELECT s_suppkey, round(s_acctbal / sum(abs(s_acctbal)) OVER (PARTITION BY s_nationkey), 6) AS share FROM {supplier}"),
        "win_sessions": both("SELECT user_id, max(s) AS sessions FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL '30' MINUTE THEN 0 ELSE 1 END AS new FROM {events})) GROUP BY user_id", "SELECT user_id, CAST(max(s) AS BIGINT) AS sessions FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL '30' MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id"),
        "topk_price": both("SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 25"),
        "offset_page": both("SELECT o_orderkey FROM {orders} ORDER BY o_totalprice, o_orderkey LIMIT 40 OFFSET 400"),
        "topk_per_group": both(f"SELECT c_nationkey, c_custkey FROM (SELECT *, {rn} (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM {{customer}}) WHERE r <= 3"),
        "sort_spark_native": both("SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice, o_orderkey"),
        "sort_spark_native_lineitem": both("SELECT * FROM {lineitem} ORDER BY l_quantity, l_orderkey, l_partkey"),
        "set_union_all": both("SELECT c_nationkey AS k FROM {customer} UNION ALL SELECT s_nationkey FROM {supplier}"),
        "set_union": both("SELECT c_nationkey AS k FROM {customer} UNION SELECT s_nationkey FROM {supplier}"),
        "set_union_by_name": ((lambda spark, d: load(spark, d, "nation").select("n_name", "n_nationkey").unionByName(load(spark, d, "nation").select("n_nationkey", "n_name"))), "SELECT n_name, n_nationkey FROM nation UNION ALL SELECT n_name, n_nationkey FROM nation"),
        "set_intersect": both("SELECT c_nationkey AS k FROM {customer} INTERSECT SELECT s_nationkey FROM {supplier}"),
        "set_intersect_all": both("SELECT c_nationkey AS k FROM {customer} INTERSECT ALL SELECT s_nationkey FROM {supplier}"),
        "set_except": both("SELECT n_nationkey AS k FROM {nation} EXCEPT SELECT s_nationkey FROM {supplier} WHERE s_acctbal > 5000"),
        "set_except_all": both("SELECT c_nationkey AS k FROM {customer} EXCEPT ALL SELECT s_nationkey FROM {supplier}"),
        "fn_string": both("SELECT p_partkey, upper(p_name) AS u, substring(p_name, 2, 3) AS s, length(p_type) AS l, lpad(p_brand, 12, '*') AS pad, reverse(p_brand) AS r, instr(p_name, ' ') AS i, regexp_replace(p_name, '[aeiou]', '') AS c, levenshtein(p_brand, 'Brand#11') AS d FROM {part}", "SELECT p_partkey, upper(p_name) AS u, substring(p_name, 2, 3) AS s, CAST(length(p_type) AS INTEGER) AS l, lpad(p_brand, 12, '*') AS pad, reverse(p_brand) AS r, CAST(instr(p_name, ' ') AS INTEGER) AS i, regexp_replace(p_name, '[aeiou]', '', 'g') AS c, CAST(levenshtein(p_brand, 'Brand#11') AS INTEGER) AS d FROM part"),
        "fn_date": both("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, dayofmonth(o_orderdate) AS d, datediff(date '2000-01-01', CAST(o_orderdate AS date)) AS days FROM {orders}", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(day(o_orderdate) AS INTEGER) AS d, CAST(date_diff('day', CAST(o_orderdate AS date), date '2000-01-01') AS INTEGER) AS days FROM orders"),
        "fn_math": both("SELECT l_orderkey, l_linenumber, round(sqrt(l_extendedprice), 6) AS s, round(ln(l_extendedprice), 6) AS n, abs(l_discount - l_tax) AS a, greatest(l_discount, l_tax) AS g, power(l_quantity, 2) AS q FROM {lineitem}"),
        "fn_string_parts": both("SELECT page_id, lower(url) AS l, split(url, '/')[2] AS host, regexp_extract(url, '([a-z]+)://', 1) AS scheme, trim(concat('  ', url, ' ')) AS t, concat_ws('|', 'a', url) AS c, locate('/', url) AS at, rpad(url, 5, '.') AS r, translate(url, 'ab', 'xy') AS x FROM {pages}", "SELECT page_id, lower(url) AS l, split_part(url, '/', 3) AS host, regexp_extract(url, '([a-z]+)://', 1) AS scheme, trim(concat('  ', url, ' ')) AS t, concat_ws('|', 'a', url) AS c, CAST(instr(url, '/') AS INTEGER) AS at, rpad(url, 5, '.') AS r, translate(url, 'ab', 'xy') AS x FROM pages"),
        "fn_date_parts": both("SELECT o_orderkey, date_trunc('month', o_orderdate) AS m, add_months(CAST(o_orderdate AS date), 3) AS later, quarter(o_orderdate) AS q, dayofweek(o_orderdate) AS w, last_day(CAST(o_orderdate AS date)) AS e, CAST(unix_seconds(CAST(o_orderdate AS timestamp)) AS bigint) AS s, date_format(o_orderdate, 'yyyy-MM') AS f FROM {orders}", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS m, CAST(CAST(o_orderdate AS date) + INTERVAL 3 MONTH AS DATE) AS later, CAST(quarter(o_orderdate) AS INTEGER) AS q, CAST(dayofweek(o_orderdate) + 1 AS INTEGER) AS w, last_day(CAST(o_orderdate AS date)) AS e, CAST(floor(epoch(o_orderdate)) AS BIGINT) AS s, strftime(o_orderdate, '%Y-%m') AS f FROM orders"),
        "fn_math_more": both("SELECT l_orderkey, l_linenumber, CAST(floor(l_extendedprice) AS bigint) AS f, CAST(ceil(l_extendedprice) AS bigint) AS c, round(log2(l_extendedprice), 6) AS g, pmod(l_orderkey, 7) AS m, least(l_discount, l_tax) AS l, CAST(sign(l_discount - l_tax) AS int) AS s, round(exp(l_discount), 6) AS e FROM {lineitem}", "SELECT l_orderkey, l_linenumber, CAST(floor(l_extendedprice) AS BIGINT) AS f, CAST(ceil(l_extendedprice) AS BIGINT) AS c, round(log2(l_extendedprice), 6) AS g, l_orderkey % 7 AS m, least(l_discount, l_tax) AS l, CAST(sign(l_discount - l_tax) AS INTEGER) AS s, round(exp(l_discount), 6) AS e FROM lineitem"),
        "fn_bitwise": both("SELECT o_orderkey, o_orderkey & 15 AS a, o_orderkey | 8 AS o, o_orderkey ^ 5 AS x, CAST(bit_count(o_orderkey) AS bigint) AS c FROM {orders}", "SELECT o_orderkey, o_orderkey & 15 AS a, o_orderkey | 8 AS o, xor(o_orderkey, 5) AS x, CAST(bit_count(o_orderkey) AS bigint) AS c FROM orders"),
        "fn_array": both("SELECT vec_id, round(aggregate(embedding, CAST(0 AS double), (a, x) -> a + x * x), 4) AS sq, size(filter(embedding, x -> x > 0)) AS pos, array_max(embedding) AS hi FROM {embeddings}", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x)), 4) AS sq, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS pos, list_max(embedding) AS hi FROM embeddings"),
        "fn_explode": both("SELECT vec_id, i, x FROM {embeddings} LATERAL VIEW posexplode(slice(embedding, 1, 4)) t AS i, x", "SELECT vec_id, CAST(i AS INTEGER) AS i, embedding[i + 1] AS x FROM embeddings, range(4) t(i)"),
        "fn_json": both("SELECT event_id, get_json_object(props, '$.k') AS k FROM {events}", "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events"),
        "fn_hash": both("SELECT c_custkey, md5(c_name) AS m, sha2(c_name, 256) AS s FROM {customer}", "SELECT c_custkey, md5(c_name) AS m, sha256(c_name) AS s FROM customer"),
        "fn_cond": both("SELECT c_custkey, coalesce(nullif(c_mktsegment, 'BUILDING'), 'none') AS s, if(c_acctbal < 0, 'debt', 'fine') AS b, CAST(c_acctbal AS decimal(12,1)) > 0 AS p FROM {customer}"),
        "fn_struct": ((lambda spark, d: load(spark, d, "nation").select(F.struct("n_name", "n_regionkey").alias("s")).select("s.n_name", (F.col("s.n_regionkey") + 1).alias("r"))), "SELECT n_name, n_regionkey + 1 AS r FROM nation"),
        "udtf_schedule": (schedule_udtf, "SELECT * FROM (VALUES (1, 1, 0, 1), (1, 1, 3, 2), (2, 2, 0, 2), (2, 2, 1, 3), (2, 3, 0, 1), (2, 3, 2, 3)) t(stage, step, lo, hi)"),
        "udf_array_sort": (array_sort_udf, "SELECT vec_id, true AS same FROM embeddings"),
        "pandas_udaf_trimmed_mean": (trimmed_mean, "SELECT event_type, round(avg(value), 6) AS trimmed FROM (SELECT event_type, value, row_number() OVER (PARTITION BY event_type ORDER BY value) AS r, count(*) OVER (PARTITION BY event_type) AS n FROM events) WHERE r > n // 10 AND r <= n - n // 10 GROUP BY event_type"),
    }
