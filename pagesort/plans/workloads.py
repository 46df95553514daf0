"""The measures' queries: worked examples, figure grids, derived claims; each with an oracle of its own over the same points."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import load
from . import cost, oracles, sqlfunctions
from .pipeline import allocate, processors, real_k

COLUMNS = ("n", "p", "b", "k", "c", "v", "cr", "cw")
PIPE = (*COLUMNS, "kk")
WHOLE = ("n", "p", "b")


def point(n, p, b, constants=None) -> tuple[float, ...]:
    c = constants or cost.COMMON
    return tuple(float(x) for x in (n, p, b, c["k"], c["c"], c["v"], c["cr"], c["cw"]))


def grid(spark: SparkSession, points, names=COLUMNS) -> DataFrame:
    return spark.createDataFrame(list(points), ", ".join(f"{c} double" for c in names))


def shown(select: dict[str, str], keys: tuple[str, ...]) -> str:
    """Keys as whole numbers, flags and names as they are, the rest rounded."""
    plain = lambda e: e.startswith(("CASE", "CAST("))
    return ", ".join([*(f"CAST({k} AS BIGINT) AS {k}" for k in keys), *(f"{e if plain(e) else f'round({e}, 6)'} AS {a}" for a, e in select.items())])


def model(points, keys: tuple[str, ...], select: dict[str, str], oracle: dict[str, str], pipeline: bool = False) -> tuple[Callable, str]:
    """A query over points; its oracle's expressions are over the columns of ``oracles``."""
    points = list(points)
    if set(select) != set(oracle):
        raise ValueError("a query and its oracle have the same columns")
    given = [(*x, real_k("bitonic", x[1])) for x in points] if pipeline else points
    run = lambda spark, sf_dir: grid(spark, given, PIPE if pipeline else COLUMNS).selectExpr(*_split(shown(select, keys)))
    return run, oracles.over(points, shown(oracle, keys), pipeline)


#: Sizes in pages of 40 records that lineitem goes through as it grows month by month; the text serves Spark and the oracles.
SIZES = "SELECT DISTINCT CAST(ceil(sum(records) OVER (ORDER BY shipped) / 40.0) AS DOUBLE) AS n FROM (SELECT date_trunc('month', l_shipdate) AS shipped, count(*) AS records FROM {lineitem} GROUP BY 1) AS months"


def sizes(procs, buffers, where: str = "true") -> str:
    """Points at each size that lineitem goes through, for all ``procs`` and ``buffers`` (expressions over n and p)."""
    c = ", ".join(f"CAST({v!r} AS DOUBLE) AS {k}" for k, v in cost.COMMON.items())
    ps, bs = " UNION ALL ".join(f"SELECT CAST({p} AS DOUBLE) AS p" for p in procs), " UNION ALL ".join(f"SELECT n, p, CAST({b} AS DOUBLE) AS b FROM np" for b in buffers)
    return f"WITH np AS (SELECT n, p FROM ({SIZES}) AS s CROSS JOIN ({ps}) AS ps), npb AS ({bs}) SELECT n, p, b, {c} FROM npb WHERE {where}"


def measured(procs, buffers, keys: tuple[str, ...], select: dict[str, str], oracle: dict[str, str], where: str = "true") -> tuple[Callable, str]:
    """A query over the sizes that lineitem goes through, and its oracle, as ``model``."""
    if set(select) != set(oracle):
        raise ValueError("a query and its oracle have the same columns")
    points = sizes(procs, buffers, where)
    run = lambda spark, sf_dir: spark.sql(points, lineitem=load(spark, sf_dir, "lineitem")).selectExpr(*_split(shown(select, keys)))
    return run, oracles.over(points.replace("{lineitem}", "lineitem"), shown(oracle, keys))


def _split(text: str) -> list[str]:
    """A select list cut at its outermost commas."""
    out, depth, last = [], 0, 0
    for i, x in enumerate(text):
        depth += (x == "(") - (x == ")")
        if x == "," and not depth:
            out.append(text[last:i])
            last = i + 1
    return [*out, text[last:]]


#: The oracle's column of each method.
ORACLE = {"odd_even": "oe", "odd_even_2": "oe2", "block_bitonic": "bb", "block_bitonic_2": "bb2", "pipelined_odd_even": "poe", "modified": "mbb", "modified_as_printed": "mbb_printed"}


def methods(*names: str) -> tuple[dict[str, str], dict[str, str]]:
    return {f"{m}_ms": cost.TOTAL[m] for m in names}, {f"{m}_ms": ORACLE[m] for m in names}


NS = (64, 128, 256, 512, 1024, 2048)
PS = (3, 4, 6, 8, 16, 32, 64, 128)
BS = (2, 4, 8, 16, 32, 64, 128, 256)
TWO = ("block_bitonic_2", "modified", "pipelined_odd_even")
ANY = ("block_bitonic", "odd_even", "modified")


def models() -> dict[str, tuple[Callable, str]]:
    e1, e5, t = cost.FIRST, cost.COMMON, cost.TOTAL
    one = lambda flag: f"CASE WHEN {flag} THEN 1 ELSE 0 END"
    figure = lambda pts, *names: model(pts, WHOLE, *methods(*names))
    io_cpu = {
        "odd_even": (f"({cost.PASSES_B} + 2 * p) * {cost.RUN_B} * b * (cr + cw)", "oe"),
        "block_bitonic": (f"({cost.PASSES_B} + {cost.STEPS_BITONIC}) * {cost.RUN_B} * b * (cr + cw)", "bb"),
        "modified": (f"({cost.READ_WRITE} + CASE WHEN n <= b * p THEN 0 ELSE ({cost.STEPS_BITONIC} + CASE WHEN n <= b * b * p * p THEN 0 ELSE ln({cost.RUN_B} / (b * p)) / ln(b) END) * {cost.RUN_B} * b * (cr + cw) END)", "mbb"),
    }
    out = {
        "ex1_odd_even": model([point(4096, 16, b, e1) for b in (2, 4)], ("b",), {"merge_ms": cost.MERGE_B, "total_ms": t["odd_even"]}, {"merge_ms": "all_b", "total_ms": "oe"}),
        "ex2_pipelined": model([point(24, 6, 2, e1)], ("n",), {"plain_units": f"{t['odd_even_2']} / {cost.MERGE2}", "pipelined_units": f"{t['pipelined_odd_even']} / {cost.MERGE2}"}, {"plain_units": "oe2 / two", "pipelined_units": "poe / two"}),
        "ex3_block_bitonic": model([point(512, 8, b, e1) for b in (2, 8)], ("b",), {"total_ms": t["block_bitonic"]}, {"total_ms": "bb"}),
        "ex4_pipelined_bb": model([point(1920, 80, 2, e1)], ("n",), {"k": "kk", "plain_units": f"{t['block_bitonic_2']} / {cost.MERGE2}", "pipelined_units": f"{cost.PIPELINED_BITONIC} / {cost.MERGE2}"}, {"k": "kk", "plain_units": "bb2 / two", "pipelined_units": "pbb / two"}, True),
        "ex5_preprocessing": model([point(4096, 16, 4, e5)], ("n",), {"iterated_ms": cost.PREPROCESS_MERGE, "iterated_io_ms": f"{cost.RUN_B} * {cost.PASSES_B} * b * (cr + cw)", "internal_ms": cost.PREPROCESS_INTERNAL, "internal_io_ms": cost.READ_WRITE}, {"iterated_ms": "passes * run * all_b", "iterated_io_ms": "passes * run * b_io", "internal_ms": "in_cpu + in_io", "internal_io_ms": "in_io"}),
        "ex6_in_memory": model([point(64, 16, 4, c) for c in (e1, e5)], ("n",), {"v": "CAST(v AS DOUBLE)", "block_bitonic_ms": t["block_bitonic"], "modified_ms": t["modified"], "ratio": f"{t['block_bitonic']} / {t['modified']}"}, {"v": "CAST(v AS DOUBLE)", "block_bitonic_ms": "bb", "modified_ms": "mbb", "ratio": "bb / mbb"}),
        "fig5_vs_relation_size": figure([point(n, 15, 2) for n in NS], *TWO, "modified_as_printed"),
        "fig6_vs_relation_size": figure([point(n, 6, 2) for n in NS], *TWO, "modified_as_printed"),
        "fig7_vs_processors": figure([point(256, p, 2) for p in PS], *TWO),
        "fig8_vs_processors": figure([point(2048, p, 2) for p in PS], *TWO),
        "fig9_vs_relation_size": figure([point(n, 16, 64) for n in (256, 512, 1024, 1025, 2048, 4096)], *ANY),
        "fig10_vs_relation_size": figure([point(n, 64, 128) for n in (2048, 4096, 8192, 8193, 16384)], *ANY),
        "fig11_vs_relation_size": figure([point(n, 16, 8) for n in (64, 128, 256, 1024, 4096)], *ANY),
        "fig12_vs_processors": figure([point(2048, p, 64) for p in (2, 4, 8, 16, 32, 64)], *ANY),
        "fig13_vs_buffers": figure([point(2048, 16, b) for b in BS], *ANY),
        "fig14_vs_buffers": figure([point(256, 16, b) for b in BS], *ANY),
        "cost_grid": figure([point(n, p, b) for n in NS for p in PS for b in (2, 8, 64)], *ANY),
        "cost_units": model([point(n, p, 2) for n in NS for p in PS], WHOLE, {"units": f"{t['block_bitonic']} / {cost.MERGE2}", "odd_even_units": f"{t['odd_even']} / {cost.MERGE2}"}, {"units": "bb / two", "odd_even_units": "oe / two"}),
        "cost_case": measured([2, 16], ["2.0", "8.0"], WHOLE, {"kind": f"CAST({cost.CASE} AS STRING)"}, {"kind": "CASE WHEN run * b * p > b * p AND run > b * p THEN 'multi_pass' WHEN n > b * p THEN 'one_pass' ELSE 'in_memory' END"}),
        "cost_breakdown": measured([2, 4, 8, 16], ["n / p"], ("n", "p"), cost.INTERNAL_PARTS | {"total": cost.INTERNAL_TIME}, {"first_exchange": "in_first", "other_exchanges": "in_rest", "last_sorts": "in_last", "total": "in_cpu"}),
        "cost_io_cpu": model([point(n, 16, b) for n in (128, 2048, 4096) for b in (2, 4, 8)], ("n", "b"), {f"{m}_{x}_ms": e if x == "io" else f"{t[m]} - {e}" for m, (e, _) in io_cpu.items() for x in ("io", "cpu")}, {f"{m}_{x}_ms": f"{o}_{x}" for m, (_, o) in io_cpu.items() for x in ("io", "cpu")}),
        "merge_costs": model([point(1, 1, b, c) for b in (2, 4, 8) for c in (e1, e5)], ("b",), {"v": "CAST(v AS DOUBLE)", "merge2": cost.MERGE2, "merge2_memory": cost.MERGE2_MEM, "merge_b": cost.MERGE_B}, {"v": "CAST(v AS DOUBLE)", "merge2": "two", "merge2_memory": "two_cpu", "merge_b": "all_b"}),
        "exchange_steps": model([point(1, p, 2) for p in (2, 4, 8, 16)], ("p",), {"steps": cost.STEPS_INTERNAL}, {"steps": "CASE p WHEN 2 THEN 1.0 WHEN 4 THEN 3.0 WHEN 8 THEN 6.0 ELSE 10.0 END::DOUBLE"}),
        "merge_steps": model([point(1, p, 2) for p in (2, 4, 8, 16)], ("p",), {"odd_even": "2 * p", "bitonic": cost.STEPS_BITONIC}, {"odd_even": "CASE p WHEN 2 THEN 4.0 WHEN 4 THEN 8.0 WHEN 8 THEN 16.0 ELSE 32.0 END::DOUBLE", "bitonic": "CASE p WHEN 2 THEN 3.0 WHEN 4 THEN 6.0 WHEN 8 THEN 10.0 ELSE 15.0 END::DOUBLE"}),
        "fill_units": model([point(1, p, 2) for p in (6, 15, 28, 80)], ("p",), {"k_odd_even": cost.K_ODD_EVEN, "odd_even": f"2 * {cost.K_ODD_EVEN} - 1", "k_bitonic": "kk", "bitonic": "log2(2 * kk) * (1 + log2(2 * kk)) / 2 - 1"}, {"k_odd_even": "ko", "odd_even": "2 * ko - 1", "k_bitonic": "kk", "bitonic": "p / kk - 1"}, True),
        "run_shape": model([point(n, 16, b) for n in (1024, 4096) for b in (2, 4)], ("n", "b"), {"runs": "b * p", "run_pages": cost.RUN_B, "passes": cost.PASSES_B}, {"runs": "n / run", "run_pages": "run", "passes": "log2(run) / lgb"}),
        "internal_memory": model([point(1, p, b) for p in (2, 16) for b in (2, 64)], ("p", "b"), {"bitonic": cost.MEMORY_BITONIC, "two_way_merge": cost.MEMORY_MERGE}, {"bitonic": "p * (k * b) + p", "two_way_merge": "p * (k * b) * 4"}),
        "preproc_choice": model([point(4096, 16, b) for b in (2, 4, 8)], ("b",), {"pick": f"CAST(CASE WHEN {cost.PREPROCESS_INTERNAL} < {cost.PREPROCESS_MERGE} THEN 'internal' ELSE 'merge' END AS STRING)"}, {"pick": "CASE WHEN in_cpu + in_io >= passes * run * all_b THEN 'merge' ELSE 'internal' END"}),
        "pipelining_gain": model([point(n, p, 2) for n in (256, 2048) for p in (6, 15, 80)], ("n", "p"), {"odd_even_ms": f"{t['odd_even_2']} - {t['pipelined_odd_even']}", "bitonic_ms": f"{t['block_bitonic_2']} - {cost.PIPELINED_BITONIC}"}, {"odd_even_ms": "oe2 - poe", "bitonic_ms": "bb2 - pbb"}, True),
        "claim_threshold": measured([16], ["64.0"], ("n",), {"gain": f"{t['block_bitonic']} - {t['modified']}", "fits": one("n <= b * p")}, {"gain": "bb - mbb", "fits": one("run <= 1")}),
        "claim_oe_worst": measured([4, 16], ["2.0", "8.0", "64.0"], WHOLE, {"holds": one(f"{t['odd_even']} > greatest({t['block_bitonic']}, {t['modified']})")}, {"holds": one("oe > bb AND oe > mbb")}, "n > b * p"),
        "claim_poe_low_p": measured([3, 4, 5, 6, 7, 8, 16], ["2.0"], WHOLE, {"beats_block": one(f"{t['pipelined_odd_even']} < {t['block_bitonic_2']}")}, {"beats_block": one("poe < bb2")}),
        "claim_poe_worst": measured([8, 16, 32, 64], ["2.0"], WHOLE, {"worst": one(f"{t['pipelined_odd_even']} > greatest({t['block_bitonic_2']}, {t['modified']})")}, {"worst": one("poe > bb2 AND poe > mbb")}),
        "claim_mbb_small_p": measured([4, 8, 12, 16, 32, 40], ["2.0"], WHOLE, {"better": one(f"{t['modified']} < {t['block_bitonic_2']}")}, {"better": one("mbb < bb2")}),
        "pipeline_alloc": (pipeline_alloc, "SELECT * FROM (VALUES (CAST(3 AS BIGINT), CAST(1 AS BIGINT), CAST(1 AS BIGINT), CAST(1 AS BIGINT), CAST(1 AS BIGINT)), (6, 2, 6, 2, 6), (15, 3, 15, 2, 6), (28, 4, 28, 4, 24), (80, 6, 66, 8, 80)) t(p, k_odd_even, uses_odd_even, k_bitonic, uses_bitonic)"),
        "cost_from_sql": (cost_from_sql, oracles.over([point(n, p, 4) for n in (256, 4096) for p in (4, 16)], "CAST(n AS BIGINT) AS n, CAST(p AS BIGINT) AS p, round(bb, 6) AS block, round(mbb, 6) AS modified, round(all_b, 6) AS merge")),
        "schedule_from_sql": (schedule_from_sql, "SELECT * FROM (VALUES (1, 1, 0, 1), (1, 1, 2, 3), (1, 2, 1, 2), (1, 3, 0, 1), (1, 3, 2, 3), (1, 4, 1, 2)) t(stage, step, lo, hi)"),
    }
    # growth along one parameter, as signs of differences of neighbours
    for name, procs, buffers, key in (("claim_growth_n", [15], ["2.0"], "n"), ("claim_falls_with_p", PS, ["2.0"], "p"), ("claim_bowl", [16], [f"{b}.0" for b in range(2, 65)], "b")):
        out[name] = _growth(sizes(procs, buffers), key)
    for n in (256, 2048):
        out[f"optimal_buffers_{n}"] = _optimum([point(n, 16, b) for b in range(2, n // 16 + 1)])
        out[f"crossovers_{n}"] = _crossings([point(n, p, 2) for p in range(3, 65)], "p")
    out["crossovers_by_n"] = _crossings([point(n, 15, 2) for n in range(32, 4097, 32)], "n")
    out["crossovers_by_b"] = _crossings([point(2048, 16, b) for b in range(2, 257)], "b")
    return out


def pipeline_alloc(spark, sf_dir):
    """Whole K for a number of processors, and how many of them it uses."""
    rows = [(p, *(x for m in ("odd_even", "bitonic") for x in (allocate(m, p), processors(m, allocate(m, p))))) for p in (3, 6, 15, 28, 80)]
    return spark.createDataFrame(rows, "p long, k_odd_even long, uses_odd_even long, k_bitonic long, uses_bitonic long")


def cost_from_sql(spark, sf_dir):
    """Measures called by name in SQL."""
    sqlfunctions.register(spark)
    args = "n, p, b, k, c, v, cr, cw"
    return spark.sql(f"SELECT CAST(n AS BIGINT) AS n, CAST(p AS BIGINT) AS p, round(sort_cost_block_bitonic({args}), 6) AS block, round(sort_cost_modified({args}), 6) AS modified, round(merge_cost({args}), 6) AS merge FROM {{g}}", g=grid(spark, [point(n, p, 4) for n in (256, 4096) for p in (4, 16)]))


def schedule_from_sql(spark, sf_dir):
    sqlfunctions.register(spark)
    return spark.sql("SELECT * FROM comparators('odd_even', 4)")


def _growth(points, key):
    """Signs of the differences of neighbours along ``key``; where that isn't the size, for each size."""
    names = ("block_bitonic", "modified", "odd_even", "pipelined_odd_even")
    at = f"CAST({key} AS BIGINT) AS at" if key == "n" else f"CAST(n AS BIGINT) AS n, CAST({key} AS BIGINT) AS at"
    along = f"(ORDER BY {key})" if key == "n" else f"(PARTITION BY n ORDER BY {key})"
    diff = lambda of: ", ".join(f"CAST(sign(round({of[m]} - lag({of[m]}) OVER {along}, 6)) AS BIGINT) AS {m}" for m in names)
    run = lambda spark, sf_dir: spark.sql(f"SELECT {at}, {diff(cost.TOTAL)} FROM {{g}}", g=spark.sql(points, lineitem=load(spark, sf_dir, "lineitem")))
    return run, oracles.over(points.replace("{lineitem}", "lineitem"), f"{at}, {diff(ORACLE)}")


def _optimum(points):
    """The best number of buffers for each method: an argmin over the grid."""

    def run(spark, sf_dir):
        rows = " UNION ALL ".join(f"SELECT '{m}' AS method, b, {cost.TOTAL[m]} AS t FROM {{g}}" for m in ANY)
        return spark.sql(rows, g=grid(spark, points)).groupBy("method").agg(F.min_by("b", "t").cast("long").alias("best_b"), F.round(F.min("t"), 6).alias("total_ms"))

    sql = oracles.over(points, "method, CAST(arg_min(b, ms) AS BIGINT) AS best_b, round(min(ms), 6) AS total_ms", tail=", LATERAL (SELECT unnest(['odd_even', 'block_bitonic', 'modified']) AS method, unnest([oe, bb, mbb]) AS ms) GROUP BY method")
    return run, sql


PAIRS = (("modified", "block_bitonic"), ("pipelined_odd_even", "block_bitonic"), ("pipelined_odd_even", "modified"), ("odd_even", "pipelined_odd_even"), ("odd_even", "block_bitonic"), ("odd_even", "modified"))


def _crossings(points, key):
    """Where one method of a pair overtakes the other: a change of the difference's sign along ``key``."""

    def changes(of, source):
        rows = " UNION ALL ".join(f"SELECT {key} AS place, '{a}/{b}' AS pair, sign(round({of[a]} - {of[b]}, 6)) AS s FROM {source}" for a, b in PAIRS)
        return f"SELECT CAST(place AS BIGINT) AS place, pair, CAST(s AS BIGINT) AS now FROM (SELECT *, lag(s) OVER (PARTITION BY pair ORDER BY place) AS was FROM ({rows})) WHERE s <> was"

    inner = oracles.over(points, "*")
    return (lambda spark, sf_dir: spark.sql(changes(cost.TOTAL, "{g}"), g=grid(spark, points))), f"WITH every AS ({inner}) {changes(ORACLE, 'every')}"
