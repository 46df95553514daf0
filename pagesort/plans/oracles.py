"""The measures once more, for the oracles: built step by step from what each pass reads, compares and writes, in DuckDB's SQL.

Nothing here is shared with ``cost``: every quantity is a column of one chain of subqueries over the points (n, p, b, k, c, v, cr, cw).
"""

from __future__ import annotations

COLUMNS = ("n", "p", "b", "k", "c", "v", "cr", "cw")

#: kk solves kk / 2 * lg(2 kk) * (1 + lg(2 kk)) = p, by halving an interval.
PIPELINE = """halves(p, a, z, i) AS (SELECT DISTINCT p, CAST(0.5 AS DOUBLE), p + 2, 0 FROM point UNION ALL
SELECT p, CASE WHEN (a + z) / 4 * ln(a + z) / ln(2) * (1 + ln(a + z) / ln(2)) < p THEN (a + z) / 2 ELSE a END, CASE WHEN (a + z) / 4 * ln(a + z) / ln(2) * (1 + ln(a + z) / ln(2)) < p THEN z ELSE (a + z) / 2 END, i + 1 FROM halves WHERE i < 100),
solved AS (SELECT point.*, (a + z) / 2 AS kk FROM point JOIN halves USING (p) WHERE i = 100),"""

CHAIN = """
logs AS (SELECT *, ln(p) / ln(2) AS lgp, 1 + ln(p) / ln(2) AS lgw, ln(b) / ln(2) AS lgb, n / p / 2 AS half_run, n / p / b AS run, n / p AS share, (1 + sqrt(1 + 8 * p)) / 4 AS ko FROM solved),
page AS (SELECT *, 2 * cr + 2 * cw AS two_io, 2 * (k * c + k * v) AS two_cpu, b * cr + b * cw AS b_io, b * (k * v + lgb * k * c) AS b_cpu, (lgw + lgw * lgw) / 2 AS net_steps, (lgp + lgp * lgp) / 2 AS exchanges, greatest(0, ln(run) / ln(b)) AS passes FROM logs),
merged AS (SELECT *, two_io + two_cpu AS two, b_io + b_cpu AS all_b, share * k AS held, share * cr + share * cw AS in_io FROM page),
sorted_ AS (SELECT *, held * v + held * lgb * c + held * (c + v) AS in_first, (exchanges - 1) * held * 2 * (c + v) AS in_rest, held * (c + v) AS in_last, CASE WHEN n <= b * p THEN 0 ELSE net_steps END AS mod_steps, CASE WHEN n <= b * b * p * p THEN 0 ELSE ln(run / (b * p)) / ln(b) END AS mod_passes FROM merged),
m AS (SELECT *, in_first + in_rest + in_last AS in_cpu,
  passes * run * all_b + 2 * p * run * all_b AS oe, (passes + 2 * p) * run * b_io AS oe_io, (passes + 2 * p) * run * b_cpu AS oe_cpu,
  greatest(0, ln(half_run) / ln(2)) * half_run * two + 2 * p * half_run * two AS oe2,
  passes * run * all_b + net_steps * run * all_b AS bb, (passes + net_steps) * run * b_io AS bb_io, (passes + net_steps) * run * b_cpu AS bb_cpu,
  ln(half_run) / ln(2) * half_run * two + net_steps * half_run * two AS bb2,
  (n / (2 * ko) / 2 * ln(n / (2 * ko)) / ln(2) + (2 * ko - 1) + n / (2 * ko)) * two AS poe,
  in_first + in_rest + in_last + in_io + mod_steps * run * all_b + mod_passes * run * all_b AS mbb,
  in_io + (mod_steps + mod_passes) * run * b_io AS mbb_io, in_first + in_rest + in_last + (mod_steps + mod_passes) * run * b_cpu AS mbb_cpu,
  in_first + in_rest + in_last + in_io + mod_steps * all_b + mod_passes * run * all_b AS mbb_printed FROM sorted_)"""

PIPED = """,
piped AS (SELECT *, (n / (2 * kk) / 2 * ln(n / (2 * kk)) / ln(2) + (ln(2 * kk) / ln(2) * (ln(2 * kk) / ln(2) + 1) / 2 - 1) + n / (2 * kk)) * two AS pbb FROM m)"""


def points(rows) -> str:
    text = ", ".join("(" + ", ".join(f"CAST({x!r} AS DOUBLE)" for x in r) + ")" for r in rows)
    return f"(VALUES {text}) AS t({', '.join(COLUMNS)})"


def over(rows, select: str, pipeline: bool = False, tail: str = "") -> str:
    """``select`` over the measures at the points, given as rows or as a statement; ``pipeline`` adds kk and pbb."""
    given = rows if isinstance(rows, str) else f"SELECT * FROM {points(rows)}"
    head = PIPELINE if pipeline else "solved AS (SELECT * FROM point),"
    return f"WITH RECURSIVE point AS ({given}),\n{head}{CHAIN}{PIPED if pipeline else ''}\nSELECT {select} FROM {'piped' if pipeline else 'm'} {tail}"
