"""Merge and exchange kernels over whole memories: Arrow tables of one group each, bounded by the memories' size.

Python's sort finds ascending stretches and merges them, so that it merges sorted runs instead of sorting anew; a sorted low part
followed by what came in from the other side is merged alike. The exchange works on columns: pairs are compared a stretch at a time, and
numpy's stable sort merges the two sorted parts by the first column that differs, ties among them by the others.
"""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import networks
from .sorting import Key, _lookup, encoded

CODE = "__code"
#: Pairs that are compared at once; an exchange that stops early looks at no stretch after the one where it stops.
STRETCH = 65_536


def _plain(x):
    """A value as one that Python orders; not-a-number is above all numbers."""
    if isinstance(x, dict):
        return tuple(_plain(y) for y in x.values())
    if isinstance(x, list):
        return tuple(map(_plain, x))
    return (1, 0.0) if x != x else (0, x)


def _codes(table: pa.Table) -> list[tuple]:
    return [_plain(x) for x in table[CODE].to_pylist()]


def _columns(table: pa.Table) -> list[np.ndarray]:
    """The parts of each record's key as arrays that order alike: numbers as they are, else the values' dense ranks in this table."""
    out = []
    for part in table[CODE].combine_chunks().flatten():
        kind = part.type
        if pa.types.is_floating(kind):
            nan = pc.fill_null(pc.is_nan(part), False)
            out += [nan.to_numpy(zero_copy_only=False), pc.if_else(nan, 0.0, pc.fill_null(part, 0.0)).to_numpy(zero_copy_only=False)]
        elif pa.types.is_integer(kind):
            out.append(pc.fill_null(part, 0).to_numpy(zero_copy_only=False))
        elif pa.types.is_nested(kind):
            plain = [_plain(x) for x in part.to_pylist()]
            rank = {x: i for i, x in enumerate(sorted({x for x in plain if x != (0, None)}))}
            out.append(np.array([rank.get(x, -1) for x in plain], dtype=np.int64))
        else:
            part = part.cast(pa.int8()) if pa.types.is_boolean(kind) else part
            out.append(pc.rank(part, sort_keys="ascending", tiebreaker="dense").to_numpy(zero_copy_only=False).astype(np.int64))
    return out


def _merged(columns: list[np.ndarray], rows: np.ndarray) -> np.ndarray:
    """Rows that stand in sorted parts, in order; equals stay as they stand."""
    own = [y for y in (x[rows] for x in columns) if len(y) and y.min() != y.max()]
    if not own:
        return rows
    by = np.argsort(own[0], kind="stable")
    first = own[0][by]
    same = first[1:] == first[:-1]
    if len(own) > 1 and same.any():
        tied = np.flatnonzero(np.append(same, False) | np.append(False, same))
        group = np.append(0, np.cumsum(~same))[tied]
        by[tied] = by[tied][np.lexsort((*(x[by[tied]] for x in own[:0:-1]), group))]
    return rows[by]


def _place(table: pa.Table, take, **columns) -> pa.Table:
    out = table.drop_columns([CODE, *columns]).take(pa.array(take, pa.int64()))
    for name, values in columns.items():
        out = out.append_column(name, pa.array(values, pa.int32()))
    return out


def _schema(df: DataFrame, *last: str):
    return df.drop(CODE, *last).withColumns({c: F.lit(0) for c in last}).schema


def merge_runs(runs: DataFrame, keys: Iterable[Key], fan_in: int) -> DataFrame:
    """One pass over sorted runs (``run_id``, ``pos`` from 1): ``fan_in`` neighbours become one. A merged run is one task's table."""
    d = runs.withColumn(CODE, encoded(runs, keys)).withColumn("__into", F.floor(F.col("run_id") / fan_in).cast("int"))

    def merge(table: pa.Table) -> pa.Table:
        run, pos, codes = table["run_id"].to_pylist(), table["pos"].to_pylist(), _codes(table)
        rows = sorted(range(len(run)), key=lambda i: (run[i], pos[i]))  # runs one after another, each in order
        rows.sort(key=codes.__getitem__)
        into = table["__into"][0].as_py()
        return _place(table.drop_columns(["__into"]), rows, run_id=[into] * len(rows), pos=list(range(1, len(rows) + 1)))

    return d.groupBy("__into").applyInArrow(merge, _schema(d.drop("__into"), "run_id", "pos"))


def _exchange(table: pa.Table, cap: int, early_stop: bool) -> tuple[np.ndarray, np.ndarray, int, int]:
    """(rows of the low side, rows of the high side, pairs compared, pairs exchanged), each side in order.

    Pairs are met from the largest low and the smallest high record, where those that exchange come first. A low side that isn't
    full acts as if filled up with records above all others.
    """
    wire, pos, columns = table["wire"].to_numpy(), table["pos"].to_numpy(), _columns(table)
    low, high = (rows[np.argsort(pos[rows], kind="stable")] for rows in (np.flatnonzero((wire == table["__lo"][0].as_py()) == side) for side in (True, False)))
    pairs = compared = min(cap, len(high))
    swap = np.zeros(len(high), dtype=bool)
    for start in range(0, pairs, STRETCH):
        i = np.arange(start, min(start + STRETCH, pairs))
        at = cap - 1 - i
        real = at < len(low)
        a, b = low[at[real]], high[i[real]]
        more, same = np.zeros(len(a), dtype=bool), np.ones(len(a), dtype=bool)
        for x in columns:
            more |= same & (x[a] > x[b])
            same &= x[a] == x[b]
        swap[i] = True
        swap[i[real]] = more
        if early_stop and not more.all():
            compared = int(i[real][np.argmin(more)]) + 1
            swap[compared:] = False
            break
    stays = np.ones(len(low), dtype=bool)
    gone = cap - 1 - np.flatnonzero(swap)
    stays[gone[gone < len(low)]] = False
    a, b = np.concatenate([low[stays], high[swap]]), np.concatenate([low[~stays], high[~swap]])
    return _merged(columns, a), _merged(columns, b), compared, int(swap.sum())


def _paired(wired: DataFrame, comparators: list[networks.Comparator], keys: Iterable[Key]) -> DataFrame:
    """Each comparator's records in a partition of their own, however few they are; ``__pair`` numbers comparators, then idle wires."""
    lo = {w: c[2] for c in comparators for w in c[2:]}
    hi = {w: c[3] for c in comparators for w in c[2:]}
    wires = max(lo, default=-1) + 1
    pair = _lookup("wire", {w: i for i, c in enumerate(comparators) for w in c[2:]} | {w: len(comparators) + w for w in range(wires) if w not in lo})
    d = wired.withColumn(CODE, encoded(wired, keys)).withColumn("__lo", _lookup("wire", lo)).withColumn("__hi", _lookup("wire", hi))
    # wires beyond the network's keep clear of its numbers
    d = d.withColumn("__pair", F.when(F.col("wire") < wires, pair).otherwise(F.col("wire") + len(comparators)).cast("int"))
    return d.repartitionById(max(1, len(comparators) + wires - len(lo)), "__pair")


def exchange(wired: DataFrame, comparators: list[networks.Comparator], cap: int, keys: list[Key], early_stop: bool = True) -> DataFrame:
    """One step over sorted wires (``pos`` from 1): records swap pairwise, then each side's two sorted parts are merged."""
    d = _paired(wired, comparators, keys)

    def step(table: pa.Table) -> pa.Table:
        lo, hi = table["__lo"][0].as_py(), table["__hi"][0].as_py()
        table_ = table.drop_columns(["__lo", "__hi", "__pair"])
        if lo == hi:
            return _place(table_, np.arange(table.num_rows), wire=table["wire"].to_numpy(), pos=table["pos"].to_numpy())
        a, b, _, _ = _exchange(table, cap, early_stop)
        return _place(table_, np.concatenate([a, b]), wire=np.repeat([lo, hi], [len(a), len(b)]), pos=np.concatenate([np.arange(1, len(a) + 1), np.arange(1, len(b) + 1)]))

    return d.groupBy("__pair").applyInArrow(step, _schema(d.drop("__lo", "__hi", "__pair"), "wire", "pos"))


def exchange_counts(wired: DataFrame, comparators: list[networks.Comparator], cap: int, keys: list[Key], early_stop: bool = True) -> DataFrame:
    """(lo, hi, compared, exchanged) for each comparator of a step over sorted wires."""
    d = _paired(wired.where(F.col("wire").isin([w for c in comparators for w in c[2:]])), comparators, keys).select("wire", "pos", "__lo", "__hi", "__pair", CODE)

    def count(table: pa.Table) -> pa.Table:
        _, _, compared, exchanged = _exchange(table, cap, early_stop)
        return pa.table({"lo": pa.array([table["__lo"][0].as_py()], pa.int32()), "hi": pa.array([table["__hi"][0].as_py()], pa.int32()), "compared": [compared], "exchanged": [exchanged]})

    return d.groupBy("__pair").applyInArrow(count, "lo int, hi int, compared long, exchanged long")


def sort_bitonic(values: list) -> list:
    """A sequence that ascends, then descends, sorted by taking the lesser of its two ends."""
    i, j, out = 0, len(values) - 1, []
    while i <= j:
        if values[i] <= values[j]:
            out.append(values[i])
            i += 1
        else:
            out.append(values[j])
            j -= 1
    return out
