"""Comparator schedules as data, and the bit arithmetic of the shuffle."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: (stage, step, low wire, high wire); the lesser half goes to the low wire.
Comparator = tuple[int, int, int, int]


def log2(n: int) -> int:
    if n < 1 or n & (n - 1):
        raise ValueError(f"{n} is not a power of two")
    return n.bit_length() - 1


def power_of_two(n: int) -> int:
    """The least power of two that is no less than n."""
    return 1 << max(0, n - 1).bit_length()


def odd_even(wires: int) -> list[Comparator]:
    """Transposition: neighbours from 0 in odd steps, from 1 in even ones."""
    return [(1, s, i, i + 1) for s in range(1, wires + 1) for i in range((s + 1) % 2, wires - 1, 2)]


def bitonic(wires: int) -> list[Comparator]:
    """Stages double the sorted blocks; within one, distances halve."""
    out, step = [], 0
    for stage in range(1, log2(wires) + 1):
        for t in range(stage - 1, -1, -1):
            step += 1
            for a in range(wires):
                b = a ^ (1 << t)
                if a < b:
                    up = not a >> stage & 1
                    out.append((stage, step, a if up else b, b if up else a))
    return out


def rotl(k: int, bits: int) -> int:
    return (k << 1 | k >> bits - 1) & (1 << bits) - 1 if bits else k


def rotl_column(k: Column, bits: int) -> Column:
    """The shuffle processor of k: a projection, no exchange."""
    return k if not bits else (F.shiftleft(k, 1).bitwiseOR(F.shiftright(k, bits - 1))).bitwiseAND(F.lit((1 << bits) - 1))


def shuffle_exchange(procs: int) -> list[Comparator]:
    """Exchanges of the internal shuffle sort, by processor: in stage s the last s of lg P rotations are followed by one."""
    bits, out, step = log2(procs), [], 0
    home = list(range(procs))  # whose records stand at each processor, by the index they started from
    for stage in range(1, bits + 1):
        for turn in range(1, bits + 1):
            moved = [0] * procs
            for k in range(procs):
                moved[rotl(k, bits)] = home[k]
            home = moved
            step += 1
            if turn <= bits - stage:
                continue
            for a in range(0, procs, 2):
                up = stage == bits or not home[a] >> stage & 1
                out.append((stage, step, a if up else a + 1, a + 1 if up else a))
    return out


def steps(schedule: list[Comparator]) -> list[list[Comparator]]:
    order: dict[tuple[int, int], list[Comparator]] = {}
    for c in schedule:
        order.setdefault((c[0], c[1]), []).append(c)
    return [order[k] for k in sorted(order)]


def as_frame(spark: SparkSession, schedule: list[Comparator]) -> DataFrame:
    """The schedule as rows: a fixed table of the network's size."""
    return spark.createDataFrame(schedule, "stage int, step int, lo int, hi int")
