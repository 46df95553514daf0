"""Steps that move less: comparators skipped by fences, splits by an order statistic of the keys alone, and checks of results."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans import networks
from ..sources.tables import checkpoint
from .sorting import Key, _lookup, _wired, encoded, merge_split, ordering, ranked


def wire_fences(wired: DataFrame, keys: list[Key]) -> DataFrame:
    """Count, least and greatest key of each wire: one row a wire, however large the relation."""
    e = encoded(wired, keys)
    return wired.groupBy("wire").agg(F.count("*").alias("n"), F.min(e).alias("least"), F.max(e).alias("greatest"))


def _pairs(spark: SparkSession, comparators: list[networks.Comparator]) -> DataFrame:
    return spark.createDataFrame([(c[2], c[3]) for c in comparators], "lo int, hi int")


def idle(wired: DataFrame, comparators: list[networks.Comparator], cap: int, keys: list[Key]) -> DataFrame:
    """The comparators (lo, hi) that can't move a record: no high wire, or a full low wire that ends before the high one begins."""
    f = checkpoint(wire_fences(wired, keys))
    low = f.select(F.col("wire").alias("lo"), F.col("n").alias("low_n"), F.col("greatest"))
    high = f.select(F.col("wire").alias("hi"), F.col("n").alias("high_n"), F.col("least"))
    d = _pairs(wired.sparkSession, comparators).join(low, "lo", "left").join(high, "hi", "left")
    rests = F.col("high_n").isNull() | ((F.col("low_n") == cap) & (F.col("greatest") <= F.col("least")))
    return d.where(F.coalesce(rests, F.lit(False))).select("lo", "hi")


def fenced_network(wired: DataFrame, schedule: list[networks.Comparator], cap: int, keys: list[Key]) -> tuple[DataFrame, list[tuple[int, int, int]]]:
    """A network whose idle comparators are left out, decided from the fences alone; also (step, comparators, moving ones) a step.

    Wires of idle comparators pass by the exchange; a step without moving comparators costs one aggregation. On nearly sorted
    relations odd-even transposition thus ends after few exchanges.
    """
    wired, done = checkpoint(wired), []
    for comparators in networks.steps(schedule):
        rest = {(r.lo, r.hi) for r in idle(wired, comparators, cap, keys).collect()}  # a row a comparator
        moving = [c for c in comparators if (c[2], c[3]) not in rest]
        done.append((comparators[0][1], len(comparators), len(moving)))
        if moving:
            busy = F.col("wire").isin([w for c in moving for w in c[2:]])
            wired = checkpoint(merge_split(wired.where(busy), moving, cap, keys).unionByName(wired.where(~busy)))
    return wired, done


def fenced_sort(df: DataFrame, keys: list[Key], procs: int, *, schedule=networks.odd_even, page_rows: int = 40, ordinal: str | None = None) -> DataFrame:
    """An external sort whose comparators are skipped by fences."""
    d, _, cap = _wired(df, 2 * procs, page_rows, ordinal)
    d = d.withColumn("wire", F.floor(F.col("ord") / cap).cast("int")).drop("page_id", "ord")
    return ranked(fenced_network(d, schedule(2 * procs), cap, keys)[0], cap, keys, page_rows)


def threshold_split(wired: DataFrame, comparators: list[networks.Comparator], cap: int, keys: list[Key]) -> DataFrame:
    """One step in which only keys travel: each comparator's ``cap``-th least key is found, and records compare themselves with it.

    It is the exchange that stops early, seen from the data: what lies on the right side already stays where it is, and no payload
    goes through a shuffle. Needs keys that tell all records apart. The thresholds are a row a comparator.
    """
    if not comparators:
        return wired
    lo = {w: c[2] for c in comparators for w in c[2:]}
    hi = {w: c[3] for c in comparators for w in c[2:]}
    d = wired.withColumn("__lo", _lookup("wire", lo)).withColumn("__hi", _lookup("wire", hi)).withColumn("__e", encoded(wired, keys))
    r = F.row_number().over(Window.partitionBy("__lo").orderBy("__e"))
    at = d.where(F.col("__lo") != F.col("__hi")).select("__lo", "__e").withColumn("__r", r).where(F.col("__r") <= cap).groupBy("__lo").agg(F.max("__e").alias("__t"))
    d = d.join(F.broadcast(at), "__lo", "left")
    return d.withColumn("wire", F.when(F.col("__t").isNull() | (F.col("__e") <= F.col("__t")), F.col("__lo")).otherwise(F.col("__hi"))).drop("__lo", "__hi", "__e", "__t")


def threshold_sort(df: DataFrame, keys: list[Key], procs: int, *, schedule=networks.bitonic, page_rows: int = 40, ordinal: str | None = None, cut_every: int = 1) -> DataFrame:
    """An external sort by threshold splits: the payload is read, relabelled and written, and moves once at the end.

    A step reads its input twice (keys, then records), so that uncut lineage doubles a step: each step is cut.
    """
    wires = networks.power_of_two(2 * procs) if schedule is networks.bitonic else 2 * procs
    d, _, cap = _wired(df, wires, page_rows, ordinal)
    d = d.withColumn("wire", F.floor(F.col("ord") / cap).cast("int")).drop("page_id", "ord")
    for i, comparators in enumerate(networks.steps(schedule(wires)), 1):
        d = threshold_split(d, comparators, cap, keys)
        d = checkpoint(d) if i % cut_every == 0 else d
    return ranked(d, cap, keys, page_rows)


def split_ok(wired: DataFrame, comparators: list[networks.Comparator], keys: list[Key]) -> DataFrame:
    """For each comparator (lo, hi) after its step: does every record of the low wire come before those of the high one?"""
    f = wire_fences(wired, keys)
    low, high = f.select(F.col("wire").alias("lo"), "greatest"), f.select(F.col("wire").alias("hi"), "least")
    d = _pairs(wired.sparkSession, comparators).join(low, "lo", "left").join(high, "hi", "left")
    return d.select("lo", "hi", F.coalesce(F.col("greatest") <= F.col("least"), F.lit(True)).alias("ok"))


def is_permutation(a: DataFrame, b: DataFrame, columns: list[str]) -> DataFrame:
    """One row: are both relations the same bag of records, by count and two sums of hashes?"""
    def digest(d: DataFrame, name: str) -> DataFrame:
        h = F.xxhash64(*columns).cast("decimal(38,0)")
        g = F.hash(*columns).cast("decimal(38,0)")
        return d.agg(F.struct(F.count("*"), F.coalesce(F.sum(h), F.lit(0)), F.coalesce(F.sum(g), F.lit(0))).alias(name))

    return digest(a, "x").crossJoin(digest(b, "y")).select((F.col("x") == F.col("y")).alias("same"))  # one row each


def write_sorted(df: DataFrame, keys: list[Key], path: str, files: int) -> None:
    """A sorted table, a file a range: readers prune files and row groups by the key's least and greatest."""
    df.repartitionByRange(files, *ordering(keys)).sortWithinPartitions(*ordering(keys)).write.mode("overwrite").parquet(path)
