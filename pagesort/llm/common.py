"""Small helpers that the operators of this subpackage share."""

from __future__ import annotations

import sys
import tempfile

from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word: a run of characters other than ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
BLANKS = " \t\n\x0b\f\r"


def checkpoint(df: DataFrame) -> DataFrame:
    """Materialise ``df`` in the folder that the cluster shares and cut its lineage there.

    The folder is ``spark.checkpoint.dir`` of the session; only where none is set (tests) a temporary one is made.
    """
    sc = df.sparkSession.sparkContext
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(sc.getConf().get("spark.checkpoint.dir") or tempfile.mkdtemp(prefix="llm-checkpoint-"))
    return df.checkpoint(eager=True)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def words(text: Column) -> Column:
    """The words of a text as an array; empty for a null or blank text."""
    trimmed = F.trim(F.coalesce(text, F.lit("")), F.lit(BLANKS))
    return F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, r"[ \t-\r]+"))


def word_count(text: Column) -> Column:
    trimmed = F.trim(F.coalesce(text, F.lit("")), F.lit(BLANKS))
    return F.when(trimmed == "", F.lit(0)).otherwise(F.size(F.split(trimmed, r"[ \t-\r]+"))).cast("long")


def total(values: Column, kind: str = "long") -> Column:
    return F.aggregate(values, F.lit(0).cast(kind), lambda a, x: a + x)


def row_key(*cols: Column) -> list[Column]:
    """Two 64-bit hashes of the columns: rows that agree in all of them share a key, others do not."""
    return [F.xxhash64(*cols, F.lit(17)).alias("__k1"), F.xxhash64(F.lit(29), *cols).alias("__k2")]


def unit_hash(*cols: Column) -> Column:
    """A number in [0, 1) that depends on the columns only."""
    return F.pmod(F.xxhash64(*cols), F.lit(1 << 30)) / F.lit(float(1 << 30))


def fence(df: DataFrame, **cols: Column) -> DataFrame:
    """Adds columns that later filters and projections read but never inline.

    Predicates are pushed through projections by substitution, so that a filter on a costly column can end with that column's
    expression inside each lambda that reads it. They aren't pushed through a generator.
    """
    return df.select("*", F.inline(F.array(F.struct(*(c.alias(k) for k, c in cols.items())))))


def let(value: Column, body) -> Column:
    """``body`` of a name for ``value``: an expression that lambdas read is evaluated once, not once for each element."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def running(values: Column, fold, block: int = 64) -> Column:
    """Inclusive running ``fold`` of an array, in blocks, so that long arrays don't cost the square of their length.

    ``fold`` maps an array to a value and must give its identity on an empty one.
    """

    def blocks(v):
        n = F.ceil(F.size(v) / block).cast("int")
        return F.when(n > 0, F.transform(F.sequence(F.lit(0), n - 1), lambda b: F.slice(v, b * block + 1, F.lit(block))))

    def inside(head, blk):
        return F.transform(blk, lambda _, i: fold(F.concat(F.array(head), F.slice(blk, F.lit(1), i + 1))))

    def whole(cut):
        return let(F.transform(cut, fold), lambda sums: F.flatten(F.transform(cut, lambda blk, b: let(fold(F.slice(sums, F.lit(1), b)), lambda head: inside(head, blk)))))

    return F.coalesce(let(let(values, blocks), whole), F.array().cast("array<long>"))


def ship(module: str) -> None:
    """Functions of the module travel to Python workers by value: executors needn't have this package on their path."""
    cloudpickle.register_pickle_by_value(sys.modules[module])


#: Rows in an Arrow batch between the JVM and Python: texts and sets are kilobytes long, and both sides hold a batch whole.
BATCH_ROWS = 1_024


def small_batches(spark: SparkSession) -> None:
    """Keep Arrow batches to ``BATCH_ROWS`` rows for the session (a run-time setting; a smaller one stays)."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(name))
    if now <= 0 or now > BATCH_ROWS:
        spark.conf.set(name, str(BATCH_ROWS))


def guarded(docs: DataFrame, work, *names: str) -> DataFrame:
    """``work`` on ``docs`` under plain column names, so that no input column clashes with an inner one; its result has ``docs``' names.

    ``work`` gets the renamed frame and the new names of ``names``, and must keep the columns in order.
    """
    plain = docs.toDF(*(f"c{i}" for i in range(len(docs.columns))))
    return work(plain, *(f"c{docs.columns.index(n)}" for n in names)).toDF(*docs.columns)
