"""Sources: the given tables, round trips through file formats, sorted sinks, and a store of sorted runs."""

from __future__ import annotations

import os
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

NAMES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """A folder that all executors see: below ``spark.checkpoint.dir`` where that is set, a temporary one otherwise (tests)."""
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    return f"{base.rstrip('/')}/{uuid.uuid4().hex}" if base else tempfile.mkdtemp(prefix="pagesort-")


def checkpoint(df: DataFrame) -> DataFrame:
    """Materialise and cut the lineage in the shared folder."""
    sc = df.sparkSession.sparkContext
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(sc.getConf().get("spark.checkpoint.dir") or tempfile.mkdtemp(prefix="pagesort-"))
    return df.checkpoint(eager=True)


class Store:
    """The last level of one sort, as Parquet in the shared folder: a level is deleted once the next one is written from it."""

    def __init__(self):
        self.path = None

    def write(self, df: DataFrame) -> DataFrame:
        """Materialise and cut the lineage. Types that Parquet doesn't hold go to a checkpoint, and then nothing is deleted."""
        kinds = df.schema.simpleString()
        if "void" in kinds or "interval" in kinds:
            return checkpoint(df)
        spark, old = df.sparkSession, self.path
        self.path = f"{shared_folder(spark)}/level"
        df.write.parquet(self.path)
        if old:
            at = spark._jvm.org.apache.hadoop.fs.Path(old)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
        spark._jvm.System.gc()  # shuffle files go when the driver no longer sees their plans
        return spark.read.schema(df.schema).parquet(self.path)


def roundtrip(df: DataFrame, fmt: str, path: str | None = None) -> DataFrame:
    """Write ``df`` and read it back with its own schema, never an inferred one."""
    path = path or f"{shared_folder(df.sparkSession)}/{fmt}"
    options = {"header": "true"} if fmt == "csv" else {}
    df.write.mode("overwrite").options(**options).format(fmt).save(path)
    return df.sparkSession.read.schema(df.schema).options(**options).format(fmt).load(path)


def write_level(runs: DataFrame, path: str, level: int) -> None:
    """One directory for each level and run, rows in run order. A level that is written again replaces itself."""
    runs.repartition("run_id").sortWithinPartitions("run_id", "pos").write.mode("overwrite").partitionBy("run_id").parquet(f"{path}/level={level}")


def read_level(spark: SparkSession, path: str, level: int) -> DataFrame:
    return spark.read.parquet(path).where(F.col("level") == level)


def scan_level(spark: SparkSession, path: str, level: int, fences: DataFrame, key: str, lo, hi) -> DataFrame:
    """Rows with lo <= key <= hi of a stored level: only the directories of runs whose fences reach into that range are read.

    The driver sees the numbers of these runs.
    """
    near = [r.run_id for r in fences.where((F.col("max_key") >= lo) & (F.col("min_key") <= hi)).select("run_id").collect()]
    d = read_level(spark, path, level)
    if not near:
        return d.where(F.lit(False))
    return spark.read.option("basePath", path).schema(d.schema).parquet(*(f"{path}/level={level}/run_id={r}" for r in near)).where(F.col(key).between(lo, hi))


def catalog(runs: DataFrame, key: str, page_rows: int) -> DataFrame:
    """Fences of each run: counts and the least and largest key."""
    return runs.groupBy("run_id").agg(F.count("*").alias("n_records"), F.ceil(F.count("*") / page_rows).cast("long").alias("n_pages"), F.min(key).alias("min_key"), F.max(key).alias("max_key"))


def scan_range(runs: DataFrame, fences: DataFrame, key: str, lo, hi) -> DataFrame:
    """Rows with lo <= key <= hi, from the runs whose fences reach into that range. Fences are one row a run."""
    near = fences.where((F.col("max_key") >= lo) & (F.col("min_key") <= hi)).select("run_id")
    return runs.join(F.broadcast(near), "run_id", "left_semi").where(F.col(key).between(lo, hi))


def drop_folder(path: str) -> None:
    if os.path.isdir(path):
        shutil.rmtree(path, ignore_errors=True)
