"""Streams: sorted runs from micro-batches, their compaction, windows with watermarks, and duplicates within a watermark."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.sorting import range_sort, spec
from ..sources.tables import load, shared_folder

EVENT = spec("value", "event_id")
SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double"


def as_files(spark: SparkSession, sf_dir: str, files: int = 5, again: int | None = None) -> str:
    """Events as a folder of ordered files; ``again`` replays one of them. Event times become instants in UTC."""
    path = f"{shared_folder(spark)}/events"
    e = load(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")
    n = e.count()
    e = e.withColumn("part", F.floor(F.col("event_id") * files / F.lit(n)))
    e.repartitionByRange(files, "part").drop("part").write.mode("overwrite").parquet(path)
    if again is not None:
        e.where(F.col("part") == again).drop("part").coalesce(1).write.mode("append").parquet(path)
    return path


def _drain(stream: DataFrame, each: Callable[[DataFrame, int], None], where: str, mode: str = "append") -> None:
    q = stream.writeStream.outputMode(mode).foreachBatch(each).option("checkpointLocation", f"{where}/checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()


def form_runs(spark: SparkSession, source: str, out: str, per_trigger: int = 1) -> None:
    """Each micro-batch becomes one sorted run. A batch written twice replaces itself."""

    def write(batch: DataFrame, number: int) -> None:
        run = range_sort(batch, EVENT).drop("page_id", "slot").withColumnRenamed("global_rank", "pos")
        run.repartitionByRange("pos").sortWithinPartitions("pos").write.mode("overwrite").parquet(f"{out}/runs/run={number}")

    _drain(spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", per_trigger).parquet(source), write, f"{out}/form")


def compact(spark: SparkSession, out: str, fan_in: int = 2) -> DataFrame:
    """One merging pass over the runs, ``fan_in`` at a time; ranges are cut across runs, so that no task holds a whole run."""
    d = spark.read.parquet(f"{out}/runs").drop("pos").withColumn("run", F.floor(F.col("run") / fan_in).cast("int"))
    d = range_sort(d, [*spec("run"), *EVENT]).drop("page_id", "slot")
    first = d.groupBy("run").agg(F.min("global_rank").alias("first"))  # one row a run
    return d.join(F.broadcast(first), "run").withColumn("pos", F.col("global_rank") - F.col("first") + 1).drop("global_rank", "first")


def run_formation(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = shared_folder(spark)
    form_runs(spark, as_files(spark, sf_dir), out)
    return range_sort(spark.read.parquet(f"{out}/runs").select("event_id", "value"), EVENT).select("event_id", "global_rank")


def compaction(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = shared_folder(spark)
    form_runs(spark, as_files(spark, sf_dir), out)
    d = compact(spark, out)
    # runs are named by micro-batches; what holds for any batching: every run sorted, nothing lost
    w = Window.partitionBy("run").orderBy("pos")
    return d.withColumn("was", F.lag("value").over(w)).agg(F.count("*").alias("n"), F.count_if(F.col("was") > F.col("value")).alias("descents"))


def _windowed(spark: SparkSession, sf_dir: str, group) -> DataFrame:
    source, out = as_files(spark, sf_dir), shared_folder(spark)
    s = spark.readStream.schema(SCHEMA).parquet(source).withWatermark("ts", "1 hour").groupBy(group.alias("w"), "event_type").agg(F.count("*").alias("n"))
    _drain(s.select(F.unix_timestamp("w.start").alias("start"), F.unix_timestamp("w.end").alias("finish"), "event_type", "n"), lambda b, i: b.write.mode("overwrite").parquet(f"{out}/result"), out, "complete")
    return spark.read.parquet(f"{out}/result")


def tumbling(spark, sf_dir):
    return _windowed(spark, sf_dir, F.window("ts", "1 hour"))


def sliding(spark, sf_dir):
    return _windowed(spark, sf_dir, F.window("ts", "2 hours", "1 hour"))


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions of a user: events less than half an hour apart."""
    source, out = as_files(spark, sf_dir), shared_folder(spark)
    s = spark.readStream.schema(SCHEMA).parquet(source).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("n"))
    _drain(s.select("user_id", F.unix_timestamp("w.start").alias("start"), F.unix_timestamp("w.end").alias("finish"), "n"), lambda b, i: b.write.mode("overwrite").parquet(f"{out}/result"), out, "complete")
    return spark.read.parquet(f"{out}/result")


def join_streams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Interval join of two streams: purchases and the errors of the same user within the next hours; watermarks bound the state."""
    source, out = as_files(spark, sf_dir), shared_folder(spark)

    def side(kind: str, name: str) -> DataFrame:
        s = spark.readStream.schema(SCHEMA).parquet(source).where(F.col("event_type") == kind)
        return s.select(F.col("user_id").alias(f"{name}_user"), F.col("event_id").alias(name), F.col("ts").alias(f"{name}_ts")).withWatermark(f"{name}_ts", "1 hour")

    a, b = side("purchase", "bought"), side("error", "failed")
    near = (F.col("bought_user") == F.col("failed_user")) & (F.col("failed_ts") >= F.col("bought_ts")) & (F.col("failed_ts") <= F.col("bought_ts") + F.expr("interval 6 hours"))
    _drain(a.join(b, near).select("bought", "failed"), lambda b, i: b.write.mode("overwrite").parquet(f"{out}/result/batch={i}"), out)
    return spark.read.schema("bought long, failed long").parquet(f"{out}/result/batch=*")


def dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A replayed file adds nothing while the watermark still holds its keys."""
    source, out = as_files(spark, sf_dir, again=3), shared_folder(spark)
    s = spark.readStream.schema(SCHEMA).parquet(source).withWatermark("ts", "3650 days").dropDuplicatesWithinWatermark(["event_id"])
    _drain(s, lambda b, i: b.write.mode("overwrite").parquet(f"{out}/result/batch={i}"), out)
    return spark.read.parquet(f"{out}/result").agg(F.count("*").alias("n"), F.count_distinct("event_id").alias("ids"))


def join_static(spark: SparkSession, sf_dir: str) -> DataFrame:
    source, out = as_files(spark, sf_dir), shared_folder(spark)
    c = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    s = spark.readStream.schema(SCHEMA).parquet(source).join(c, "user_id").groupBy("c_mktsegment").agg(F.count("*").alias("n"))
    _drain(s, lambda b, i: b.write.mode("overwrite").parquet(f"{out}/result"), out, "complete")
    return spark.read.parquet(f"{out}/result")


def registered() -> dict[str, tuple[Callable, str | None]]:
    hour = "CAST(epoch(date_trunc('hour', ts)) AS BIGINT)"
    return {
        "stream_run_formation": (run_formation, "SELECT event_id, row_number() OVER (ORDER BY value, event_id) AS global_rank FROM events"),
        "stream_compaction": (compaction, "SELECT count(*) AS n, CAST(0 AS BIGINT) AS descents FROM events"),
        "stream_tumbling": (tumbling, f"SELECT {hour} AS start, {hour} + 3600 AS finish, event_type, count(*) AS n FROM events GROUP BY ALL"),
        "stream_sliding": (sliding, f"SELECT {hour} - o * 3600 AS start, {hour} - o * 3600 + 7200 AS finish, event_type, count(*) AS n FROM events, range(2) t(o) GROUP BY ALL"),
        "stream_session": (sessions, "SELECT user_id, CAST(min(floor(epoch(ts))) AS BIGINT) AS start, CAST(max(floor(epoch(ts))) AS BIGINT) + 1800 AS finish, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s"),
        "stream_join_interval": (join_streams, "SELECT a.event_id AS bought, b.event_id AS failed FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 6 HOUR WHERE a.event_type = 'purchase' AND b.event_type = 'error'"),
        "stream_dedup": (dedup, "SELECT count(*) AS n, count(*) AS ids FROM events"),
        "stream_join_static": (join_static, "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY ALL"),
    }
