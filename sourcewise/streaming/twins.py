"""Structured Streaming twins of log ingest, latency refresh, windows, upkeep and interval joins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.io import write_any


def files(spark: SparkSession, folder: str, schema: str, per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(folder)


def start(stream: DataFrame, sink: str, mode: str, checkpoint: str, name: str | None = None, each: Callable | None = None, path: str | None = None):
    """Run over what is available: memory, parquet or a function of each batch as sink."""
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    if each is not None:
        return writer.foreachBatch(each).start()
    if sink == "memory":
        return writer.format("memory").queryName(name).start()
    return writer.format(sink).start(path)


def latency_windows(events: DataFrame, window: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Mean latency by event type in tumbling or sliding windows; rows behind the watermark are dropped."""
    e = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return e.groupBy(w.alias("w"), "event_type").agg(F.sum("value").alias("sum_ms"), F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "sum_ms", "n")


def sessions(events: DataFrame, gap: str = "2 hours", late: str = "1 hour") -> DataFrame:
    e = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    return e.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def count_windows(log: DataFrame, size: int, shift: int) -> DataFrame:
    """Sliding windows over seq: half-open time windows on seq - 1 seconds."""
    at = F.timestamp_seconds(F.col("seq") - 1)
    w = F.window(at, f"{size} seconds", f"{shift} seconds")
    return log.groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("n")).select((F.unix_timestamp("w.start") / shift).cast("long").alias("window_id"), "n")


def access_counters(log: DataFrame, classes: DataFrame) -> DataFrame:
    """Accesses by class path since the stream began; `classes` (static) is (title, class_key)."""
    return log.join(F.broadcast(classes), "title").groupBy("class_key").agg(F.count(F.lit(1)).alias("accesses"))


def without_repeats(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def answers_in_time(posed: DataFrame, answers: DataFrame, within: str = "10 minutes", late: str = "1 hour") -> DataFrame:
    """Queries with the source answers that came within a bound of being posed."""
    a = posed.select(F.col("event_id").alias("query_id"), F.col("user_id").alias("q_user"), F.col("ts").cast("timestamp").alias("q_ts")).withWatermark("q_ts", late)
    b = answers.select("event_id", "user_id", F.col("ts").cast("timestamp").alias("a_ts")).withWatermark("a_ts", late)
    return a.join(b, (F.col("q_user") == F.col("user_id")) & (F.col("a_ts") > F.col("q_ts")) & (F.col("a_ts") <= F.col("q_ts") + F.expr(f"INTERVAL {within}")))


def query_list_upkeep(log: DataFrame, folder: str, checkpoint: str):
    """Add each batch's query frequencies to a stored list; a batch id that was merged before is not merged again."""

    def merge(batch: DataFrame, batch_id: int) -> None:
        write_any(batch.groupBy("qid").agg(F.count(F.lit(1)).alias("freq")), "parquet", f"{folder}/batch={batch_id}")

    return start(log, "foreachBatch", "append", checkpoint, each=merge)


def query_list_of(spark: SparkSession, folder: str) -> DataFrame:
    return spark.read.parquet(folder).groupBy("qid").agg(F.sum("freq").alias("freq"))


def _folder(spark: SparkSession, path: str):
    hadoop = spark._jvm.org.apache.hadoop.fs.Path(path)
    return hadoop, hadoop.getFileSystem(spark._jsc.hadoopConfiguration())


def written(spark: SparkSession, path: str) -> bool:
    """Whether a table was written there to its end."""
    at, files_ = _folder(spark, f"{path}/_SUCCESS")
    return files_.exists(at)


def finished(spark: SparkSession, state: str) -> int:
    """Last shift whose cycle is marked as done, -1 if none is."""
    at, files_ = _folder(spark, f"{state}/done")
    names = [f.getPath().getName() for f in files_.listStatus(at)] if files_.exists(at) else []
    return max((int(n) for n in names), default=-1)


def upkeep(log: DataFrame, shift: int, cycle: Callable[[DataFrame, int], None], state: str, checkpoint: str):
    """Call `cycle` for each complete shift, in order. All state is in files under `state`, so a restart goes on where the last run stopped.

    Each batch's rows are written under its id with the shift they belong to, once, however often the batch is run; a row whose shift is done already counts as late
    and joins the next one. A shift is complete when as many rows on time are there as it has places; its marker is written after its cycle, so a
    cycle that broke off runs again and should write under its shift id."""

    def each(batch: DataFrame, batch_id: int) -> None:
        spark, last = batch.sparkSession, finished(batch.sparkSession, state)
        own = F.floor((F.col("seq") - 1) / shift).cast("long")
        if not written(spark, f"{state}/rows/batch={batch_id}"):
            write_any(batch.withColumns({"late": own <= last, "shift_id": F.greatest(own, F.lit(last + 1))}), "parquet", f"{state}/rows/batch={batch_id}")
        rows = spark.read.parquet(f"{state}/rows").filter(F.col("shift_id") > last)
        here = {r["shift_id"]: r["n"] for r in rows.filter("not late").groupBy("shift_id").agg(F.count(F.lit(1)).alias("n")).collect()}  # open shifts only
        while here.get(last + 1, 0) >= shift:
            last += 1
            cycle(rows.filter(F.col("shift_id") == last).drop("shift_id", "late", "batch"), last)
            at, files_ = _folder(spark, f"{state}/done/{last}")
            files_.create(at).close()

    return start(log, "foreachBatch", "append", checkpoint, each=each)
