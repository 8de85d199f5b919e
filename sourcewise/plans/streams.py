"""Registered runs of the streaming twins over files cut from the tables; batch results on the same rows are the oracles."""

from __future__ import annotations

import time
import uuid

from pyspark.sql import functions as F

from ..sources import io
from ..streaming import twins as T
from .relational import scratch
from .workbench import Workbench
from .workloads import query

EVENTS = "event_id BIGINT, ts TIMESTAMP_NTZ, user_id BIGINT, event_type STRING, value DOUBLE, props STRING"


#: Events in a file, about; a stream holds a file's rows beside those its watermark keeps open.
FILE_ROWS = 1_000_000


def in_order(w: Workbench, folder: str) -> str:
    """A folder whose part files a stream reads by number: one second is put between their times, by which file sources order them."""
    at, store = T._folder(w.spark, folder)
    parts = sorted(str(f.getPath()) for f in store.listStatus(at) if f.getPath().getName().startswith("part-"))
    newest = int(time.time() * 1000)
    path = w.spark._jvm.org.apache.hadoop.fs.Path
    for i, part in enumerate(parts):
        store.setTimes(path(part), newest - (len(parts) - i) * 1000, -1)
    times = [store.getFileStatus(path(part)).getModificationTime() for part in parts]
    if any(a >= b for a, b in zip(times, times[1:], strict=False)):
        raise ValueError(f"the store of {folder} keeps no times of files, so a stream may read them out of order and drop rows as late")
    return folder


def event_files(w: Workbench) -> str:
    """The events as files of some days or less each, which streams read in time order: a later file read first would make the rows of an earlier one late."""
    events = w.table("events")
    folder = scratch(w, f"events-{uuid.uuid4().hex}")
    io.write_any(events.repartitionByRange(max(3, -(-events.count() // FILE_ROWS)), "ts").sortWithinPartitions("ts"), "parquet", folder)
    return in_order(w, folder)


def drained(w: Workbench, stream, mode: str):
    """What a stream has given at its end. Appended rows go to files; complete results, which are small, to the driver's memory."""
    name = f"sourcewise_{uuid.uuid4().hex}"
    if mode == "append":
        out = scratch(w, f"out-{name}")
        T.start(stream, "parquet", mode, scratch(w, name), path=out).awaitTermination()
        return w.spark.read.schema(stream.schema).parquet(out)
    run = T.start(stream, "memory", mode, scratch(w, name), name=name)
    run.awaitTermination()
    return w.spark.table(name)


query("stream_latency_tumbling", "SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS start, event_type, round(sum(value), 4) AS sum_ms, count(*) AS n FROM events GROUP BY 1, 2")(
    lambda w: drained(w, T.latency_windows(T.files(w.spark, event_files(w), EVENTS)), "complete").select("start", "event_type", F.round("sum_ms", 4).alias("sum_ms"), "n")
)
query("stream_latency_sliding", "SELECT CAST(start AS TIMESTAMP) AS start, event_type, round(sum(value), 4) AS sum_ms, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS start, event_type, value FROM events) GROUP BY 1, 2")(
    lambda w: drained(w, T.latency_windows(T.files(w.spark, event_files(w), EVENTS), "1 day", "12 hours"), "complete").select("start", "event_type", F.round("sum_ms", 4).alias("sum_ms"), "n")
)
query("session_latency")(lambda w: drained(w, T.sessions(T.files(w.spark, event_files(w), EVENTS)), "append"))
query("stream_dedup", "SELECT event_id, event_type FROM events")(lambda w: drained(w, T.without_repeats(T.files(w.spark, event_files(w), EVENTS)), "append").select("event_id", "event_type"))
query("stream_answers_in_time", "SELECT a.event_id AS query_id, b.event_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE WHERE a.event_type = 'view' AND b.event_type = 'click'")(lambda w: (lambda f: drained(w, T.answers_in_time(T.files(w.spark, f, EVENTS).filter("event_type = 'view'"), T.files(w.spark, f, EVENTS).filter("event_type = 'click'")), "append").select("query_id", "event_id"))(event_files(w)))


@query("stream_count_windows", "SELECT w AS window_id, count(*) AS n FROM (SELECT unnest(range((seq - 1) // 1000 - 5, (seq - 1) // 1000 + 1)) AS w FROM (SELECT row_number() OVER (ORDER BY o_orderdate, o_orderkey) AS seq FROM orders)) GROUP BY w")
def _count_windows(w: Workbench):
    folder = scratch(w, f"log-{uuid.uuid4().hex}")
    io.write_any(w.log.select("seq", "pattern").repartitionByRange(3, "seq"), "parquet", folder)
    return drained(w, T.count_windows(T.files(w.spark, folder, "seq BIGINT, pattern INT"), 6000, 1000), "complete")


@query("stream_query_list", "SELECT o_custkey AS qid, count(*) AS freq FROM orders GROUP BY o_custkey")
def _query_list(w: Workbench):
    folder, out = scratch(w, f"posed-{uuid.uuid4().hex}"), scratch(w, f"list-{uuid.uuid4().hex}")
    io.write_any(w.table("orders").select(F.col("o_custkey").alias("qid")).repartition(3), "parquet", folder)
    T.query_list_upkeep(T.files(w.spark, folder, "qid BIGINT"), out, scratch(w, f"cp-{uuid.uuid4().hex}")).awaitTermination()
    return T.query_list_of(w.spark, out)


@query("stream_access_counters", "SELECT p_type AS class_key, count(*) AS accesses FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_type")
def _counters(w: Workbench):
    folder = scratch(w, f"acc-{uuid.uuid4().hex}")
    io.write_any(w.table("lineitem").select(F.col("l_partkey").alias("title")).repartition(3), "parquet", folder)
    return drained(w, T.access_counters(T.files(w.spark, folder, "title BIGINT"), w.table("part").select(F.col("p_partkey").alias("title"), F.col("p_type").alias("class_key"))), "complete")


@query("stream_upkeep", "SELECT (seq - 1) // s AS shift_id, count(*) AS n, CAST(sum(seq) AS BIGINT) AS seqs FROM (SELECT row_number() OVER (ORDER BY o_orderdate, o_orderkey) AS seq FROM orders), (SELECT count(*) AS total, greatest(count(*) // 15, 1) AS s FROM orders) WHERE (seq - 1) // s < total // s GROUP BY 1")
def _upkeep(w: Workbench):
    """Cycles of fifteenths of the log, whose files cut through shifts; each writes what it saw under its shift."""
    folder, out = scratch(w, f"log-{uuid.uuid4().hex}"), scratch(w, f"cycles-{uuid.uuid4().hex}")
    io.write_any(w.log.select("seq").repartitionByRange(4, "seq"), "parquet", folder)
    shift = max(w.log.count() // 15, 1)
    cycle = lambda rows, s: io.write_any(rows.agg(F.lit(s).cast("long").alias("shift_id"), F.count(F.lit(1)).alias("n"), F.sum("seq").alias("seqs")), "parquet", f"{out}/at={s}")
    T.upkeep(T.files(w.spark, folder, "seq BIGINT"), shift, cycle, scratch(w, f"state-{uuid.uuid4().hex}"), scratch(w, f"cp-{uuid.uuid4().hex}")).awaitTermination()
    return w.spark.read.parquet(out).select("shift_id", "n", "seqs")
