"""Registered queries against their SQL twins on the smallest tables, and the registry itself."""

from __future__ import annotations

import os
import threading
from pathlib import Path

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from sourcewise import registry
from sourcewise.plans import streams, workloads

DIR = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
QUICK = (
    "catalog_masks query_log query_list query_overlap exclusive_counts query_stats pairwise_distance frequent_levelwise class_overlap_levelwise map_queries estimate_stats estimation_error "
    "latency_profile latency_lookup plan_coverage_greedy plan_residual_greedy plan_utility_g090 distinct_answers irrelevant_rate update_compare update_children window_counts lateral_submasks stream_count_windows"
).split()


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{DIR}/{t}.parquet'")
    return c


def plain(rows):
    show = lambda x: "" if x is None else f"{round(float(x), 6) + 0.0:.6f}" if isinstance(x, int | float) and not isinstance(x, bool) else str(x)
    return sorted(tuple(show(x) for x in r) for r in rows)


@pytest.mark.parametrize("name", QUICK)
def test_matches_sql(spark, duck, name):
    df = registry.QUERIES[name](spark, DIR)
    names = sorted(df.columns)
    got = plain([tuple(r[n] for n in names) for r in df.collect()])
    found = duck.execute(registry.ORACLE_SQL[name])
    at = {d[0]: i for i, d in enumerate(found.description)}
    assert sorted(at) == names
    assert got == plain([tuple(r[at[n]] for n in names) for r in found.fetchall()])


def test_entry_and_registry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_upkeep_error_runs_to_the_published_end():
    found = workloads.stretches(6000, 1000, 13200)
    assert found[0] == (6000, 7000) and found[-1] == (13000, 13200) and len(found) == 8
    assert all(a[1] == b[0] for a, b in zip(found, found[1:], strict=False))


def test_window_error_measures_each_fifth_of_a_shift(spark, monkeypatch):
    posed = spark.range(1, 151).selectExpr("id AS seq", "id % 7 AS qid")
    asked = lambda w, lo, hi: posed.filter(f"seq > {lo} AND seq <= {hi}").groupBy("qid").count()
    for at, name, value in (
        (workloads, "drift_table", lambda w: (None, posed.select("qid"), posed, None)), (workloads, "between", asked), (workloads, "scaled", lambda w, *marks: [m // 100 for m in marks]), (workloads.io, "checkpointed", lambda df: df),
        (workloads.M, "learn", lambda *a: dict.fromkeys(("classes", "overlaps", "tightness"))), (workloads.M, "update", lambda state, *a, **b: state),
        (workloads.E, "map_queries", lambda queries, classes: queries), (workloads.E, "estimate_stats", lambda mapped, *a: mapped), (workloads.A, "query_error", lambda found, real: found.selectExpr("qid", "0.5D AS error")),
    ):
        monkeypatch.setattr(at, name, value)
    w = type("W", (), {"spark": spark})()
    rows = workloads._window_error(w).collect()
    assert sorted({r["seq"] for r in rows}) == list(range(60, 132, 2)) and len(rows) == 3 * 36 and {r["error"] for r in rows} == {0.5}


def test_window_error_learns_windows_side_by_side(spark, monkeypatch):
    posed = spark.range(1, 151).selectExpr("id AS seq", "id % 7 AS qid")
    both, windows, updates = threading.Barrier(2, timeout=20), [], []

    def learn(queries, *a):
        both.wait()
        windows.append(queries)
        return dict.fromkeys(("classes", "overlaps", "tightness"))

    def update(state, nxt, *a, **b):
        updates.append(nxt)
        return state

    for at, name, value in (
        (workloads, "drift_table", lambda w: (None, posed.select("qid"), posed, None)), (workloads, "between", lambda w, lo, hi: posed.filter(f"seq > {lo} AND seq <= {hi}").groupBy("qid").count().withColumn("at", F.lit(f"{lo} {hi}"))),
        (workloads, "scaled", lambda w, *marks: [m // 100 for m in marks]), (workloads.io, "checkpointed", lambda df: df), (workloads.M, "learn", learn), (workloads.M, "update", update),
        (workloads.E, "map_queries", lambda queries, classes: queries), (workloads.E, "estimate_stats", lambda mapped, *a: mapped), (workloads.A, "query_error", lambda found, real: found.selectExpr("qid", "0.5D AS error")),
    ):
        monkeypatch.setattr(at, name, value)
    assert len(workloads._window_error(type("W", (), {"spark": spark})()).collect()) == 3 * 36
    at = lambda frames: [df.select("at").first()[0] for df in frames]
    assert sorted(at(windows)) == sorted(f"{x - 60} {x}" for x in range(60, 140, 10)) and at(updates) == [f"{x} {x + 10}" for x in range(60, 130, 10)]


def test_sizes_guessed_for_states_stay_small_along_a_chain_of_updates(spark):
    """Spark's guess multiplied with every update, until planning the last ones of `window_error` took half a minute."""
    w = workloads.bench(spark, DIR)
    _, stats, _, exact = workloads.drift_table(w)
    state, digits = workloads.M.learn(workloads.io.checkpointed(workloads.between(w, 0, 600)), exact, stats), []
    for at in (600, 700):
        state = workloads.M.update(state, workloads.io.checkpointed(workloads.between(w, at, at + 100)), stats, window=600)
        digits.append(max(len(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) for df in state.values()))
    assert max(digits) < 40 and state["classes"].count() > 1


def by_time(folder: str) -> list[str]:
    """Part files of a local folder in the order of their times."""
    at = Path(folder.removeprefix("file://"))
    return [str(p) for p in sorted(at.glob("part-*"), key=lambda p: p.stat().st_mtime_ns)]


def test_streams_read_event_files_in_time_order_whatever_order_they_were_written_in(spark, monkeypatch):
    def backwards(df, fmt, folder, write=streams.io.write_any):
        write(df, fmt, folder)
        for i, part in enumerate(sorted(Path(folder.removeprefix("file://")).glob("part-*"), reverse=True)):
            os.utime(part, (1_700_000_000 + i, 1_700_000_000 + i))

    monkeypatch.setattr(streams.io, "write_any", backwards)
    folders = []
    monkeypatch.setattr(streams, "event_files", lambda w, make=streams.event_files: folders.append(make(w)) or folders[-1])
    assert registry.QUERIES["stream_dedup"](spark, DIR).count() == 1000
    spans = [spark.read.parquet(p).selectExpr("min(ts)", "max(ts)").first() for p in by_time(folders[0])]
    assert len(spans) == 3 and all(a[1] < b[0] for a, b in zip(spans, spans[1:], strict=False))


def test_appended_rows_of_a_stream_go_to_files_and_not_to_the_driver(spark, monkeypatch):
    sinks = []
    monkeypatch.setattr(streams.T, "start", lambda stream, sink, *a, start=streams.T.start, **b: sinks.append(sink) or start(stream, sink, *a, **b))
    assert registry.QUERIES["stream_dedup"](spark, DIR).count() == 1000
    assert sinks == ["parquet"]


def test_event_files_stay_bounded_as_events_grow(spark, monkeypatch):
    monkeypatch.setattr(streams, "FILE_ROWS", 100)
    folder = streams.event_files(workloads.bench(spark, DIR))
    counts = [spark.read.parquet(p).count() for p in by_time(folder)]
    assert sum(counts) == 1000 and len(counts) >= 9 and max(counts) < 250
    spans = [spark.read.parquet(p).selectExpr("min(ts)", "max(ts)").first() for p in by_time(folder)]
    assert all(a[1] < b[0] for a, b in zip(spans, spans[1:], strict=False))
