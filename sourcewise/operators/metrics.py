"""Measures: precision, estimation error, sizes, answers, irrelevant calls, first tuples, drift, skew."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .select import plan_masks


def precision(plan: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(qid, precision): share of the plan's sources among the k best of the truth plan."""
    hits = plan.filter(F.col("rank") <= k).select("qid", "source_id").join(truth.filter(F.col("rank") <= k).select("qid", "source_id", F.lit(1).alias("hit")), ["qid", "source_id"], "left")
    return hits.groupBy("qid").agg((F.coalesce(F.sum("hit"), F.lit(0)) / F.lit(k)).alias("precision"))


def query_error(estimated: DataFrame, real: DataFrame) -> DataFrame:
    """(qid, error): distance over all source sets of either side for queries that both have."""
    both = estimated.select("qid", "mask", F.col("p").alias("ep")).join(real.select("qid", "mask", F.col("p").alias("rp")), ["qid", "mask"], "full")
    d = F.coalesce("ep", F.lit(0.0)) - F.coalesce("rp", F.lit(0.0))
    return both.groupBy("qid").agg(F.sqrt(F.sum(d * d)).alias("error"), F.count("ep").alias("n_ep"), F.count("rp").alias("n_rp")).filter("n_rp > 0").select("qid", "error")


def estimation_error(estimated: DataFrame, real: DataFrame, queries: DataFrame, posed: bool = True) -> DataFrame:
    """Mean error over the queries, weighted by how often they were posed unless `posed` is off."""
    rows = query_error(estimated, real).join(queries.select("qid", "freq"), "qid")
    w = F.col("freq") if posed else F.lit(1)
    return rows.agg((F.sum(w * F.col("error")) / F.sum(w)).alias("error"), F.count(F.lit(1)).alias("n_queries"))


def class_count(classes: DataFrame) -> DataFrame:
    return classes.agg(F.count(F.lit(1)).alias("n_classes"))


def stats_bytes(overlaps: DataFrame, row_bytes: int = 24) -> DataFrame:
    """Bytes of the stored statistics at a fixed width of a row (class id, mask, share)."""
    return overlaps.agg(F.count(F.lit(1)).alias("n_stats"), (F.count(F.lit(1)) * row_bytes).alias("n_bytes"))


def naive_memory(classes: int, sources: int, stat_bytes: int = 1) -> int:
    return classes * 2**sources * stat_bytes


def plan_answers(plan: DataFrame, exact: DataFrame) -> DataFrame:
    """(qid, answers, all_answers): distinct answers of the plan's sources, from counts by exact set."""
    return exact.join(plan_masks(plan), "qid").groupBy("qid").agg(F.sum(F.when(F.col("mask").bitwiseAND(F.col("plan_mask")) != 0, F.col("n")).otherwise(0)).alias("answers"), F.sum("n").alias("all_answers"))


def distinct_answers(plan: DataFrame, exact: DataFrame) -> DataFrame:
    return plan_answers(plan, exact).agg(F.avg("answers").alias("mean_answers"), F.count(F.lit(1)).alias("n_queries"))


def plan_coverage(plan: DataFrame, exact: DataFrame) -> DataFrame:
    return plan_answers(plan, exact).agg(F.avg(F.col("answers") / F.col("all_answers")).alias("coverage"), F.count(F.lit(1)).alias("n_queries"))


def irrelevant_rate(plan: DataFrame, overlap: DataFrame) -> DataFrame:
    """Share of first calls whose source has no answer; `overlap` holds inclusive counts, queries without answers are left out."""
    first = plan.filter("rank = 1").select("qid", F.expr("shiftleft(1L, source_id)").alias("mask"))
    answered = overlap.select("qid").distinct()
    rows = first.join(answered, "qid").join(overlap, ["qid", "mask"], "left")
    return rows.agg(F.avg(F.when(F.coalesce("n", F.lit(0)) == 0, 1.0).otherwise(0.0)).alias("irrelevant"), F.count(F.lit(1)).alias("n_calls"))


def time_to_first(arrived: DataFrame, count: int, mode: str = "parallel") -> DataFrame:
    """(qid, ms): arrival of the count-th distinct tuple, or of the last one where there are fewer.

    `arrived` is (qid, rank, tuple_key, ms); in `sequential` mode a source is called when the one before it has answered."""
    rows = arrived
    if mode == "sequential":
        calls = arrived.groupBy("qid", "rank").agg(F.max("ms").alias("took"))
        before = F.coalesce(F.sum("took").over(Window.partitionBy("qid").orderBy("rank").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
        rows = arrived.join(calls.select("qid", "rank", before.alias("before")), ["qid", "rank"]).withColumn("ms", F.col("ms") + F.col("before"))
    first = rows.groupBy("qid", "tuple_key").agg(F.min("ms").alias("ms"))
    place = F.row_number().over(Window.partitionBy("qid").orderBy("ms", "tuple_key"))
    return first.withColumn("place", place).filter(F.col("place") <= count).groupBy("qid").agg(F.max("ms").alias("ms"), F.count(F.lit(1)).alias("n"))


def class_drift(old: DataFrame, new: DataFrame) -> DataFrame:
    """Share of the newer classes that the older set had, and the rest."""
    rows = new.select("class_key").join(old.select("class_key", F.lit(1).alias("was")), "class_key", "left")
    return rows.agg(F.count(F.lit(1)).alias("n_new"), F.sum(F.coalesce("was", F.lit(0))).alias("n_kept"), (F.sum(F.coalesce("was", F.lit(0))) / F.count(F.lit(1))).alias("kept_share"))


def skew(queries: DataFrame, share: float = 0.1) -> DataFrame:
    """Share of posed queries taken by the most asked part of the distinct ones."""
    # queries of one frequency are alike, so counts by frequency are ranked and not the queries
    by = queries.groupBy("freq").agg(F.count(F.lit(1)).alias("n"))
    ranked = by.withColumns({"before": F.sum("n").over(Window.orderBy(F.col("freq").desc())) - F.col("n"), "all_": F.sum("n").over(Window.partitionBy(F.lit(0)))})
    taken = F.greatest(F.least(F.floor(F.col("all_") * share) - F.col("before"), F.col("n")), F.lit(0))
    return ranked.agg((F.sum(taken * F.col("freq")) / F.sum(F.col("n") * F.col("freq"))).alias("top_share"), F.sum("n").alias("n_distinct"), F.sum(F.col("n") * F.col("freq")).alias("n_posed"))


def latency_summary(samples: DataFrame) -> DataFrame:
    """Variance between patterns' means over variance within patterns, by source."""
    by = samples.groupBy("source_id", "pattern").agg(F.avg("ms").alias("m"), F.var_pop("ms").alias("v"))
    return by.groupBy("source_id").agg(F.var_pop("m").alias("between_var"), F.avg("v").alias("within_var"))


def learning_cost(queries: DataFrame, candidates: DataFrame, mapped: DataFrame) -> DataFrame:
    """Counters of one learning run: queries scanned, candidate class rows counted, mappings produced."""
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    return count(queries, "n_queries").crossJoin(count(candidates, "n_candidates")).crossJoin(count(mapped, "n_mappings"))
