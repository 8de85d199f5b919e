"""Source selection: random, all, fastest, coverage-greedy, residual-greedy and joint utility."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import DEFAULT
from ..functions.masks import lookups, residual


def gather(stats: DataFrame) -> DataFrame:
    """One row for each query with its statistics as an array, in mask order."""
    return stats.groupBy("qid").agg(F.array_sort(F.collect_list(F.struct("mask", "p"))).alias("stats"))


def all_sources(queries: DataFrame, n: int) -> DataFrame:
    sources = queries.sparkSession.range(n).select(F.col("id").cast("int").alias("source_id"))
    return queries.select("qid").crossJoin(F.broadcast(sources)).select("qid", (F.col("source_id") + 1).alias("rank"), "source_id")


def random(queries: DataFrame, n: int, k: int, seed: int = DEFAULT.seed) -> DataFrame:
    """k sources by an arithmetic hash of query and source: no state, same result on any partitioning."""
    draw = (F.col("qid") * 48271 + (F.col("source_id") + 1) * (69621 + seed)) * 16807 % 2147483647
    rank = F.row_number().over(Window.partitionBy("qid").orderBy("draw", "source_id"))
    rows = all_sources(queries, n).select("qid", "source_id", draw.alias("draw"))
    return rows.withColumn("rank", rank).filter(F.col("rank") <= k).select("qid", "rank", "source_id")


def fastest(queries: DataFrame, profile: DataFrame, k: int) -> DataFrame:
    """Sources by learned latency of the query's binding pattern."""
    rank = F.row_number().over(Window.partitionBy("qid").orderBy("mean_ms", "source_id"))
    return queries.select("qid", "pattern").join(profile, "pattern").withColumn("rank", rank).filter(F.col("rank") <= k).select("qid", "rank", "source_id", F.col("mean_ms").alias("ms"))


def by_coverage(stats: DataFrame, k: int) -> DataFrame:
    """Top k by coverage alone."""
    single = stats.filter(F.bit_count("mask") == 1).select("qid", F.log2(F.col("mask").cast("double")).cast("int").alias("source_id"), "p")
    rank = F.row_number().over(Window.partitionBy("qid").orderBy(F.col("p").desc(), "source_id"))
    return single.withColumn("rank", rank).filter(F.col("rank") <= k).select("qid", "rank", "source_id", F.col("p").alias("gain"))


def unrolled(k: int, n: int, offer, stop: str = "k", target: float = 1.0) -> Column:
    """Array of (rank, source_id, gain, utility): k greedy steps folded inside the row, so there is no loop over queries and no shuffle.

    `offer(chosen, s)` gives (utility, gain) of source s after the chosen mask; ties go to the smaller id."""
    begin = F.struct(F.lit(0).cast("long").alias("chosen"), F.lit(0.0).alias("gained"), F.array().cast("array<struct<rank:int,source_id:int,gain:double,utility:double>>").alias("steps"))
    bit_of = lambda s: F.call_function("shiftleft", F.lit(1).cast("long"), s)

    def step(acc: Column, i: Column) -> Column:
        free = F.filter(F.sequence(F.lit(0), F.lit(n - 1)), lambda s: acc["chosen"].bitwiseAND(bit_of(s)) == 0)

        def offered(s: Column) -> Column:
            utility, gain = offer(acc["chosen"], s)
            return F.struct(utility.alias("utility"), (-s).alias("neg"), gain.alias("gain"))

        def taken(best: Column) -> Column:
            go = best.isNotNull()
            if stop == "zero":
                go = go & (best["gain"] > 0)
            elif stop == "target":
                go = go & (acc["gained"] < target)
            added = F.struct(i.alias("rank"), (-best["neg"]).alias("source_id"), best["gain"].alias("gain"), best["utility"].alias("utility"))
            return F.when(go, F.struct(acc["chosen"].bitwiseOR(bit_of(-best["neg"])).alias("chosen"), (acc["gained"] + best["gain"]).alias("gained"), F.concat(acc["steps"], F.array(added)).alias("steps"))).otherwise(acc)

        return F.element_at(F.transform(F.array(F.array_max(F.transform(free, offered))), taken), 1)

    return F.aggregate(F.sequence(F.lit(1), F.lit(k)), begin, step, lambda acc: acc["steps"])


def by_residual(stats: DataFrame, n: int, k: int, stop: str = "k", target: float = 1.0) -> DataFrame:
    """Greedy by residual coverage, ties to the smaller source id."""
    gain = lambda chosen, s: residual(F.col("stats"), chosen, F.call_function("shiftleft", F.lit(1).cast("long"), s))
    steps = unrolled(k, n, lambda chosen, s: (gain(chosen, s), gain(chosen, s)), stop, target)
    return gather(stats).select("qid", F.inline(steps)).select("qid", "rank", "source_id", "gain")


def by_utility(stats: DataFrame, latency: DataFrame, n: int, k: int, gamma: float = DEFAULT.gamma, unit_ms: float = DEFAULT.latency_unit_ms) -> DataFrame:
    """Greedy by residual coverage times gamma to the latency; `latency` is (qid, source_id, ms)."""
    ms = latency.groupBy("qid").agg(F.map_from_entries(F.collect_list(F.struct("source_id", "ms"))).alias("ms"))
    rows = gather(stats).join(ms, "qid")
    discount = lambda s: F.pow(F.lit(gamma), F.coalesce(F.try_element_at("ms", s), F.lit(0.0)) / F.lit(unit_ms))

    def offer(chosen: Column, s: Column) -> tuple[Column, Column]:
        gain = residual(F.col("stats"), chosen, F.call_function("shiftleft", F.lit(1).cast("long"), s))
        return gain * discount(s), gain

    return rows.select("qid", F.inline(unrolled(k, n, offer)))


def plan_masks(plan: DataFrame) -> DataFrame:
    """(qid, plan_mask)."""
    return plan.groupBy("qid").agg(F.bit_or(F.expr("shiftleft(1L, source_id)")).alias("plan_mask"))


def plan_arrays(plan: DataFrame) -> DataFrame:
    return plan.groupBy("qid").agg(F.transform(F.array_sort(F.collect_list(F.struct("rank", "source_id"))), lambda x: x["source_id"]).alias("sources"))


def step_lookups(stats: DataFrame, plan: DataFrame) -> DataFrame:
    """Stored sets that one residual step reads after the plan's sources are chosen, beside the 2^n worst case."""
    rows = gather(stats).join(plan_masks(plan), "qid")
    return rows.select("qid", lookups(F.col("stats"), F.col("plan_mask")).alias("lookups"), F.size("stats").alias("stored"))


