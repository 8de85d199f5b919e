"""Mixing sources to target weights by capped water-filling (DataFrame functions only).

Every source gets a share of the word budget in proportion to its weight; a source whose share passes
`cap` times its own words is clamped there and the excess is shared again by weight among the others.
Sorted by cap per unit of weight, the clamped sources are a prefix, so the fixed point is found with two
running sums instead of rounds. A target then becomes whole repetitions of all documents plus one
fractional repetition: a seeded hash orders the documents of a source and a prefix of that order, ended
where the words come nearest to the target, is taken once more.

The prefix end is found in two steps that never bring a source into one task: words are summed for
(source, hash bucket), a running sum over the bounded buckets finds the bucket that holds the end, and only
that bucket's rows are ordered.

Defined results: null text has size 0; null source is a source of its own, last in order; a source of size 0
has target 0; documents of equal id hash alike and enter together; an empty table gives no rows; columns
beside id, text and source do not matter.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import stash, word_count

#: Hash buckets of a source: 2^10 sums for each source meet in one window, whatever the number of documents.
BUCKET_SHIFT = 50
WEIGHTS = (5, 2, 1)


def order_hash(doc_id: Column, seed: int) -> Column:
    """60 bits of MD5 over the id and seed; any engine can repeat it."""
    return F.conv(F.substring(F.md5(F.concat(F.coalesce(doc_id.cast("string"), F.lit("")), F.lit(f":{seed}"))), 1, 15), 16, 10).cast("long")


def water_fill(sources: DataFrame, budget: float, cap: float, weights=WEIGHTS) -> DataFrame:
    """(source, source_size) -> the same with weight and target; one row per source, so the window is small."""
    everyone = Window.partitionBy(F.lit(0))
    by_name = everyone.orderBy(F.col("source").asc_nulls_last())
    ranked = sources.withColumn(
        "weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.row_number().over(by_name) - 1) % len(weights) + 1).cast("int"))
    ).withColumn("limit", F.col("source_size") * F.lit(float(cap)))
    before = everyone.orderBy(F.col("limit") / F.col("weight"), F.col("source").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    summed = ranked.select(
        "*",
        (F.sum("source_size").over(everyone) * F.lit(float(budget)) - F.coalesce(F.sum("limit").over(before), F.lit(0.0))).alias("left_words"),
        (F.sum("weight").over(everyone) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))).alias("left_weight"),
    ).withColumn("clamped", F.col("left_words") * F.col("weight") > F.col("limit") * F.col("left_weight"))
    level = F.min(F.when(~F.col("clamped"), F.struct(-F.col("left_weight"), F.col("left_words") / F.col("left_weight")))).over(everyone)
    target = F.when(F.col("clamped"), F.col("limit")).otherwise(level["col2"] * F.col("weight"))
    return summed.select("source", "source_size", "weight", target.alias("target"))


def repetition_plan(docs: DataFrame, budget=1.5, cap=2.0, weights=WEIGHTS, seed=20, doc_id="doc_id", text="text", source="source") -> tuple[DataFrame, DataFrame]:
    """(rows of id, source, size and hash; one row per source with target, whole repetitions and where the last one ends)."""
    sized = stash(
        docs.select(F.col(doc_id).alias("doc_id"), F.col(source).alias("source"), word_count(F.col(text)).alias("size"), order_hash(F.col(doc_id), seed).alias("h")),
        "mix-sizes",
    )
    targets = water_fill(sized.groupBy("source").agg(F.sum("size").alias("source_size")), budget, cap, weights)
    targets = targets.withColumn("whole", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long"))
    targets = stash(targets.withColumn("extra", F.col("target") - F.col("whole") * F.col("source_size")), "mix-targets")

    bucket = F.shiftright(F.col("h"), BUCKET_SHIFT).alias("bucket")
    buckets = sized.groupBy("source", bucket).agg(F.sum("size").alias("words"))
    running = Window.partitionBy("source").orderBy("bucket")
    ended = (
        buckets.withColumn("upto", F.sum("words").over(running))
        .withColumnRenamed("source", "b_source")
        .join(targets.select("source", "extra"), F.col("b_source").eqNullSafe(F.col("source")))
        .filter((F.col("upto") >= F.col("extra")) & (F.col("upto") - F.col("words") < F.col("extra")))
        .groupBy("source")
        .agg(F.min(F.struct("bucket", (F.col("upto") - F.col("words")).alias("before"), "extra")).alias("e"))
        .select(F.col("source").alias("e_source"), "e.*")
    )
    inside = sized.join(ended, F.col("source").eqNullSafe(F.col("e_source")) & (F.shiftright(F.col("h"), BUCKET_SHIFT) == F.col("bucket")))
    grouped = inside.groupBy("source", "h", "doc_id", "before", "extra").agg(F.sum("size").alias("words"))
    upto = F.sum("words").over(Window.partitionBy("source").orderBy("h", "doc_id"))
    cut = (
        grouped.withColumn("upto", F.col("before") + upto)
        .filter(2 * F.col("upto") - F.col("words") <= 2 * F.col("extra"))
        .groupBy("source")
        .agg(F.max(F.struct("h", "doc_id")).alias("cut"))
        .select(F.col("source").alias("c_source"), "cut")
    )
    start = ended.select(F.col("e_source"), F.shiftleft(F.col("bucket"), BUCKET_SHIFT).alias("floor_h"))
    plan = (
        targets.join(start, F.col("source").eqNullSafe(F.col("e_source")), "left")
        .join(cut, F.col("source").eqNullSafe(F.col("c_source")), "left")
        .select("source", "source_size", "weight", "target", "whole", "floor_h", F.col("cut.h").alias("cut_h"), F.col("cut.doc_id").alias("cut_id"))
    )
    return sized, stash(plan, "mix-plan")


def repeats(h: Column, doc_id: Column) -> Column:
    """Times that a document is taken, from its plan row: all before the end bucket, and in it those up to the cut."""
    more = (h < F.col("floor_h")) | (h < F.col("cut_h")) | ((h == F.col("cut_h")) & (doc_id <= F.col("cut_id")))
    return F.col("whole") + F.when(F.coalesce(more, F.lit(False)), 1).otherwise(0)


def mix(docs: DataFrame, **options) -> DataFrame:
    """Per document: doc_id, size, source, source_size, target, times."""
    sized, plan = repetition_plan(docs, **options)
    plan = plan.withColumnRenamed("source", "p_source")
    return sized.join(plan, F.col("source").eqNullSafe(F.col("p_source"))).select(
        "doc_id", "source", "size", "source_size", "target", repeats(F.col("h"), F.col("doc_id")).alias("times")
    )


def mixed_rows(docs: DataFrame, seed=20, **options) -> DataFrame:
    """The documents themselves, each repeated as often as the mix takes it, with their columns as they were."""
    _, plan = repetition_plan(docs.select("doc_id", "text", "source"), seed=seed, **options)
    plan = plan.withColumnRenamed("source", "p_source")
    rows = docs.select("doc_id", "source", F.struct(*docs.columns).alias("whole_row"))
    times = repeats(order_hash(F.col("doc_id"), seed), F.col("doc_id"))
    joined = rows.join(plan, F.col("source").eqNullSafe(F.col("p_source")))
    return joined.select("whole_row", F.explode(F.array_repeat(F.lit(0), times.cast("int")))).select("whole_row.*")
