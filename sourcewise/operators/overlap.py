"""Coverage and overlap statistics of query classes: single pass and level by level, rules, tightness."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import DEFAULT
from ..functions.masks import bits, covers, superset_sum, tightness_weight
from ..sources.io import checkpointed, sent


def members(candidates: DataFrame, queries: DataFrame) -> DataFrame:
    """(class_key, qid, freq) of the queries with answers that belong to each class; `queries` has qid, freq, n_answers."""
    answered = queries.filter("n_answers > 0").select("qid", "freq")
    return candidates.select("qid", "class_key").join(answered, "qid")


def class_weights(member_rows: DataFrame) -> DataFrame:
    return member_rows.groupBy("class_key").agg(F.sum("freq").alias("weight"))


def class_stats(member_rows: DataFrame, stats: DataFrame) -> DataFrame:
    """(class_key, mask, p): mean of the members' statistics weighted by frequency; a set that a member lacks counts zero."""
    sums = member_rows.join(stats, "qid").groupBy("class_key", "mask").agg(F.sum(F.col("freq") * F.col("p")).alias("s"))
    return sums.join(F.broadcast(class_weights(member_rows)), "class_key").select("class_key", "mask", (F.col("s") / F.col("weight")).alias("p"))


def specific_class_stats(member_rows: DataFrame, stats: DataFrame, specific: DataFrame) -> DataFrame:
    """`class_stats` from specific queries only: those that every source answered in full."""
    return class_stats(member_rows.join(specific.filter("is_specific").select("qid"), "qid", "left_semi"), stats)


def learn_naive(member_rows: DataFrame, stats: DataFrame, min_overlap: float, strict: bool = True) -> DataFrame:
    """All sets in one pass, then the threshold; memory grows with classes times 2^sources."""
    return class_stats(member_rows, stats).filter(passes(F.col("p"), min_overlap, strict))


def passes(p: Column, min_overlap: float, strict: bool = True) -> Column:
    """Threshold on shares rounded to nine digits, so that sums in another order pass alike."""
    return F.round(p, 9) > min_overlap if strict else F.round(p, 9) >= min_overlap


def exact_weights(member_rows: DataFrame, exact: DataFrame) -> DataFrame:
    """(class_key, mask, w): share of a class's answers by the exact set of sources that hold them; `exact` is (qid, mask, n).

    The members' statistics collapse to one row for each class and exact set in use, before any subset is formed."""
    shares = exact.select("qid", "mask", (F.col("n") / F.sum("n").over(Window.partitionBy("qid"))).alias("p"))
    sums = member_rows.join(shares, "qid").groupBy("class_key", "mask").agg(F.sum(F.col("freq") * F.col("p")).alias("s"))
    return sums.join(F.broadcast(class_weights(member_rows)), "class_key").select("class_key", "mask", (F.col("s") / F.col("weight")).alias("w"))


def stats_of_weights(weights: DataFrame) -> DataFrame:
    """(class_key, mask, p) of all source sets from `exact_weights`: the class statistics of a single pass, with subsets formed for classes only."""
    return superset_sum(weights, "class_key", n="w").withColumnRenamed("w", "p")


def learn_levelwise(member_rows: DataFrame, exact: DataFrame, min_overlap: float, strict: bool = True, max_level: int = 63) -> DataFrame:
    """Sets of one source, then of two from kept ones, and so on: a set is counted only if every set with one source less is kept.

    Overlap never grows with the set, so the result equals the single pass. No subset of an exact set is formed unless it is a candidate,
    so many sources cost what their kept sets cost and never 2^sources."""
    weights = checkpointed(exact_weights(member_rows, exact))
    single = weights.select("class_key", F.explode(bits(F.col("mask"))).alias("mask"), "w")
    kept = checkpointed(single.groupBy("class_key", "mask").agg(F.sum("w").alias("p")).filter(passes(F.col("p"), min_overlap, strict)))
    ones = kept.groupBy("class_key").agg(F.array_sort(F.collect_list("mask")).alias("ones"))
    parts, level = [kept], 1
    while level < max_level:
        # each kept set grows by kept sources above its highest one; all its parts must be kept
        own = kept.groupBy("class_key").agg(F.collect_list("mask").alias("sets")).join(ones, "class_key")
        grown = F.flatten(F.transform("sets", lambda s: F.transform(F.filter("ones", lambda b: b > s), lambda b: s.bitwiseOR(b))))
        whole = F.filter(grown, lambda c: F.forall(bits(c), lambda b: F.array_contains(F.col("sets"), c.bitwiseXOR(b))))
        candidates = own.select("class_key", F.explode(whole).alias("candidate"))
        counted = candidates.join(weights, "class_key").filter(covers(F.col("mask"), F.col("candidate")))
        kept = checkpointed(counted.groupBy("class_key", F.col("candidate").alias("mask")).agg(F.sum("w").alias("p")).filter(passes(F.col("p"), min_overlap, strict)))
        if kept.isEmpty():
            break
        parts.append(kept)
        level += 1
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return out


def rules(classes: DataFrame, overlaps: DataFrame, min_support: float, min_conf: float) -> DataFrame:
    """Class-to-source-set rules: support P(C), confidence P(set | C)."""
    return overlaps.join(classes.select("class_key", F.col("p").alias("support")), "class_key").filter((F.col("support") >= min_support) & (F.col("p") >= min_conf)).select("class_key", "mask", "support", F.col("p").alias("confidence"))


def tightness(member_rows: DataFrame, stats: DataFrame, centres: DataFrame, eps: float = DEFAULT.eps) -> DataFrame:
    """(class_key, spread, tightness): weighted mean distance of the members to the class's own statistics, and its inverse.

    Squared distance = |centre|^2 + |member|^2 - 2 centre.member, so only one join on (class, set) is needed."""
    norm_c = centres.groupBy("class_key").agg(F.sum(F.col("p") * F.col("p")).alias("cc"))
    near = sent(centres.select("class_key", "mask", F.col("p").alias("cp")), DEFAULT.class_rows)
    # rows are dealt by qid once, where the members meet their statistics
    rows = member_rows.join(stats, "qid", "left").join(near, ["class_key", "mask"], "left").groupBy("class_key", "qid", "freq").agg(F.sum(F.col("p") * F.col("cp")).alias("dot"), F.sum(F.col("p") * F.col("p")).alias("qq"))
    rows = rows.join(sent(norm_c, DEFAULT.class_rows), "class_key", "left")
    square = F.coalesce("cc", F.lit(0.0)) + F.coalesce("qq", F.lit(0.0)) - 2 * F.coalesce("dot", F.lit(0.0))
    spread = rows.groupBy("class_key").agg((F.sum(F.col("freq") * F.sqrt(F.greatest(square, F.lit(0.0)))) / F.sum("freq")).alias("spread"))
    return spread.select("class_key", "spread", tightness_weight(F.col("spread"), eps).alias("tightness"))
