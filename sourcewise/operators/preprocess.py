"""Preparation of attribute values: ranges, keyword sets, specific queries, radius groups, attribute ranking."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.io import checkpointed
from .hierarchy import value_vectors


def bucketize(c: Column, width: float) -> Column:
    """Number of the range of equal width."""
    return F.floor(c / F.lit(width)).cast("long")


def bucketize_even(df: DataFrame, column: str, parts: int, accuracy: int = 10_000) -> DataFrame:
    """Number of the range of equal depth, its bounds from an approximate percentile sketch."""
    cuts = df.agg(F.approx_percentile(column, [i / parts for i in range(1, parts)], accuracy).alias("cuts"))
    return df.crossJoin(F.broadcast(cuts)).withColumn("bucket", F.size(F.filter("cuts", lambda x: x <= F.col(column)))).drop("cuts")


def keyword_itemsets(titles: DataFrame, min_support: float, max_len: int = 3) -> DataFrame:
    """(items, size, freq) of keyword sets asked often enough; `titles` is (tokens array, freq). A set is counted only if every part of it is frequent."""
    total = titles.agg(F.sum("freq")).first()[0] or 0
    base = titles.select(F.monotonically_increasing_id().alias("rid"), F.array_sort(F.array_distinct("tokens")).alias("tokens"), "freq")
    base = checkpointed(base)
    level = base.select("rid", "freq", F.explode("tokens").alias("w")).groupBy(F.array("w").alias("items")).agg(F.sum("freq").alias("freq")).filter(F.col("freq") >= min_support * total)
    out = checkpointed(level.withColumn("size", F.lit(1)))
    found = out
    for size in range(2, max_len + 1):
        single = out.filter("size = 1").select(F.col("items")[0].alias("w"))
        known = found.filter(F.col("size") == size - 1).select("items")
        tokens = base.select("rid", "freq", F.explode("tokens").alias("w")).join(F.broadcast(single) if size == 2 else single, "w", "left_semi")
        rows = tokens.groupBy("rid", "freq").agg(F.array_sort(F.collect_set("w")).alias("ws")).filter(F.size("ws") >= size)
        combos = rows.select("freq", F.explode("ws").alias("first"), "ws").select("freq", F.array("first").alias("items"), "ws")
        for _ in range(size - 1):
            combos = combos.select("freq", F.explode(F.filter("ws", lambda w: w > F.element_at("items", -1))).alias("w"), "items", "ws").select("freq", F.concat("items", F.array("w")).alias("items"), "ws")
        for i in range(size):
            part = F.array_remove("items", F.element_at("items", i + 1))
            combos = combos.withColumn("part", part).join(known.select(F.col("items").alias("part")), "part", "left_semi").drop("part")
        level = combos.groupBy("items").agg(F.sum("freq").alias("freq")).filter(F.col("freq") >= min_support * total).withColumn("size", F.lit(size))
        found = checkpointed(level)
        if found.isEmpty():
            break
        out = out.unionByName(found)
    return out


def map_keywords(queries: DataFrame, itemsets: DataFrame) -> DataFrame:
    """(qid, items): the largest known keyword set inside a query's tokens, none if it has none; ties to the first in order."""
    by_word = itemsets.select("items", "size", F.explode("items").alias("w"))
    hits = queries.select("qid", "tokens", F.explode("tokens").alias("w")).join(by_word, "w").filter(F.size(F.array_except("items", "tokens")) == 0)
    best = hits.groupBy("qid").agg(F.min(F.struct((-F.col("size")).alias("neg"), "items")).alias("b"))
    return queries.select("qid").join(best, "qid", "left").select("qid", F.col("b.items").alias("items"))


def specific_queries(query_list: DataFrame, overlap: DataFrame, limit: int) -> DataFrame:
    """(qid, is_specific): whether every source gave fewer answers than it returns at most."""
    most = overlap.filter(F.bit_count("mask") == 1).groupBy("qid").agg(F.max("n").alias("most"))
    return query_list.select("qid").join(most, "qid", "left").select("qid", (F.coalesce("most", F.lit(0)) < limit).alias("is_specific"))


def _leaders(rows: list[tuple], radius: float) -> list[tuple[np.ndarray, list]]:
    groups: list[tuple[np.ndarray, list]] = []
    matrix = np.empty((0, 0))
    for value, vector in rows:
        if len(groups):
            d = np.sqrt(((matrix[: len(groups)] - vector) ** 2).sum(axis=1))
            near = int(d.argmin())
            if d[near] <= radius:
                groups[near][1].append(value)
                continue
        if len(groups) == len(matrix):
            matrix = np.vstack([matrix.reshape(-1, len(vector)), np.zeros((max(8, len(groups)), len(vector)))])
        matrix[len(groups)] = vector
        groups.append((vector, [value]))
    return groups


def radius_groups(vectors: DataFrame, radius: float, parts: int = 8) -> DataFrame:
    """(attr, value, leader): one pass in which a value joins the nearest leader within the radius or becomes one; leaders of parts are grouped once more.

    Only values of one attribute's part, then its leaders, are in one task."""
    masks = sorted(r[0] for r in vectors.select("mask").distinct().collect())  # distinct source sets in use
    at = {m: i for i, m in enumerate(masks)}

    def grouped(key: str):
        def run(pdf: pd.DataFrame) -> pd.DataFrame:
            attr = pdf["attr"].iloc[0]
            dense: dict[str, np.ndarray] = {}
            for value, mask, p in zip(pdf[key], pdf["mask"], pdf["p"], strict=True):
                dense.setdefault(value, np.zeros(len(at)))[at[mask]] = p
            found = _leaders(sorted(dense.items()), radius)
            return pd.DataFrame([(attr, v, members[0]) for _, members in found for v in members], columns=["attr", "value", "leader"])

        return run

    dealt = vectors.withColumn("part", F.pmod(F.xxhash64("value"), F.lit(parts)))
    first = checkpointed(dealt.groupBy("attr", "part").applyInPandas(grouped("value"), "attr string, value string, leader string"))
    heads = vectors.join(first.select("attr", F.col("leader").alias("value")).distinct(), ["attr", "value"], "left_semi")
    second = heads.groupBy("attr").applyInPandas(grouped("value"), "attr string, value string, leader string")
    return first.join(second.select("attr", F.col("value").alias("leader"), F.col("leader").alias("top")), ["attr", "leader"]).select("attr", "value", F.col("top").alias("leader"))


def rank_attributes(queries: DataFrame, stats: DataFrame) -> DataFrame:
    """(attr, score): weighted mean distance of an attribute's values to their mean; the larger, the better it tells sources apart."""
    v = value_vectors(queries, stats)
    weight = v.select("attr", "value", "weight").distinct().groupBy("attr").agg(F.sum("weight").alias("all_w"))
    centre = v.groupBy("attr", "mask").agg(F.sum(F.col("weight") * F.col("p")).alias("s")).join(weight, "attr").select("attr", "mask", (F.col("s") / F.col("all_w")).alias("cp"))
    cc = centre.groupBy("attr").agg(F.sum(F.col("cp") * F.col("cp")).alias("cc"))
    each = v.join(centre, ["attr", "mask"]).groupBy("attr", "value", "weight").agg(F.sum(F.col("p") * F.col("p")).alias("qq"), F.sum(F.col("p") * F.col("cp")).alias("dot"))
    d = F.sqrt(F.greatest(F.col("qq") + F.col("cc") - 2 * F.col("dot"), F.lit(0.0)))
    return each.join(cc, "attr").groupBy("attr").agg((F.sum(F.col("weight") * d) / F.sum("weight")).alias("score"))
