"""Value hierarchies learned from a query list, end to end: keyword sets, radius groups, trees, paths of values."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import DEFAULT, Config
from ..sources.io import checkpointed
from . import hierarchy as H
from . import preprocess as P


def keyword_sets(queries: DataFrame, cfg: Config = DEFAULT) -> DataFrame:
    """Frequent keyword sets of the titles asked, weighted by frequency."""
    asked = queries.filter("title is not null").groupBy("title").agg(F.sum("freq").alias("freq"))
    return P.keyword_itemsets(asked.select(F.split("title", " ").alias("tokens"), "freq"), cfg.min_support)


def with_keyword_sets(queries: DataFrame, itemsets: DataFrame) -> DataFrame:
    """Queries with the largest known keyword set as title; a title without one is free."""
    words = queries.filter("title is not null").select("qid", F.split("title", " ").alias("tokens"))
    found = P.map_keywords(words, itemsets).select("qid", F.array_join("items", " ").alias("title"))
    return queries.drop("title").join(found, "qid", "left")


def bounded_groups(vectors: DataFrame, cfg: Config = DEFAULT) -> DataFrame:
    """(attr, value, leader): values of an attribute with more than `group_above` of them are grouped within a radius, which grows until
    at most `most_values` leaders are left, so that clustering has a bounded input; other values lead themselves."""
    counts = {r["attr"]: r["n"] for r in vectors.groupBy("attr").agg(F.count_distinct("value").alias("n")).collect()}  # one row for each attribute
    many = [a for a, n in counts.items() if n > cfg.group_above]
    out = vectors.filter(~F.col("attr").isin(many)).select("attr", "value", F.col("value").alias("leader")).distinct()
    for attr in many:
        own, radius = vectors.filter(F.col("attr") == attr), cfg.radius
        while True:
            groups = checkpointed(P.radius_groups(own, radius))
            if groups.agg(F.count_distinct("leader")).first()[0] <= cfg.most_values:
                break
            radius *= 1.5
        out = out.unionByName(groups)
    return out


def grouped_vectors(vectors: DataFrame, groups: DataFrame) -> DataFrame:
    """Vectors of the leaders: means of their groups weighted by frequency."""
    tagged = vectors.join(groups, ["attr", "value"])
    sums = tagged.groupBy("attr", "leader", "mask").agg(F.sum(F.col("weight") * F.col("p")).alias("s"))
    weight = tagged.select("attr", "leader", "value", "weight").distinct().groupBy("attr", "leader").agg(F.sum("weight").alias("weight"))
    return sums.join(weight, ["attr", "leader"]).select("attr", F.col("leader").alias("value"), "weight", "mask", (F.col("s") / F.col("weight")).alias("p"))


def trees_and_paths(queries: DataFrame, stats: DataFrame, cfg: Config = DEFAULT, flat: bool = True) -> tuple[DataFrame, DataFrame]:
    """(trees, paths (attr, value, path) of all values asked) from queries with freq and n_answers and their statistics."""
    vectors = checkpointed(H.value_vectors(queries, stats))
    groups = checkpointed(bounded_groups(vectors, cfg))
    tree = checkpointed(H.learn_trees(grouped_vectors(vectors, groups), flat=flat, eps=cfg.eps))
    of_leader = H.paths(tree).withColumnRenamed("value", "leader")
    return tree, checkpointed(groups.join(of_leader, ["attr", "leader"]).select("attr", "value", "path"))
