"""Mapping of queries to learned classes and estimation of their statistics."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import DEFAULT
from ..sources.io import sent
from .classes import FIELDS, ROOT, exploded, keyed

DEPTHS = [f"d_{f}" for f in FIELDS]


def candidates(queries: DataFrame, classes: DataFrame) -> DataFrame:
    """(qid, class_key, depths): learned classes among all combinations of a query's nodes and the root."""
    rows = keyed(exploded(queries, FIELDS, True, "qid"))
    return rows.join(sent(classes.select("class_key"), DEFAULT.class_rows), "class_key").select("qid", "class_key", *DEPTHS)


def least_general(found: DataFrame) -> DataFrame:
    """Drop every class of a query that has a more special learned one; depths decide within one query, since ancestors of a value form a chain."""
    own = found.groupBy("qid").agg(F.collect_list(F.struct("class_key", F.array(*DEPTHS).alias("d"))).alias("cs"))
    deeper = lambda o, c: F.forall(F.zip_with(o["d"], c["d"], lambda x, y: x >= y), lambda b: b) & (o["d"] != c["d"])
    kept = F.filter("cs", lambda c: ~F.exists("cs", lambda o: deeper(o, c)))
    return own.select("qid", F.explode(kept).alias("c")).select("qid", "c.class_key")


def map_queries(queries: DataFrame, classes: DataFrame) -> DataFrame:
    """(qid, class_key): the least general learned classes of each query; the root class catches the rest."""
    return least_general(candidates(queries, classes))


def map_queries_antijoin(queries: DataFrame, classes: DataFrame) -> DataFrame:
    """The same by an anti-join of the candidates with themselves."""
    a = candidates(queries, classes)
    b = a.select(F.col("qid").alias("o_qid"), F.col("class_key").alias("o_key"), *[F.col(d).alias(f"o_{d}") for d in DEPTHS])
    deeper = (F.col("qid") == F.col("o_qid")) & (F.col("class_key") != F.col("o_key"))
    for d in DEPTHS:
        deeper = deeper & (F.col(f"o_{d}") >= F.col(d))
    return a.join(b, deeper, "left_anti").select("qid", "class_key")


def estimate_stats(mapped: DataFrame, overlaps: DataFrame, tight: DataFrame, classes: DataFrame | None = None, weights: str = "tightness") -> DataFrame:
    """(qid, mask, p): the mapped classes' statistics averaged by tightness (or by frequency, or equally)."""
    known = tight.select("class_key", F.col("tightness").alias("w"))
    if weights == "uniform":
        known = tight.select("class_key", F.lit(1.0).alias("w"))
    elif weights == "freq":
        known = classes.select("class_key", F.col("freq").cast("double").alias("w")).join(tight.select("class_key"), "class_key", "left_semi")
    weighted = mapped.join(sent(known, DEFAULT.class_rows), "class_key")
    totals = weighted.groupBy("qid").agg(F.sum("w").alias("all_w"))
    sums = weighted.join(sent(overlaps, DEFAULT.class_rows), "class_key").groupBy("qid", "mask").agg(F.sum(F.col("w") * F.col("p")).alias("s"))
    return sums.join(totals, "qid").select("qid", "mask", (F.col("s") / F.col("all_w")).alias("p"))


def lookup_exact(queries: DataFrame, query_list: DataFrame, stats: DataFrame, estimated: DataFrame) -> DataFrame:
    """Statistics of the query list where the very query is in it with answers, estimates elsewhere; `queries` and `query_list` share qid for equal bindings."""
    known = query_list.filter("n_answers > 0").select("qid")
    hit = stats.join(queries.select("qid").join(known, "qid", "left_semi"), "qid", "left_semi").withColumn("exact", F.lit(True))
    return hit.unionByName(estimated.join(known, "qid", "left_anti").withColumn("exact", F.lit(False)))


def root_only(queries: DataFrame) -> DataFrame:
    return queries.select("qid", F.lit(ROOT).alias("class_key"))
