"""Latency by source and binding pattern: patterns, profiles, probes, lookup, refresh, arrivals."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def pattern_of(title: Column, author: Column, venue: Column, year_lo: Column, year_hi: Column) -> Column:
    """1 for title, 2 for author, 4 for venue bound, plus 8 for a point year or 16 for a range; 0 means nothing bound."""
    on = lambda c, n: F.when(c.isNotNull(), n).otherwise(0)
    return (on(title, 1) + on(author, 2) + on(venue, 4) + F.when(year_lo.isNull(), 0).when(year_lo == year_hi, 8).otherwise(16)).cast("int")


def patterns(spark) -> DataFrame:
    """The 23 patterns and what they bind."""
    p = F.col("pattern")
    return spark.range(1, 24).select(F.col("id").cast("int").alias("pattern")).select(
        "pattern", (p % 2 == 1).alias("title"), (F.expr("pattern div 2") % 2 == 1).alias("author"), (F.expr("pattern div 4") % 2 == 1).alias("venue"), F.element_at(F.array(F.lit("free"), F.lit("point"), F.lit("range")), F.expr("cast(pattern div 8 + 1 AS int)")).alias("year")
    )


def learn(samples: DataFrame) -> DataFrame:
    return samples.groupBy("source_id", "pattern").agg(F.avg("ms").alias("mean_ms"), F.count(F.lit(1)).alias("n"), F.stddev_pop("ms").alias("sd_ms"))


def learn_source_only(samples: DataFrame) -> DataFrame:
    """Query-insensitive profile, the alternative that patterns replace."""
    return samples.groupBy("source_id").agg(F.avg("ms").alias("mean_ms"), F.count(F.lit(1)).alias("n"))


def learn_by_class(samples: DataFrame, mapped: DataFrame) -> DataFrame:
    """Profile by class of the sampled query; samples carry qid."""
    return samples.join(mapped, "qid").groupBy("source_id", "class_key").agg(F.avg("ms").alias("mean_ms"), F.count(F.lit(1)).alias("n"))


def probe_sample(queries: DataFrame, n: int = 20, rounds: int = 2) -> DataFrame:
    """(qid, pattern, round): n queries of each pattern by an arithmetic hash, sent again in every round of the day."""
    draw = (F.col("qid") * 48271 + 11) % 2147483647
    rank = F.row_number().over(Window.partitionBy("pattern").orderBy("draw", "qid"))
    chosen = queries.select("qid", "pattern", draw.alias("draw")).withColumn("rank", rank).filter(F.col("rank") <= n)
    return chosen.select("qid", "pattern", F.explode(F.sequence(F.lit(0), F.lit(rounds - 1))).alias("round"))


def lookup(queries: DataFrame, profile: DataFrame) -> DataFrame:
    """(qid, source_id, ms): the pattern's latency, else the source's mean over patterns; every known source is given."""
    by_source = profile.groupBy("source_id").agg((F.sum(F.col("mean_ms") * F.col("n")) / F.sum("n")).alias("source_ms"))
    full = queries.select("pattern").distinct().crossJoin(F.broadcast(by_source)).join(profile.select("source_id", "pattern", "mean_ms"), ["source_id", "pattern"], "left")
    table = full.select("source_id", "pattern", F.coalesce("mean_ms", "source_ms").alias("ms"))
    return queries.select("qid", "pattern").join(F.broadcast(table), "pattern").select("qid", "source_id", "ms")


def arrivals(answers: DataFrame, page_size: int) -> DataFrame:
    """(qid, source_id, tuple_key, ms): answers come in pages in key order; tuples of a page share its time, the n-th page n times the first page's."""
    rank = F.row_number().over(Window.partitionBy("qid", "source_id").orderBy("tuple_key")) - 1
    page = F.floor(rank / page_size) + 1
    return answers.withColumn("page", page).select("qid", "source_id", "tuple_key", (F.col("page") * F.col("first_ms")).alias("ms"))


def refresh(samples: DataFrame, days: int) -> DataFrame:
    """Profile of the newest `days` days of samples."""
    newest = samples.agg(F.max("ts").alias("last"))
    recent = samples.crossJoin(F.broadcast(newest)).filter(F.col("ts") > F.col("last") - F.make_interval(days=F.lit(days)))
    return learn(recent)


def moving(samples: DataFrame, rows: int = 10) -> DataFrame:
    w = Window.partitionBy("source_id").orderBy("ts", "event_id").rowsBetween(-(rows - 1), 0)
    return samples.select("event_id", "source_id", F.avg("raw_ms").over(w).alias("moving_ms"))
