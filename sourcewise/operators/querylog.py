"""Query list: distinct queries with frequency, answers, and answers by source set."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.masks import superset_sum

BINDING = ["title", "author", "venue", "year_lo", "year_hi"]


def year_value(lo: Column, hi: Column) -> Column:
    """A year binding as one value: a point, or a range named by its ends; null if free."""
    return F.when(lo.isNull(), F.lit(None).cast("string")).when(lo == hi, lo.cast("string")).otherwise(F.concat_ws("-", lo.cast("string"), hi.cast("string")))


def distinct_queries(log: DataFrame) -> DataFrame:
    """qid (seq of the first time posed), binding, pattern and frequency of each distinct query that binds something."""
    bound = log.filter(F.coalesce("title", "author", "venue", F.col("year_lo").cast("string")).isNotNull())
    return bound.groupBy(*BINDING, "pattern").agg(F.min("seq").alias("qid"), F.count(F.lit(1)).alias("freq")).select("qid", *BINDING, "pattern", "freq")


def cell(title: Column, author: Column, venue: Column, year: Column) -> Column:
    """One text for a combination of bindings; a free attribute is a star."""
    star = lambda c: F.coalesce(c.cast("string"), F.lit("*"))
    return F.concat_ws("|", star(title), star(author), star(venue), star(year))


def asked_cells(queries: DataFrame) -> DataFrame:
    """(qid, cell) with year ranges expanded to points; a tuple has one year, so it meets a query once."""
    years = F.when(F.col("year_lo").isNull(), F.array(F.lit(None).cast("int"))).otherwise(F.sequence("year_lo", "year_hi"))
    return queries.select("qid", "title", "author", "venue", F.explode(years).alias("y")).select("qid", cell(F.col("title"), F.col("author"), F.col("venue"), F.col("y")).alias("cell"))


def tuple_cells(catalog: DataFrame, *keep: str) -> DataFrame:
    """Every cell that a tuple answers: each attribute bound or free, titles by full name or any word of it."""
    none = F.lit(None).cast("string")
    titles = F.array_distinct(F.concat(F.array(none, F.col("title")), F.split("title", " ")))
    either = lambda c: F.array(none, c)
    x = catalog.select(*keep, F.explode(titles).alias("t"), "author", "venue", "year")
    x = x.select(*keep, "t", F.explode(either(F.col("author"))).alias("a"), "venue", "year").select(*keep, "t", "a", F.explode(either(F.col("venue"))).alias("v"), "year")
    return x.select(*keep, "t", "a", "v", F.explode(either(F.col("year").cast("string"))).alias("y")).select(*keep, cell(F.col("t"), F.col("a"), F.col("v"), F.col("y")).alias("cell"))


def exact_overlap(queries: DataFrame, catalog: DataFrame) -> DataFrame:
    """(qid, mask, n): answers by the exact set of sources that hold them. Cells are counted before they meet the queries that ask them."""
    asked = asked_cells(queries)
    counted = tuple_cells(catalog, "mask").join(asked.select("cell").distinct(), "cell", "left_semi").groupBy("cell", "mask").agg(F.count(F.lit(1)).alias("n"))
    return asked.join(counted, "cell").groupBy("qid", "mask").agg(F.sum("n").alias("n"))


def build_query_list(queries: DataFrame, exact: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(query list with n_answers, inclusive overlap counts)."""
    totals = exact.groupBy("qid").agg(F.sum("n").alias("n_answers"))
    return queries.join(totals, "qid", "left").withColumn("n_answers", F.coalesce("n_answers", F.lit(0))), superset_sum(exact, "qid")


def append_answers(overlap: DataFrame, batch: DataFrame) -> DataFrame:
    """Add counts of newly executed queries to the recorded ones."""
    return overlap.unionByName(batch).groupBy("qid", "mask").agg(F.sum("n").alias("n"))


def query_probability(query_list: DataFrame) -> DataFrame:
    total = query_list.agg(F.sum("freq").alias("all_freq"))
    return query_list.crossJoin(F.broadcast(total)).select("qid", "freq", (F.col("freq") / F.col("all_freq")).alias("p"))


def query_stats(query_list: DataFrame, overlap: DataFrame) -> DataFrame:
    """(qid, mask, p): share of the answers that all sources of the set hold; queries without answers have no rows."""
    return overlap.join(query_list.select("qid", "n_answers"), "qid").select("qid", "mask", (F.col("n") / F.col("n_answers")).alias("p"))


def has_tokens(column: Column, tokens: list[str]) -> Column:
    return F.forall(F.array(*[F.lit(t) for t in tokens]), lambda t: F.array_contains(F.split(column, " "), t))
