"""The mediated relation, query logs and latency samples derived from the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .io import load_table

#: Fixed values of the log's integer arithmetic; both engines must use the same ones.
H = (7919, 104729, 10007)
G = (15485863, 32452843, 10009)
PATTERN = (49979687, 86028121, 23)
TOKEN = (67867967, 3)
TEST = (31, 7, 100, 18)


def bit(position: Column | str) -> Column:
    return F.expr(f"shiftleft(1L, cast({position} AS int))")


def catalog_p5(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tuples (part, ship year); a tuple is in region r if a line of that part and year has a supplier there."""
    t = lambda n: load_table(spark, sf_dir, n)
    region_of = t("supplier").join(t("nation"), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_regionkey")
    held = (
        t("lineitem").select("l_partkey", "l_suppkey", F.year("l_shipdate").alias("year"))
        .join(region_of, F.col("l_suppkey") == F.col("s_suppkey"))
        .groupBy("l_partkey", "year").agg(F.bit_or(bit("n_regionkey")).alias("mask"))
    )
    return held.join(t("part"), F.col("l_partkey") == F.col("p_partkey")).select(
        (F.col("l_partkey") * 10000 + F.col("year")).alias("tuple_key"), F.col("p_name").alias("title"), F.concat_ws("/", "p_brand", F.col("p_size").cast("string")).alias("author"),
        F.col("p_type").alias("venue"), "year", "mask",
    )


def catalog_c20(catalog: DataFrame) -> DataFrame:
    """Twenty correlated sources over the same tuples: 5 regions, 5 mirrors, 5 specialists, 5 sparse ones."""
    part, year = F.expr("tuple_key div 10000"), F.col("year")
    kinds = F.dense_rank().over(Window.orderBy("venue"))
    order = catalog.select("venue").distinct().select("venue", (kinds - 1).alias("venue_no"))
    c = catalog.join(F.broadcast(order), "venue")
    mask = F.col("mask")
    mirror = F.when((part * 31 + year) % 10 < 8, F.shiftleft(mask, 5)).otherwise(F.lit(0))
    special = F.when((F.col("venue_no") < 5) & ((part + year) % 2 == 0), F.expr("shiftleft(1L, cast(10 + venue_no AS int))")).otherwise(F.lit(0))
    out = mask.bitwiseOR(mirror).bitwiseOR(special)
    for j in range(15, 20):
        out = out.bitwiseOR(F.when((part * 17 + year * 13 + j * 101) % 20 == 0, F.lit(1 << j)).otherwise(F.lit(0)))
    return c.select("tuple_key", "title", "author", "venue", "year", out.cast("long").alias("mask"))


def catalog_d20(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as tuples: equal texts are one tuple, sources by name order; lang, length bucket and label as attributes."""
    docs = load_table(spark, sf_dir, "documents").filter("text is not null")
    names = docs.select("source").distinct().select("source", (F.row_number().over(Window.orderBy("source")) - 1).alias("pos"))
    keyed = docs.join(F.broadcast(names), "source").join(load_table(spark, sf_dir, "labels"), "doc_id", "left")
    return keyed.groupBy(F.md5(F.lower(F.trim("text"))).alias("tuple_key")).agg(
        F.min("lang").alias("venue"), F.min(F.expr("n_chars div 1000")).alias("author"), F.min("quality").alias("year"), F.bit_or(bit("pos")).alias("mask")
    )


def numbered(rows: DataFrame, day: str, *order: str) -> DataFrame:
    """seq = 1, 2, ... in order, without one window over everything: counts by day give offsets, rows are ordered inside a day."""
    d = F.date_trunc("day", F.col(day).cast("timestamp"))
    rows = rows.withColumn("day_", d)
    counts = rows.groupBy("day_").agg(F.count(F.lit(1)).alias("n_"))
    offsets = counts.select("day_", (F.sum("n_").over(Window.orderBy("day_")) - F.col("n_")).alias("before_"))
    inner = F.row_number().over(Window.partitionBy("day_").orderBy(*order))
    return rows.withColumn("inner_", inner).join(F.broadcast(offsets), "day_").withColumn("seq", F.col("before_") + F.col("inner_")).drop("day_", "inner_", "before_")


def query_log(spark: SparkSession, sf_dir: str, drift: bool = False) -> DataFrame:
    """Posed queries over the relation, one for each order: seq, ts, bindings (null: free), pattern, is_test."""
    part = load_table(spark, sf_dir, "part")
    total = part.count()  # row count from file footers
    k = F.col("o_orderkey")
    seq = numbered(load_table(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate", "o_custkey"), "o_orderdate", "o_orderdate", "o_orderkey")
    draw = lambda m: (k * m[0] + m[1]) % m[2]
    posed = seq.select(
        "seq", F.col("o_orderdate").alias("ts"), k.alias("k"), "o_custkey", draw(H).alias("h"), draw(G).alias("g"), (draw(PATTERN) + 1).cast("int").alias("pattern"), ((k * TOKEN[0]) % TOKEN[1]).alias("tok"),
        ((k * TEST[0] + TEST[1]) % TEST[2] < TEST[3]).alias("is_test"),
    )
    anchor = F.expr(f"((h * h * h * {total}L) div {H[2] ** 3}L) % {total}L")
    if drift:
        anchor = F.expr(f"((((h * h * h * {total}L) div {H[2] ** 3}L) % {total}L) + (seq div 5000) * ({total}L div 10)) % {total}L")
    year = F.expr(f"cast(2001 - ((g * g * g * 7L) div {G[2] ** 3}L) AS int)")
    drawn = posed.withColumns({"anchor": anchor, "y": year}).join(part.select("p_partkey", "p_name", "p_brand", "p_size", "p_type"), F.col("anchor") == F.col("p_partkey"))
    words = F.split("p_name", " ")
    has = lambda div: F.expr(f"(pattern div {div}) % 2 = 1")
    mode = F.expr("pattern div 8")
    title = F.when(F.col("tok") == 2, F.col("p_name")).otherwise(F.get(words, F.col("tok").cast("int")))
    return drawn.select(
        "seq", "ts", "k", "o_custkey", "pattern", "is_test",
        F.when(has(1), title).alias("title"), F.when(has(2), F.concat_ws("/", "p_brand", F.col("p_size").cast("string"))).alias("author"), F.when(has(4), F.col("p_type")).alias("venue"),
        F.when(mode == 1, F.col("y")).when(mode == 2, F.col("y") - 2).cast("int").alias("year_lo"), F.when(mode >= 1, F.col("y")).cast("int").alias("year_hi"),
    )


def latency_samples(spark: SparkSession, sf_dir: str, signal: bool = True) -> DataFrame:
    """Latency in ms by source (event type in order) and pattern; `signal` multiplies by (1 + source) (1 + bound) / 4, as the events carry none."""
    events = load_table(spark, sf_dir, "events")
    kinds = events.select("event_type").distinct().select("event_type", (F.row_number().over(Window.orderBy("event_type")) - 1).cast("int").alias("source_id"))
    k = F.get_json_object("props", "$.k").cast("int")
    base = events.join(F.broadcast(kinds), "event_type").select("event_id", "ts", "user_id", "source_id", (k % 23 + 1).alias("pattern"), F.col("value").alias("raw_ms"))
    bound = F.expr("pattern % 2 + (pattern div 2) % 2 + (pattern div 4) % 2 + if(pattern div 8 > 0, 1, 0)")
    factor = (F.lit(1) + F.col("source_id")) * (F.lit(1) + bound) / F.lit(4.0) if signal else F.lit(1.0)
    return base.withColumn("ms", F.col("raw_ms") * factor)


#: Hand-made hierarchies: (parent, values).
VENUES = {"compact": ("ECONOMY", "SMALL", "PROMO"), "full": ("LARGE", "MEDIUM", "STANDARD")}


def hand_path(attribute: str, value: Column) -> Column:
    """Array of (node, depth) from just under the root to the value itself; null value: empty (free)."""
    leaf = lambda d: F.struct(value.alias("node"), F.lit(d).alias("depth"))
    up = lambda node: F.struct(node.alias("node"), F.lit(1).alias("depth"))
    if attribute == "venue":
        group = F.when(value.isin(*VENUES["compact"]), F.lit("compact")).otherwise(F.lit("full"))
        path = F.array(up(group), leaf(2))
    elif attribute == "author":
        path = F.array(up(F.substring_index(value, "/", 1)), leaf(2))
    elif attribute == "year":
        y = value.try_cast("int")
        era = F.when(y <= 1997, F.lit("early")).when(y <= 1999, F.lit("mid")).otherwise(F.lit("late"))
        path = F.when(value.contains("-"), F.array(leaf(1))).otherwise(F.array(up(era), leaf(2)))
    else:
        path = F.array(leaf(1))
    return F.when(value.isNull(), F.array().cast("array<struct<node:string,depth:int>>")).otherwise(path)


def hand_tree(spark: SparkSession) -> DataFrame:
    """(attr, node, parent) of the inner nodes of the hand hierarchies; leaves hang below as `hand_path` says."""
    rows = [("venue", n, "root") for n in VENUES] + [("venue", v, n) for n, vs in VENUES.items() for v in vs] + [("year", e, "root") for e in ("early", "mid", "late")]
    return spark.createDataFrame(rows, "attr STRING, node STRING, parent STRING")
