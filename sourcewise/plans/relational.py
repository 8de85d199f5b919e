"""Surrounding operators of the engine's users, one registered query for each: scans, joins, aggregates, windows, sets, functions."""

from __future__ import annotations

import tempfile

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import masks as MK
from ..operators import hierarchy as H
from ..oracle import sql
from ..sources import io
from ..sources import profiles as PR
from . import engine
from .workbench import Workbench
from .workloads import query


def scratch(w: Workbench, name: str) -> str:
    """A folder under spark.checkpoint.dir for round trips."""
    base = w.spark.conf.get("spark.checkpoint.dir", None) or f"file://{tempfile.mkdtemp(prefix='sourcewise-')}"
    return f"{base}/{name}-{id(w)}"


# ---- scans and sinks

query("scan_filtered_lineitem", "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01' AND l_shipdate < TIMESTAMP '1999-01-01'")(
    lambda w: w.table("lineitem").filter("l_shipdate >= timestamp_ntz'1998-01-01' and l_shipdate < timestamp_ntz'1999-01-01'").select("l_orderkey", "l_linenumber", "l_quantity")
)
NATION = "n_nationkey INT, n_name STRING, n_regionkey INT"
for _fmt in ("csv", "json", "orc", "parquet"):
    query(f"roundtrip_nation_{_fmt}", "SELECT n_nationkey, n_name, n_regionkey FROM nation")(lambda w, f=_fmt: io.read_any(w.spark, f, NATION, io.write_any(w.table("nation"), f, scratch(w, f"nation-{f}"))))
query("roundtrip_text", "SELECT r_name AS value FROM region")(lambda w: io.read_any(w.spark, "text", "value STRING", io.write_any(w.table("region").select(F.col("r_name").alias("value")), "text", scratch(w, "region-text"))))
query("from_rows", "SELECT * FROM (VALUES (1, 'a'), (2, 'b')) t(id, name)")(lambda w: io.from_rows(w.spark, [(1, "a"), (2, "b")], "id INT, name STRING"))
query("state_roundtrip", "SELECT c_mktsegment, count(*) AS n FROM customer GROUP BY c_mktsegment")(
    lambda w: io.load_state(w.spark, io.save_state({"segments": w.table("customer").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))}, scratch(w, "state"), 1))["segments"]
)

# ---- projection and filters

query("project_part_features", "SELECT p_partkey, upper(p_name) AS name, p_brand || '/' || p_size AS author, p_retailprice * 2 AS double_price FROM part")(
    lambda w: w.table("part").select("p_partkey", F.upper("p_name").alias("name"), F.concat_ws("/", "p_brand", F.col("p_size").cast("string")).alias("author"), (F.col("p_retailprice") * 2).alias("double_price"))
)
query("binding_null_forms", sql("SELECT seq, coalesce(title, '?') AS title, CASE WHEN venue IS NULL THEN 'free' ELSE 'bound' END AS venue_form, nullif(pattern, 1) AS pattern_or_null FROM log", "log"))(
    lambda w: w.log.select("seq", F.coalesce("title", F.lit("?")).alias("title"), F.when(F.col("venue").isNull(), "free").otherwise("bound").alias("venue_form"), F.nullif("pattern", F.lit(1)).alias("pattern_or_null"))
)
query("filter_selection_query", sql("SELECT tuple_key FROM catalog WHERE title LIKE '%anvil%' AND venue IN ('SMALL', 'PROMO') AND year BETWEEN 1997 AND 1999 AND NOT (author LIKE 'Brand#1/%')", "catalog"))(
    lambda w: w.catalog.filter(F.col("title").like("%anvil%") & F.col("venue").isin("SMALL", "PROMO") & F.col("year").between(1997, 1999) & ~F.col("author").rlike("^Brand#1/")).select("tuple_key")
)

# ---- joins

query("orders_lineitem", "SELECT o_orderkey, count(*) AS n, round(sum(l_extendedprice), 2) AS total FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")(
    lambda w: w.table("orders").select("o_orderkey").hint("merge").join(w.table("lineitem").select("l_orderkey", "l_extendedprice"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("total"))
)
query("orders_customer_shuffle_hash", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")(
    lambda w: w.table("orders").select("o_custkey").join(w.table("customer").select("c_custkey", "c_mktsegment").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))
)
query("docs_labels_left", "SELECT d.doc_id, quality, toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")(lambda w: w.table("documents").select("doc_id").join(w.table("labels"), "doc_id", "left"))
query("customers_without_orders", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")(lambda w: w.table("customer").join(w.table("orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"))
query("customers_with_orders", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)")(lambda w: w.table("customer").join(w.table("orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"))
query("full_outer_regions", "SELECT coalesce(n.n_regionkey, r.r_regionkey) AS regionkey, count(n.n_nationkey) AS n FROM nation n FULL JOIN region r ON n.n_regionkey = r.r_regionkey GROUP BY 1")(
    lambda w: w.table("nation").join(w.table("region"), F.col("n_regionkey") == F.col("r_regionkey"), "full").groupBy(F.coalesce("n_regionkey", "r_regionkey").alias("regionkey")).agg(F.count("n_nationkey").alias("n"))
)
query("binding_equal_nullsafe", sql("SELECT q.qid, count(*) AS n FROM queries q JOIN log l ON q.title IS NOT DISTINCT FROM l.title AND q.author IS NOT DISTINCT FROM l.author AND q.venue IS NOT DISTINCT FROM l.venue AND q.year_lo IS NOT DISTINCT FROM l.year_lo AND q.year_hi IS NOT DISTINCT FROM l.year_hi GROUP BY q.qid", "queries", "log"))(
    lambda w: (lambda q: w.log.select(*[F.col(c).alias(f"l_{c}") for c in ("title", "author", "venue", "year_lo", "year_hi")]).join(q, [F.col(f"l_{c}").eqNullSafe(F.col(c)) for c in ("title", "author", "venue", "year_lo", "year_hi")]).groupBy("qid").agg(F.count(F.lit(1)).alias("n")))(w.queries)
)
query("latency_faster_pairs", sql("SELECT a.source_id AS fast, b.source_id AS slow, a.pattern FROM profile a JOIN profile b ON a.pattern = b.pattern AND a.mean_ms < b.mean_ms", "profile"))(
    lambda w: w.profile.select(F.col("source_id").alias("fast"), "pattern", F.col("mean_ms").alias("a")).join(w.profile.select(F.col("source_id").alias("slow"), "pattern", F.col("mean_ms").alias("b")), "pattern").filter("a < b").select("fast", "slow", "pattern")
)
query("range_year_answers", sql("SELECT qid, count(DISTINCT tuple_key) AS n FROM queries JOIN catalog ON year BETWEEN year_lo AND year_hi WHERE queries.title IS NULL AND queries.author IS NULL AND queries.venue IS NULL AND year_lo < year_hi GROUP BY qid", "queries", "catalog"))(
    lambda w: w.queries.filter("title is null and author is null and venue is null and year_lo < year_hi").select("qid", F.explode(F.sequence("year_lo", "year_hi")).alias("year")).join(w.catalog.select("year", "tuple_key"), "year").groupBy("qid").agg(F.countDistinct("tuple_key").alias("n"))
)


@query("lateral_submasks", sql("SELECT mask, s AS submask FROM (SELECT DISTINCT mask FROM catalog), sets WHERE mask & s = s", "catalog", "sets"))
def _lateral(w: Workbench):
    engine.register(w.spark, {"sourcewise_masks": w.catalog.select("mask").distinct()})
    return w.spark.sql("SELECT mask, s.submask FROM sourcewise_masks, LATERAL submasks(mask) s")


@query("sql_residual", sql("SELECT qid, round(greatest(sum(CASE WHEN mask & 2 <> 0 AND mask & ~3 = 0 THEN CASE WHEN bit_count(mask) % 2 = 1 THEN p ELSE -p END ELSE 0 END), 0), 6) AS gain FROM stats GROUP BY qid", "stats"))
def _sql_residual(w: Workbench):
    from ..operators.select import gather

    engine.register(w.spark, {"sourcewise_stats": gather(w.stats)})
    return w.spark.sql("SELECT qid, round(residual(stats, 1L, 2L), 6) AS gain FROM sourcewise_stats")


query("tree_interval_pairs")(lambda w: (lambda t: t.alias("a").join(t.alias("b"), F.expr("a.attr = b.attr and a.lo <= b.lo and b.hi <= a.hi and a.node_id != b.node_id")).select("a.attr", F.col("a.node_id").alias("above"), F.col("b.node_id").alias("below")))(H.learn_trees(H.value_vectors(w.train, w.stats).filter("attr in ('venue', 'year')"))))

# ---- aggregates

query("approx_distinct_queries")(lambda w: w.log.agg(F.approx_count_distinct("title", 0.02).alias("approx_titles"), F.countDistinct("title").alias("titles")))
query("latency_percentiles", sql("SELECT source_id, round(quantile_cont(raw_ms, 0.5), 6) AS p50, round(quantile_cont(raw_ms, 0.95), 6) AS p95 FROM samples GROUP BY source_id", "samples"))(
    lambda w: PR.latency_samples(w.spark, w.sf_dir).groupBy("source_id").agg(F.round(F.percentile("raw_ms", F.lit(0.5)), 6).alias("p50"), F.round(F.percentile("raw_ms", F.lit(0.95)), 6).alias("p95"))
)
query("grouping_sets_patterns", sql("SELECT pattern, is_test, count(*) AS n FROM log GROUP BY GROUPING SETS ((pattern, is_test), (pattern), ())", "log"))(
    lambda w: (w.log.select("pattern", "is_test").createOrReplaceTempView("sourcewise_log"), w.spark.sql("SELECT pattern, is_test, count(*) AS n FROM sourcewise_log GROUP BY GROUPING SETS ((pattern, is_test), (pattern), ())"))[1]
)
query("rollup_year_venue", sql("SELECT year, venue, count(*) AS n FROM catalog GROUP BY ROLLUP (year, venue)", "catalog"))(lambda w: w.catalog.rollup("year", "venue").agg(F.count(F.lit(1)).alias("n")))
query("cube_segments", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")(lambda w: w.table("orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n")))
query("unpivot_customer", "SELECT c_custkey, 'c_nationkey' AS field, CAST(c_nationkey AS DOUBLE) AS amount FROM customer UNION ALL SELECT c_custkey, 'c_acctbal', c_acctbal FROM customer")(
    lambda w: w.table("customer").select("c_custkey", F.col("c_nationkey").cast("double").alias("c_nationkey"), "c_acctbal").unpivot("c_custkey", ["c_nationkey", "c_acctbal"], "field", "amount")
)
query("iceberg_brands", "SELECT p_brand, count(*) AS n FROM part GROUP BY p_brand HAVING count(*) >= (SELECT count(*) FROM part) / 25")(lambda w: w.table("part").groupBy("p_brand").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= w.table("part").count() / 25))
query("bit_aggregates", sql("SELECT venue, bit_or(mask) AS any_source, bit_and(mask) AS every_source FROM catalog GROUP BY venue", "catalog"))(lambda w: w.catalog.groupBy("venue").agg(F.bit_or("mask").alias("any_source"), F.bit_and("mask").alias("every_source")))

# ---- windows, order, top k, sets, subqueries

query("query_interarrival", sql("SELECT seq, CAST(seq - lag(seq) OVER (PARTITION BY pattern ORDER BY seq) AS BIGINT) AS gap FROM log", "log"))(lambda w: w.log.select("seq", (F.col("seq") - F.lag("seq").over(Window.partitionBy("pattern").orderBy("seq"))).alias("gap")))
query("window_ranks", "SELECT c_custkey, CAST(rank() OVER v AS INTEGER) AS r, CAST(dense_rank() OVER v AS INTEGER) AS dr, CAST(ntile(4) OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey) AS INTEGER) AS quarter FROM customer WINDOW v AS (PARTITION BY c_mktsegment ORDER BY c_nationkey)")(
    lambda w: (lambda v: w.table("customer").select("c_custkey", F.rank().over(v).alias("r"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(Window.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")).alias("quarter")))(Window.partitionBy("c_mktsegment").orderBy("c_nationkey"))
)
query("top_venues_per_year", sql("SELECT year, venue, n FROM (SELECT *, row_number() OVER (PARTITION BY year ORDER BY n DESC, venue) AS r FROM (SELECT year, venue, count(*) AS n FROM catalog GROUP BY year, venue)) WHERE r <= 2", "catalog"))(
    lambda w: w.catalog.groupBy("year", "venue").agg(F.count(F.lit(1)).alias("n")).withColumn("r", F.row_number().over(Window.partitionBy("year").orderBy(F.col("n").desc(), "venue"))).filter("r <= 2").drop("r")
)
query("ordered_page", "SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 10 OFFSET 5")(lambda w: w.table("customer").select("c_custkey", "c_acctbal").orderBy(F.col("c_acctbal").desc(), "c_custkey").offset(5).limit(10))
query("set_operations", "SELECT 'both' AS kind, count(*) AS n FROM (SELECT c_nationkey FROM customer INTERSECT SELECT s_nationkey FROM supplier) UNION ALL SELECT 'only_customer', count(*) FROM (SELECT c_nationkey FROM customer EXCEPT SELECT s_nationkey FROM supplier) UNION ALL SELECT 'either', count(*) FROM (SELECT c_nationkey FROM customer UNION SELECT s_nationkey FROM supplier)")(
    lambda w: (lambda c, s: c.intersect(s).agg(F.lit("both").alias("kind"), F.count(F.lit(1)).alias("n")).unionByName(c.subtract(s).agg(F.lit("only_customer").alias("kind"), F.count(F.lit(1)).alias("n"))).unionByName(c.union(s).distinct().agg(F.lit("either").alias("kind"), F.count(F.lit(1)).alias("n"))))(w.table("customer").select("c_nationkey"), w.table("supplier").select("s_nationkey"))
)
query("correlated_subquery", "SELECT o_orderkey FROM orders o WHERE o_totalprice > 2 * (SELECT avg(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)")(
    lambda w: (w.table("orders").createOrReplaceTempView("sourcewise_orders"), w.spark.sql("SELECT o_orderkey FROM sourcewise_orders o WHERE o_totalprice > 2 * (SELECT avg(o_totalprice) FROM sourcewise_orders i WHERE i.o_custkey = o.o_custkey)"))[1]
)

# ---- functions

query("doc_keys", "SELECT doc_id, md5(lower(trim(text))) AS key FROM documents")(lambda w: w.table("documents").select("doc_id", F.md5(F.lower(F.trim("text"))).alias("key")))
query("page_hosts", "SELECT page_id, regexp_extract(url, '://([^/]+)', 1) AS host FROM pages")(lambda w: w.table("pages").select("page_id", F.regexp_extract("url", "://([^/]+)", 1).alias("host")))
query("events_k", "SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events")(lambda w: w.table("events").select("event_id", F.from_json("props", "k INT")["k"].alias("k")))
query("embeddings_l2", "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE)))), 5) AS l2 FROM embeddings")(lambda w: w.table("embeddings").select("vec_id", F.round(F.sqrt(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))), 5).alias("l2")))
query("order_months", "SELECT CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, count(*) AS n FROM orders GROUP BY 1, 2")(lambda w: w.table("orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count(F.lit(1)).alias("n")))
query("stratified_split", "SELECT c_mktsegment, count(*) AS n FROM customer WHERE (c_custkey * 31 + 7) % 100 < 18 GROUP BY c_mktsegment")(lambda w: w.table("customer").filter((F.col("c_custkey") * 31 + 7) % 100 < 18).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")))
query("wide_mask_covers", "SELECT CAST(i AS INTEGER) AS i, i >= 2 AS covers FROM range(4) t(i)")(
    lambda w: w.spark.range(4).select(F.col("id").cast("int").alias("i"), MK.WideMask.covers(F.array(F.lit(5).cast("long"), F.when(F.col("id") >= 2, F.lit(3)).otherwise(F.lit(1)).cast("long")), F.array(F.lit(4).cast("long"), F.lit(2).cast("long"))).alias("covers"))
)
query("sketched_titles")(lambda w: w.log.agg(F.hll_sketch_estimate(F.hll_sketch_agg("title")).alias("estimate"), F.countDistinct("title").alias("exact")))
