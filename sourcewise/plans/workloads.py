"""Registered queries of methods, baselines, measures and experiments, each with its SQL twin where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import DEFAULT
from ..functions import masks as MK
from ..operators import classes as C
from ..operators import estimate as E
from ..operators import hierarchy as H
from ..operators import latency as L
from ..operators import learned as LT
from ..operators import maintain as M
from ..operators import metrics as A
from ..operators import overlap as O
from ..operators import preprocess as P
from ..operators import querylog as Q
from ..operators import select as S
from ..oracle import greedy, sql
from ..sources import io
from ..sources import profiles as PR
from .workbench import Workbench, bench

#: Small jobs of one query that run at a time.
AT_ONCE = 4
QUERIES: dict[str, Callable] = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, twin: str | None = None):
    def add(f: Callable[[Workbench], DataFrame]):
        QUERIES[name] = lambda spark, sf_dir: f(bench(spark, sf_dir))
        if twin is not None:
            ORACLE_SQL[name] = twin
        return f

    return add


def r6(c: str, name: str | None = None):
    return F.round(F.col(c), 6).alias(name or c)


def six(c: str):
    """Rounded to six digits after a step off half-way values."""
    return F.round(F.col(c) + 1.7e-9, 6).alias(c)


def off_tie(c: str, digits: int):
    """Rounded after a step off half-way values, which sums in another order would round either way."""
    return F.round(F.col(c) + 1e-7, digits).alias(c)


# ---- query list and source sets

query("catalog_masks", sql("SELECT tuple_key, mask FROM catalog", "catalog"))(lambda w: w.catalog.select("tuple_key", "mask"))
query("source_coverage", sql("SELECT source_id, round(avg(CASE WHEN mask & b <> 0 THEN 1.0 ELSE 0.0 END), 6) AS coverage FROM catalog, five GROUP BY source_id", "catalog", "five"))(
    lambda w: w.catalog.crossJoin(F.broadcast(w.spark.range(5).select(F.col("id").cast("int").alias("source_id")))).groupBy("source_id").agg(F.round(F.avg(F.when(F.expr("mask & shiftleft(1L, source_id)") != 0, 1.0).otherwise(0.0)), 6).alias("coverage"))
)
query("query_log", sql("SELECT seq, k, pattern, is_test, title, author, venue, year_lo, year_hi FROM log", "log"))(lambda w: w.log.select("seq", "k", "pattern", "is_test", "title", "author", "venue", "year_lo", "year_hi"))
query("query_log_drift", sql("SELECT seq, pattern, title, author, venue, year_lo, year_hi FROM log_drift", "log_drift"))(lambda w: w.drift_log.select("seq", "pattern", "title", "author", "venue", "year_lo", "year_hi"))
query("train_test_counts", sql("SELECT is_test, count(*) AS n FROM log GROUP BY is_test", "log"))(lambda w: w.log.groupBy("is_test").agg(F.count(F.lit(1)).alias("n")))
query("query_list", sql("SELECT qid, freq, n_answers FROM qlist", "qlist"))(lambda w: w.qlist.select("qid", "freq", "n_answers"))
query("query_overlap", sql("SELECT qid, mask, n FROM overlap", "overlap"))(lambda w: w.overlap.select("qid", "mask", "n"))
query("exclusive_counts", sql("SELECT qid, mask, n FROM exact", "exact"))(lambda w: MK.exclusive_counts(w.overlap, "qid").select("qid", "mask", "n"))
query("query_probability", sql("SELECT qid, freq, round(freq / (SELECT sum(freq) FROM qlist), 9) AS p FROM qlist", "qlist"))(lambda w: Q.query_probability(w.qlist).select("qid", "freq", F.round("p", 9).alias("p")))
query("query_stats", sql("SELECT qid, mask, round(p, 6) AS p FROM stats", "stats"))(lambda w: w.stats.select("qid", "mask", r6("p")))
query("append_answers", sql("SELECT qid, mask, n FROM overlap", "overlap"))(lambda w: Q.append_answers(w.overlap.filter("qid % 2 = 0"), w.overlap.filter("qid % 2 = 1")).select("qid", "mask", "n"))
query("query_skew", sql("""SELECT round(sum(CASE WHEN r <= floor(n * 0.1) THEN freq ELSE 0 END) / sum(freq), 6) AS top_share, count(*) AS n_distinct, CAST(sum(freq) AS BIGINT) AS n_posed
    FROM (SELECT freq, row_number() OVER (ORDER BY freq DESC, qid) AS r, count(*) OVER () AS n FROM qlist)""", "qlist"))(lambda w: A.skew(w.qlist).select(r6("top_share"), "n_distinct", "n_posed"))
query("keyword_skew", sql("""SELECT round(sum(CASE WHEN r <= floor(n * 0.1) THEN f ELSE 0 END) / sum(f), 6) AS top_share, count(*) AS n_distinct, CAST(sum(f) AS BIGINT) AS n_posed
    FROM (SELECT f, row_number() OVER (ORDER BY f DESC, title) AS r, count(*) OVER () AS n FROM (SELECT title, CAST(sum(freq) AS BIGINT) AS f FROM qlist WHERE title IS NOT NULL GROUP BY title))""", "qlist"))(
    lambda w: A.skew(w.qlist.filter("title is not null").groupBy(F.col("title").alias("qid")).agg(F.sum("freq").alias("freq"))).select(r6("top_share"), "n_distinct", "n_posed")
)
query("year_histogram", sql("SELECT year_hi, CAST(sum(freq) AS BIGINT) AS n FROM qlist WHERE year_hi IS NOT NULL GROUP BY year_hi", "qlist"))(lambda w: w.qlist.filter("year_hi is not null").groupBy("year_hi").agg(F.sum("freq").alias("n")))
query("distinct_queries", sql("SELECT count(*) AS n, CAST(sum(freq) AS BIGINT) AS posed FROM queries", "queries"))(lambda w: w.queries.agg(F.count(F.lit(1)).alias("n"), F.sum("freq").alias("posed")))
query("tuples_in_all_of_set", sql("SELECT s AS mask, count(*) AS n FROM catalog, sets WHERE mask & s = s GROUP BY s", "catalog", "sets"))(
    lambda w: MK.superset_sum(w.catalog.groupBy("mask").agg(F.count(F.lit(1)).alias("n"))).select("mask", "n")
)
query("title_keyword_answers", sql("SELECT tuple_key, mask FROM catalog WHERE list_contains(string_split(title, ' '), 'blue')", "catalog"))(lambda w: w.catalog.filter(Q.has_tokens(F.col("title"), ["blue"])).select("tuple_key", "mask"))
query("query_list_json_roundtrip", sql("SELECT o.qid, freq, n_answers, CAST(count(*) AS BIGINT) AS n_sets, CAST(sum(n) AS BIGINT) AS n_sum FROM overlap o JOIN qlist USING (qid) GROUP BY o.qid, freq, n_answers", "overlap", "qlist"))(
    lambda w: (lambda t: t[0].join(t[1], "qid").groupBy("qid", "freq", "n_answers").agg(F.count(F.lit(1)).alias("n_sets"), F.sum("n").alias("n_sum")))(io.parse_query_list_json(io.query_list_json(w.qlist, w.overlap)))
)
query("binding_patterns", sql("SELECT pattern, count(*) AS n FROM log GROUP BY pattern", "log"))(
    lambda w: w.log.groupBy(L.pattern_of(F.col("title"), F.col("author"), F.col("venue"), F.col("year_lo"), F.col("year_hi")).alias("pattern")).agg(F.count(F.lit(1)).alias("n"))
)

# ---- distances and hierarchies

VECTORS = {
    "bound": (("train",), "SELECT qid, freq, 'title' AS attr, title AS value FROM train WHERE n_answers > 0 AND title IS NOT NULL UNION ALL SELECT qid, freq, 'author', author FROM train WHERE n_answers > 0 AND author IS NOT NULL UNION ALL SELECT qid, freq, 'venue', venue FROM train WHERE n_answers > 0 AND venue IS NOT NULL UNION ALL SELECT qid, freq, 'year', yv FROM train WHERE n_answers > 0 AND yv IS NOT NULL"),
    "vectors": (("bound", "stats"), "SELECT attr, value, any_value(weight) AS weight, mask, sum(freq * p) / any_value(weight) AS p FROM bound JOIN stats USING (qid) JOIN (SELECT attr, value, sum(freq) AS weight FROM bound GROUP BY attr, value) USING (attr, value) GROUP BY attr, value, mask"),
    "venue_pairs": (("vectors", "sets"), """SELECT a.value AS a_id, b.value AS b_id, sqrt(sum((coalesce(x.p, 0) - coalesce(y.p, 0)) ** 2)) AS d, any_value(a.weight) AS wa, any_value(b.weight) AS wb
        FROM (SELECT DISTINCT value, weight FROM vectors WHERE attr = 'venue') a CROSS JOIN (SELECT DISTINCT value, weight FROM vectors WHERE attr = 'venue') b CROSS JOIN sets
        LEFT JOIN vectors x ON x.attr = 'venue' AND x.value = a.value AND x.mask = s LEFT JOIN vectors y ON y.attr = 'venue' AND y.value = b.value AND y.mask = s WHERE a.value < b.value GROUP BY a.value, b.value"""),
}


def vectors(w: Workbench) -> DataFrame:
    return H.value_vectors(w.train, w.stats)


query("value_vectors", sql("SELECT attr, value, CAST(weight AS BIGINT) AS weight, mask, round(p, 6) AS p FROM vectors", "vectors", extra=VECTORS))(lambda w: vectors(w).select("attr", "value", "weight", "mask", r6("p")))


def venue_pairs(w: Workbench) -> DataFrame:
    v = vectors(w).filter("attr = 'venue'").select(F.col("value").alias("id"), "mask", "p")
    return H.pairwise_distance(v, v).filter("a_id < b_id")


query("pairwise_distance", sql("SELECT a_id, b_id, round(d, 6) AS d FROM venue_pairs", "venue_pairs", extra=VECTORS))(lambda w: venue_pairs(w).select("a_id", "b_id", r6("d")))
query("first_merge", sql("SELECT a_id, b_id, round(d, 6) AS d FROM venue_pairs ORDER BY d, a_id, b_id LIMIT 1", "venue_pairs", extra=VECTORS))(lambda w: venue_pairs(w).orderBy("d", "a_id", "b_id").limit(1).select("a_id", "b_id", r6("d")))
query("merge_vectors_map", sql("""SELECT s AS mask, round((coalesce(x.p, 0) * wx + coalesce(y.p, 0) * wy) / (wx + wy), 6) AS p FROM sets CROSS JOIN (SELECT max(weight) FILTER (value = 'ECONOMY') AS wx, max(weight) FILTER (value = 'SMALL') AS wy FROM vectors WHERE attr = 'venue')
    LEFT JOIN vectors x ON x.attr = 'venue' AND x.value = 'ECONOMY' AND x.mask = s LEFT JOIN vectors y ON y.attr = 'venue' AND y.value = 'SMALL' AND y.mask = s WHERE x.p IS NOT NULL OR y.p IS NOT NULL""", "vectors", "sets", extra=VECTORS))(
    lambda w: (lambda v: v.filter("value = 'ECONOMY'").select(F.col("m").alias("a"), F.col("weight").alias("wa")).crossJoin(v.filter("value = 'SMALL'").select(F.col("m").alias("b"), F.col("weight").alias("wb"))).select(F.explode(H.merge_vectors(F.col("a"), F.col("wa"), F.col("b"), F.col("wb"))).alias("mask", "p")).select("mask", r6("p")))(
        vectors(w).filter("attr = 'venue'").groupBy("value", "weight").agg(F.map_from_entries(F.collect_list(F.struct("mask", "p"))).alias("m"))
    )
)
query("rank_attributes", sql("""SELECT attr, round(sum(weight * sqrt(greatest(qq + cc - 2 * dot, 0))) / sum(weight), 6) AS score FROM (
        SELECT v.attr, v.value, any_value(v.weight) AS weight, sum(v.p * v.p) AS qq, sum(v.p * c.cp) AS dot FROM vectors v JOIN (SELECT attr, mask, sum(weight * p) / any_value(w) AS cp FROM vectors JOIN (SELECT attr, sum(weight) AS w FROM (SELECT DISTINCT attr, value, weight FROM vectors) GROUP BY attr) USING (attr) GROUP BY attr, mask) c USING (attr, mask) GROUP BY v.attr, v.value)
    JOIN (SELECT attr, sum(cp * cp) AS cc FROM (SELECT attr, mask, sum(weight * p) / any_value(w) AS cp FROM vectors JOIN (SELECT attr, sum(weight) AS w FROM (SELECT DISTINCT attr, value, weight FROM vectors) GROUP BY attr) USING (attr) GROUP BY attr, mask) GROUP BY attr) USING (attr) GROUP BY attr""", "vectors", extra=VECTORS))(
    lambda w: P.rank_attributes(w.train, w.stats).select("attr", r6("score"))
)
query("venue_tree")(lambda w: H.learn_trees(vectors(w).filter("attr = 'venue'")))
query("learned_trees")(lambda w: H.learn_trees(grouped_vectors(w)))
query("learned_trees_unflattened")(lambda w: H.learn_trees(grouped_vectors(w), flat=False))
query("agglomerate_rounds")(lambda w: H.agglomerate_rounds(vectors(w)))


def grouped_vectors(w: Workbench) -> DataFrame:
    v = vectors(w)
    return LT.grouped_vectors(v, LT.bounded_groups(v))


query("radius_groups")(lambda w: P.radius_groups(vectors(w).filter("attr = 'author'"), DEFAULT.radius))
query("hand_tree_paths", "SELECT * FROM (VALUES ('venue', 'compact', 1), ('venue', 'full', 1), ('year', 'early', 1), ('year', 'mid', 1), ('year', 'late', 1), ('venue', 'ECONOMY', 2), ('venue', 'SMALL', 2), ('venue', 'PROMO', 2), ('venue', 'LARGE', 2), ('venue', 'MEDIUM', 2), ('venue', 'STANDARD', 2)) t(attr, node, depth)")(
    lambda w: H.from_table(PR.hand_tree(w.spark)).select("attr", "node", F.size("path").alias("depth"))
)
query("bucketize_price", "SELECT CAST(floor(p_retailprice / 100.0) AS BIGINT) AS bucket, count(*) AS n FROM part GROUP BY 1")(lambda w: w.table("part").groupBy(P.bucketize(F.col("p_retailprice"), 100.0).alias("bucket")).agg(F.count(F.lit(1)).alias("n")))
query("bucketize_even")(lambda w: P.bucketize_even(w.table("customer"), "c_acctbal", 10).groupBy("bucket").agg(F.count(F.lit(1)).alias("n")))

TITLES = {
    "titles": (("log",), "SELECT title, list_sort(list_distinct(string_split(title, ' '))) AS ws, count(*) AS freq FROM log WHERE title IS NOT NULL GROUP BY title"),
    "sets1": (("titles",), "SELECT w AS items, sum(freq) AS f FROM (SELECT unnest(ws) AS w, freq FROM titles) GROUP BY w HAVING sum(freq) >= 0.001 * (SELECT sum(freq) FROM titles)"),
    "sets2": (("titles",), "SELECT ws[1] || ' ' || ws[2] AS items, sum(freq) AS f FROM titles WHERE len(ws) = 2 GROUP BY 1 HAVING sum(freq) >= 0.001 * (SELECT sum(freq) FROM titles)"),
}


def titles(w: Workbench) -> DataFrame:
    return w.log.filter("title is not null").groupBy("title").agg(F.count(F.lit(1)).alias("freq")).select(F.split("title", " ").alias("tokens"), "freq")


query("keyword_itemsets", sql("SELECT items, CAST(f AS BIGINT) AS freq, 1 AS size FROM sets1 UNION ALL SELECT items, CAST(f AS BIGINT), 2 FROM sets2", "sets1", "sets2", extra=TITLES))(
    lambda w: P.keyword_itemsets(titles(w), DEFAULT.min_support).select(F.array_join("items", " ").alias("items"), "freq", "size")
)
query("map_keywords", sql("SELECT qid, array_to_string(list_sort(list_distinct(string_split(title, ' '))), ' ') AS items FROM queries WHERE title IS NOT NULL AND (array_to_string(list_sort(list_distinct(string_split(title, ' '))), ' ') IN (SELECT items FROM sets1 UNION ALL SELECT items FROM sets2))", "queries", "sets1", "sets2", extra=TITLES))(
    lambda w: P.map_keywords(w.queries.filter("title is not null").select("qid", F.split("title", " ").alias("tokens")), P.keyword_itemsets(titles(w), DEFAULT.min_support)).filter("items is not null").select("qid", F.array_join("items", " ").alias("items"))
)
query("specific_queries", sql("SELECT q.qid, coalesce(max(n) FILTER (bit_count(mask) = 1), 0) < 100 AS is_specific FROM qlist q LEFT JOIN overlap o USING (qid) GROUP BY q.qid", "qlist", "overlap"))(lambda w: P.specific_queries(w.qlist, w.overlap, DEFAULT.answer_limit))
query("specific_only_stats", sql("""SELECT class_key, mask, round(sum(freq * p) / any_value(wt), 6) AS p FROM members JOIN stats USING (qid) JOIN (SELECT class_key, sum(freq) AS wt FROM members WHERE qid IN (SELECT qid FROM sp) GROUP BY class_key) USING (class_key) WHERE qid IN (SELECT qid FROM sp) GROUP BY class_key, mask""", "members", "stats", "sp", extra={"sp": (("qlist", "overlap"), "SELECT q.qid FROM qlist q LEFT JOIN overlap o USING (qid) GROUP BY q.qid HAVING coalesce(max(n) FILTER (bit_count(mask) = 1), 0) < 100")}))(
    lambda w: O.specific_class_stats(w.members, w.stats, P.specific_queries(w.qlist, w.overlap, DEFAULT.answer_limit)).select("class_key", "mask", r6("p"))
)

# ---- classes

query("class_probability", sql("SELECT class_key, freq, round(p, 6) AS p FROM all_classes", "all_classes"))(lambda w: C.class_probability(w.train).select("class_key", "freq", r6("p")))
for _k in range(1, 5):
    query(f"frequent_k{_k}", sql(f"SELECT class_key, freq FROM classes WHERE k = {_k}", "classes"))(lambda w, k=_k: w.classes.filter(F.col("k") == k).select("class_key", "freq"))
query("frequent_levelwise", sql("SELECT class_key, k, freq FROM classes", "classes"))(lambda w: C.frequent(w.train, DEFAULT.min_freq).select("class_key", "k", "freq"))
query("frequent_cube", sql("SELECT class_key, k, freq FROM classes", "classes"))(lambda w: C.frequent_naive(w.train, DEFAULT.min_freq).select("class_key", "k", "freq"))
query("frequent_strict_count", sql("SELECT class_key, freq FROM all_classes WHERE freq > 25 OR class_key = '*|*|*|*'", "all_classes"))(lambda w: C.frequent(w.train, 25, strict=True, unit="count").select("class_key", "freq"))
query("class_space", sql("SELECT nt AS n_t, na AS n_a, nv AS n_v, ny AS n_y, nt * na * nv * ny AS space FROM (SELECT count(DISTINCT n) + 1 AS nt FROM nodes_t JOIN train USING (qid)), (SELECT count(DISTINCT n) + 1 AS na FROM nodes_a JOIN train USING (qid)), (SELECT count(DISTINCT n) + 1 AS nv FROM nodes_v JOIN train USING (qid)), (SELECT count(DISTINCT n) + 1 AS ny FROM nodes_y JOIN train USING (qid))", "nodes_t", "nodes_a", "nodes_v", "nodes_y", "train"))(
    lambda w: C.space_size(w.train)
)
GRID = (0.0, 0.0003, 0.0013, 0.0023, 0.0033, 0.01)
query("class_count_grid", sql("SELECT m AS min_freq, count(*) AS n_classes FROM all_classes, (VALUES " + ", ".join(f"({g})" for g in GRID) + ") t(m) WHERE p >= m OR class_key = '*|*|*|*' GROUP BY m", "all_classes").replace("SELECT m AS", "SELECT CAST(m AS DOUBLE) AS"))(
    lambda w: (lambda p: p.crossJoin(F.broadcast(w.spark.createDataFrame([(g,) for g in GRID], "min_freq double"))).filter((F.col("p") >= F.col("min_freq")) | (F.col("class_key") == C.ROOT)).groupBy("min_freq").agg(F.count(F.lit(1)).alias("n_classes")))(C.class_probability(w.train))
)
query("subsumption_pairs", sql("SELECT g.class_key AS general, s.class_key AS special FROM classes g JOIN classes s ON g.k = 1 AND s.k = 2 AND g.v IS NOT NULL AND s.v IS NOT NULL AND (g.v = s.v OR g.v = CASE WHEN s.v IN ('ECONOMY', 'SMALL', 'PROMO') THEN 'compact' WHEN s.v IN ('LARGE', 'MEDIUM', 'STANDARD') THEN 'full' END)", "classes"))(
    lambda w: w.classes.filter("k = 1 and v is not null").select(F.col("class_key").alias("general"), F.col("v").alias("g_v")).join(
        w.classes.filter("k = 2 and v is not null").select(F.col("class_key").alias("special"), F.when(F.col("v").isin("compact", "full"), F.array("v")).otherwise(F.transform(PR.hand_path("venue", F.col("v")), lambda x: x["node"])).alias("up")).select("special", F.explode("up").alias("g_v")), "g_v").select("general", "special")
)
query("access_probability", sql("SELECT class_key, CAST(sum(freq) AS BIGINT) AS accesses, round(sum(freq) / (SELECT sum(freq) FROM train), 6) AS p_map FROM mapped JOIN train USING (qid) GROUP BY class_key", "mapped", "train"))(
    lambda w: C.access_probability(E.map_queries(w.train, w.classes), w.train).select("class_key", "accesses", r6("p_map"))
)
query("prune_one_step", sql("SELECT class_key, acc FROM (SELECT class_key, CAST(coalesce(sum(f), 0) AS BIGINT) AS acc FROM classes LEFT JOIN (SELECT m.class_key, t.freq AS f FROM mapped m JOIN train t USING (qid)) x USING (class_key) WHERE class_key <> '*|*|*|*' GROUP BY class_key) ORDER BY acc, class_key LIMIT 1", "classes", "mapped", "train"))(
    lambda w: w.classes.select("class_key").filter(F.col("class_key") != C.ROOT).join(C.access_probability(E.map_queries(w.train, w.classes), w.train), "class_key", "left").select("class_key", F.coalesce("accesses", F.lit(0)).alias("acc")).orderBy("acc", "class_key").limit(1)
)
query("prune_low_access")(lambda w: C.prune_low_access(E.candidates(w.train, w.classes), w.train, DEFAULT.min_freq))
query("prune_low_access_by_mappings")(lambda w: C.prune_low_access(E.candidates(w.train, w.classes), w.train, DEFAULT.min_freq, denominator="mappings"))
query("prune_rounds")(lambda w: C.prune_rounds(w.train, w.classes, E.map_queries, DEFAULT.min_freq))

# ---- overlaps

OVERLAPS = "SELECT class_key, mask, round(p + 1.7e-9, 6) AS p FROM class_overlap WHERE {0}"
query("class_overlap_naive", sql(OVERLAPS.format("round(p, 9) > 0.1"), "class_overlap"))(lambda w: O.learn_naive(w.members, w.stats, 0.1).select("class_key", "mask", six("p")))
query("class_overlap_levelwise", sql(OVERLAPS.format("round(p, 9) > 0.1"), "class_overlap"))(lambda w: O.learn_levelwise(w.members, w.exact, 0.1).select("class_key", "mask", six("p")))
query("class_overlap_zero", sql(OVERLAPS.format("true"), "class_overlap"))(lambda w: w.centres.select("class_key", "mask", six("p")))
query("overlap_pairs_k2", sql(OVERLAPS.format("round(p, 9) > 0.3 AND bit_count(mask) = 2"), "class_overlap"))(lambda w: O.learn_levelwise(w.members, w.exact, 0.3, max_level=2).filter(F.bit_count("mask") == 2).select("class_key", "mask", six("p")))
query("rules", sql("SELECT class_key, mask, round(c.p, 6) AS support, round(o.p, 6) AS confidence FROM class_overlap o JOIN classes c USING (class_key) WHERE c.p >= 0.01 AND o.p >= 0.5", "class_overlap", "classes"))(lambda w: O.rules(w.classes, w.centres, 0.01, 0.5).select("class_key", "mask", r6("support"), r6("confidence")))
query("tightness", sql("SELECT class_key, round(spread, 6) AS spread, round(least(tightness, 1000), 5) AS tightness FROM tight", "tight"))(lambda w: w.tight.select("class_key", r6("spread"), F.round(F.least("tightness", F.lit(1000.0)), 5).alias("tightness")))
query("stats_bytes_grid", sql("SELECT CAST(f AS DOUBLE) AS min_freq, CAST(m AS DOUBLE) AS min_overlap, count(*) AS n_stats, count(*) * 24 AS n_bytes FROM class_overlap o JOIN classes c USING (class_key), (VALUES (0.0013), (0.0023), (0.0033)) a(f), (VALUES (0.0), (0.1), (0.2), (0.3)) b(m) WHERE (c.p >= f OR class_key = '*|*|*|*') AND round(o.p, 9) > m GROUP BY f, m", "class_overlap", "classes"))(
    lambda w: w.centres.join(w.classes.select("class_key", F.col("p").alias("cp")), "class_key").crossJoin(F.broadcast(w.spark.createDataFrame([(f, m) for f in (0.0013, 0.0023, 0.0033) for m in (0.0, 0.1, 0.2, 0.3)], "min_freq double, min_overlap double"))).filter(((F.col("cp") >= F.col("min_freq")) | (F.col("class_key") == C.ROOT)) & (F.round("p", 9) > F.col("min_overlap"))).groupBy("min_freq", "min_overlap").agg(F.count(F.lit(1)).alias("n_stats"), (F.count(F.lit(1)) * 24).alias("n_bytes"))
)
query("naive_memory", "SELECT CAST(n AS INTEGER) AS n, 10000 * (CAST(1 AS BIGINT) << n) AS n_bytes, 10000 * (CAST(1 AS BIGINT) << n) <= 1000000000 AS fits FROM (VALUES (15), (16), (17)) t(n)")(
    lambda w: w.spark.createDataFrame([(n, A.naive_memory(10000, n), A.naive_memory(10000, n) <= 10**9) for n in (15, 16, 17)], "n int, n_bytes long, fits boolean")
)

# ---- mapping and estimation

query("map_queries", sql("SELECT qid, class_key FROM test_mapped", "test_mapped"))(lambda w: E.map_queries(w.test, w.classes))
query("map_queries_antijoin", sql("SELECT qid, class_key FROM test_mapped", "test_mapped"))(lambda w: E.map_queries_antijoin(w.test, w.classes))
query("estimate_stats", sql("SELECT qid, mask, round(p + 1e-7, 5) AS p FROM estimated", "estimated"))(lambda w: w.estimated.select("qid", "mask", off_tie("p", 5)))
query("estimate_uniform", sql("SELECT qid, mask, round(sum(p) / any_value(n), 6) AS p FROM test_mapped JOIN class_overlap USING (class_key) JOIN (SELECT qid, count(*) AS n FROM test_mapped JOIN tight USING (class_key) GROUP BY qid) USING (qid) GROUP BY qid, mask", "test_mapped", "class_overlap", "tight"))(lambda w: E.estimate_stats(w.mapped, w.centres, w.tight, weights="uniform").select("qid", "mask", r6("p")))
query("estimate_by_frequency", sql("SELECT qid, mask, round(sum(c.freq * o.p) / any_value(n), 6) AS p FROM test_mapped JOIN class_overlap o USING (class_key) JOIN classes c USING (class_key) JOIN (SELECT qid, sum(freq) AS n FROM test_mapped JOIN classes USING (class_key) JOIN tight USING (class_key) GROUP BY qid) USING (qid) GROUP BY qid, mask", "test_mapped", "class_overlap", "tight", "classes"))(lambda w: E.estimate_stats(w.mapped, w.centres, w.tight, w.classes, "freq").select("qid", "mask", r6("p")))
query("lookup_exact", sql("SELECT qid, mask, round(p + 1e-7, 5) AS p, true AS exact FROM stats WHERE qid IN (SELECT qid FROM test) AND qid IN (SELECT qid FROM train WHERE n_answers > 0) UNION ALL SELECT qid, mask, round(p + 1e-7, 5), false FROM estimated WHERE qid NOT IN (SELECT qid FROM train WHERE n_answers > 0)", "stats", "test", "train", "estimated"))(
    lambda w: E.lookup_exact(w.test, w.train, w.stats, w.estimated).select("qid", "mask", off_tie("p", 5), "exact")
)
ERROR = "SELECT '{0}' AS weights, round(sum(freq * e) / sum(freq), 4) AS error, count(*) AS n_queries FROM (SELECT qid, sqrt(sum((coalesce(ep, 0) - coalesce(rp, 0)) ** 2)) AS e FROM (SELECT coalesce(a.qid, b.qid) AS qid, a.p AS ep, b.p AS rp FROM {1} a FULL JOIN real b ON a.qid = b.qid AND a.mask = b.mask) GROUP BY qid HAVING count(rp) > 0) JOIN test USING (qid)"
REAL = {"real": (("stats", "test"), "SELECT qid, mask, p FROM stats WHERE qid IN (SELECT qid FROM test)")}
query("estimation_error", sql(ERROR.format("tightness", "estimated"), "estimated", "real", "test", extra=REAL))(lambda w: A.estimation_error(w.estimated, w.real, w.test).select(F.lit("tightness").alias("weights"), F.round("error", 4).alias("error"), "n_queries"))
query("estimation_error_uniform", sql(ERROR.format("uniform", "uni"), "uni", "real", "test", extra=REAL | {"uni": (("test_mapped", "class_overlap", "tight"), "SELECT qid, mask, sum(p) / any_value(n) AS p FROM test_mapped JOIN class_overlap USING (class_key) JOIN (SELECT qid, count(*) AS n FROM test_mapped JOIN tight USING (class_key) GROUP BY qid) USING (qid) GROUP BY qid, mask")}))(
    lambda w: A.estimation_error(E.estimate_stats(w.mapped, w.centres, w.tight, weights="uniform"), w.real, w.test).select(F.lit("uniform").alias("weights"), F.round("error", 4).alias("error"), "n_queries")
)


@query("estimation_error_grid")
def _error_grid(w: Workbench) -> DataFrame:
    """Error on test queries for both thresholds; classes of a higher frequency threshold are those of the lower one that reach it."""
    out = None
    for f in (0.0013, 0.0023, 0.0033):
        classes = w.classes.filter((F.col("p") >= f) | (F.col("class_key") == C.ROOT))
        mapped = io.checkpointed(E.map_queries(w.test, classes))
        for m in (0.0, 0.1, 0.2, 0.3):
            found = E.estimate_stats(mapped, w.centres.filter(O.passes(F.col("p"), m)), w.tight)
            row = A.estimation_error(found, w.real, w.test).select(F.lit(f).alias("min_freq"), F.lit(m).alias("min_overlap"), F.round("error", 4).alias("error"), "n_queries")
            out = row if out is None else out.unionByName(row)
    return out


# ---- latency

query("latency_profile", sql("SELECT source_id, pattern, round(mean_ms, 6) AS mean_ms, n, round(sd_ms, 5) AS sd_ms FROM profile", "profile"))(lambda w: w.profile.select("source_id", "pattern", r6("mean_ms"), "n", F.round("sd_ms", 5).alias("sd_ms")))
query("latency_by_source", sql("SELECT source_id, round(avg(ms), 6) AS mean_ms, count(*) AS n FROM samples GROUP BY source_id", "samples"))(lambda w: L.learn_source_only(PR.latency_samples(w.spark, w.sf_dir)).select("source_id", r6("mean_ms"), "n"))
query("latency_by_hour", sql("SELECT source_id, CAST(hour(ts) AS INTEGER) AS hour, round(avg(raw_ms), 6) AS mean_ms FROM samples GROUP BY source_id, hour(ts)", "samples"))(lambda w: PR.latency_samples(w.spark, w.sf_dir).groupBy("source_id", F.hour("ts").alias("hour")).agg(F.round(F.avg("raw_ms"), 6).alias("mean_ms")))
query("latency_by_class", sql("SELECT source_id, class_key, round(avg(ms), 6) AS mean_ms, count(*) AS n FROM (SELECT s.*, q.qid FROM samples s JOIN (SELECT pattern, min(qid) AS qid FROM test GROUP BY pattern) q USING (pattern)) JOIN test_mapped USING (qid) GROUP BY source_id, class_key", "samples", "test", "test_mapped"))(
    lambda w: L.learn_by_class(PR.latency_samples(w.spark, w.sf_dir).join(w.test.groupBy("pattern").agg(F.min("qid").alias("qid")), "pattern"), w.mapped).select("source_id", "class_key", r6("mean_ms"), "n")
)
query("latency_summary", sql("SELECT source_id, round(var_pop(m), 4) AS between_var, round(avg(v), 4) AS within_var FROM (SELECT source_id, pattern, avg(ms) AS m, var_pop(ms) AS v FROM samples GROUP BY source_id, pattern) GROUP BY source_id", "samples"))(lambda w: A.latency_summary(PR.latency_samples(w.spark, w.sf_dir)).select("source_id", F.round("between_var", 4).alias("between_var"), F.round("within_var", 4).alias("within_var")))
query("latency_matrix", sql("PIVOT (SELECT pattern, source_id, round(avg(ms) + 1e-7, 4) AS m FROM samples GROUP BY pattern, source_id) ON source_id IN (0, 1, 2, 3, 4) USING first(m) GROUP BY pattern", "samples"))(
    lambda w: PR.latency_samples(w.spark, w.sf_dir).groupBy("pattern").pivot("source_id", [0, 1, 2, 3, 4]).agg(F.round(F.avg("ms") + 1e-7, 4))
)
query("latency_refresh", sql("SELECT source_id, pattern, round(avg(ms), 6) AS mean_ms, count(*) AS n FROM samples WHERE ts > (SELECT max(ts) FROM samples) - INTERVAL 7 DAY GROUP BY source_id, pattern", "samples"))(lambda w: L.refresh(PR.latency_samples(w.spark, w.sf_dir), 7).select("source_id", "pattern", r6("mean_ms"), "n"))
query("latency_moving_avg", sql("SELECT event_id, source_id, round(avg(raw_ms) OVER (PARTITION BY source_id ORDER BY ts, event_id ROWS BETWEEN 9 PRECEDING AND CURRENT ROW), 6) AS moving_ms FROM samples", "samples"))(lambda w: L.moving(PR.latency_samples(w.spark, w.sf_dir)).select("event_id", "source_id", r6("moving_ms")))
query("latency_lookup", sql("SELECT qid, source_id, round(ms, 6) AS ms FROM latency", "latency"))(lambda w: w.latency.select("qid", "source_id", r6("ms")))
query("probe_sample", sql("SELECT qid, pattern, CAST(round AS INTEGER) AS round FROM (SELECT qid, pattern, row_number() OVER (PARTITION BY pattern ORDER BY (qid * 48271 + 11) % 2147483647, qid) AS r FROM queries), (VALUES (0), (1)) t(round) WHERE r <= 20", "queries"))(lambda w: L.probe_sample(w.queries))
query("patterns", "SELECT CAST(range AS INTEGER) AS pattern, range % 2 = 1 AS title, (range // 2) % 2 = 1 AS author, (range // 4) % 2 = 1 AS venue, ['free', 'point', 'range'][CAST(range // 8 + 1 AS INTEGER)] AS year FROM range(1, 24)")(lambda w: L.patterns(w.spark))

# ---- plans

DRAW = "(qid * 48271 + (source_id + 1) * (69621 + 17)) * 16807 % 2147483647"
RANDOM = {"rnd": (("test", "five"), f"SELECT qid, CAST(r AS INTEGER) AS rank, source_id FROM (SELECT qid, source_id, row_number() OVER (PARTITION BY qid ORDER BY {DRAW}, source_id) AS r FROM test, five) WHERE r <= 3")}
COVER = "SELECT qid, CAST(r AS INTEGER) AS rank, source_id, p AS gain FROM (SELECT qid, source_id, p, row_number() OVER (PARTITION BY qid ORDER BY p DESC, source_id) AS r FROM {0} JOIN five ON mask = b) WHERE r <= 3"
EST0 = {"est": (("estimated",), "SELECT qid, mask, round(p, 9) AS p FROM estimated"), "tru": (("stats", "test"), "SELECT qid, mask, round(p, 9) AS p FROM stats WHERE qid IN (SELECT qid FROM test)")}
PLANS = EST0 | RANDOM | {"cov": (("est", "five"), COVER.format("est")), "cov_true": (("tru", "five"), COVER.format("tru"))} | greedy("res", "est", 3) | greedy("best", "tru", 3)
PLANS |= {"est3": (("class_overlap", "test_mapped", "tight"), """SELECT qid, mask, round(sum(tightness * p) / any_value(all_w), 9) AS p FROM test_mapped JOIN tight USING (class_key) JOIN class_overlap USING (class_key)
    JOIN (SELECT qid, sum(tightness) AS all_w FROM test_mapped JOIN tight USING (class_key) GROUP BY qid) USING (qid) WHERE round(p, 9) > 0.3 GROUP BY qid, mask"""), "cov3": (("est3", "five"), COVER.format("est3"))} | greedy("res3", "est3", 3)


def nine(df: DataFrame) -> DataFrame:
    """Shares rounded where plans are compared across engines, so that sums in another order tie alike."""
    return df.withColumn("p", F.round("p", 9))


def plan_of(w: Workbench, name: str, k: int = 3) -> DataFrame:
    if name == "random":
        return S.random(w.test, w.n, k)
    if name == "all":
        return S.all_sources(w.test, w.n)
    stats = nine(w.real if name.endswith("true") else w.estimated_at(0.3) if name.endswith("3") else w.estimated)
    return S.by_coverage(stats, k) if name.startswith("coverage") else S.by_residual(stats, w.n, k)


query("plan_all_sources", sql("SELECT qid, source_id FROM test, five", "test", "five"))(lambda w: plan_of(w, "all").select("qid", "source_id"))
query("plan_random", sql("SELECT qid, rank, source_id FROM rnd", "rnd", extra=PLANS))(lambda w: plan_of(w, "random"))
query("plan_coverage_greedy", sql("SELECT qid, rank, source_id, round(gain, 5) AS gain FROM cov", "cov", extra=PLANS))(lambda w: plan_of(w, "coverage").select("qid", "rank", "source_id", F.round("gain", 5).alias("gain")))
query("plan_residual_greedy", sql("SELECT qid, CAST(rank AS INTEGER) AS rank, source_id, round(gain, 5) AS gain FROM res", "res", extra=PLANS))(lambda w: plan_of(w, "residual").select("qid", "rank", "source_id", F.round("gain", 5).alias("gain")))
query("plan_residual_true", sql("SELECT qid, CAST(rank AS INTEGER) AS rank, source_id, round(gain, 5) AS gain FROM best", "best", extra=PLANS))(lambda w: plan_of(w, "residual_true").select("qid", "rank", "source_id", F.round("gain", 5).alias("gain")))
query("plan_coverage_greedy_03", sql("SELECT qid, rank, source_id FROM cov3", "cov3", extra=PLANS))(lambda w: plan_of(w, "coverage3").select("qid", "rank", "source_id"))
query("plan_residual_greedy_03", sql("SELECT qid, CAST(rank AS INTEGER) AS rank, source_id FROM res3", "res3", extra=PLANS))(lambda w: plan_of(w, "residual3").select("qid", "rank", "source_id"))
query("plan_as_array", sql("SELECT qid, string_agg(CAST(source_id AS VARCHAR), ',' ORDER BY rank) AS sources FROM res GROUP BY qid", "res", extra=PLANS))(lambda w: S.plan_arrays(plan_of(w, "residual")).select("qid", F.array_join(F.col("sources").cast("array<string>"), ",").alias("sources")))
query("plan_fastest", sql("SELECT qid, CAST(r AS INTEGER) AS rank, source_id FROM (SELECT qid, source_id, row_number() OVER (PARTITION BY qid ORDER BY mean_ms, source_id) AS r FROM test JOIN profile USING (pattern)) WHERE r <= 2", "test", "profile"))(lambda w: S.fastest(w.test, w.profile, 2).select("qid", "rank", "source_id"))
query("plan_residual_until_zero", sql("SELECT qid, CAST(rank AS INTEGER) AS rank, source_id FROM best WHERE gain > 0", "best", extra=PLANS))(lambda w: S.by_residual(nine(w.real), w.n, 3, stop="zero").select("qid", "rank", "source_id"))
query("plan_residual_to_target", sql("SELECT qid, CAST(rank AS INTEGER) AS rank, source_id FROM (SELECT *, coalesce(sum(gain) OVER (PARTITION BY qid ORDER BY rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS had FROM best) WHERE had < 0.9", "best", extra=PLANS))(lambda w: S.by_residual(nine(w.real), w.n, 3, stop="target", target=0.9).select("qid", "rank", "source_id"))
for _name, _gamma in (("g100", 1.0), ("g099", 0.99), ("g090", 0.9), ("g050", 0.5)):
    _extra = PLANS | greedy("uti", "est", 2, f"gain * power({_gamma}, coalesce(ms, 0) / 100.0)", "latency")
    query(f"plan_utility_{_name}", sql("SELECT qid, CAST(rank AS INTEGER) AS rank, source_id, round(utility, 5) AS utility FROM uti", "uti", extra=_extra))(
        lambda w, g=_gamma: S.by_utility(nine(w.estimated), w.latency, w.n, 2, g, 100.0).select("qid", "rank", "source_id", F.round("utility", 5).alias("utility"))
    )

PRECISION = "SELECT '{0}' AS planner, round(sum(freq * pr) / sum(freq), 5) AS precision FROM (SELECT a.qid, count(b.source_id) / {1}.0 AS pr FROM {2} a LEFT JOIN best b ON a.qid = b.qid AND a.source_id = b.source_id AND b.rank <= {1} WHERE a.rank <= {1} AND a.qid IN (SELECT qid FROM best) GROUP BY a.qid) JOIN test USING (qid)"
PLANNERS = (("random", "rnd"), ("coverage", "cov"), ("residual", "res"), ("coverage3", "cov3"), ("residual3", "res3"))


def each_planner(w: Workbench, measure) -> DataFrame:
    out = None
    for name, _ in PLANNERS:
        row = measure(plan_of(w, name)).select(F.lit(name).alias("planner"), "*")
        out = row if out is None else out.unionByName(row)
    return out


for _k in (2, 3):

    @query(f"precision_k{_k}", sql(" UNION ALL ".join(PRECISION.format(n, _k, t) for n, t in PLANNERS), "best", "test", *[t for _, t in PLANNERS], extra=PLANS))
    def _precision(w: Workbench, k=_k) -> DataFrame:
        truth = io.checkpointed(plan_of(w, "residual_true"))
        known = w.real.select("qid").distinct()
        score = lambda plan: A.precision(plan.join(known, "qid", "left_semi"), truth, k).join(w.test.select("qid", "freq"), "qid").agg(F.round(F.sum(F.col("freq") * F.col("precision")) / F.sum("freq"), 5).alias("precision"))
        return each_planner(w, score)


ANSWERS = "SELECT '{0}' AS planner, round(avg(a), 4) AS mean_answers, round(avg(a / t), 6) AS coverage, count(*) AS n_queries FROM (SELECT e.qid, sum(CASE WHEN e.mask & pm <> 0 THEN n ELSE 0 END) AS a, sum(n) AS t FROM exact e JOIN (SELECT qid, bit_or(CAST(1 AS BIGINT) << source_id) AS pm FROM {1} WHERE rank <= 2 GROUP BY qid) USING (qid) GROUP BY e.qid)"


@query("distinct_answers", sql(" UNION ALL ".join(ANSWERS.format(n, t) for n, t in PLANNERS), "exact", *[t for _, t in PLANNERS], extra=PLANS))
def _answers(w: Workbench) -> DataFrame:
    def score(plan: DataFrame) -> DataFrame:
        a = A.plan_answers(plan.filter("rank <= 2"), w.exact)
        return a.agg(F.round(F.avg("answers"), 4).alias("mean_answers"), F.round(F.avg(F.col("answers") / F.col("all_answers")), 6).alias("coverage"), F.count(F.lit(1)).alias("n_queries"))

    return each_planner(w, score)


IRRELEVANT = "SELECT '{0}' AS planner, round(avg(CASE WHEN coalesce(n, 0) = 0 THEN 1.0 ELSE 0.0 END), 6) AS irrelevant, count(*) AS n_calls FROM {1} p LEFT JOIN overlap o ON o.qid = p.qid AND o.mask = CAST(1 AS BIGINT) << source_id WHERE rank = 1 AND p.qid IN (SELECT qid FROM overlap)"
query("irrelevant_rate", sql(" UNION ALL ".join(IRRELEVANT.format(n, t) for n, t in PLANNERS), "overlap", *[t for _, t in PLANNERS], extra=PLANS))(lambda w: each_planner(w, lambda p: A.irrelevant_rate(p, w.overlap).select(r6("irrelevant"), "n_calls")))
query("step_lookups", sql("SELECT qid, CAST(count(*) FILTER (bit_count(mask & ~pm) <= 1) AS INTEGER) AS lookups, CAST(count(*) AS INTEGER) AS stored FROM est JOIN (SELECT qid, bit_or(CAST(1 AS BIGINT) << source_id) AS pm FROM res GROUP BY qid) USING (qid) GROUP BY qid", "est", "res", extra=PLANS))(lambda w: S.step_lookups(nine(w.estimated), plan_of(w, "residual")))


def arrived(w: Workbench, plan: DataFrame) -> DataFrame:
    """Arrivals of the answers of planned sources for the published 200 test queries, drawn by a hash whatever they bind."""
    asked = w.test.orderBy((F.col("qid") * 48271 + 5) % 2147483647, "qid").limit(200)
    cells = Q.asked_cells(asked)
    tuples = Q.tuple_cells(w.catalog, "tuple_key", "mask").join(cells, "cell").select("qid", "tuple_key", "mask")
    called = plan.join(asked.select("qid"), "qid", "left_semi").join(w.latency.withColumnRenamed("ms", "first_ms"), ["qid", "source_id"])
    answers = tuples.join(called, "qid").filter(F.expr("mask & shiftleft(1L, source_id)") != 0)
    return L.arrivals(answers.select("qid", "source_id", "tuple_key", "first_ms"), 10).join(called.select("qid", "source_id", "rank"), ["qid", "source_id"])


@query("time_to_first")
def _time_to_first(w: Workbench) -> DataFrame:
    out = None
    for g in (1.0, 0.99, 0.9, 0.5):
        rows = io.checkpointed(arrived(w, S.by_utility(nine(w.estimated), w.latency, w.n, 2, g, 100.0)))
        for mode in ("parallel", "sequential"):
            # only queries whose plan yields ten tuples have a time to the first ten; those with fewer are counted apart
            full = F.col("n") >= 10
            row = A.time_to_first(rows, 10, mode).agg(F.avg(F.when(full, F.col("ms"))).alias("mean_ms"), F.count(F.when(full, 1)).alias("n_queries"), F.count(F.when(~full, 1)).alias("n_short")).select(F.lit(g).alias("gamma"), F.lit(mode).alias("mode"), "*")
            out = row if out is None else out.unionByName(row)
    return out


# ---- correlated and natural sources

TWENTY = {
    "wide20": (("catalog20",), """
        SELECT mask, t, a, v, y, count(*) AS n FROM (
            SELECT mask, unnest(list_distinct([title] || string_split(title, ' '))) AS t, author, venue, year FROM catalog20 UNION ALL SELECT mask, NULL, author, venue, year FROM catalog20) x
        CROSS JOIN LATERAL (SELECT x.author AS a UNION ALL SELECT NULL) aa CROSS JOIN LATERAL (SELECT x.venue AS v UNION ALL SELECT NULL) vv CROSS JOIN LATERAL (SELECT x.year AS y UNION ALL SELECT NULL) yy GROUP BY ALL"""),
    "exact20": (("asked", "wide20"), """
        SELECT qid, mask, CAST(sum(n) AS BIGINT) AS n FROM asked JOIN wide20 ON coalesce(title, '*') = coalesce(t, '*') AND coalesce(author, '*') = coalesce(a, '*') AND coalesce(venue, '*') = coalesce(v, '*') AND coalesce(asked.y, -1) = coalesce(wide20.y, -1) GROUP BY qid, mask"""),
}
query("controlled20_exact", sql("SELECT qid, mask, n FROM exact20", "exact20", extra=TWENTY))(lambda w: w.exact20.select("qid", "mask", "n"))


@query("controlled20_gain")
def _controlled(w: Workbench) -> DataFrame:
    """Plan coverage on twenty correlated sources with true statistics: coverage-greedy, residual-greedy and random for k = 2, 3, 5."""
    asked, exact = w.queries, w.exact20
    total = exact.groupBy("qid").agg(F.sum("n").alias("all"))
    single = exact.select("qid", F.explode(MK.bits(F.col("mask"))).alias("mask"), "n").groupBy("qid", "mask").agg(F.sum("n").alias("n")).join(total, "qid").select("qid", "mask", (F.col("n") / F.col("all")).alias("p"))
    rows = exact.groupBy("qid").agg(F.collect_list(F.struct("mask", "n")).alias("held"), F.sum("n").alias("all"))
    out = None
    for name, plan in (("coverage", S.by_coverage(single, 5)), ("residual", residual_by_sets(rows, 20, 5)), ("random", S.random(asked, 20, 5))):
        plan = io.checkpointed(plan.select("qid", "rank", "source_id"))
        for k in (2, 3, 5):
            row = A.plan_coverage(plan.filter(F.col("rank") <= k), exact).select(F.lit(name).alias("planner"), F.lit(k).alias("k"), F.round("coverage", 6).alias("coverage"), "n_queries")
            out = row if out is None else out.unionByName(row)
    return out


@query("controlled20_learned")
def _controlled_learned(w: Workbench) -> DataFrame:
    """The same with learned statistics: classes and their overlaps above 0.1, level by level, from the training queries; test queries planned from them."""
    exact = w.exact20
    train, test = w.train.drop("n_answers").join(exact.select("qid").distinct().withColumn("n_answers", F.lit(1)), "qid"), w.test
    members = io.checkpointed(O.members(E.candidates(train, w.classes), train))
    found = io.checkpointed(O.learn_levelwise(members, exact, 0.1))
    tight = found.select("class_key").distinct().withColumn("tightness", F.lit(1.0))
    estimated = io.checkpointed(E.estimate_stats(w.mapped, found, tight))
    out = None
    for name, plan in (("coverage", S.by_coverage(estimated, 5)), ("residual", S.by_residual(estimated, 20, 5)), ("random", S.random(test, 20, 5))):
        plan = io.checkpointed(plan.select("qid", "rank", "source_id"))
        for k in (2, 3, 5):
            row = A.plan_coverage(plan.filter(F.col("rank") <= k), exact).select(F.lit(name).alias("planner"), F.lit(k).alias("k"), F.round("coverage", 6).alias("coverage"), "n_queries")
            out = row if out is None else out.unionByName(row)
    return out


def residual_by_sets(rows: DataFrame, n: int, k: int) -> DataFrame:
    """Residual-greedy from counts by exact set (what is left after the chosen), which needs no superset sums when sources are many."""

    def offer(chosen, s):
        left = F.filter("held", lambda h: (h["mask"].bitwiseAND(chosen) == 0) & (h["mask"].bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), s)) != 0))
        gain = F.aggregate(left, F.lit(0.0), lambda a, h: a + h["n"])
        return gain, gain

    return rows.select("qid", F.inline(S.unrolled(k, n, offer)))


query("docs20_overlap", "SELECT bit_count(mask) AS n_sources, count(*) AS n FROM (SELECT bit_or(CAST(1 AS BIGINT) << pos) AS mask FROM documents JOIN (SELECT source, row_number() OVER (ORDER BY source) - 1 AS pos FROM (SELECT DISTINCT source FROM documents)) USING (source) GROUP BY md5(lower(trim(text)))) GROUP BY 1".replace("bit_count(mask) AS", "CAST(bit_count(mask) AS INTEGER) AS"))(
    lambda w: PR.catalog_d20(w.spark, w.sf_dir).groupBy(F.bit_count("mask").alias("n_sources")).agg(F.count(F.lit(1)).alias("n"))
)

# ---- upkeep


def shift_queries(w: Workbench, lo: int, hi: int) -> DataFrame:
    """Distinct queries posed in (lo, hi] of the drift log with paths and answers."""
    rows = w.drift_log.filter((F.col("seq") > lo) & (F.col("seq") <= hi))
    return rows.groupBy(*Q.BINDING, "pattern").agg(F.min("seq").alias("qid"), F.count(F.lit(1)).alias("freq"))


def drift_table(w: Workbench) -> tuple[DataFrame, DataFrame]:
    """(distinct drift queries with paths and answers, their statistics)."""
    if "drift" not in w.__dict__:
        q = io.checkpointed(Q.distinct_queries(w.drift_log))
        exact = io.checkpointed(Q.exact_overlap(q, w.catalog))
        qlist, overlap = Q.build_query_list(q, exact)
        qlist = io.checkpointed(C.with_paths(qlist))
        posed = w.drift_log.join(q.select("qid", *[F.col(c).alias(f"q_{c}") for c in Q.BINDING]), [F.col(c).eqNullSafe(F.col(f"q_{c}")) for c in Q.BINDING]).select("seq", "qid")
        w.__dict__["drift"] = (qlist, io.checkpointed(Q.query_stats(qlist, overlap)), io.checkpointed(posed), exact)
    return w.__dict__["drift"]


def between(w: Workbench, lo: int, hi: int) -> DataFrame:
    qlist, _, posed, _ = drift_table(w)
    return M.requeried(posed.filter((F.col("seq") > lo) & (F.col("seq") <= hi)), qlist)


DRIFT = {"halves": (("log_drift",), "SELECT *, CASE WHEN year_lo IS NULL THEN NULL WHEN year_lo = year_hi THEN CAST(year_lo AS VARCHAR) ELSE year_lo || '-' || year_hi END AS yv, seq <= (SELECT count(*) FROM log_drift) // 2 AS first_half FROM log_drift"),
         "half_classes": (("halves",), """SELECT first_half, coalesce(t, '*') || '|' || coalesce(a, '*') || '|' || coalesce(v, '*') || '|' || coalesce(y, '*') AS class_key, count(*) AS freq FROM halves h
            CROSS JOIN LATERAL (SELECT NULL AS t UNION ALL SELECT h.title WHERE h.title IS NOT NULL) tt CROSS JOIN LATERAL (SELECT NULL AS a UNION ALL SELECT split_part(h.author, '/', 1) WHERE h.author IS NOT NULL UNION ALL SELECT h.author WHERE h.author IS NOT NULL) aa
            CROSS JOIN LATERAL (SELECT NULL AS v UNION ALL SELECT CASE WHEN h.venue IN ('ECONOMY', 'SMALL', 'PROMO') THEN 'compact' ELSE 'full' END WHERE h.venue IS NOT NULL UNION ALL SELECT h.venue WHERE h.venue IS NOT NULL) vv
            CROSS JOIN LATERAL (SELECT NULL AS y UNION ALL SELECT CASE WHEN h.yv LIKE '%-%' THEN h.yv WHEN h.year_lo <= 1997 THEN 'early' WHEN h.year_lo <= 1999 THEN 'mid' ELSE 'late' END WHERE h.yv IS NOT NULL UNION ALL SELECT h.yv WHERE h.yv IS NOT NULL AND h.yv NOT LIKE '%-%') yy GROUP BY 1, 2"""),
         "half_frequent": (("half_classes",), "SELECT first_half, class_key FROM half_classes JOIN (SELECT first_half, count(*) AS total FROM halves GROUP BY first_half) USING (first_half) WHERE freq / total >= 0.0013 OR class_key = '*|*|*|*'")}


@query("class_drift", sql("SELECT count(*) AS n_new, CAST(sum(CASE WHEN class_key IN (SELECT class_key FROM half_frequent WHERE first_half) THEN 1 ELSE 0 END) AS BIGINT) AS n_kept, round(avg(CASE WHEN class_key IN (SELECT class_key FROM half_frequent WHERE first_half) THEN 1.0 ELSE 0.0 END), 6) AS kept_share FROM half_frequent WHERE NOT first_half", "half_frequent", extra=DRIFT))
def _drift(w: Workbench) -> DataFrame:
    n = w.drift_log.count()
    return A.class_drift(C.frequent(between(w, 0, n // 2), DEFAULT.min_freq), C.frequent(between(w, n // 2, n), DEFAULT.min_freq)).select("n_new", "n_kept", r6("kept_share"))


query("window_counts", sql("SELECT window_id, pattern, count(*) AS n FROM (SELECT pattern, unnest(range(greatest(CAST(ceil((seq - 6000) / 1000) AS BIGINT), 0), (seq - 1) // 1000 + 1)) AS window_id FROM log) GROUP BY window_id, pattern", "log"))(lambda w: M.window_counts(M.shift_counts(w.log, 1000, "pattern"), 6000, 1000, "pattern"))
query("window_rows", sql("SELECT window_id, count(*) AS n FROM (SELECT unnest(range(greatest(CAST(ceil((seq - 6000) / 1000) AS BIGINT), 0), (seq - 1) // 1000 + 1)) AS window_id FROM log) GROUP BY window_id", "log"))(lambda w: M.windows(w.log, 6000, 1000).groupBy("window_id").agg(F.count(F.lit(1)).alias("n")))
query("asof_stats", sql("SELECT seq, CAST((seq - 6000) // 1000 AS BIGINT) AS version FROM log WHERE seq >= 6000 UNION ALL SELECT seq, NULL FROM log WHERE seq < 6000", "log"))(
    lambda w: M.asof_state(w.log, w.spark.range(0, 1 + w.log.count() // 1000).select((F.col("id") * 1000 + 6000).alias("seq"), F.col("id").alias("version")))
)
UPDATE = {"size_": (("test",), "SELECT sum(freq) AS n FROM test"),
          "acc": (("test_mapped", "test"), "SELECT class_key, sum(freq) AS accesses FROM test_mapped JOIN test USING (qid) GROUP BY class_key"),
          "expected": (("mapped", "train"), "SELECT class_key, sum(freq) / (SELECT sum(freq) FROM train) AS expected FROM mapped JOIN train USING (qid) GROUP BY class_key"),
          "compared": (("classes", "acc", "expected", "size_"), """SELECT class_key, t, a, v, y, k, coalesce(accesses, 0) / n AS real, coalesce(expected, 0) AS expected, CASE WHEN class_key = '*|*|*|*' THEN 'keep' WHEN coalesce(accesses, 0) / n > coalesce(expected, 0) * 1.5 THEN 'split' WHEN coalesce(accesses, 0) / n < coalesce(expected, 0) / 2.0 THEN 'merge' ELSE 'keep' END AS action
            FROM classes LEFT JOIN acc USING (class_key) LEFT JOIN expected USING (class_key), size_"""),
          "edges": (("test",), """SELECT DISTINCT * FROM (SELECT 't' AS f, 'root' AS parent, title AS node FROM test WHERE title IS NOT NULL UNION ALL SELECT 'a', 'root', split_part(author, '/', 1) FROM test WHERE author IS NOT NULL UNION ALL SELECT 'a', split_part(author, '/', 1), author FROM test WHERE author IS NOT NULL
            UNION ALL SELECT 'v', 'root', CASE WHEN venue IN ('ECONOMY', 'SMALL', 'PROMO') THEN 'compact' ELSE 'full' END FROM test WHERE venue IS NOT NULL UNION ALL SELECT 'v', CASE WHEN venue IN ('ECONOMY', 'SMALL', 'PROMO') THEN 'compact' ELSE 'full' END, venue FROM test WHERE venue IS NOT NULL
            UNION ALL SELECT 'y', 'root', CASE WHEN yv LIKE '%-%' THEN yv WHEN year_lo <= 1997 THEN 'early' WHEN year_lo <= 1999 THEN 'mid' ELSE 'late' END FROM test WHERE yv IS NOT NULL UNION ALL SELECT 'y', CASE WHEN year_lo <= 1997 THEN 'early' WHEN year_lo <= 1999 THEN 'mid' ELSE 'late' END, yv FROM test WHERE yv IS NOT NULL AND yv NOT LIKE '%-%')"""),
          "kids": (("compared", "edges"), """SELECT DISTINCT coalesce(t, '*') || '|' || coalesce(a, '*') || '|' || coalesce(v, '*') || '|' || coalesce(y, '*') AS class_key FROM (
            SELECT CASE WHEN f = 't' THEN node ELSE t END AS t, CASE WHEN f = 'a' THEN node ELSE a END AS a, CASE WHEN f = 'v' THEN node ELSE v END AS v, CASE WHEN f = 'y' THEN node ELSE y END AS y
            FROM compared JOIN edges ON parent = coalesce(CASE f WHEN 't' THEN t WHEN 'a' THEN a WHEN 'v' THEN v ELSE y END, 'root') WHERE action = 'split')""")}  # fmt: skip


def compared(w: Workbench) -> DataFrame:
    """Expected access learned on the training queries against the test queries as a batch."""
    expected = C.access_probability(E.map_queries(w.train, w.classes), w.train).select("class_key", F.col("p_map").alias("expected"))
    state = w.classes.join(expected, "class_key", "left").fillna(0.0, ["expected"])
    size = w.test.agg(F.sum("freq")).first()[0]
    return M.compare(state, C.access_probability(w.mapped, w.test), size, DEFAULT.t_split, DEFAULT.t_merge)


query("update_compare", sql("SELECT class_key, round(real, 6) AS real, round(expected, 6) AS expected, action FROM compared", "compared", extra=UPDATE))(lambda w: compared(w).select("class_key", r6("real"), r6("expected"), "action"))
query("update_children", sql("SELECT class_key FROM kids", "kids", extra=UPDATE))(lambda w: M.children(compared(w).filter("action = 'split'"), M.edges_of(w.test)).select("class_key"))
query("update_result", sql("SELECT class_key FROM (SELECT class_key FROM classes UNION SELECT class_key FROM kids) WHERE class_key NOT IN (SELECT class_key FROM compared WHERE action = 'merge')", "classes", "kids", "compared", extra=UPDATE))(
    lambda w: (lambda c: M.apply_lists(w.classes, M.children(c.filter("action = 'split'"), M.edges_of(w.test)), c).select("class_key"))(io.checkpointed(compared(w)))
)


def scaled(w: Workbench, *marks: int) -> list[int]:
    """Positions of the published run (15,000 posed queries) as shares of this log."""
    n = w.drift_log.count()
    return [m * n // 15000 for m in marks]


def stretches(size: int, shift: int, end: int) -> list[tuple[int, int]]:
    """(after, up to) of every shift to the end, the last one cut there."""
    return [(at, min(at + shift, end)) for at in range(size, end, shift)]


@query("window_error")
def _window_error(w: Workbench) -> DataFrame:
    """Estimation error of every fifth of a shift over the log, to the published end, for no upkeep, regular re-learning and incremental update."""
    size, shift, end = scaled(w, 6000, 1000, 13200)
    size, shift = max(size, 60), max(shift, 10)
    _, stats, posed, exact = drift_table(w)
    steps = stretches(size, shift, end)

    def learned(at: int) -> dict[str, DataFrame]:
        return M.learn(io.checkpointed(between(w, at - size, at)), exact, stats)

    def batch(at: int, to: int) -> tuple[DataFrame, DataFrame, DataFrame]:
        nxt = io.checkpointed(between(w, at, to))
        part = F.floor((F.col("seq") - at - 1) * 5 / shift).cast("int").alias("part")
        asked = io.checkpointed(posed.filter((F.col("seq") > at) & (F.col("seq") <= to)).groupBy("qid", part).agg(F.count(F.lit(1)).alias("freq")))
        return nxt, io.checkpointed(stats.join(nxt.select("qid"), "qid", "left_semi")), asked

    def measured(at: int, name: str, s: Callable[[], dict[str, DataFrame]], own: Callable[[], tuple]) -> list[tuple]:
        nxt, real, asked = own()
        s = s()
        mapped = io.checkpointed(E.map_queries(nxt, s["classes"]))
        found = A.query_error(E.estimate_stats(mapped, s["overlaps"], s["tightness"]), real).join(asked, "qid")
        e = found.groupBy("part").agg((F.sum(F.col("freq") * F.col("error")) / F.sum("freq")).alias("error"))
        return [(at + -(-r["part"] * shift // 5), name, float(r["error"])) for r in e.collect()]

    # jobs are many and small; windows do not depend on each other, only the incremental states do. A task waits for tasks handed in before it only.
    with ThreadPoolExecutor(AT_ONCE) as pool:
        regular = [pool.submit(learned, steps[0][0])]
        batches = [pool.submit(batch, *x) for x in steps]
        regular += [pool.submit(learned, at) for at, _ in steps[1:]]
        rows, incremental = [], regular[0].result()
        for i, (at, to) in enumerate(steps):
            states = {"none": regular[0].result, "regular": regular[i].result, "incremental": lambda s=incremental: s}
            rows += [pool.submit(measured, at, name, s, batches[i].result) for name, s in states.items()]
            if to != end:
                nxt, real, _ = batches[i].result()
                incremental = M.update(incremental, nxt, real, window=size)
        out = [r for x in rows for r in x.result()]
    return w.spark.createDataFrame(out, "seq long, upkeep string, error double")


@query("update_precision")
def _update_precision(w: Workbench) -> DataFrame:
    """Top-2 plan precision and coverage after upkeep: train, five shifts, then test, at the published proportions."""
    a, b, c = scaled(w, 10000, 14000, 14800)
    step = (b - a) // 5
    _, stats, _, exact = drift_table(w)
    base = M.learn(io.checkpointed(between(w, 0, a)), exact, stats)
    inc = base
    for i in range(5):
        inc = M.update(inc, io.checkpointed(between(w, a + i * step, a + (i + 1) * step)), stats, window=a)
    regular = M.learn(io.checkpointed(between(w, b - a, b)), exact, stats)
    test = io.checkpointed(between(w, b, c))
    real = stats.join(test.select("qid"), "qid", "left_semi")
    truth = io.checkpointed(S.by_residual(real, w.n, 2))
    out = None
    history = M.learn(io.checkpointed(between(w, 0, b)), exact, stats)
    for name, s in (("none", base), ("incremental", inc), ("regular", regular), ("whole history", history)):
        plan = io.checkpointed(S.by_residual(E.estimate_stats(E.map_queries(test, s["classes"]), s["overlaps"], s["tightness"]), w.n, 2))
        p = A.precision(plan.join(real.select("qid").distinct(), "qid", "left_semi"), truth, 2).agg(F.avg("precision").alias("precision"))
        row = p.crossJoin(A.plan_coverage(plan, exact)).select(F.lit(name).alias("upkeep"), "precision", "coverage", "n_queries")
        out = row if out is None else out.unionByName(row)
    return out


query("learning_cost", sql("SELECT (SELECT count(*) FROM train) AS n_queries, (SELECT count(*) FROM candidates WHERE qid IN (SELECT qid FROM train)) AS n_candidates, (SELECT count(*) FROM mapped WHERE qid IN (SELECT qid FROM train)) AS n_mappings", "train", "candidates", "mapped"))(
    lambda w: A.learning_cost(w.train, E.candidates(w.train, w.classes), E.map_queries(w.train, w.classes))
)


# ---- cost of upkeep


@query("update_cost")
def _update_cost(w: Workbench) -> DataFrame:
    """Rows that each update of the published run touches: posed queries read, and rows of (query, candidate class) counted; the bench has the seconds."""
    size, shift, end = scaled(w, 6000, 1000, 13200)
    size, shift = max(size, 60), max(shift, 10)
    qlist, _, posed, _ = drift_table(w)
    paths = qlist.select("qid", *[(F.size(f"p_{f}") + 1).alias(f"s_{f}") for f in C.FIELDS]).withColumn("n", F.expr(" * ".join(f"s_{f}" for f in C.FIELDS)))
    rows = posed.join(paths.select("qid", "n"), "qid").select("seq", "qid", "n")
    out = None
    for at, to in stretches(size, shift, end):
        for name, lo in (("regular", to - size), ("incremental", at), ("whole history", 0)):
            part = rows.filter((F.col("seq") > lo) & (F.col("seq") <= to))
            row = part.agg(F.count(F.lit(1)).alias("n_posed")).crossJoin(part.select("qid", "n").distinct().agg(F.sum("n").alias("n_candidates"))).select(F.lit(to).cast("long").alias("seq"), F.lit(name).alias("upkeep"), "n_posed", "n_candidates")
            out = row if out is None else out.unionByName(row)
    return out


# ---- learned hierarchies

query("learned_tree_sizes")(lambda w: w.learned["trees"].groupBy("attr").agg(F.sum(F.col("is_leaf").cast("long")).alias("n_leaves"), F.count(F.lit(1)).alias("n_nodes"), F.max("depth").alias("depth")))
query("learned_classes")(lambda w: w.learned["classes"].select("class_key", "k", "freq", F.round("expected", 9).alias("expected")))
query("learned_mapping")(lambda w: w.learned["mapped"])
query("learned_estimation_error")(lambda w: A.estimation_error(w.learned["estimated"], w.real, w.test).select(F.round("error", 4).alias("error"), "n_queries"))


@query("learned_plans")
def _learned_plans(w: Workbench) -> DataFrame:
    """Planners over learned hierarchies: precision at 2, distinct answers of two calls, irrelevant first calls."""
    truth, known = io.checkpointed(plan_of(w, "residual_true")), w.real.select("qid").distinct()
    stats, out = nine(w.learned["estimated"]), None
    for name, plan in (("random", S.random(w.test, w.n, 2)), ("coverage", S.by_coverage(stats, 2)), ("residual", S.by_residual(stats, w.n, 2))):
        plan = io.checkpointed(plan.select("qid", "rank", "source_id"))
        precision = A.precision(plan.join(known, "qid", "left_semi"), truth, 2).join(w.test.select("qid", "freq"), "qid").agg(F.round(F.sum(F.col("freq") * F.col("precision")) / F.sum("freq"), 5).alias("precision"))
        answers = A.plan_answers(plan, w.exact).agg(F.round(F.avg("answers"), 4).alias("mean_answers"))
        row = precision.crossJoin(answers).crossJoin(A.irrelevant_rate(plan, w.overlap).select(r6("irrelevant"))).select(F.lit(name).alias("planner"), "*")
        out = row if out is None else out.unionByName(row)
    return out


@query("learned_grid")
def _learned_grid(w: Workbench) -> DataFrame:
    """Classes, statistics and error over learned hierarchies for both thresholds."""
    out = None
    for f in (0.0013, 0.0033):
        state = w.learned_at(f)
        mapped = io.checkpointed(E.map_queries(w.learned["test"], state["classes"]))
        for m in (0.0, 0.1, 0.3):
            kept = state["overlaps"].filter(O.passes(F.col("p"), m))
            error = A.estimation_error(E.estimate_stats(mapped, kept, state["tightness"]), w.real, w.test).select(F.round("error", 4).alias("error"))
            row = error.crossJoin(A.class_count(state["classes"])).crossJoin(A.stats_bytes(kept)).select(F.lit(f).alias("min_freq"), F.lit(m).alias("min_overlap"), "n_classes", "n_stats", "n_bytes", "error")
            out = row if out is None else out.unionByName(row)
    return out
