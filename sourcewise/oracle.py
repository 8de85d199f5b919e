"""SQL twins of the methods for DuckDB over the given tables, as common table expressions that name what they need."""

from __future__ import annotations

MIN_FREQ = 0.0013
N_REGIONS = 5

BASE: dict[str, tuple[tuple[str, ...], str]] = {
    "catalog": ((), """
        SELECT l_partkey * 10000 + year(l_shipdate) AS tuple_key, any_value(p_name) AS title, any_value(p_brand || '/' || CAST(p_size AS VARCHAR)) AS author, any_value(p_type) AS venue,
            CAST(year(l_shipdate) AS INTEGER) AS year, bit_or(CAST(1 AS BIGINT) << n_regionkey) AS mask
        FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY l_partkey, year(l_shipdate)"""),
    "drawn": ((), """
        SELECT row_number() OVER (ORDER BY o_orderdate, o_orderkey) AS seq, o_orderdate AS ts, o_orderkey AS k, o_custkey, (o_orderkey * 7919 + 104729) % 10007 AS h, (o_orderkey * 15485863 + 32452843) % 10009 AS g,
            CAST((o_orderkey * 49979687 + 86028121) % 23 + 1 AS INTEGER) AS pattern, (o_orderkey * 67867967) % 3 AS tok, (o_orderkey * 31 + 7) % 100 < 18 AS is_test FROM orders"""),
    "log": (("drawn",), """
        SELECT seq, ts, k, o_custkey, pattern, is_test, CASE WHEN pattern % 2 = 1 THEN CASE WHEN tok = 2 THEN p_name ELSE string_split(p_name, ' ')[tok + 1] END END AS title,
            CASE WHEN (pattern // 2) % 2 = 1 THEN p_brand || '/' || CAST(p_size AS VARCHAR) END AS author, CASE WHEN (pattern // 4) % 2 = 1 THEN p_type END AS venue,
            CAST(CASE pattern // 8 WHEN 1 THEN y WHEN 2 THEN y - 2 END AS INTEGER) AS year_lo, CAST(CASE WHEN pattern // 8 >= 1 THEN y END AS INTEGER) AS year_hi
        FROM (SELECT *, ((h * h * h * (SELECT count(*) FROM part)) // 1002101470343) % (SELECT count(*) FROM part) AS anchor, 2001 - ((g * g * g * 7) // 1002701702729) AS y FROM drawn) JOIN part ON anchor = p_partkey"""),
    "log_drift": (("drawn",), """
        SELECT seq, pattern, is_test, CASE WHEN pattern % 2 = 1 THEN CASE WHEN tok = 2 THEN p_name ELSE string_split(p_name, ' ')[tok + 1] END END AS title,
            CASE WHEN (pattern // 2) % 2 = 1 THEN p_brand || '/' || CAST(p_size AS VARCHAR) END AS author, CASE WHEN (pattern // 4) % 2 = 1 THEN p_type END AS venue,
            CAST(CASE pattern // 8 WHEN 1 THEN y WHEN 2 THEN y - 2 END AS INTEGER) AS year_lo, CAST(CASE WHEN pattern // 8 >= 1 THEN y END AS INTEGER) AS year_hi
        FROM (SELECT *, (((h * h * h * n) // 1002101470343) % n + (seq // 5000) * (n // 10)) % n AS anchor, 2001 - ((g * g * g * 7) // 1002701702729) AS y FROM drawn, (SELECT count(*) AS n FROM part)) JOIN part ON anchor = p_partkey"""),
    "queries": (("log",), """
        SELECT min(seq) AS qid, title, author, venue, year_lo, year_hi, pattern, count(*) AS freq, count(*) FILTER (NOT is_test) AS freq_train, count(*) FILTER (is_test) AS freq_test,
            CASE WHEN year_lo IS NULL THEN NULL WHEN year_lo = year_hi THEN CAST(year_lo AS VARCHAR) ELSE year_lo || '-' || year_hi END AS yv
        FROM log GROUP BY title, author, venue, year_lo, year_hi, pattern"""),
    "cells": (("catalog",), """
        SELECT mask, t, a, v, y, count(*) AS n FROM (SELECT mask, unnest(list_distinct([title] || string_split(title, ' '))) AS t0, author, venue, year FROM catalog)
            CROSS JOIN LATERAL (SELECT t0 AS t) AS tt CROSS JOIN LATERAL (SELECT author AS a) AS aa CROSS JOIN LATERAL (SELECT venue AS v) AS vv CROSS JOIN LATERAL (SELECT year AS y) AS yy GROUP BY ALL"""),
    "wide": (("catalog",), """
        SELECT mask, t, a, v, y, count(*) AS n FROM (
            SELECT mask, unnest(list_distinct([title] || string_split(title, ' '))) AS t, author, venue, year FROM catalog UNION ALL SELECT mask, NULL, author, venue, year FROM catalog) x
        CROSS JOIN LATERAL (SELECT x.author AS a UNION ALL SELECT NULL) aa CROSS JOIN LATERAL (SELECT x.venue AS v UNION ALL SELECT NULL) vv CROSS JOIN LATERAL (SELECT x.year AS y UNION ALL SELECT NULL) yy GROUP BY ALL"""),
    "asked": (("queries",), "SELECT qid, title, author, venue, unnest(CASE WHEN year_lo IS NULL THEN [NULL] ELSE range(year_lo, year_hi + 1) END) AS y FROM queries"),
    "exact": (("asked", "wide"), """
        SELECT qid, mask, CAST(sum(n) AS BIGINT) AS n FROM asked JOIN wide ON coalesce(title, '*') = coalesce(t, '*') AND coalesce(author, '*') = coalesce(a, '*') AND coalesce(venue, '*') = coalesce(v, '*') AND coalesce(asked.y, -1) = coalesce(wide.y, -1) GROUP BY qid, mask"""),
    "sets": ((), "SELECT CAST(range AS BIGINT) AS s FROM range(1, 32)"),
    "overlap": (("exact", "sets"), "SELECT qid, s AS mask, CAST(sum(n) AS BIGINT) AS n FROM exact, sets WHERE mask & s = s GROUP BY qid, s"),
    "qlist": (("queries", "exact"), "SELECT q.*, coalesce(a.n_answers, 0) AS n_answers FROM queries q LEFT JOIN (SELECT qid, CAST(sum(n) AS BIGINT) AS n_answers FROM exact GROUP BY qid) a USING (qid)"),
    "stats": (("overlap", "qlist"), "SELECT qid, mask, n / n_answers AS p FROM overlap JOIN qlist USING (qid)"),
    "train": (("qlist",), "SELECT * EXCLUDE (freq, freq_train, freq_test), freq_train AS freq FROM qlist WHERE freq_train > 0"),
    "test": (("qlist",), "SELECT * EXCLUDE (freq, freq_train, freq_test), freq_test AS freq FROM qlist WHERE freq_test > 0"),
    "nodes_t": (("queries",), "SELECT qid, CAST(NULL AS VARCHAR) AS n, 0 AS d FROM queries UNION ALL SELECT qid, title, 1 FROM queries WHERE title IS NOT NULL"),
    "nodes_a": (("queries",), "SELECT qid, CAST(NULL AS VARCHAR) AS n, 0 AS d FROM queries UNION ALL SELECT qid, split_part(author, '/', 1), 1 FROM queries WHERE author IS NOT NULL UNION ALL SELECT qid, author, 2 FROM queries WHERE author IS NOT NULL"),
    "nodes_v": (("queries",), "SELECT qid, CAST(NULL AS VARCHAR) AS n, 0 AS d FROM queries UNION ALL SELECT qid, CASE WHEN venue IN ('ECONOMY', 'SMALL', 'PROMO') THEN 'compact' ELSE 'full' END, 1 FROM queries WHERE venue IS NOT NULL UNION ALL SELECT qid, venue, 2 FROM queries WHERE venue IS NOT NULL"),
    "nodes_y": (("queries",), "SELECT qid, CAST(NULL AS VARCHAR) AS n, 0 AS d FROM queries UNION ALL SELECT qid, CASE WHEN yv LIKE '%-%' THEN yv WHEN year_lo <= 1997 THEN 'early' WHEN year_lo <= 1999 THEN 'mid' ELSE 'late' END, 1 FROM queries WHERE yv IS NOT NULL UNION ALL SELECT qid, yv, 2 FROM queries WHERE yv IS NOT NULL AND yv NOT LIKE '%-%'"),
    "product": (("nodes_t", "nodes_a", "nodes_v", "nodes_y"), """
        SELECT qid, t.n AS t, a.n AS a, v.n AS v, y.n AS y, t.d AS d_t, a.d AS d_a, v.d AS d_v, y.d AS d_y, coalesce(t.n, '*') || '|' || coalesce(a.n, '*') || '|' || coalesce(v.n, '*') || '|' || coalesce(y.n, '*') AS class_key,
            CAST((t.n IS NOT NULL)::INT + (a.n IS NOT NULL)::INT + (v.n IS NOT NULL)::INT + (y.n IS NOT NULL)::INT AS INTEGER) AS k
        FROM nodes_t t JOIN nodes_a a USING (qid) JOIN nodes_v v USING (qid) JOIN nodes_y y USING (qid)"""),
    "all_classes": (("product", "train"), "SELECT class_key, any_value(t) AS t, any_value(a) AS a, any_value(v) AS v, any_value(y) AS y, any_value(k) AS k, CAST(sum(freq) AS BIGINT) AS freq, sum(freq) / (SELECT sum(freq) FROM train) AS p FROM product JOIN train USING (qid) GROUP BY class_key"),
    "classes": (("all_classes",), f"SELECT * FROM all_classes WHERE p >= {MIN_FREQ} OR class_key = '*|*|*|*'"),
    "candidates": (("product", "classes"), "SELECT qid, class_key, d_t, d_a, d_v, d_y FROM product WHERE class_key IN (SELECT class_key FROM classes)"),
    "mapped": (("candidates",), """
        SELECT qid, class_key FROM candidates c WHERE NOT EXISTS (SELECT 1 FROM candidates o WHERE o.qid = c.qid AND o.class_key <> c.class_key AND o.d_t >= c.d_t AND o.d_a >= c.d_a AND o.d_v >= c.d_v AND o.d_y >= c.d_y)"""),
    "members": (("candidates", "train"), "SELECT class_key, qid, freq FROM candidates JOIN train USING (qid) WHERE n_answers > 0"),
    "weights": (("members",), "SELECT class_key, sum(freq) AS weight FROM members GROUP BY class_key"),
    "class_overlap": (("members", "stats", "weights"), "SELECT class_key, mask, sum(freq * p) / any_value(weight) AS p FROM members JOIN stats USING (qid) JOIN weights USING (class_key) GROUP BY class_key, mask"),
    "tight": (("members", "stats", "class_overlap"), """
        SELECT class_key, sum(freq * sqrt(greatest(coalesce(cc, 0) + coalesce(qq, 0) - 2 * coalesce(dot, 0), 0))) / sum(freq) AS spread,
            1 / greatest(sum(freq * sqrt(greatest(coalesce(cc, 0) + coalesce(qq, 0) - 2 * coalesce(dot, 0), 0))) / sum(freq), 1e-6) AS tightness
        FROM members LEFT JOIN (SELECT class_key, sum(p * p) AS cc FROM class_overlap GROUP BY class_key) USING (class_key) LEFT JOIN (SELECT qid, sum(p * p) AS qq FROM stats GROUP BY qid) USING (qid)
            LEFT JOIN (SELECT m.class_key, m.qid, sum(s.p * o.p) AS dot FROM members m JOIN stats s USING (qid) JOIN class_overlap o ON o.class_key = m.class_key AND o.mask = s.mask GROUP BY m.class_key, m.qid) USING (class_key, qid)
        GROUP BY class_key"""),
    "test_mapped": (("mapped", "test"), "SELECT qid, class_key FROM mapped WHERE qid IN (SELECT qid FROM test)"),
    "estimated": (("test_mapped", "tight", "class_overlap"), """
        SELECT qid, mask, sum(tightness * p) / any_value(all_w) AS p FROM test_mapped JOIN tight USING (class_key) JOIN class_overlap USING (class_key)
            JOIN (SELECT qid, sum(tightness) AS all_w FROM test_mapped JOIN tight USING (class_key) GROUP BY qid) USING (qid) GROUP BY qid, mask"""),
    "samples": ((), """
        SELECT event_id, ts, user_id, source_id, pattern, value AS raw_ms, value * ((1 + source_id) * (1 + pattern % 2 + (pattern // 2) % 2 + (pattern // 4) % 2 + CASE WHEN pattern // 8 > 0 THEN 1 ELSE 0 END) / 4.0) AS ms
        FROM (SELECT *, CAST(dense_rank() OVER (ORDER BY event_type) - 1 AS INTEGER) AS source_id, CAST(CAST(json_extract(props, '$.k') AS INTEGER) % 23 + 1 AS INTEGER) AS pattern FROM events)"""),
    "profile": (("samples",), "SELECT source_id, pattern, avg(ms) AS mean_ms, count(*) AS n, stddev_pop(ms) AS sd_ms FROM samples GROUP BY source_id, pattern"),
    "latency": (("profile", "test"), """
        SELECT qid, s.source_id, coalesce(p.mean_ms, s.source_ms) AS ms FROM test CROSS JOIN (SELECT source_id, sum(mean_ms * n) / sum(n) AS source_ms FROM profile GROUP BY source_id) s LEFT JOIN profile p ON p.source_id = s.source_id AND p.pattern = test.pattern"""),
    "five": ((), "SELECT CAST(range AS INTEGER) AS source_id, CAST(1 AS BIGINT) << range AS b FROM range(5)"),
    "catalog20": (("catalog",), """
        SELECT tuple_key, title, author, venue, year, mask | CASE WHEN (tuple_key // 10000 * 31 + year) % 10 < 8 THEN mask << 5 ELSE 0 END | CASE WHEN vno < 5 AND (tuple_key // 10000 + year) % 2 = 0 THEN CAST(1 AS BIGINT) << (10 + vno) ELSE 0 END"""
        + "".join(f" | CASE WHEN (tuple_key // 10000 * 17 + year * 13 + {j * 101}) % 20 = 0 THEN {1 << j} ELSE 0 END" for j in range(15, 20))
        + " AS mask FROM (SELECT *, dense_rank() OVER (ORDER BY venue) - 1 AS vno FROM catalog)"),
}
del BASE["cells"]


def greedy(name: str, stats: str, k: int, score: str = "gain", latency: str = "", sources: str = "five") -> dict[str, tuple[tuple[str, ...], str]]:
    """CTEs of an unrolled greedy plan: name_1 ... name_k and name, (qid, rank, source_id, gain, utility)."""
    out, chosen, before = {}, "CAST(0 AS BIGINT)", ""
    for i in range(1, k + 1):
        deps = (stats, sources, *((latency,) if latency else ()), *((f"{name}_{i - 1}",) if i > 1 else ()))
        prior = f"JOIN (SELECT qid, chosen FROM {name}_{i - 1}) c USING (qid)" if i > 1 else ""
        m = "c.chosen" if i > 1 else chosen
        lat = f"JOIN {latency} l ON l.qid = g.qid AND l.source_id = g.source_id" if latency else ""
        out[f"{name}_{i}"] = (deps, f"""
            SELECT qid, {i} AS rank, source_id, gain, utility, chosen | b AS chosen FROM (
                SELECT *, row_number() OVER (PARTITION BY qid ORDER BY utility DESC, source_id) AS r FROM (
                    SELECT g.qid, g.source_id, b, chosen, gain, {score} AS utility FROM (
                        SELECT qid, source_id, b, {m} AS chosen, greatest(round(coalesce(sum(CASE WHEN s.mask & b <> 0 AND s.mask & ~({m} | b) = 0 THEN CASE WHEN bit_count(s.mask) % 2 = 1 THEN p ELSE -p END END), 0), 9), 0) + 0.0 AS gain
                        FROM {stats} s {prior} CROSS JOIN {sources} WHERE {m} & b = 0 GROUP BY qid, source_id, b{", c.chosen" if i > 1 else ""}) g {lat})) WHERE r = 1""")
    out[name] = (tuple(f"{name}_{i}" for i in range(1, k + 1)), " UNION ALL ".join(f"SELECT qid, rank, source_id, gain, utility, chosen FROM {name}_{i}" for i in range(1, k + 1)))
    return out


def sql(final: str, *needs: str, extra: dict[str, tuple[tuple[str, ...], str]] | None = None) -> str:
    """WITH clause of everything that `needs` depend on, then the final SELECT."""
    known, done, parts = BASE | (extra or {}), set(), []

    def add(name: str) -> None:
        if name in done:
            return
        done.add(name)
        for d in known[name][0]:
            add(d)
        parts.append(f"{name} AS ({known[name][1]})")

    for n in needs:
        add(n)
    return ("WITH " + ",\n".join(parts) + "\n" if parts else "") + final
