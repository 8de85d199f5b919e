"""Queries opN_<name> of the training-data operators, each over its whole table."""

from __future__ import annotations

from pyspark.sql import functions as F

from . import katz, knn, lines, mixing, packing, pages, pii, quality, simhash, substrings
from .common import table


def op1_pii(spark, sf_dir):
    return pii.digest(table(spark, sf_dir, "documents"))


def op2_substrings(spark, sf_dir):
    return substrings.digest(table(spark, sf_dir, "documents"))


def op3_mixing(spark, sf_dir):
    mixed = mixing.mix(table(spark, sf_dir, "documents"))
    return mixed.select("doc_id", "size", "source_size", "target", (F.col("times") * F.col("size")).cast("long").alias("taken"))


def op4_lines(spark, sf_dir):
    return lines.digest(table(spark, sf_dir, "documents"))


def op5_topk(spark, sf_dir):
    return knn.digest(table(spark, sf_dir, "embeddings"))


def op6_html(spark, sf_dir):
    return pages.extract(table(spark, sf_dir, "pages"))


def op7_quality(spark, sf_dir):
    return quality.quality(table(spark, sf_dir, "documents")).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op8_packing(spark, sf_dir):
    return packing.pack(table(spark, sf_dir, "documents"))


def op9_simhash(spark, sf_dir):
    return simhash.digest(table(spark, sf_dir, "documents"))


def op10_katz(spark, sf_dir):
    return katz.score(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_pii, op2_substrings, op3_mixing, op4_lines, op5_topk, op6_html, op7_quality, op8_packing, op9_simhash, op10_katz)}
#: SQL twins where SQL can say the operator; the others are tested against brute force.
ORACLE_SQL: dict[str, str] = {
    "op3_mixing": r"""
        WITH sized AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size, CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '') || ':20'), 1, 15) AS BIGINT) AS h FROM documents),
        src AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY source),
        ranked AS (SELECT *, CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS weight, source_size * 2.0::DOUBLE AS lim FROM src),
        summed AS (SELECT *, (SELECT sum(source_size) FROM src) * 1.5::DOUBLE - coalesce(sum(lim) OVER w, 0) AS left_words, (SELECT sum(weight) FROM ranked) - coalesce(sum(weight) OVER w, 0) AS left_weight FROM ranked
            WINDOW w AS (ORDER BY lim / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
        level AS (SELECT left_words / left_weight AS x FROM summed WHERE NOT left_words * weight > lim * left_weight ORDER BY left_weight DESC LIMIT 1),
        targets AS (SELECT source, source_size, CASE WHEN left_words * weight > lim * left_weight THEN lim ELSE (SELECT x FROM level) * weight END AS target FROM summed),
        split AS (SELECT *, CASE WHEN source_size > 0 THEN CAST(floor(target / source_size) AS BIGINT) ELSE 0 END AS whole FROM targets),
        placed AS (SELECT s.*, t.source_size, t.target, t.whole, sum(size) OVER (PARTITION BY s.source ORDER BY h, doc_id) AS upto FROM sized s JOIN split t ON s.source IS NOT DISTINCT FROM t.source)
        SELECT doc_id, size, source_size, target, CAST((whole + CASE WHEN 2 * upto - size <= 2 * (target - whole * source_size) THEN 1 ELSE 0 END) * size AS BIGINT) AS taken FROM placed""",
    "op5_topk": """
        WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * CAST(x AS DOUBLE))) AS e FROM embeddings WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
        scored AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_dot_product(q.e, c.e) AS BIGINT) AS score FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0)
        SELECT query_id, CAST(r AS INTEGER) AS rank, vec_id, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS r FROM scored) WHERE r <= 5""",
}
