"""Quality rules with adaptive thresholds from mergeable quantile sketches (DataFrame functions only).

Each document gets word and line statistics without leaving its row. Four ratios of them are then put into logarithmic
bins, each `GAMMA` times as wide as the one before, zero apart: the counts of bins are a quantile sketch which answers any
quantile within 1 % of its value, whatever the range, and merges by adding counts. One aggregation gives the sketch of every
(language, source), and adding those up gives each language's and the whole's. A fence is a quantile of the sketch plus a
multiple of its distance from the median, so it has no constant of its own: where a ratio is common it is wide, where it is
rare it is narrow. The quantiles of a group are averaged with its language's, which count as `PRIOR` documents, and those with the
whole's, so small groups lean on their parents without a switch. Documents beyond a fence of their group are rejected by a
join with the fences.

Defined results: null or empty text has no words and fails the base rule; null language or source is a group of its own;
documents that fail the base rule are in no sketch; a group of which all fail takes its parents' fences; an empty table gives
no rows; extra columns are kept by `rejecting` and ignored by `statistics`.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import SPACE_REGEX, WORD_REGEX, bind, stash, words

WINDOW = 5
#: Ratio of neighbouring bins, for quantiles within 1 %.
GAMMA = 1.01 / 0.99
#: Documents that a parent's quantiles stand for in the average with a group's own.
PRIOR = 50.0
ZERO_BIN = -(1 << 30)
#: Name, numerator, denominator, upper quantile and its reach beyond in distances from the median, lower quantile (None: no lower fence).
RATIOS = (
    ("symbols", "n_symbols", "n_words", 0.90, 3.0, None),
    ("lines", "n_dup_lines", "n_lines", 0.99, 1.0, None),
    ("repeats", "n_repeat_words", "n_words", 0.99, 1.0, None),
    ("length", "word_chars", "n_words", 0.90, 3.0, 0.10),
)


def repeated_words(ws: Column, width: int = WINDOW) -> Column:
    """Words inside windows of `width` words that occur twice or more, counted from window hashes sorted within the row."""
    hashes = F.when(F.size(ws) >= width, F.transform(F.sequence(F.lit(1), F.size(ws) - (width - 1)), lambda i: F.xxhash64(F.slice(ws, i, width)))).otherwise(F.array().cast("array<bigint>"))

    def covered(pos: Column) -> Column:
        steps = F.transform(pos, lambda p, k: F.least(F.lit(width), F.coalesce(F.get(pos, k + 1) - p, F.lit(width))))
        return F.aggregate(steps, F.lit(0), lambda a, x: a + x)

    def positions(s: Column) -> Column:
        twin = F.filter(s, lambda x, j: F.coalesce(F.get(s, j - 1)["h"] == x["h"], F.lit(False)) | F.coalesce(F.get(s, j + 1)["h"] == x["h"], F.lit(False)))
        return F.sort_array(F.transform(twin, lambda x: x["i"]))

    def count(h: Column) -> Column:
        pairs = F.sort_array(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))
        return F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).otherwise(bind(bind(pairs, positions), covered))

    return bind(hashes, count).cast("long")


def statistics(docs: DataFrame, text="text") -> DataFrame:
    """All columns of `docs` and the six statistics of each text."""
    t = F.coalesce(F.col(text), F.lit(""))
    lines = F.filter(F.split(t, "\n"), lambda x: x.rlike(WORD_REGEX))
    measured = bind(
        words(t),
        lambda ws: F.struct(
            F.size(ws).cast("long").alias("n_words"),
            F.length(F.array_join(ws, "")).cast("long").alias("word_chars"),
            repeated_words(ws).alias("n_repeat_words"),
        ),
    )
    line_stats = bind(lines, lambda ls: F.struct(F.size(ls).cast("long").alias("n_lines"), (F.size(ls) - F.size(F.array_distinct(ls))).cast("long").alias("n_dup_lines")))
    symbols = (F.length(t) - F.length(F.regexp_replace(t, "[#*$%&|<>]", ""))).cast("long")
    return docs.withColumns({"stat_words": measured, "stat_lines": line_stats, "stat_symbols": symbols})


def flat(stats: DataFrame) -> DataFrame:
    out = stats.withColumns({
        "n_words": F.col("stat_words.n_words"), "word_chars": F.col("stat_words.word_chars"), "n_symbols": F.col("stat_symbols"),
        "n_dup_lines": F.col("stat_lines.n_dup_lines"), "n_lines": F.col("stat_lines.n_lines"), "n_repeat_words": F.col("stat_words.n_repeat_words"),
    })
    return out.withColumn("base_failed", (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words")))


def ratio(name: str) -> Column:
    top, under = next((n, d) for r, n, d, *_ in RATIOS if r == name)
    return F.col(top) / F.greatest(F.col(under), F.lit(1))


def bin_of(value: Column) -> Column:
    return F.when(value > 0, F.ceil(F.ln(value) / F.lit(math.log(GAMMA)))).otherwise(F.lit(ZERO_BIN)).cast("long")


def edge(b: Column, below: int = 0) -> Column:
    """Upper edge of a bin, or with `below` = 1 its lower one."""
    return F.when(b == ZERO_BIN, F.lit(0.0)).otherwise(F.pow(F.lit(GAMMA), b - below))


def sketches(stats: DataFrame) -> DataFrame:
    """(level, g_lang, g_source, ratio, bin, n): sketches of level 2 for language and source, 1 for language, 0 for all, of documents that pass the base rule."""
    bins = F.array(*[F.struct(F.lit(name).alias("ratio"), bin_of(ratio(name)).alias("bin")) for name, *_ in RATIOS])
    fine = stats.filter(~F.col("base_failed")).select("lang", "source", F.inline(bins)).groupBy("lang", "source", "ratio", "bin").agg(F.count(F.lit(1)).alias("n"))
    nobody = F.lit(None).cast("string")
    level = lambda n, lang, source: F.struct(F.lit(n).alias("level"), lang.alias("g_lang"), source.alias("g_source"))
    levels = F.array(level(2, F.col("lang"), F.col("source")), level(1, F.col("lang"), nobody), level(0, nobody, nobody))
    merged = fine.select("ratio", "bin", "n", F.inline(levels))
    return merged.groupBy("level", "g_lang", "g_source", "ratio", "bin").agg(F.sum("n").alias("n"))


def quantiles(stats: DataFrame) -> DataFrame:
    """(level, g_lang, g_source, total, q): of each sketch the quantiles that the fences need, as a map from ratio to low, middle and high."""
    group = Window.partitionBy("level", "g_lang", "g_source", "ratio")
    ranked = sketches(stats).withColumns({"upto": F.sum("n").over(group.orderBy("bin")), "total": F.sum("n").over(group)})
    constants = lambda at: F.create_map(*[x for r in RATIOS for x in (F.lit(r[0]), F.lit(r[at]).cast("double"))])[F.col("ratio")]
    first = lambda share: F.min(F.when(F.col("upto") >= share * F.col("total"), F.col("bin")))
    found = ranked.groupBy("level", "g_lang", "g_source", "ratio").agg(
        F.max("total").alias("total"), edge(first(F.coalesce(constants(5), F.lit(0.0))), 1).alias("low"), edge(first(F.lit(0.5))).alias("middle"), edge(first(constants(3))).alias("high")
    )
    one = lambda name: F.max(F.when(F.col("ratio") == name, F.struct("low", "middle", "high"))).alias(name)
    return found.groupBy("level", "g_lang", "g_source").agg(F.max("total").cast("double").alias("total"), *[one(r[0]) for r in RATIOS])


def fences(stats: DataFrame) -> DataFrame:
    """(f_lang, f_source, f_<ratio>) of all groups: lower and upper fence of each ratio."""
    names = [r[0] for r in RATIOS]
    every = stash(quantiles(stats), "quality-quantiles")
    part = {k: every.filter(F.col("level") == k).select(*[F.col(c).alias(f"l{k}_{c}") for c in ("g_lang", "g_source", "total", *names)]) for k in (0, 1, 2)}
    joined = (
        stats.select("lang", "source").distinct()
        .join(part[2], F.col("lang").eqNullSafe(F.col("l2_g_lang")) & F.col("source").eqNullSafe(F.col("l2_g_source")), "left")
        .join(part[1], F.col("lang").eqNullSafe(F.col("l1_g_lang")), "left")
        .join(part[0], F.lit(True), "left")
    )

    def leaning(name: str, which: str) -> Column:
        out = F.col(f"l0_{name}.{which}")
        for k in (1, 2):
            own, n = F.col(f"l{k}_{name}.{which}"), F.col(f"l{k}_total")
            out = F.when(own.isNull(), out).otherwise((n * own + PRIOR * out) / (n + PRIOR))
        return out

    def fence(name: str, reach: float, has_low: bool) -> Column:
        low, middle, high = (leaning(name, w) for w in ("low", "middle", "high"))
        # a billionth of room keeps a value at its own bin's edge inside, whatever the rounding
        return F.struct(
            (F.when(F.lit(has_low), low - reach * (middle - low)).otherwise(F.lit(-1.0)) * F.lit(1 - 1e-9)).alias("low"), ((high + reach * (high - middle)) * F.lit(1 + 1e-9)).alias("high")
        ).alias(f"f_{name}")

    return joined.select(F.col("lang").alias("f_lang"), F.col("source").alias("f_source"), *[fence(r[0], r[4], r[5] is not None) for r in RATIOS])


def judged(stats: DataFrame) -> DataFrame:
    """`stats` (from `flat`, written once) with `kept`: the base rule passed and every ratio within its group's fences."""
    limits = stash(fences(stats), "quality-fences")  # of known size: few groups are broadcast, and no document is dealt out for them
    inside = F.lit(True)
    for name, *_ in RATIOS:
        inside = inside & ratio(name).between(F.col(f"f_{name}.low"), F.col(f"f_{name}.high"))
    joined = stats.join(limits, F.col("lang").eqNullSafe(F.col("f_lang")) & F.col("source").eqNullSafe(F.col("f_source")))
    return joined.withColumn("kept", F.when(F.col("base_failed"), F.lit(False)).otherwise(inside)).drop(*limits.columns)


def quality(docs: DataFrame) -> DataFrame:
    """Per document: doc_id, the statistics, base_failed and kept."""
    stats = stash(flat(statistics(docs.select("doc_id", "text", "lang", "source"))).select("doc_id", "lang", "source", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_lines", "n_repeat_words", "base_failed"), "quality")
    return judged(stats)


def rejecting(docs: DataFrame) -> DataFrame:
    """The documents that are kept, with their columns as they were."""
    renamed = docs.select(F.col("text"), F.col("lang"), F.col("source"), F.struct(*docs.columns).alias("whole_row"))
    stats = flat(statistics(renamed)).drop("stat_words", "stat_lines", "stat_symbols", "text")
    return judged(stash(stats, "quality-rows")).filter("kept").select("whole_row.*")
