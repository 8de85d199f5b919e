"""Source sets as bit masks (up to 63 sources) and signed sums over them, as Column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

STATS = "array<struct<mask:bigint,p:double>>"


def bits(mask: Column) -> Column:
    """Single-source masks of a mask's members, ascending."""
    return F.filter(F.transform(F.sequence(F.lit(0), F.lit(62)), lambda b: mask.bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), b))), lambda x: x != 0)


def submasks(mask: Column) -> Column:
    """All non-empty subsets of a mask, built member by member, so a sparse mask over many sources stays cheap."""
    grown = F.aggregate(bits(mask), F.array(F.lit(0).cast("long")), lambda acc, b: F.concat(acc, F.transform(acc, lambda x: x.bitwiseOR(b))))
    return F.filter(grown, lambda x: x != 0)


def covers(mask: Column, wanted: Column) -> Column:
    return mask.bitwiseAND(wanted) == wanted


def superset_sum(exact: DataFrame, *keys: str, n: str = "n") -> DataFrame:
    """Counts by exact set -> inclusive counts: a set's count includes tuples that further sources hold too."""
    return exact.select(*keys, F.explode(submasks(F.col("mask"))).alias("mask"), n).groupBy(*keys, "mask").agg(F.sum(n).alias(n))


def exclusive_counts(inclusive: DataFrame, *keys: str, n: str = "n") -> DataFrame:
    """Inclusive counts -> counts by exact set, by signed sums over supersets; zero rows are dropped."""
    signed = inclusive.select(*keys, F.col("mask").alias("sup"), F.explode(submasks(F.col("mask"))).alias("mask"), n)
    sign = F.when((F.bit_count("sup") - F.bit_count("mask")) % 2 == 0, F.col(n)).otherwise(-F.col(n))
    return signed.groupBy(*keys, "mask").agg(F.sum(sign).alias(n)).filter(F.col(n) != 0)


def residual(stats: Column, chosen: Column, source_bit: Column, clamp: bool = True) -> Column:
    """Residual coverage of a source: signed sum over the stored sets made of it and chosen sources only (absent sets count zero).

    Rounded to nine digits, so that sources whose residuals are equal tie whatever order the terms were added in."""
    inside = F.filter(stats, lambda x: (x["mask"].bitwiseAND(source_bit) != 0) & (x["mask"].bitwiseAND(F.bitwise_not(chosen.bitwiseOR(source_bit))) == 0))
    total = F.aggregate(inside, F.lit(0.0), lambda acc, x: acc + F.when(F.bit_count(x["mask"]) % 2 == 1, x["p"]).otherwise(-x["p"]))
    total = F.round(total, 9)
    return F.greatest(total, F.lit(0.0)) if clamp else total


def lookups(stats: Column, chosen: Column) -> Column:
    """Stored sets made of chosen sources and at most one more: what one greedy step reads."""
    return F.size(F.filter(stats, lambda x: F.bit_count(x["mask"].bitwiseAND(F.bitwise_not(chosen))) <= 1))


def tightness_weight(spread: Column, eps: float) -> Column:
    return F.lit(1.0) / F.greatest(spread, F.lit(eps))


class WideMask:
    """Source sets beyond 63 sources: arrays of 63-bit words, the same operations word by word."""

    @staticmethod
    def covers(words: Column, wanted: Column) -> Column:
        return F.forall(F.zip_with(words, wanted, lambda a, b: F.coalesce(a, F.lit(0)).bitwiseAND(F.coalesce(b, F.lit(0))) == F.coalesce(b, F.lit(0))), lambda x: x)

    @staticmethod
    def union(a: Column, b: Column) -> Column:
        return F.zip_with(a, b, lambda x, y: F.coalesce(x, F.lit(0)).bitwiseOR(F.coalesce(y, F.lit(0))))

    @staticmethod
    def count(words: Column) -> Column:
        return F.aggregate(words, F.lit(0), lambda acc, x: acc + F.bit_count(x))
