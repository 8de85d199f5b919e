"""Shared pieces of the training-data operators: word rules, table access and shared-folder tables."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed values of the word rule: a word is a maximal run of anything but these ASCII white-space characters.
WORD_REGEX = r"[^\x20\x09-\x0D]+"
SPACE_REGEX = r"[\x20\x09-\x0D]+"
SPACES = " \t\n\x0b\x0c\r"

#: Stands for a null id where Python reads it: a column with nulls would reach pandas as floats, which hold 53 bits only.
NO_ID = -(1 << 63)

#: Bits of a bitmap for each of the rows it stands for (so about one other row in sixteen is taken for one of them), bits of one row of the bitmap,
#: and bits at most: beyond, it lets more rows through to the join behind it.
BITS, BITS_A_ROW, MOST_BITS = 16, 1 << 15, 1 << 28

_own_dir: str | None = None


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir, which all executors share; a temporary one only where it is unset."""
    global _own_dir
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured
    if _own_dir is None:
        _own_dir = tempfile.mkdtemp(prefix="sourcewise-")
        atexit.register(shutil.rmtree, _own_dir, ignore_errors=True)
    return f"file://{_own_dir}"


def stash(df: DataFrame, name: str) -> DataFrame:
    """Write `df` as Parquet to the shared folder and read it back: lineage ends in files any executor can read."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def with_maybe(rows: DataFrame, key: Column, wanted: DataFrame, wanted_key: Column) -> DataFrame:
    """`rows` with `maybe`, which is false only where no row of `wanted` (read from files, as it is counted) has the key, a 64-bit hash.

    The rest of a join then need not be dealt out: keys become bits of a map of at most `MOST_BITS`, and the map is broadcast."""
    size = BITS_A_ROW
    while size < min(BITS * wanted.count(), MOST_BITS):
        size *= 2
    bit = lambda k: F.pmod(k, F.lit(size).cast("long"))
    part = lambda k: F.shiftright(bit(k), 15).cast("int")
    place = lambda k: F.pmod(bit(k), F.lit(BITS_A_ROW)).cast("int")
    # dealt out before they are gathered: each task's own maps would be larger than the bits
    bits = wanted.select(part(wanted_key).alias("bit_part"), place(wanted_key).cast("long").alias("bit_place")).repartition("bit_part")
    maps = bits.groupBy("bit_part").agg(F.bitmap_construct_agg("bit_place").alias("bit_map"))
    byte = F.conv(F.hex(F.substring("bit_map", F.shiftright(F.col("bit_place"), 3) + 1, F.lit(1))), 16, 10).cast("int")
    hit = F.coalesce(F.getbit(byte, F.pmod("bit_place", F.lit(8))) == 1, F.lit(False))
    placed = rows.withColumns({"bit_part": part(key), "bit_place": place(key)})
    return placed.join(F.broadcast(maps), "bit_part", "left").withColumn("maybe", hit).drop("bit_part", "bit_place", "bit_map")


def words(text: Column) -> Column:
    """Words of a text (null: none), an array column."""
    stripped = F.btrim(F.coalesce(text, F.lit("")), F.lit(SPACES))
    return F.when(stripped == "", F.array().cast("array<string>")).otherwise(F.split(stripped, SPACE_REGEX))


def bind(value: Column, body) -> Column:
    """Evaluate `value` once for each row and hand it to `body` as a lambda variable."""
    return F.element_at(F.transform(F.array(value), body), 1)


def word_count(text: Column) -> Column:
    return F.when(text.isNull(), F.lit(0)).otherwise(F.regexp_count(text, F.lit(WORD_REGEX))).cast("long")


def whole_id(doc_id: str) -> Column:
    return F.coalesce(F.col(doc_id).cast("long"), F.lit(NO_ID))


def null_again(df: DataFrame) -> DataFrame:
    return df.withColumn("doc_id", F.nullif(F.col("doc_id"), F.lit(NO_ID)))
