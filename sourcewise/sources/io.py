"""Readers and sinks: tables by explicit path, declared schemas, nested query-list exchange, versioned state."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

QUERY_LIST_JSON = "qid BIGINT, freq BIGINT, n_answers BIGINT, overlaps MAP<STRING, BIGINT>"


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_any(spark: SparkSession, fmt: str, schema: str, path: str, **options) -> DataFrame:
    """CSV, JSON, ORC, text or Parquet with a declared schema; nothing is inferred."""
    return spark.read.format(fmt).options(**options).schema(schema).load(path)


def write_any(df: DataFrame, fmt: str, path: str, **options) -> str:
    df.write.format(fmt).options(**options).mode("overwrite").save(path)
    return path


def from_rows(spark: SparkSession, rows: list, schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def query_list_json(query_list: DataFrame, overlaps: DataFrame) -> DataFrame:
    """One JSON document for each query of the list, source sets as map keys."""
    nested = overlaps.groupBy("qid").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct(F.col("mask").cast("string").alias("key"), F.col("n").alias("value"))))).alias("overlaps"))
    return query_list.select("qid", "freq", "n_answers").join(nested, "qid", "left").select("qid", F.to_json(F.struct("qid", "freq", "n_answers", "overlaps")).alias("document"))


def parse_query_list_json(documents: DataFrame, column: str = "document") -> tuple[DataFrame, DataFrame]:
    parsed = documents.select(F.from_json(column, QUERY_LIST_JSON).alias("q")).select("q.*")
    return parsed.select("qid", "freq", "n_answers"), parsed.select("qid", F.explode("overlaps").alias("mask", "n")).withColumn("mask", F.col("mask").cast("bigint"))


def save_state(state: dict[str, DataFrame], folder: str, version: int) -> str:
    """Write every table of a state under its version; the manifest is written last, so a version without one is not complete."""
    for name, df in state.items():
        df.write.mode("overwrite").parquet(f"{folder}/version={version}/{name}")
    spark = next(iter(state.values())).sparkSession
    spark.createDataFrame([(version, sorted(state))], "version INT, tables ARRAY<STRING>").coalesce(1).write.mode("append").parquet(f"{folder}/manifest")
    return folder


def load_state(spark: SparkSession, folder: str, version: int | None = None) -> dict[str, DataFrame]:
    """The newest complete version, or the one asked for."""
    done = spark.read.parquet(f"{folder}/manifest")
    row = (done if version is None else done.filter(F.col("version") == version)).orderBy(F.col("version").desc()).first()
    if row is None:
        raise ValueError(f"no complete version in {folder}")
    return {t: spark.read.parquet(f"{folder}/version={row['version']}/{t}") for t in row["tables"]}


def checkpointed(df: DataFrame) -> DataFrame:
    """Cut lineage in the folder of spark.checkpoint.dir; one is set only where none is."""
    context = df.sparkSession.sparkContext
    if df.sparkSession.conf.get("spark.checkpoint.dir", None) is None and context._jsc.sc().getCheckpointDir().isEmpty():
        import tempfile

        context.setCheckpointDir(tempfile.mkdtemp(prefix="sourcewise-"))
    return df.checkpoint()


def unsized(df: DataFrame) -> DataFrame:
    """A checkpoint without the size that Spark guessed for the plan it came from. A checkpoint carries that guess on and a join multiplies two of them,
    so along a chain of states the number gets millions of digits and planning stands still."""
    jdf = df._jdf.sparkSession().internalCreateDataFrame(df._jdf.queryExecution().toRdd(), df._jdf.schema(), False)
    return DataFrame(jdf, df.sparkSession)


def fits_broadcast(df: DataFrame, limit: int) -> bool:
    return df.limit(limit + 1).count() <= limit


def sent(df: DataFrame, limit: int) -> DataFrame:
    """A broadcast hint if the side is measured to be within the limit; otherwise the plain side."""
    return F.broadcast(df) if fits_broadcast(df, limit) else df


def as_timestamp(c: Column) -> Column:
    return c.cast("timestamp")
