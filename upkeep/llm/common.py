"""Shared helpers of the text operators: table access, durable intermediate results, joins with small tables."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space in all word rules here: space, and tab to carriage return.
BLANKS = " \t\n\x0b\x0c\r"
BLANK_RUN = r"[\x20\x09-\x0D]+"

#: A table joined by broadcast has at most so many rows (each a key and a few numbers); above it, a shuffle join.
BROADCAST_ROWS = 50_000

#: Spark's setting, read when a query starts, by which it removes a query's shuffle files at its end.
FREED_AT_END = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_dir(spark: SparkSession) -> str:
    """The shared folder for intermediate results: the cluster's spark.checkpoint.dir, in local tests a new folder."""
    found = spark.sparkContext.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = tempfile.mkdtemp(prefix="upkeep-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def cut(df: DataFrame, free: bool = False) -> DataFrame:
    """Write df as Parquet into the shared folder and read it back: computed once, and lost executors lose nothing.

    free: Spark removes the shuffle files that led to df when the write ends, not when the driver's JVM next collects garbage."""
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/cut-{uuid.uuid4().hex}"
    before = spark.conf.get(FREED_AT_END, "false")
    spark.conf.set(FREED_AT_END, str(free or before == "true").lower())
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(FREED_AT_END, before)
    return spark.read.schema(df.schema).parquet(path)


def join_small(df: DataFrame, small: DataFrame, on: list[str], how: str = "inner") -> DataFrame:
    """Join with a table that was written by cut(): by broadcast if its counted rows are few, else by shuffle,
    where adaptive execution splits hot keys. Null keys match each other."""
    few = small.count() <= BROADCAST_ROWS
    keys = {k: f"__{k}" for k in on}
    right = small.withColumnsRenamed(keys)
    right = F.broadcast(right) if few else right
    cond = [df[k].eqNullSafe(right[v]) for k, v in keys.items()]
    return df.join(right, cond, how).drop(*keys.values())


def bind(df: DataFrame, name: str, value: Column) -> DataFrame:
    """df with a column that is worked out once for each row: the optimizer copies plain columns into filters and
    expressions that use them, which costs a multiple for array functions; it copies nothing through a generator."""
    return df.withColumn(name, F.explode(F.array(value)))


def words_of(text: Column) -> Column:
    """The words of a text as an array: runs of what isn't white space; empty for null or blank texts."""
    trimmed = F.btrim(F.coalesce(text, F.lit("")), F.lit(BLANKS))
    return F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, BLANK_RUN))


def n_words_of(text: Column) -> Column:
    return F.size(words_of(text)).cast("long")
