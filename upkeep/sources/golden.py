"""The two worked examples, rebuilt from their counts: baskets 1 to 6 of items A to E, s = 25 %. Basket 1 is deleted; in the
general example basket 6 is inserted."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from upkeep.sources.delta import Delta

NAMES = "ABCDE"
BASKETS = {1: "ABE", 2: "ABC", 3: "AD", 4: "BD", 5: "CD", 6: "CD"}


def rows(spark: SparkSession, *tids: int) -> DataFrame:
    return spark.createDataFrame([(t, [NAMES.index(c) for c in BASKETS[t]]) for t in tids], "tid long, items array<int>")


def items(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(list(enumerate(NAMES)), "code int, item string")


def delta(spark: SparkSession, kind: str) -> Delta:
    return Delta.of(rows(spark, 1), rows(spark, 2, 3, 4, 5), rows(spark, *([6] if kind == "general" else [])))
