"""The pair hash table: how many pairs of items of all baskets fall into each entry. It is additive, so the table of the updated
database is the old one less that of the deleted baskets plus that of the inserted ones."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from upkeep.functions.itemsets import pair_bucket


def bucket_counts(baskets: DataFrame, buckets: int) -> DataFrame:
    """(bucket, cnt)."""
    first = baskets.select("items", F.posexplode("items").alias("p", "a"))
    both = first.select("a", F.explode(F.expr("slice(items, p + 2, size(items))")).alias("b"))
    return both.groupBy(pair_bucket("a", "b", buckets).alias("bucket")).agg(F.count("*").alias("cnt"))


def change_buckets(old: DataFrame, minus: DataFrame | None, plus: DataFrame | None) -> DataFrame:
    parts = old.select("bucket", "cnt")
    if minus is not None:
        parts = parts.unionByName(minus.select("bucket", (-F.col("cnt")).alias("cnt")))
    if plus is not None:
        parts = parts.unionByName(plus.select("bucket", "cnt"))
    return parts.groupBy("bucket").agg(F.sum("cnt").alias("cnt"))


def filter_pairs(cands: DataFrame, counts: DataFrame, buckets: int, cut: int) -> DataFrame:
    """The pairs whose entry reaches the cut: a pair's own count can't be above its entry's. counts has a row per entry."""
    full = counts.filter(F.col("cnt") >= cut).select(F.col("bucket").alias("__b"))
    return cands.join(F.broadcast(full), pair_bucket(F.col("items")[0], F.col("items")[1], buckets) == F.col("__b"), "left_semi")
