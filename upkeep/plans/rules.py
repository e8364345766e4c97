"""Association rules from stored counts, their measures, and what an update changes about rules and itemsets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from upkeep.functions.itemsets import proper_subsets
from upkeep.functions.support import Support


def derive_rules(itemsets: DataFrame, confidence, head_size: int | None = None) -> DataFrame:
    """(body, head, sup, sup_body, sup_head, confidence): every split of a large set whose confidence reaches the threshold;
    all subsets of a large set are large, so their counts are at hand. The test compares whole numbers."""
    c = Support.of(confidence)
    split = itemsets.filter(F.size("items") > 1).select("items", "sup", F.explode(proper_subsets("items")).alias("body"))
    split = split.withColumn("head", F.array_except("items", "body"))
    if head_size is not None:
        split = split.filter(F.size("head") == head_size)
    known = itemsets.select(F.col("items").alias("__b"), F.col("sup").alias("sup_body"))
    heads = itemsets.select(F.col("items").alias("__h"), F.col("sup").alias("sup_head"))
    good = split.join(known, F.col("body") == F.col("__b")).filter(F.col("sup") * c.den >= F.col("sup_body") * c.num)
    good = good.join(heads, F.col("head") == F.col("__h"))
    return good.select("body", "head", "sup", "sup_body", "sup_head", (F.col("sup") / F.col("sup_body")).alias("confidence"))


def measures(rules: DataFrame, n: int) -> DataFrame:
    """With lift, leverage and conviction (null where the confidence is 1)."""
    return rules.withColumn("lift", F.col("confidence") * n / F.col("sup_head")).withColumn("leverage", F.col("sup") / n - F.col("sup_body") / n * F.col("sup_head") / n).withColumn("conviction", F.try_divide(1 - F.col("sup_head") / n, 1 - F.col("confidence")))


def _diff(old: DataFrame, new: DataFrame, keys: list[str], values: list[str]) -> DataFrame:
    a = old.select(*keys, *(F.col(v).alias(f"old_{v}") for v in values), F.lit(1).alias("__old"))
    b = new.select(*keys, *(F.col(v).alias(f"new_{v}") for v in values), F.lit(1).alias("__new"))
    status = F.when(F.col("__new").isNull(), "obsolete").when(F.col("__old").isNull(), "new").otherwise("unchanged")
    return a.join(b, keys, "full_outer").withColumn("status", status).drop("__old", "__new")


def diff_itemsets(old: DataFrame, new: DataFrame) -> DataFrame:
    """(items, old_sup, new_sup, status)"""
    return _diff(old, new, ["items"], ["sup"])


def diff_rules(old: DataFrame, new: DataFrame) -> DataFrame:
    """(body, head, old and new counts and confidence, status)"""
    return _diff(old, new, ["body", "head"], ["sup", "sup_body", "confidence"])


def same_itemsets(a: DataFrame, b: DataFrame) -> bool:
    x, y = a.select("items", "sup"), b.select("items", "sup")
    return not x.exceptAll(y).limit(1).count() and not y.exceptAll(x).limit(1).count()
