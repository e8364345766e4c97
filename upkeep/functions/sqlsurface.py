"""For SQL users: views of results, functions on itemsets, and Python functions where SQL has none."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def register_functions(spark: SparkSession) -> None:
    """contains_set(items, x) and support_cut(n, num, den), the smallest count that is large among n baskets."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION contains_set(items ARRAY<INT>, x ARRAY<INT>) RETURNS BOOLEAN RETURN size(array_except(x, items)) = 0")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION support_cut(n BIGINT, num BIGINT, den BIGINT) RETURNS BIGINT RETURN CAST(ceil(CAST(n AS DECIMAL(38, 0)) * num / den) AS BIGINT)")
    spark.udtf.register("subsets_of", subsets_of())


def register_views(itemsets: DataFrame, rules: DataFrame | None = None, ledger: DataFrame | None = None) -> None:
    for name, df in (("itemsets", itemsets), ("rules", rules), ("ledger", ledger)):
        if df is not None:
            df.createOrReplaceTempView(name)


def subsets_of():
    """Table function subsets_of(items, k): the subsets of k elements."""
    from itertools import combinations

    class Subsets:
        def eval(self, items: list, k: int) -> Iterator:
            for x in combinations(sorted(items or []), k):
                yield (list(x),)

    return F.udtf(Subsets, returnType="subset: array<int>")


def itemset_text(items: pd.Series) -> pd.Series:
    """Codes as text a|b|c."""
    return items.map(lambda x: None if x is None else "|".join(str(i) for i in x))


def mean_size(items: pd.Series) -> float:
    """Mean number of items of a group of baskets."""
    return float(items.map(len).mean()) if len(items) else 0.0
