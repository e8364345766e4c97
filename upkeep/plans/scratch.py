"""Mining from scratch, level by level, with or without the pair hash table: the baselines, and the first state."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from upkeep.functions.support import Support
from upkeep.operators.buckets import bucket_counts, filter_pairs
from upkeep.operators.candidates import extend_candidates
from upkeep.operators.counting import count_support, item_supports
from upkeep.plans.ledger import Ledger
from upkeep.plans.state import State
from upkeep.sources.tables import ITEMSETS, keep, keep_counted


def may_extend(n_level: int, k: int) -> bool:
    """A set of k + 1 items needs k + 1 large sets of k."""
    return n_level >= k + 1


def mine(baskets: DataFrame, items: DataFrame, support, pair_buckets: int = 0, how: str = "auto", k_max: int | None = None, method: str | None = None) -> tuple[State, Ledger]:
    """All large itemsets of baskets (tid, items)."""
    s = Support.of(support)
    ledger = Ledger(method or ("hashed level-wise" if pair_buckets else "level-wise"))
    spark = baskets.sparkSession
    with ledger.timed():
        n = baskets.count()
        cut = s.at_least(n)
        buckets = keep(bucket_counts(baskets, pair_buckets)) if pair_buckets else None
        if pair_buckets:
            ledger.memory["buckets"] = 8 * pair_buckets
        levels, k = [], 1
        ledger.record(1, "updated", items.count(), n)
        began = time.perf_counter()
        level = keep(item_supports(baskets).filter(F.col("cnt") >= cut).select("items", F.col("cnt").alias("sup"))) if n else None
        size = level.count() if n else 0
        ledger.rows[-1] = (*ledger.rows[-1][:-1], time.perf_counter() - began)
        while size:
            levels.append(level.select(F.lit(k).alias("k"), "items", "sup"))
            if not may_extend(size, k) or k == k_max:
                break
            k += 1
            cands = extend_candidates(level.select("items", F.lit(0).alias("d_plus"), F.lit(0).alias("d_minus")), k).select("items")
            if k == 2 and buckets is not None:
                cands = filter_pairs(cands, buckets, pair_buckets, cut)
            cands, told = keep_counted(cands, n=F.count(F.lit(1)))
            n_cands = told["n"]
            if not n_cands:
                break
            began = time.perf_counter()
            level, told = keep_counted(count_support(baskets, cands, k, how, n_cands).filter(F.col("cnt") >= cut).select("items", F.col("cnt").alias("sup")), n=F.count(F.lit(1)))
            size = told["n"]
            ledger.record(k, "updated", n_cands, n, time.perf_counter() - began)
        found = levels[0] if levels else spark.createDataFrame([], ITEMSETS)
        for x in levels[1:]:
            found = found.unionByName(x)
    return State(found, items, n, s, buckets, pair_buckets, k_max), ledger


def brute_force(baskets: DataFrame, support, k_max: int) -> DataFrame:
    """(k, items, sup) by listing all subsets of all baskets up to k_max items; for tests."""
    s, n = Support.of(support), baskets.count()
    subsets = baskets.select(F.explode(F.expr("transform(sequence(1, shiftleft(1, size(items)) - 1), m -> filter(items, (x, i) -> (shiftright(m, i) & 1) = 1))")).alias("items")).filter(F.size("items") <= k_max) if n else baskets.select("items").limit(0)
    counted = subsets.groupBy("items").agg(F.count("*").alias("sup")).filter(F.col("sup") >= max(1, s.at_least(n)))
    return counted.select(F.size("items").alias("k"), "items", "sup")


def fp_reference(baskets: DataFrame, support: float) -> DataFrame:
    """(k, items, sup) from MLlib's FP-growth, an independent check. Its threshold is a double: choose one off the boundary."""
    from pyspark.ml.fpm import FPGrowth

    found = FPGrowth(itemsCol="items", minSupport=support, minConfidence=1.0).fit(baskets.select("items")).freqItemsets
    return found.select(F.size("items").alias("k"), F.array_sort("items").alias("items"), F.col("freq").alias("sup"))
