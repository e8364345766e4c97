"""Candidates: extending large itemsets by one item, with bounds on their counts in the deltas, and their parts.

A level is a table (items, sup, d_plus, d_minus, d_minus_exact) of large itemsets of one size.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from upkeep.functions.itemsets import subsets_without_one

#: Large items up to this many are broadcast to each other; beyond, their pairs are made in blocks.
BROADCAST_LEVEL, PAIR_BLOCKS = 20_000, 64


def first_candidates(items: DataFrame, plus: int, minus: int) -> DataFrame:
    """Every item is a candidate; an empty set is in all baskets, so the deltas' sizes are the bounds."""
    return items.select(F.array("code").alias("items"), F.lit(plus).cast("long").alias("b_plus"), F.lit(minus).cast("long").alias("b_minus"))


def extend_candidates(level: DataFrame, k: int) -> DataFrame:
    """(items, b_plus, b_minus): k-sets all of whose subsets of k - 1 are in level, with the least counts among these.

    Two sets that agree but for their last item make one candidate (an equi join from k = 3 on); the other subsets are looked
    up by a join, and one aggregation both counts them and takes the least delta counts."""
    a = level.select(F.col("items").alias("x"), F.col("d_plus").alias("p1"), F.col("d_minus").alias("m1"))
    b = level.select(F.col("items").alias("y"), F.col("d_plus").alias("p2"), F.col("d_minus").alias("m2"))
    if k == 2:
        # All pairs of large items are candidates. Their list is broadcast while it is short; a longer one meets itself in
        # PAIR_BLOCKS blocks, so that no task holds more than two of them.
        condition = F.col("x")[0] < F.col("y")[0]
        if level.limit(BROADCAST_LEVEL + 1).count() <= BROADCAST_LEVEL:
            made = a.join(F.broadcast(b), condition)
        else:
            block = lambda c: F.pmod(F.xxhash64(c), F.lit(PAIR_BLOCKS))
            blocks = F.sequence(F.lit(0), F.lit(PAIR_BLOCKS - 1))
            a = a.withColumn("__i", block("x")).withColumn("__j", F.explode(blocks))
            b = b.withColumn("__q", block("y")).withColumn("__p", F.explode(blocks))
            made = a.join(b.hint("shuffle_hash"), (F.col("__i") == F.col("__p")) & (F.col("__j") == F.col("__q")) & condition)
        return made.select(F.array(F.col("x")[0], F.col("y")[0]).alias("items"), F.least("p1", "p2").alias("b_plus"), F.least("m1", "m2").alias("b_minus"))
    a = a.withColumn("hx", F.slice("x", 1, k - 2))
    b = b.withColumn("hy", F.slice("y", 1, k - 2))
    made = a.join(b, (F.col("hx") == F.col("hy")) & (F.col("x")[k - 2] < F.col("y")[k - 2]))
    made = made.select(F.concat("x", F.slice("y", k - 1, 1)).alias("items"))
    parts = made.select("items", F.explode(subsets_without_one("items")).alias("sub"))
    known = level.select(F.col("items").alias("__sub"), "d_plus", "d_minus")
    found = parts.join(known, F.col("sub") == F.col("__sub"))
    return found.groupBy("items").agg(F.count("*").alias("__n"), F.min("d_plus").alias("b_plus"), F.min("d_minus").alias("b_minus")).filter(F.col("__n") == k).drop("__n")


def pairs_in(baskets: DataFrame, level: DataFrame) -> DataFrame:
    """Pairs of large items that occur together in baskets: all that can become new when the database doesn't shrink."""
    kept = baskets.select(F.explode(F.expr("flatten(transform(items, (x, i) -> transform(slice(items, i + 2, size(items)), y -> array(x, y))))")).alias("items")).distinct()
    one = level.select(F.col("items")[0].alias("__i"))
    return kept.join(one, F.col("items")[0] == F.col("__i"), "left_semi").join(one, F.col("items")[1] == F.col("__i"), "left_semi")


def split_by_history(cands: DataFrame, old_level: DataFrame) -> DataFrame:
    """cands with part 'P' and the old count for sets that were large, else part 'Q' and count 0."""
    old = old_level.select(F.col("items").alias("__items"), F.col("sup").alias("__sup"))
    joined = cands.join(old, F.col("items") == F.col("__items"), "left")
    return joined.select(*cands.columns, F.when(F.col("__sup").isNotNull(), "P").otherwise("Q").alias("part"), F.coalesce("__sup", F.lit(0)).cast("long").alias("sup"))
