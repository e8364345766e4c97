"""Prunes: what the stored counts, the deltas' counts and bounds already decide about a candidate.

Each function adds a reason to column ``gone`` of rows that still have none; ``cuts`` holds the whole-number cut-offs of one
update. With an empty old database the tests on small sets are strict, as "small" then doesn't mean below the threshold.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from upkeep.functions.support import Support


@dataclass(frozen=True)
class Cuts:
    """Cut-offs for an update of n_old baskets by n_minus deleted and n_plus inserted ones."""

    support: Support
    n_old: int
    n_minus: int
    n_plus: int

    @property
    def growth(self) -> int:
        return self.n_plus - self.n_minus

    @property
    def n_new(self) -> int:
        return self.n_old + self.growth

    @property
    def large(self) -> int:
        """A count from here on is large in the updated database."""
        return self.support.at_least(self.n_new)

    @property
    def too_little(self) -> int:
        """A set that was small and changed by this much at most stays small."""
        return self.support.at_most(self.growth) if self.n_old else self.support.below(self.growth)

    @property
    def much(self) -> int:
        """From here on, a change bound says that the count in the deleted baskets can't rule a small set out."""
        return self.support.at_least(self.growth)

    @property
    def large_in_minus(self) -> int:
        return self.support.at_least(self.n_minus)


def of_part(p: str) -> Column:
    return F.col("part") == p


def mark(df: DataFrame, step: str, test: Column) -> DataFrame:
    return df.withColumn("gone", F.coalesce("gone", F.when(test, step)))


def prune_before_minus(df: DataFrame, cuts: Cuts) -> DataFrame:
    """By bounds alone: old large sets that even all of the bound can't keep large; small ones that can't gain enough."""
    df = mark(df, "bound_large", of_part("P") & (F.col("sup") + F.col("b_plus") < cuts.large))
    return mark(df, "bound_small", of_part("Q") & (F.col("b_plus") <= cuts.too_little))


def reserve(df: DataFrame, cuts: Cuts, policy: str = "auto") -> DataFrame:
    """Small sets for which the scan of the deleted baskets would decide nothing skip it (part R); their d_minus is a bound."""
    if policy not in ("auto", "never", "always"):
        raise ValueError(f"no such policy: {policy}")
    if policy == "never" or policy == "auto" and cuts.n_minus <= cuts.n_plus:
        return df
    moved = of_part("Q") & F.col("gone").isNull() & (F.col("b_plus") - F.col("b_minus") >= cuts.much)
    return df.withColumn("part", F.when(moved, "R").otherwise(F.col("part"))).withColumn("d_minus", F.when(of_part("R"), F.col("b_minus")).otherwise(F.col("d_minus"))).withColumn("d_minus_exact", ~of_part("R"))


def prune_after_minus(df: DataFrame, cuts: Cuts) -> DataFrame:
    df = mark(df, "minus_large", of_part("P") & (F.col("sup") + F.col("b_plus") - F.col("d_minus") < cuts.large))
    return mark(df, "minus_small", of_part("Q") & (F.col("b_plus") - F.col("d_minus") <= cuts.too_little))


def prune_slack(df: DataFrame, cuts: Cuts) -> DataFrame:
    """The basic method's test of old large sets: all inserted baskets together can't bring them back."""
    return mark(df, "slack", of_part("P") & (F.col("sup") - F.col("d_minus") < cuts.large - cuts.n_plus))


def prune_by_change(df: DataFrame, cuts: Cuts) -> DataFrame:
    return mark(df, "change", of_part("Q") & (F.col("d_plus") - F.col("d_minus") <= cuts.too_little))


def prune_reserved(df: DataFrame, cuts: Cuts) -> DataFrame:
    return mark(df, "reserved", of_part("R") & (F.col("d_plus") <= cuts.too_little))


def prune_deleted_large(df: DataFrame, cuts: Cuts) -> DataFrame:
    """Without insertions, a set that was small in all and is large in the deleted part is small in the rest."""
    return mark(df, "deleted_large", of_part("Q") & (F.col("d_minus") >= cuts.large_in_minus)) if cuts.n_old else df


def screen_by_small_items(df: DataFrame, small: DataFrame) -> DataFrame:
    """Small sets with an item that is small in the deleted part are small there, so they skip its scan (part R).

    small: (code), at most the dictionary; joined by an anti join on exploded items."""
    codes = small.select(F.col("code").alias("__c"))
    hit = df.filter(of_part("Q") & F.col("gone").isNull()).select("items", F.explode("items").alias("i")).join(codes, F.col("i") == F.col("__c"), "left_semi").select(F.col("items").alias("__items")).distinct()
    out = df.join(hit, F.col("items") == F.col("__items"), "left")
    return out.withColumn("part", F.when(F.col("__items").isNotNull(), "R").otherwise(F.col("part"))).drop("__items")


def apply_change(df: DataFrame) -> DataFrame:
    """Old count plus what came less what went, for sets whose old count is known."""
    return df.withColumn("sup", F.when(of_part("P"), F.col("sup") + F.col("d_plus") - F.col("d_minus")).otherwise(F.col("sup")))
