"""Maintenance under deletions only: the plain method, and the one that screens candidates by items small in the deleted part."""

from __future__ import annotations

import time

from pyspark.sql import functions as F

from upkeep.operators import pruning as pr
from upkeep.operators.candidates import extend_candidates, first_candidates, split_by_history
from upkeep.plans.general import counted, kept_and_told
from upkeep.plans.ledger import Ledger
from upkeep.plans.scratch import may_extend
from upkeep.plans.state import State
from upkeep.sources.delta import Delta
from upkeep.sources.tables import ITEMSETS, keep, keep_counted


def maintain_deletions(state: State, delta: Delta, screen: bool = True, how: str = "auto", k_max: int | None = None) -> tuple[State, Ledger]:
    """The state after the deletions in delta. With screen, candidates that weren't large and have an item small in the deleted
    baskets skip the count there: they are small there too, so no prune would remove them."""
    ledger = Ledger("screened deletion maintainer" if screen else "deletion maintainer")
    if delta.n_plus:
        raise ValueError("there are insertions; use maintain")
    if not delta.n_minus:
        return state, ledger
    cuts = pr.Cuts(state.support, state.n, delta.n_minus, 0)
    n_kept = state.n - delta.n_minus
    if n_kept < 0:
        raise ValueError("more baskets are deleted than there are")
    spark = state.itemsets.sparkSession
    if not n_kept:
        return State(spark.createDataFrame([], ITEMSETS), state.items, 0, state.support), ledger
    levels, level, small, k = [], None, None, 1
    with ledger.timed():
        while True:
            cands = first_candidates(state.items, 0, delta.n_minus) if k == 1 else extend_candidates(level, k)
            zero = F.lit(0).cast("long")
            cands = split_by_history(cands, state.level(k)).select("*", zero.alias("d_minus"), zero.alias("d_plus"), zero.alias("kept"), F.lit(None).cast("string").alias("gone"))
            if screen and k > 1:
                cands = pr.screen_by_small_items(cands, small)
            cands, left, _ = kept_and_told(cands)
            if not sum(left.values()):
                break
            began = time.perf_counter()
            n = left["P"] + left["Q"]
            if n:
                cands = counted(cands, delta.minus, k, "d_minus", "PQ", how, n)
            if k == 1 and screen:
                # All items, those that don't occur included.
                cands = keep(cands)
                small = keep(cands.filter(F.col("d_minus") < cuts.large_in_minus).select(F.col("items")[0].alias("code")))
                ledger.memory["small_items"] = 4 * small.count()
            cands, left, gone = kept_and_told(pr.prune_deleted_large(pr.apply_change(cands), cuts))
            ledger.record(k, "deleted", n, delta.n_minus, time.perf_counter() - began)
            ledger.removed(k, gone)
            began = time.perf_counter()
            n = left["Q"] + left["R"]
            if n:
                cands = counted(cands, delta.kept, k, "kept", "QR", how, n)
            total = F.when(F.col("part") == "P", F.col("sup")).otherwise(F.col("kept"))
            level = cands.filter("gone is null").withColumn("sup", total).filter(F.col("sup") >= cuts.large)
            level, told = keep_counted(level.select("items", "sup", "d_plus", "d_minus"), size=F.count(F.lit(1)))
            size = told["size"]
            ledger.record(k, "unchanged", n, n_kept, time.perf_counter() - began)
            if size:
                levels.append(level.select(F.lit(k).alias("k"), "items", "sup"))
            if not may_extend(size, k) or k == k_max:
                break
            k += 1
    found = levels[0] if levels else spark.createDataFrame([], ITEMSETS)
    for x in levels[1:]:
        found = found.unionByName(x)
    return State(found, state.items, cuts.n_new, state.support, k_max=k_max), ledger
