"""Maintenance of large itemsets under deletions and insertions: reads the unchanged part only for sets that nothing else decides.

Levels go up in size. At each, candidates are split into sets that were large (P, whose counts are known and only change
with the deltas) and others (Q). Bounds from the level below, then the deleted baskets, then the inserted ones rule candidates
out; what is left of Q is counted in the unchanged part. Where more is deleted than inserted, sets of Q for which the deleted
baskets would decide nothing skip them (R).
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from upkeep.operators import pruning as pr
from upkeep.operators.buckets import bucket_counts, change_buckets, filter_pairs
from upkeep.operators.candidates import extend_candidates, first_candidates, pairs_in, split_by_history
from upkeep.operators.counting import count_support
from upkeep.plans.ahead import TooMany, maintain_ahead
from upkeep.plans.ledger import Ledger
from upkeep.plans.scratch import may_extend
from upkeep.plans.state import State
from upkeep.sources.delta import Delta
from upkeep.sources.tables import ITEMSETS, keep, keep_counted


def counted(cands: DataFrame, baskets: DataFrame | None, k: int, column: str, parts: str, how: str, n: int, source: DataFrame | None = None) -> DataFrame:
    """cands with column set to the counts in baskets, for rows of the given parts that aren't gone. source: an earlier,
    written table of the same candidates to count by, where cands itself isn't worked out yet."""
    wanted = F.col("gone").isNull() & F.col("part").isin(*parts)
    found = count_support(baskets, (cands if source is None else source).filter(wanted), k, how, n).select(F.col("items").alias("__items"), "cnt")
    joined = cands.join(found, F.col("items") == F.col("__items"), "left")
    return joined.withColumn(column, F.when(wanted, F.coalesce("cnt", F.lit(0))).otherwise(F.col(column))).drop("__items", "cnt")


STEPS = ("bound_large", "bound_small", "minus_large", "minus_small", "slack", "change", "reserved", "deleted_large")


def kept_and_told(cands: DataFrame) -> tuple[DataFrame, dict[str, int], dict[str, int]]:
    """(cands written, candidates left by part, candidates gone by step)."""
    left = {p: F.count_if(F.col("gone").isNull() & (F.col("part") == p)) for p in "PQR"}
    gone = {s: F.count_if(F.coalesce(F.col("gone") == s, F.lit(False))) for s in STEPS}
    cands, found = keep_counted(cands, **left, **gone)
    return cands, {p: found[p] for p in "PQR"}, {s: found[s] for s in STEPS if found[s]}


def maintain(state: State, delta: Delta, reserve: str = "auto", bounds: bool = True, pair_buckets: int = 0, bucket_source: str = "state", how: str = "auto", k_max: int | None = None, candidates_from_plus: bool = False, fused_deltas: bool = False, method: str | None = None, plan: str = "auto") -> tuple[State, Ledger]:
    """The state after delta. bounds=False is the basic method; pair_buckets > 0 filters pairs by the hash table;
    fused_deltas counts both deltas in one job, which saves a job a level and looks for more candidates in the inserted part.

    plan: "levels" goes up in size, scan by scan, as the method is published; "ahead" counts for all sizes together and falls
    back to levels where the sets are too many for the driver; "auto" is "ahead" unless an option asks for a step of the levels."""
    if plan not in ("auto", "levels", "ahead"):
        raise ValueError(f"no such plan: {plan}")
    ledger = Ledger(method or (("hashed " if pair_buckets else "") + ("maintainer" if bounds else "basic maintainer")))
    plain = bounds and reserve == "auto" and how == "auto" and not candidates_from_plus and not fused_deltas and (not pair_buckets or bucket_source == "state" and state.n_buckets == pair_buckets)
    cuts = pr.Cuts(state.support, state.n, delta.n_minus, delta.n_plus)
    with ledger.timed():
        if plan != "levels" and plain and delta.n_minus + delta.n_plus and cuts.n_new and state.n >= delta.n_minus:
            try:
                return maintain_ahead(state, delta, cuts, pair_buckets, k_max, ledger), ledger
            except TooMany:
                pass
        return _maintain(state, delta, reserve if bounds else "never", bounds, pair_buckets, bucket_source, how, k_max, candidates_from_plus, fused_deltas, ledger), ledger


def _maintain(state, delta, reserve, bounds, pair_buckets, bucket_source, how, k_max, candidates_from_plus, fused_deltas, ledger) -> State:
    spark = state.itemsets.sparkSession
    n_minus, n_plus = delta.n_minus, delta.n_plus
    if not n_minus and not n_plus:
        return state
    cuts = pr.Cuts(state.support, state.n, n_minus, n_plus)
    n_kept = state.n - n_minus
    if n_kept < 0:
        raise ValueError("more baskets are deleted than there are")
    buckets = None
    if pair_buckets:
        if bucket_source == "state" and state.n_buckets == pair_buckets:
            minus = bucket_counts(delta.minus, pair_buckets) if n_minus else None
            plus = bucket_counts(delta.plus, pair_buckets) if n_plus else None
            buckets = keep(change_buckets(state.buckets, minus, plus))
        else:
            parts = [b for b, n in ((delta.kept, n_kept), (delta.plus, n_plus)) if n]
            buckets = keep(bucket_counts(parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1]), pair_buckets)) if parts else None
        ledger.memory["buckets"] = 8 * pair_buckets
    if not cuts.n_new:
        return State(spark.createDataFrame([], ITEMSETS), state.items, 0, state.support, buckets, pair_buckets if buckets is not None else 0)
    levels, level, k = [], None, 1
    while True:
        if k == 1:
            cands = first_candidates(state.items, n_plus, n_minus)
        elif k == 2 and candidates_from_plus and cuts.growth >= 0 and bounds:
            # A pair that becomes large occurs in the inserted baskets; pairs that were large come from the state.
            fresh = pairs_in(delta.plus, level) if n_plus else None
            old = state.level(2).select("items")
            cands = extend_candidates(level, 2).join((old if fresh is None else old.unionByName(fresh)).distinct(), "items", "left_semi")
        else:
            cands = extend_candidates(level, k)
        if k == 2 and buckets is not None:
            cands = filter_pairs(cands, buckets, pair_buckets, cuts.large)
        cands = split_by_history(cands, state.level(k))
        zero, none = F.lit(0).cast("long"), F.lit(None).cast("string")
        cands = cands.select("*", zero.alias("d_minus"), zero.alias("d_plus"), F.lit(True).alias("d_minus_exact"), zero.alias("kept"), none.alias("gone"))
        if bounds:
            cands = pr.reserve(pr.prune_before_minus(cands, cuts), cuts, reserve)
        cands, left, gone = kept_and_told(cands)
        if not sum(left.values()) and not gone:
            break
        # Deleted baskets.
        began = time.perf_counter()
        n, source, all_left = left["P"] + left["Q"], cands, sum(left.values())
        if n and n_minus:
            cands = counted(cands, delta.minus, k, "d_minus", "PQ", how, n)
        cands = pr.prune_after_minus(cands, cuts) if bounds else pr.prune_slack(cands, cuts)
        fused = fused_deltas and n_minus and n_plus
        if n_minus and not fused:
            cands, left, gone = kept_and_told(cands)
        ledger.record(k, "deleted", n if n_minus else 0, n_minus, time.perf_counter() - began)
        # Inserted baskets.
        began = time.perf_counter()
        n = all_left if fused else sum(left.values())
        if n and n_plus:
            cands = counted(cands, delta.plus, k, "d_plus", "PQR", how, n, source if fused else None)
        cands, left, gone = kept_and_told(pr.prune_reserved(pr.prune_by_change(pr.apply_change(cands), cuts), cuts))
        ledger.record(k, "inserted", n if n_plus else 0, n_plus, time.perf_counter() - began)
        ledger.removed(k, gone | ({"to_reserve": left["R"] + gone.get("reserved", 0)} if left["R"] or gone.get("reserved") else {}))
        # The unchanged part, for what is left of Q and R.
        began = time.perf_counter()
        n = left["Q"] + left["R"]
        if n and n_kept:
            cands = counted(cands, delta.kept, k, "kept", "QR", how, n)
        total = F.when(F.col("part") == "P", F.col("sup")).otherwise(F.col("kept") + F.col("d_plus"))
        level = cands.filter("gone is null").withColumn("sup", total).filter(F.col("sup") >= cuts.large)
        level, told = keep_counted(level.select("items", "sup", "d_plus", "d_minus", "d_minus_exact"), size=F.count(F.lit(1)))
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
    return State(found, state.items, cuts.n_new, state.support, buckets, pair_buckets if buckets is not None else 0, k_max)


def maintain_basic(state: State, delta: Delta, **options) -> tuple[State, Ledger]:
    return maintain(state, delta, bounds=False, **options)


def maintain_insertions(state: State, delta: Delta, **options) -> tuple[State, Ledger]:
    """The special case without deletions."""
    if delta.n_minus:
        raise ValueError("there are deletions; use maintain")
    return maintain(state, delta, method="insertion maintainer", **options)


def chain(state: State, deltas: list[Delta], **options) -> State:
    """One update after the other; each delta's kept part is what its own update leaves unchanged."""
    for delta in deltas:
        state, _ = maintain(state, delta, **options)
    return state
