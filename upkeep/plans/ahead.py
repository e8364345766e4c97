"""Maintenance in few passes: what all levels will ask of the deltas and of the unchanged part is counted together.

The level-by-level plan reads the deltas and the unchanged part once for each size of itemset. Here the sets themselves, as long
as they are few (LOCAL_SETS at most, counted), lie on the driver, and Spark only counts:

1. All old large sets and all sets that extend them are counted in both deltas in one job. That settles every set that was large:
   its new count is the old one plus what came less what went.
2. Sets that weren't large, whose subsets now are, and whose change doesn't rule them out are counted in the unchanged part, of
   all sizes in one job.
3. Sets found large there make new candidates; these go through the same two jobs, until there are none.

An update that changes little reads the unchanged part once, whatever the number of levels. The result is the same as that of
the level-by-level plan, which takes over where the sets are too many.
"""

from __future__ import annotations

import time
from collections import Counter, defaultdict
from collections.abc import Iterable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from upkeep.functions.itemsets import pair_bucket_of
from upkeep.operators.buckets import bucket_counts
from upkeep.operators.pruning import Cuts
from upkeep.plans.ledger import Ledger
from upkeep.plans.state import State
from upkeep.sources.delta import Delta
from upkeep.sources.tables import ITEMSETS

#: So many itemsets and candidates at most are held on the driver.
LOCAL_SETS = 200_000
Set = tuple[int, ...]


class TooMany(Exception):
    """The sets don't fit the driver's share; the level-by-level plan has no such limit."""


def _bounded(df: DataFrame) -> list:
    rows = df.limit(LOCAL_SETS + 1).collect()
    if len(rows) > LOCAL_SETS:
        raise TooMany
    return rows


def extensions(level: Iterable[Set]) -> Iterable[Set]:
    """Sets with one item more, all of whose subsets of the old size are in level."""
    level = set(level)
    by_head: dict[Set, list[int]] = defaultdict(list)
    for s in level:
        by_head[s[:-1]].append(s[-1])
    made = 0
    for head, last in by_head.items():
        last.sort()
        for i, a in enumerate(last):
            for b in last[i + 1 :]:
                made += 1
                if made > 10 * LOCAL_SETS:
                    raise TooMany
                found = (*head, a, b)
                if all(found[:j] + found[j + 1 :] in level for j in range(len(head))):
                    yield found


def count_sets(baskets: DataFrame, sets: list[Set], *counts) -> dict[Set, tuple]:
    """set -> counts (aggregates over the baskets that contain it), for sets of all sizes in one job; sets that no basket
    contains are left out. Baskets aren't shuffled, at most one partial count of each set leaves a task."""
    if not sets:
        return {}
    spark: SparkSession = baskets.sparkSession
    columns = {"id": pa.array(range(len(sets)), pa.int32()), "c1": pa.array([s[0] for s in sets], pa.int32()), "c2": pa.array([s[1] if len(s) > 1 else -1 for s in sets], pa.int32()), "c": pa.array([s[2:] for s in sets], pa.list_(pa.int32()))}
    wanted = spark.createDataFrame(pa.table(columns))
    starts = spark.createDataFrame(pa.table({"s": pa.array(sorted({s[0] for s in sets}), pa.int32())}))
    flags = [c for c in baskets.columns if c not in ("tid", "items")]
    first = baskets.select("items", *flags, F.posexplode("items").alias("p", "a")).join(F.broadcast(starts), F.col("a") == F.col("s"), "left_semi")
    both = first.select("items", *flags, "a", F.explode(F.expr("concat(array(-1), slice(items, p + 2, size(items)))")).alias("b"))
    hit = both.join(F.broadcast(wanted), (F.col("a") == F.col("c1")) & (F.col("b") == F.col("c2")))
    for i in range(max(map(len, sets)) - 2):
        hit = hit.filter(f"size(c) <= {i} or array_contains(items, get(c, {i}))")
    return {sets[r[0]]: tuple(r)[1:] for r in hit.groupBy("id").agg(*counts).collect()}


def maintain_ahead(state: State, delta: Delta, cuts: Cuts, pair_buckets: int, k_max: int | None, ledger: Ledger) -> State:
    """The state after delta; raises TooMany before any result where the sets are too many."""
    spark = state.itemsets.sparkSession
    n_kept = state.n - delta.n_minus
    old: dict[Set, int] = {tuple(r["items"]): r["sup"] for r in _bounded(state.itemsets)}
    items: list[Set] = [(r["code"],) for r in _bounded(state.items.select("code"))]
    signed = delta.minus.select("items", F.lit(True).alias("out")).unionByName(delta.plus.select("items", F.lit(False).alias("out")))
    full = buckets = None
    if pair_buckets:
        if pair_buckets > LOCAL_SETS:
            raise TooMany
        table = {r["bucket"]: r["cnt"] for r in state.buckets.collect()}
        for part, n, sign in ((delta.minus, delta.n_minus, -1), (delta.plus, delta.n_plus, 1)):
            for r in bucket_counts(part, pair_buckets).collect() if n else ():
                table[r["bucket"]] = table.get(r["bucket"], 0) + sign * r["cnt"]
        full = {b for b, c in table.items() if c >= cuts.large}
        buckets = spark.createDataFrame(pa.table({"bucket": pa.array(list(table), pa.int32()), "cnt": pa.array(list(table.values()), pa.int64())}))
        ledger.memory["buckets"] = 8 * pair_buckets

    change: dict[Set, tuple[int, int]] = {}  # set -> counts in the deleted and the inserted baskets
    new: dict[int, dict[Set, int]] = defaultdict(dict)  # size -> large sets with their new counts
    small: set[Set] = set()

    def reachable(by_size: dict[int, Iterable[Set]]) -> list[Set]:
        """All items, and the extensions of the given sets, that the bucket filter lets through."""
        found = list(items)
        for k, level in sorted(by_size.items()):
            if k_max is None or k < k_max:
                found += [s for s in extensions(level) if k > 1 or full is None or pair_bucket_of(*s, pair_buckets) in full]
        if len(found) > LOCAL_SETS:
            raise TooMany
        return found

    by_size: dict[int, list[Set]] = defaultdict(list)
    for s in old:
        by_size[len(s)].append(s)
    ask = reachable(by_size)
    passes = Counter()
    tallies = {part: Counter() for part in ("deleted", "inserted", "unchanged")}
    gone = Counter()
    seconds = dict.fromkeys(tallies, 0.0)
    while ask:
        # A set that can't gain enough even if all that came with its subset had it needs no count.
        untold = []
        for s in ask:
            subsets = [s[:j] + s[j + 1 :] for j in range(len(s))] if len(s) > 1 else []
            if s not in change and s not in small:
                if s not in old and subsets and all(x in change for x in subsets) and min(change[x][1] for x in subsets) <= cuts.too_little:
                    small.add(s)
                    gone[len(s), "bound_small"] += 1
                else:
                    untold.append(s)
        began = time.perf_counter()
        if untold:
            found = count_sets(signed, untold, F.count_if("out"), F.count_if(~F.col("out")))
            for s in untold:
                change[s] = found.get(s, (0, 0))
                for part, n in (("deleted", delta.n_minus), ("inserted", delta.n_plus)):
                    tallies[part][len(s)] += bool(n)
                if s in old:
                    total = old[s] + change[s][1] - change[s][0]
                    if total >= cuts.large:
                        new[len(s)][s] = total
                    else:
                        small.add(s)
                elif change[s][1] - change[s][0] <= cuts.too_little:
                    small.add(s)
                    gone[len(s), "change"] += 1
            passes["deltas"] += 1
            seconds["deleted"] += time.perf_counter() - began
        began = time.perf_counter()
        asked = [s for s in reachable(new) if s in change and s not in small and s not in new[len(s)]]
        if asked:
            found = count_sets(delta.kept, asked, F.count("*")) if n_kept else {}
            for s in asked:
                tallies["unchanged"][len(s)] += 1
                total = found.get(s, (0,))[0] + change[s][1]
                if total >= cuts.large:
                    new[len(s)][s] = total
                else:
                    small.add(s)
            passes["unchanged"] += bool(n_kept)
            seconds["unchanged"] += time.perf_counter() - began
        ask = [s for s in reachable(new) if s not in small and s not in new[len(s)]]
    for k in sorted({k for t in tallies.values() for k in t}):
        for part, n in (("deleted", delta.n_minus), ("inserted", delta.n_plus), ("unchanged", n_kept)):
            ledger.record(k, part, tallies[part][k], n, seconds.pop(part, 0.0))
        ledger.removed(k, {step: n for (size, step), n in gone.items() if size == k})
    ledger.passes = dict(passes)
    rows = [(k, s, n) for k, level in sorted(new.items()) for s, n in sorted(level.items())]
    itemsets = pa.table({"k": pa.array([r[0] for r in rows], pa.int32()), "items": pa.array([r[1] for r in rows], pa.list_(pa.int32())), "sup": pa.array([r[2] for r in rows], pa.int64())})
    return State(spark.createDataFrame(itemsets, ITEMSETS), state.items, cuts.n_new, state.support, buckets, pair_buckets, k_max)
