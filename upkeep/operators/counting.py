"""Support counting of candidate itemsets in a part of the database: five strategies with one result.

prefix    candidates are broadcast and hash-joined on their first two items to the pairs of each basket; the other items are
          looked up in the basket's array. Baskets aren't shuffled; what is exchanged are partial counts.
division  relational division: (tid, item) joined to (candidate, item), for candidates too many to broadcast.
trie      Arrow batches against a broadcast prefix tree, for dense data and long baskets.
bitmap    one bitmap of baskets for each item, ANDed for each candidate; for small parts that every level reads.
loop      every basket against every candidate; for tests.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from upkeep.functions.itemsets import contains_set

#: Candidates up to this many are broadcast.
BROADCAST_CANDIDATES = 2_000_000
STRATEGIES = ("prefix", "division", "trie", "bitmap", "loop")


def item_supports(baskets: DataFrame) -> DataFrame:
    """(items, cnt) of single items; as repeats don't occur in a basket, rows count baskets."""
    return baskets.select(F.explode("items").alias("i")).groupBy("i").agg(F.count("*").alias("cnt")).select(F.array("i").alias("items"), "cnt")


def count_support(baskets: DataFrame, cands: DataFrame, k: int, how: str = "auto", n_cands: int | None = None) -> DataFrame:
    """(items, cnt) for the candidates that occur in baskets (tid, items); cands needs items, of size k."""
    sets = cands.select("items")
    if how == "auto":
        if k == 1:
            return item_supports(baskets).join(sets, "items", "left_semi")
        how = "prefix" if (sets.count() if n_cands is None else n_cands) <= BROADCAST_CANDIDATES else "division"
    return {"prefix": _prefix, "division": _division, "trie": _trie, "bitmap": _bitmap, "loop": _loop}[how](baskets, sets, k)


def _prefix(baskets: DataFrame, sets: DataFrame, k: int) -> DataFrame:
    if k == 1:
        return item_supports(baskets).join(F.broadcast(sets), "items", "left_semi")
    first = baskets.select("items", F.posexplode("items").alias("p", "a")).filter(F.size("items") >= F.col("p") + k)
    # Items that start no candidate drop out before pairs are made.
    starts = sets.select(F.col("items")[0].alias("s")).distinct()
    first = first.join(F.broadcast(starts), F.col("a") == F.col("s"), "left_semi")
    both = first.select("items", "a", F.explode(F.expr("slice(items, p + 2, size(items))")).alias("b"))
    c = sets.select(F.col("items").alias("c"), F.col("items")[0].alias("c1"), F.col("items")[1].alias("c2"))
    hit = both.join(F.broadcast(c), (F.col("a") == F.col("c1")) & (F.col("b") == F.col("c2")))
    if k > 2:
        hit = hit.filter(" and ".join(f"array_contains(items, c[{i}])" for i in range(2, k)))
    return hit.groupBy(F.col("c").alias("items")).agg(F.count("*").alias("cnt"))


def _division(baskets: DataFrame, sets: DataFrame, k: int) -> DataFrame:
    facts = baskets.select("tid", F.explode("items").alias("i"))
    want = sets.select(F.col("items").alias("c"), F.explode("items").alias("j"))
    whole = facts.join(want, F.col("i") == F.col("j")).groupBy("tid", "c").agg(F.count("*").alias("n")).filter(F.col("n") == k)
    return whole.groupBy(F.col("c").alias("items")).agg(F.count("*").alias("cnt"))


def _loop(baskets: DataFrame, sets: DataFrame, k: int) -> DataFrame:
    c = sets.select(F.col("items").alias("c"))
    return baskets.select("items").join(F.broadcast(c), contains_set("items", "c")).groupBy(F.col("c").alias("items")).agg(F.count("*").alias("cnt"))


def _bitmap(baskets: DataFrame, sets: DataFrame, k: int) -> DataFrame:
    """Baskets are numbered within blocks of 32,768 by a hash-free running number; bitmaps are ANDed as arrays of longs."""
    numbered = baskets.select(F.monotonically_increasing_id().alias("r"), "items")
    block, bit = F.floor(F.col("r") / 64), F.pmod("r", F.lit(64)).cast("int")
    words = numbered.select(block.alias("w"), bit.alias("bit"), F.explode("items").alias("i")).groupBy("i", "w").agg(F.bit_or(F.expr("shiftleft(1L, bit)")).alias("bits"))
    want = sets.select(F.col("items").alias("c"), F.explode("items").alias("j"))
    met = want.join(words, F.col("i") == F.col("j")).groupBy("c", "w").agg(F.bit_and("bits").alias("bits"), F.count("*").alias("n")).filter(F.col("n") == k)
    return met.groupBy(F.col("c").alias("items")).agg(F.sum(F.bit_count("bits")).cast("long").alias("cnt")).filter("cnt > 0")


def _trie(baskets: DataFrame, sets: DataFrame, k: int) -> DataFrame:
    import pyarrow as pa

    rows = sets.limit(BROADCAST_CANDIDATES + 1).collect()
    if len(rows) > BROADCAST_CANDIDATES:
        raise ValueError("too many candidates for a prefix tree; use how='division'")
    root: dict = {}
    for r in rows:
        node = root
        for i in r["items"]:
            node = node.setdefault(i, {})
    shared = baskets.sparkSession.sparkContext.broadcast(root)

    def walk(node: dict, items: list, at: int, chosen: tuple, counts: dict) -> None:
        for j in range(at, len(items)):
            if (below := node.get(items[j])) is not None:
                if len(chosen) + 1 == k:
                    found = (*chosen, items[j])
                    counts[found] = counts.get(found, 0) + 1
                else:
                    walk(below, items, j + 1, (*chosen, items[j]), counts)

    def run(batches):
        counts: dict = {}
        for batch in batches:
            for items in batch.column(0).to_pylist():
                walk(shared.value, items, 0, (), counts)
        yield pa.RecordBatch.from_arrays([pa.array([list(c) for c in counts], pa.list_(pa.int32())), pa.array(list(counts.values()), pa.int64())], names=["items", "cnt"])

    return baskets.select("items").mapInArrow(run, "items array<int>, cnt long").groupBy("items").agg(F.sum("cnt").alias("cnt"))
