"""Near-duplicate documents by SetSketch registers over word shingles, with exact confirmation.

A document's set is its distinct shingles of ``words`` lower-cased words. Register i of its sketch is the smallest of
exponential variables drawn by hash from each shingle, on a logarithmic scale (base BASE) cut to 0..LIMIT + 1: it merges
by maximum, and for two sets the share of equal registers and of larger and smaller ones tells their similarity.
PER_BAND registers make a band. Steps:

1. Documents with equal sets form a class (128-bit digest of the set); the rest works on classes.
2. Classes that share a band value are candidates. In two turns, each class is compared with one class of its band value, drawn
   by hash and then the one with the fewest rare shingles, so that large groups meet a few classes; band values whose classes are all joined by links by
   then drop out. Between the turns, shingles that RARE candidates at most have are split off. Two sets at the threshold
   either share one of them, which then is among the first of both in the order by frequency: these pairs meet in a join
   on such shingles, RARE rows for each at most. Or they share none: then a class leaves a band value if it has so many rare
   ones that none of a size found there can reach the threshold. In the band values left, all pairs across components are
   compared. So every pair of classes which share a band value is compared, joined by links or ruled out exactly, and a large
   group of copies, linked or not, costs a row per member and turn, and as many more as it has members with hardly a rare
   shingle that still aren't linked.
3. A pair's similarity is estimated from ESTIMATE registers by maximum likelihood. Pairs well below the threshold (MARGIN)
   go; the others are confirmed on the full sets with integers: 100 * intersection >= percent * union.
4. Components of the confirmed links.

With 64 bands of 8 registers, a pair at similarity 0.8 shares no band with probability 8e-6, one at 0.3 with 0.996.

Defined cases: null, empty and blank texts have an empty set and are linked with nothing; a text with fewer words than a
shingle has its whole sequence as the one shingle; repeated rows and equal ids fall into one class; whole texts of any
length count; an empty table gives an empty table; further columns are ignored.
"""

from __future__ import annotations

import functools
import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from upkeep.llm.common import cut
from upkeep.llm.components import components

REGISTERS, PER_BAND, ESTIMATE = 512, 8, 128
BASE, RATE, LIMIT = 1.001, 20.0, 2**16 - 2
#: Estimates this far below the threshold aren't confirmed: over six standard errors of that many registers.
MARGIN = 0.25
#: A turn draws so many orders of classes; each band value takes the first class by one of them.
DRAWS = 32
#: Shingles that so many candidate classes have at most are joined on directly. Any number gives the same pairs.
RARE = 64
LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
SLICE_ROWS = 256


def shingles(text: str, words: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of a text's shingles."""
    found = text.encode().translate(LOWER).split()
    if not found:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(xxhash.xxh3_64_intdigest, found), np.uint64, len(found))
    k = min(words, len(h))
    at = np.zeros(len(h) - k + 1, np.uint64)
    for i in range(k):
        at = _mixed(at ^ h[i : len(h) - k + 1 + i]) + np.uint64(k)
    return np.unique(at)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = x * np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(29)
    return x


@functools.lru_cache(maxsize=1)
def _seeds() -> tuple[np.ndarray, np.ndarray]:
    at = np.arange(1, 2 * REGISTERS + 1, dtype=np.uint64)
    mixed = _mixed(_mixed(at * np.uint64(0xA24BAED4963EE407)))
    return mixed[:REGISTERS] | np.uint64(1), mixed[REGISTERS:]


def sketch(hashes: np.ndarray) -> np.ndarray:
    """Registers of a set that isn't empty, as unsigned 16-bit numbers."""
    a, b = _seeds()
    least = np.full(REGISTERS, np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(hashes), 64):
        np.minimum(least, (hashes[i : i + 64, None] * a + b).min(axis=0), out=least)
    uniform = (least.astype(np.float64) + 1.0) / 2.0**64
    x = -np.log1p(-np.minimum(uniform, 1 - 1e-16)) / RATE
    return np.clip(np.floor(1 - np.log(x) / math.log(BASE)), 0, LIMIT + 1).astype("<u2")


def bands(registers: np.ndarray) -> np.ndarray:
    """One long for each PER_BAND registers."""
    parts = registers.view("<u8").reshape(-1, PER_BAND // 4)
    at = np.zeros(len(parts), np.uint64)
    for i in range(parts.shape[1]):
        at = _mixed(at ^ parts[:, i]) + np.uint64(i)
    return at.view(np.int64)


def likely_similarity(equal: np.ndarray, more: np.ndarray, less: np.ndarray, size_a: np.ndarray, size_b: np.ndarray) -> np.ndarray:
    """Maximum-likelihood similarity for counts of equal, larger and smaller registers of two sets of known sizes.

    With shares u, v of the sizes, a register of a is larger with probability p(u - v J), smaller with p(v - u J), where
    p(x) = -log_b(1 - x (b - 1) / b). The likelihood is concave in J, so bisection on its slope finds the maximum."""
    u = size_a / (size_a + size_b)
    v = 1 - u
    top = np.minimum(u / v, v / u)
    low, high = np.zeros_like(u), top.astype(float)
    c, log_b = (BASE - 1) / BASE, math.log(BASE)

    def p(x):
        return -np.log1p(-np.maximum(x, 0) * c) / log_b

    def slope_p(x):
        return c / (1 - np.maximum(x, 0) * c) / log_b

    for _ in range(40):
        j = (low + high) / 2
        xa, xb = u - v * j, v - u * j
        pa_, pb_ = np.maximum(p(xa), 1e-12), np.maximum(p(xb), 1e-12)
        same = np.maximum(1 - pa_ - pb_, 1e-12)
        da, db = -v * slope_p(xa), -u * slope_p(xb)
        slope = more * da / pa_ + less * db / pb_ - equal * (da + db) / same
        low, high = np.where(slope > 0, j, low), np.where(slope > 0, high, j)
    return (low + high) / 2


def sketches(docs: DataFrame, words: int, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(node, n_shingles, digest binary, bands array<long>, registers binary): the last two null for empty sets."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE_ROWS):
                part = batch.slice(at, SLICE_ROWS)
                sets = [shingles(t or "", words) for t in part.column(1).to_pylist()]
                made = [sketch(s) if len(s) else None for s in sets]
                digests = [hashlib.blake2b(s.tobytes(), digest_size=16).digest() for s in sets]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array(digests, pa.binary()), pa.array([None if r is None else bands(r) for r in made], pa.list_(pa.int64())), pa.array([None if r is None else r[:ESTIMATE].tobytes() for r in made], pa.binary())], names=["node", "n_shingles", "digest", "bands", "registers"])

    return docs.select(F.col(key).alias("node"), text).mapInArrow(run, f"node {docs.schema[key].dataType.simpleString()}, n_shingles long, digest binary, bands array<long>, registers binary")


def shingle_sets(docs: DataFrame, words: int, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(node, items array<long>) of whole texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE_ROWS):
                part = batch.slice(at, SLICE_ROWS)
                sets = [shingles(t or "", words).view("<i8") for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sets, pa.list_(pa.int64()))], names=["node", "items"])

    return docs.select(F.col(key).alias("node"), text).mapInArrow(run, f"node {docs.schema[key].dataType.simpleString()}, items array<long>")


def _estimated(pairs: DataFrame, least: float) -> DataFrame:
    """pairs (a, b, registers and sizes of both) whose estimated similarity is at least ``least``, as (a, b)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.num_rows
            if n:
                col = lambda k: np.frombuffer(b"".join(batch.column(batch.schema.get_field_index(k)).to_pylist()), "<u2").reshape(n, ESTIMATE)
                num = lambda k: batch.column(batch.schema.get_field_index(k)).to_numpy(zero_copy_only=False).astype(float)
                ka, kb = col("registers_a"), col("registers_b")
                more, less = (ka > kb).sum(1), (ka < kb).sum(1)
                good = likely_similarity(ESTIMATE - more - less, more, less, num("size_a"), num("size_b")) >= least
                yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(good)), batch.column(1).filter(pa.array(good))], names=["a", "b"])

    kind = pairs.schema["a"].dataType.simpleString()
    return pairs.mapInArrow(run, f"a {kind}, b {kind}")


def _at(rows: DataFrame, of: DataFrame) -> DataFrame:
    """rows joined with of by band and value; adaptive execution splits hot ones."""
    right = of.withColumnsRenamed({"band": "__band", "value": "__value"})
    return rows.join(right, (F.col("band") == F.col("__band")) & (F.col("value") == F.col("__value"))).drop("__band", "__value")


def _without(pairs: DataFrame, done: DataFrame | None) -> DataFrame:
    """pairs (a, b) that aren't in done."""
    if done is None:
        return pairs
    return pairs.join(done.select(F.col("a").alias("__a"), F.col("b").alias("__b")), (F.col("a") == F.col("__a")) & (F.col("b") == F.col("__b")), "left_anti")


def similar_enough(a: Column, b: Column, percent: int) -> Column:
    """100 * intersection >= percent * union, for arrays of distinct values."""
    both = F.size(F.array_intersect(a, b)).cast("long")
    return 100 * both >= percent * (F.size(a) + F.size(b) - both)


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, n_shingles, component_id, kept): kept for the smallest key of each component."""
    made = cut(sketches(docs, words, text, key), free=True)
    classes = made.filter("n_shingles > 0").groupBy("digest", "n_shingles").agg(F.min_by(F.struct("node", "bands", "registers"), "node").alias("c"))
    classes = cut(classes.select("digest", F.col("n_shingles").alias("size"), F.col("c.node").alias("rep"), "c.bands", "c.registers"), free=True)
    member = classes.select("rep", F.posexplode("bands").alias("band", "value"))
    shared = member.groupBy("band", "value").agg(F.count("*").alias("c")).filter("c > 1").drop("c")
    held = cut(_at(member, shared).select("band", "value", "rep"), free=True)
    active = cut(held.select(F.col("rep").alias("__rep")).distinct())
    sets = cut(shingle_sets(docs.join(active, docs[key] == F.col("__rep")).select(key, text).dropDuplicates([key]), words, text, key), free=True)
    sizes = cut(classes.select("rep", "size", "registers").join(active, F.col("rep") == F.col("__rep")).drop("__rep"))

    def side(df: DataFrame, of: DataFrame, node: str, names: dict[str, str], s: str) -> DataFrame:
        other = of.withColumnsRenamed(names | {node: f"__{s}"})
        return df.join(other, F.col(s) == F.col(f"__{s}")).drop(f"__{s}")

    def confirmed(pairs: DataFrame) -> DataFrame:
        """pairs (a, b), distinct and written."""
        if pairs.isEmpty():
            return pairs
        x = side(pairs, sizes, "rep", {"size": "size_a", "registers": "registers_a"}, "a")
        x = side(x, sizes, "rep", {"size": "size_b", "registers": "registers_b"}, "b")
        # A size ratio below the threshold can't reach it.
        x = x.filter((100 * F.col("size_a") >= percent * F.col("size_b")) & (100 * F.col("size_b") >= percent * F.col("size_a")))
        x = cut(_estimated(x, percent / 100 - MARGIN))
        x = side(x, sets, "node", {"items": "items_a"}, "a")
        x = side(x, sets, "node", {"items": "items_b"}, "b")
        return cut(x.filter(similar_enough(F.col("items_a"), F.col("items_b"), percent)).select("a", "b"))

    def open_(rows: DataFrame, found: DataFrame | None) -> DataFrame:
        """rows (band, value, rep) whose band value holds several components, with comp."""
        named = rows.withColumn("comp", F.col("rep")) if found is None else rows.join(found, F.col("rep") == F.col("node"), "left").select(*rows.columns, F.coalesce("component", "rep").alias("comp"))
        mixed = named.groupBy("band", "value").agg(F.min("comp").alias("c1"), F.max("comp").alias("c2")).filter("c1 < c2").drop("c1", "c2")
        return _at(named, mixed)

    def joined(found: DataFrame | None, pairs: DataFrame) -> DataFrame:
        """Components (node, component), with the links of pairs beside those of found."""
        now = confirmed(pairs)
        if found is None:
            return cut(components(now))
        return found if now.isEmpty() else cut(components(now.unionByName(found.select(F.col("node").alias("a"), F.col("component").alias("b")))))

    def in_reach(common: Column, sizes_of_both: Column) -> Column:
        """Whether two sets of these sizes together that have ``common`` elements in common at most can reach the threshold."""
        return 100 * common >= percent * (sizes_of_both - common)

    def split_rare(rows: DataFrame) -> tuple[DataFrame, DataFrame]:
        """(pairs (a, b) of classes across components that share a rare shingle early in both; rows, with size and number of
        other shingles, of the classes that could reach the threshold without any). rows: (band, value, rep, comp)."""
        nodes = rows.select(F.col("rep").alias("__rep"), "comp").distinct()
        items = sets.join(nodes, F.col("node") == F.col("__rep")).select("node", F.explode("items").alias("item"))
        rare = items.groupBy("item").agg(F.count("*").alias("c")).filter(F.col("c") <= RARE).select(F.col("item").alias("__item"), "c")
        by_node = items.join(rare, F.col("item") == F.col("__item")).groupBy("node").agg(F.sort_array(F.collect_list(F.struct("c", "item"))).alias("rare"))
        told = nodes.join(sizes, F.col("__rep") == F.col("rep")).select("__rep", "comp", "size").join(by_node, F.col("__rep") == F.col("node"), "left")
        # Two sets at the threshold share one of as many first shingles, in any one order of all shingles.
        first = F.slice("rare", F.lit(1), (F.col("size") - F.ceil(F.col("size") * percent / 100) + 1).cast("int"))
        told = cut(told.select("__rep", "comp", "size", (F.col("size") - F.coalesce(F.size("rare"), F.lit(0))).alias("common"), F.filter(first, lambda x: x["c"] > 1)["item"].alias("keys")))
        left = told.select(F.col("__rep").alias("a"), "comp", F.col("size").alias("size_a"), F.explode("keys").alias("k"))
        right = left.withColumnsRenamed({"a": "b", "comp": "comp2", "size_a": "size_b", "k": "k2"})
        meet = (F.col("k") == F.col("k2")) & (F.col("a") > F.col("b")) & (F.col("comp") != F.col("comp2")) & (100 * F.col("size_a") >= percent * F.col("size_b")) & (100 * F.col("size_b") >= percent * F.col("size_a"))
        kept = rows.join(told.select("__rep", "size", "common"), F.col("rep") == F.col("__rep")).drop("__rep", "comp")
        kept = _at(kept, kept.groupBy("band", "value").agg(F.min("size").alias("least")))
        kept = kept.filter(in_reach(F.col("common"), F.col("size") + F.greatest("least", "common")))
        return left.join(right, meet).select("a", "b").distinct(), kept.drop("least")

    def turn(rows: DataFrame, first: Column, found: DataFrame | None, done: DataFrame | None) -> tuple[DataFrame, DataFrame]:
        """(components, pairs compared) after each class of open rows has met the first class of its band value."""
        lead = rows.groupBy("band", "value").agg(F.min_by(F.struct("rep", "comp"), first).alias("lead"))
        stars = _at(rows, lead).filter(F.col("comp") != F.col("lead.comp")).select(F.greatest("rep", "lead.rep").alias("a"), F.least("rep", "lead.rep").alias("b")).distinct()
        stars = cut(_without(stars, done))
        return joined(found, stars), stars if done is None else cut(done.unionByName(stars))

    draw = F.xxhash64("rep", F.col("band") % DRAWS)
    found, done = turn(cut(open_(held, None)), draw, None, None)
    pairs, held = split_rare(cut(open_(held, found)))
    pairs, held = cut(_without(pairs, done)), cut(held)
    found, done = joined(found, pairs), cut(done.unionByName(pairs))
    # The class with the fewest rare shingles is in the middle of its group.
    found, done = turn(cut(open_(held, found)), F.struct(F.col("size") - F.col("common"), draw), found, done)
    rest = cut(open_(held, found))
    other = rest.select(*(F.col(c).alias(f"{c}2") for c in rest.columns))
    across = rest.join(other, (F.col("band") == F.col("band2")) & (F.col("value") == F.col("value2")) & (F.col("rep") > F.col("rep2")) & (F.col("comp") != F.col("comp2")) & in_reach(F.least("common", "common2"), F.col("size") + F.col("size2")))
    across = cut(_without(across.select(F.col("rep").alias("a"), F.col("rep2").alias("b")).distinct(), done))
    final = joined(found, across)

    byclass = classes.select(F.col("digest").alias("__digest"), F.col("size").alias("__n"), "rep")
    byclass = byclass.join(final, F.col("rep") == F.col("node"), "left").select("__digest", "__n", F.coalesce("component", "rep").alias("component_id"))
    out = made.drop("bands", "registers").join(byclass, (F.col("digest") == F.col("__digest")) & (F.col("n_shingles") == F.col("__n")), "left")
    component = F.coalesce("component_id", "node")
    return out.select(F.col("node").alias(key), "n_shingles", component.alias("component_id"), (component == F.col("node")).alias("kept"))


def drop_near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80, text: str = "text", key: str = "doc_id") -> DataFrame:
    """docs' rows without the documents that aren't the smallest of their component."""
    gone = near_duplicates(docs.select(key, text), words, percent, text, key).filter(~F.col("kept")).select(F.col(key).alias("__gone")).distinct()
    return docs.join(gone, docs[key] == gone["__gone"], "left_anti")
