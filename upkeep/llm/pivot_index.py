"""Embedding near-duplicates through a pivot-permutation index.

A vector is described by the order of its NEAREST closest reference points (pivots). Inverted lists hold, for each pivot, the
vectors that have it among theirs; two vectors are retrieved if the lists count SHARED pivots or more in common, and only then
verified: linked if their cosine in double precision is ``least`` or more. The pivots are a sample of the vectors: those with the smallest hashes that
aren't linked to one another, PIVOTS_PER_ROOT times the square root of the number of vectors and MOST_PIVOTS at most. All vectors are indexed, and every
two that share pivots are compared: within a list in blocks of BLOCK vectors, each pair of blocks by itself, so no task
holds a long list. A pair that shares several pivots is counted in the list of the smallest of them. What leaves a block
is a number of links and one edge for each vector, never the pairs.

The method finds pairs by shared pivots, so a pair can be missed; tests measure its recall against brute force.

Defined cases: null vectors, zero vectors and vectors with null or non-finite components are linked with nothing, as are
vectors of different lengths; equal vectors form a class and are linked with each other; repeated ids count each; an
empty table gives an empty table; further columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from upkeep.llm.common import cut
from upkeep.llm.components import components

NEAREST, SHARED = 8, 3
PIVOTS_PER_ROOT, MOST_PIVOTS = 4, 4096
BLOCK = 1500
#: So many retrieved pairs are verified at once.
PAIRS = 50_000
#: Pivots are chosen from a sample this many times as large.
POOL = 3


def _matrix(column: pa.Array) -> np.ndarray:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    values = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    return values.reshape(len(column), -1)


def _unit(x: np.ndarray) -> np.ndarray:
    """Rows at length 1; scaled first, so that squares neither overflow nor vanish."""
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def _apart(x: np.ndarray, least: float, wanted: int) -> np.ndarray:
    """The first rows of x, ``wanted`` at most, no two of which would be linked: a dense group gets one pivot, so that its members
    agree on which pivots are near."""
    kept: list[int] = []
    for i in range(len(x)):
        if not kept or (x[kept] @ x[i]).max() < least:
            kept.append(i)
            if len(kept) == wanted:
                break
    return x[kept]


def _retrieved(pa_: np.ndarray, pb: np.ndarray, pivot: int, shared: int) -> tuple[np.ndarray, np.ndarray]:
    """Pairs (row of pa_, row of pb) with ``shared`` pivots or more in common, the smallest of them ``pivot``; no vector is read.

    Pivots become columns in ascending order; of a pair in this list, those before ``pivot`` must not be shared."""
    names, at = np.unique(np.concatenate([pa_.ravel(), pb.ravel()]), return_inverse=True)
    rows = np.zeros((len(pa_) + len(pb), len(names)), np.float32)
    rows[np.repeat(np.arange(len(rows)), pa_.shape[1]), at] = 1
    a, b = rows[: len(pa_)], rows[len(pa_) :]
    own = int(np.searchsorted(names, pivot))
    found = a @ b.T >= shared
    if own:
        found &= a[:, :own] @ b[:, :own].T == 0
    return np.nonzero(found)


def _links(left: pa.Table, right: pa.Table | None, pivot: int, least: float, shared: int) -> pa.Table:
    """(rep, links, low): for one list, links within left, or between left and right."""
    a = left.column("rep").to_numpy()
    b = a if right is None else right.column("rep").to_numpy()
    xa, pa_ = _unit(_matrix(left.column("v"))), _matrix(left.column("pivots")).astype(np.int64)
    xb, pb = (xa, pa_) if right is None else (_unit(_matrix(right.column("v"))), _matrix(right.column("pivots")).astype(np.int64))
    na = left.column("n").to_numpy()
    nb = na if right is None else right.column("n").to_numpy()
    i, j = _retrieved(pa_, pb, pivot, shared)
    if right is None:
        i, j = i[i < j], j[i < j]
    keep = np.zeros(len(i), bool)
    for k in range(0, len(i), PAIRS):
        s = slice(k, k + PAIRS)
        keep[s] = np.einsum("ij,ij->i", xa[i[s]], xb[j[s]]) >= least
    i, j = i[keep], j[keep]
    ids = np.concatenate([a, b]) if right is not None else a
    jj = j + (len(a) if right is not None else 0)
    count = np.zeros(len(ids), np.int64)
    np.add.at(count, i, nb[j])
    np.add.at(count, jj, na[i])
    low = ids.copy()
    while True:  # smallest id reachable in this block
        new = low.copy()
        both = np.minimum(low[i], low[jj])
        np.minimum.at(new, i, both)
        np.minimum.at(new, jj, both)
        if (new == low).all():
            break
        low = new
    on = count > 0
    return pa.table({"rep": ids[on], "links": count[on], "low": low[on]})


def near_vectors(vectors: DataFrame, least: float = 0.95, key: str = "vec_id", vector: str = "embedding", shared: int = SHARED) -> DataFrame:
    """(key, n_links, component_id, kept)."""
    spark = vectors.sparkSession
    v = F.transform(F.col(vector), lambda x: x.cast("double"))
    usable = F.coalesce(F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != math.inf)) & F.exists(v, lambda x: x != 0), F.lit(False))
    rows = vectors.select(F.col(key).cast("long").alias("id"), F.when(usable, v).alias("v"))
    classes = cut(rows.filter("v is not null").groupBy("v").agg(F.min("id").alias("rep"), F.count("*").alias("n")))
    pivots_for, parts, asked = {}, [], []
    sizes = {r["d"]: r["c"] for r in classes.groupBy(F.size("v").alias("d")).agg(F.count("*").alias("c")).collect()}
    for d, c in sizes.items():
        wanted = min(MOST_PIVOTS, max(NEAREST, math.ceil(PIVOTS_PER_ROOT * math.sqrt(c))))
        own = classes.filter(F.size("v") == d)
        found = own.orderBy(F.xxhash64("rep"), "rep").limit(POOL * wanted).select("v").collect()
        chosen = _apart(_unit(np.array([r["v"] for r in found])), least, wanted)
        pivots_for[d] = spark.sparkContext.broadcast(chosen)
        asked.append(min(shared, len(chosen)))
        parts.append(_listed(own, pivots_for[d], len(pivots_for) - 1))
    if not parts:
        return vectors.select(key, F.lit(0).cast("long").alias("n_links"), F.col(key).cast("long").alias("component_id"), F.lit(True).alias("kept"))
    listed = parts[0]
    for p in parts[1:]:
        listed = listed.unionByName(p)
    listed = cut(listed)
    lists = {tuple(r[:2]): r[2] for r in listed.groupBy("space", "pivot").agg(F.count("*")).collect()}  # a row per pivot
    blocks = spark.createDataFrame([(s, p, math.ceil(c / BLOCK)) for (s, p), c in lists.items()], "space int, pivot long, blocks int")
    x = listed.join(F.broadcast(blocks), ["space", "pivot"]).withColumn("own", F.pmod(F.xxhash64("rep", F.lit(3)), F.col("blocks")).cast("int"))
    # Each pair of blocks is a group: block i goes to the pairs (i, j) and (j, i).
    x = x.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    x = x.withColumn("i", F.least("own", "other")).withColumn("j", F.greatest("own", "other"))

    def compare(key_, table):
        space, pivot, i, j = (k.as_py() for k in key_)
        if i == j:
            return _links(table, None, pivot, least, asked[space])
        own = table.column("own").to_numpy()
        left, right = table.filter(pa.array(own == i)), table.filter(pa.array(own == j))
        if not len(left) or not len(right):
            return pa.table({"rep": pa.array([], pa.int64()), "links": pa.array([], pa.int64()), "low": pa.array([], pa.int64())})
        return _links(left, right, pivot, least, asked[space])

    found = cut(x.select("space", "pivot", "i", "j", "own", "rep", "n", "v", "pivots").groupBy("space", "pivot", "i", "j").applyInArrow(compare, "rep long, links long, low long"))
    linked = found.groupBy("rep").agg(F.sum("links").alias("links"))
    joined = components(found.select(F.col("rep").alias("a"), F.col("low").alias("b")))
    of = classes.join(linked.withColumnRenamed("rep", "r1"), F.col("rep") == F.col("r1"), "left").join(joined, F.col("rep") == F.col("node"), "left")
    of = cut(of.select(F.col("v").alias("__v"), (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id")))
    out = rows.join(of, F.col("v") == F.col("__v"), "left")
    component = F.coalesce("component_id", "id")
    return out.select(F.col("id").alias(key), F.coalesce("n_links", F.lit(0)).alias("n_links"), component.alias("component_id"), (component == F.col("id")).alias("kept"))


def _listed(classes: DataFrame, pivots, space: int) -> DataFrame:
    """(space, pivot, rep, n, v, pivots): a row for each class and each of its nearest pivots, ordered by closeness."""

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 2000):
                part = batch.slice(at, 2000)
                x = _unit(_matrix(part.column(0))) @ pivots.value.T
                k = min(NEAREST, x.shape[1])
                near = np.argsort(-x, axis=1, kind="stable")[:, :k]
                yield pa.RecordBatch.from_arrays([part.column(1), part.column(2), part.column(0), pa.array(list(near.astype(np.int64)), pa.list_(pa.int64()))], names=["rep", "n", "v", "pivots"])

    near = classes.select("v", "rep", "n").mapInArrow(run, "rep long, n long, v array<double>, pivots array<long>")
    return near.select(F.lit(space).alias("space"), F.explode("pivots").alias("pivot"), "rep", "n", "v", "pivots")
