"""Synthetic baskets with drift: deleted baskets follow the first p of a list of patterns, inserted ones the last q, the
others all.

Assumptions where published descriptions leave room: sizes of patterns and baskets are Poisson with the given means (at least
1); patterns come in clusters of ``cluster`` that share a head, the first half; weights are exponential; each pattern has a
noise level, normal around 0.5 with deviation 0.1, and an item of it is left out with that chance; a basket takes patterns,
drawn by weight from a pool of ``pool`` active ones, until it is full; the pool changes over rows so that each drawn pattern
stays for about ``stay`` baskets. Everything is drawn by hash from (seed, row, place), so results don't depend on partitions.
"""

from __future__ import annotations

import math
import re
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from upkeep.sources.delta import Delta

#: A basket draws at most so many patterns.
DRAWS = 12
CELLS = 1 << 14


@dataclass(frozen=True)
class Setting:
    """Mean basket size, mean pattern size, and thousands of baskets in the database, deleted and inserted."""

    t: float
    i: float
    d: float
    minus: float
    plus: float


def parse_setting(text: str) -> Setting:
    """T10.I4.D100-5+5"""
    m = re.fullmatch(r"T([\d.]+?)\.I([\d.]+?)\.D([\d.]+)(?:-([\d.]+))?(?:\+([\d.]+))?", text)
    if not m:
        raise ValueError(f"not a setting: {text}")
    return Setting(*(float(x or 0) for x in m.groups()))


def patterns(n: int, n_items: int, mean: float, seed: int, cluster: int = 5) -> list[tuple[list[int], float, float]]:
    """(items, weight, noise) of n patterns; a list of fixed size, made on the driver."""
    r = np.random.default_rng(seed)
    out, head = [], np.empty(0, int)
    weights = r.exponential(size=n)
    for k in range(n):
        size = min(n_items, max(1, r.poisson(mean)))
        if k % cluster == 0:
            head = r.choice(n_items, max(1, math.ceil(mean / 2)), replace=False)
        own = [int(x) for x in head[: min(len(head), size)]]
        while len(set(own)) < size:
            own.append(int(r.integers(n_items)))
        out.append((sorted(set(own)), float(weights[k] / weights.sum()), float(np.clip(r.normal(0.5, 0.1), 0, 1))))
    return out


def _uniform(seed: int, *of) -> Column:
    """A number in [0, 1) drawn by hash."""
    return F.pmod(F.xxhash64(F.lit(seed), *of), F.lit(1 << 40)) / float(1 << 40)


def _poisson(mean: float, u: Column) -> Column:
    """By comparing a uniform number with the law's sums."""
    total, p, out = 0.0, math.exp(-mean), F.lit(0)
    for k in range(int(mean + 12 * math.sqrt(mean) + 12)):
        total += p
        out = out + F.when(u >= total, 1).otherwise(0)
        p *= mean / (k + 1)
    return out


def baskets(spark: SparkSession, first: int, n: int, size: float, chosen: list, seed: int, pool: int = 50, stay: int = 200) -> DataFrame:
    """n baskets (tid, items) from tid first on, of the chosen patterns (number, items, weight, noise)."""
    bounds = np.cumsum([c[2] for c in chosen])
    table = spark.createDataFrame([(k, c[0], c[1], c[3]) for k, c in enumerate(chosen)], "place int, pid int, pitems array<int>, noise double")
    # Weights become cells of a grid, each with the pattern whose share it lies in.
    grid = np.searchsorted(bounds / bounds[-1], (np.arange(CELLS) + 0.5) / CELLS)
    cells = spark.createDataFrame([(k, int(min(g, len(chosen) - 1))) for k, g in enumerate(grid)], "cell int, at int")
    rows = spark.range(first, first + n).withColumnRenamed("id", "tid")
    rows = rows.withColumn("size", F.greatest(F.lit(1), _poisson(size, _uniform(seed, "tid", F.lit("size")))))
    rows = rows.withColumn("draw", F.explode(F.sequence(F.lit(0), F.lit(DRAWS - 1))))
    # The slot of the pool that is drawn, and the epoch of that slot, tell the pattern.
    slot = F.floor(_uniform(seed, "tid", "draw", F.lit("slot")) * pool)
    epoch = F.floor((F.col("tid") + slot * (stay // 2 + 1)) / (pool * stay))
    cell = F.floor(_uniform(seed, slot, epoch, F.lit("pattern")) * CELLS).cast("int")
    rows = rows.withColumn("__cell", cell).join(F.broadcast(cells), F.col("__cell") == F.col("cell")).withColumnRenamed("at", "place")
    rows = rows.join(F.broadcast(table.select(F.col("place").alias("__place"), "pitems", "noise")), F.col("place") == F.col("__place"))
    rows = rows.withColumn("got", F.filter("pitems", lambda x: _uniform(seed, F.col("tid"), F.col("draw"), x) >= F.col("noise")))
    whole = rows.groupBy("tid", "size").agg(F.sort_array(F.collect_list(F.struct("draw", "got"))).alias("all"))
    taken = F.slice(F.array_distinct(F.flatten(F.transform("all", lambda x: x["got"]))), F.lit(1), F.col("size"))
    return whole.select("tid", F.sort_array(taken).alias("items"))


def generate(spark: SparkSession, setting: Setting | str, n_items: int = 1000, n_patterns: int = 2100, p: int | None = None, q: int | None = None, seed: int = 1, scale: int = 1000) -> tuple[Delta, DataFrame]:
    """(delta, dictionary). scale: baskets for each unit of the setting's sizes."""
    s = parse_setting(setting) if isinstance(setting, str) else setting
    p, q = n_patterns if p is None else p, n_patterns if q is None else q
    if not (0 <= p <= n_patterns and 0 <= q <= n_patterns and p + q >= n_patterns):
        raise ValueError("p and q must be within the list of patterns and cover it together")
    listed = [(k, *x) for k, x in enumerate(patterns(n_patterns, n_items, s.i, seed))]
    sizes = [round(x * scale) for x in (s.minus, s.d - s.minus, s.plus)]
    parts, first = [], 0
    for n, chosen in zip(sizes, (listed[:p], listed, listed[n_patterns - q :])):
        parts.append(baskets(spark, first, n, s.t, chosen or listed, seed))
        first += n
    items = spark.range(n_items).select(F.col("id").cast("int").alias("code"), F.format_string("I%06d", "id").alias("item"))
    return Delta.of(*parts), items
