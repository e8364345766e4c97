"""The cost of a run: candidates per level and part scanned, rows read, seconds, and what each prune removed."""

from __future__ import annotations

import time
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, GroupedData, SparkSession, Window
from pyspark.sql import functions as F

from upkeep.sources.tables import LEDGER, PRUNED


@dataclass
class Ledger:
    method: str
    rows: list[tuple] = field(default_factory=list)
    pruned: list[tuple] = field(default_factory=list)
    memory: dict[str, int] = field(default_factory=dict)
    #: How often a plan that counts for several levels at once has read the deltas and the unchanged part.
    passes: dict[str, int] = field(default_factory=dict)
    seconds: float = 0.0

    def record(self, k: int, part: str, n_cands: int, n_rows: int, seconds: float = 0.0) -> None:
        scanned = n_cands > 0 and n_rows > 0
        self.rows.append((self.method, k, part, n_cands, scanned, n_rows if scanned else 0, seconds))

    def removed(self, k: int, by_step: dict[str, int]) -> None:
        self.pruned += [(self.method, k, step, n) for step, n in sorted(by_step.items())]

    def total(self, *parts: str) -> int:
        return sum(r[3] for r in self.rows if r[2] in parts)

    def levels(self, part: str) -> list[int]:
        return [r[3] for r in self.rows if r[2] == part]

    def scans(self) -> dict[str, int]:
        """How often each part was read."""
        out: dict[str, int] = {}
        for r in self.rows:
            out[r[2]] = out.get(r[2], 0) + r[4]
        return out

    def cost(self) -> int:
        """Rows read times candidates looked for, summed: a measure that no hardware changes."""
        return sum(r[3] * r[5] for r in self.rows)

    @contextmanager
    def timed(self):
        began = time.perf_counter()
        yield self
        self.seconds += time.perf_counter() - began


def ledger_rows(spark: SparkSession, ledgers: list[Ledger]) -> DataFrame:
    return spark.createDataFrame([r for x in ledgers for r in x.rows], LEDGER)


def pruned_rows(spark: SparkSession, ledgers: list[Ledger]) -> DataFrame:
    return spark.createDataFrame([r for x in ledgers for r in x.pruned], PRUNED)


def ledger_summary(rows: DataFrame, *bases: str) -> DataFrame:
    """(method, total, and for each base, a method's name: ratio_to_<base>, reduction_from_<base>): candidates for the unchanged
    part, or for all of the database where a method reads that. The table has a row per method."""
    sums = rows.filter(F.col("part").isin("unchanged", "updated")).groupBy("method").agg(F.sum("n_cands").alias("total"))
    shares = []
    for base in bases:
        of = F.max(F.when(F.col("method") == base, F.col("total"))).over(Window.partitionBy())
        name = base.replace(" ", "_").replace("-", "_")
        shares += [(F.col("total") / of).alias(f"ratio_to_{name}"), (1 - F.col("total") / of).alias(f"reduction_from_{name}")]
    return sums.select("method", "total", *shares)


def break_even(curve: DataFrame, x: str, value: str, pairs: list[tuple[str, str]]) -> DataFrame:
    """(ours, theirs, break_even) for each pair of methods: the first x at which ours isn't below theirs, null where it always is.
    curve: (x, method, value)."""
    out = None
    for ours, theirs in pairs:
        a = curve.filter(F.col("method") == ours).select(F.col(x).alias("__x"), F.col(value).alias("__a"))
        b = curve.filter(F.col("method") == theirs).select(F.col(x).alias("__y"), F.col(value).alias("__b"))
        row = a.join(b, F.col("__x") == F.col("__y")).agg(F.min(F.when(F.col("__a") >= F.col("__b"), F.col("__x"))).alias("break_even")).select(F.lit(ours).alias("ours"), F.lit(theirs).alias("theirs"), "break_even")
        out = row if out is None else out.unionByName(row)
    return out


def linearity(curve: DataFrame | GroupedData, x: str, y: str) -> DataFrame:
    return curve.agg(F.regr_slope(y, x).alias("slope"), F.regr_r2(y, x).alias("r2"))
