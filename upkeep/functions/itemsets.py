"""Column functions on itemsets: sorted arrays without repeats."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def contains_set(items: Column | str, wanted: Column | str) -> Column:
    """Whether every element of wanted is in items."""
    return F.size(F.array_except(wanted, items)) == 0


def itemset_key(labels: Column | str) -> Column:
    """Labels as text a|b|c in code-point order."""
    return F.array_join(F.array_sort(labels), "|")


def subsets_without_one(items: str) -> Column:
    """The subsets with one element less, as an array of arrays."""
    return F.expr(f"transform({items}, (x, i) -> concat(slice({items}, 1, i), slice({items}, i + 2, size({items}))))")


def proper_subsets(items: str) -> Column:
    """All subsets but the empty and the whole one. One bit mask for each."""
    return F.expr(f"transform(sequence(1, shiftleft(1, size({items})) - 2), m -> filter({items}, (x, i) -> (shiftright(m, i) & 1) = 1))")


def pairs(items: str) -> Column:
    """All pairs (a, b) with a before b, as an array of structs."""
    return F.expr(f"flatten(transform({items}, (x, i) -> transform(slice({items}, i + 2, size({items})), y -> struct(x as a, y as b))))")


def pair_bucket(a: Column | str, b: Column | str, buckets: int) -> Column:
    """The hash table entry of a pair of codes: a fixed mix of the two that SQL elsewhere can repeat."""
    a, b = (F.col(c) if isinstance(c, str) else c for c in (a, b))
    return F.pmod(a.cast("long") * 92821 + b.cast("long") * 68917, F.lit(buckets)).cast("int")


def pair_bucket_of(a: int, b: int, buckets: int) -> int:
    """pair_bucket of two codes on the driver."""
    return (a * 92821 + b * 68917) % buckets
