"""Byte-pair encoding core: a priority queue of merge ranks over a doubly linked symbol list.

``merge_ids`` is used for encoding (it returns the symbols left), ``count_merges`` for counting (it returns how many
merges happen and builds no identifiers). Both skip queue entries that a previous merge has made stale.
"""

from __future__ import annotations

from collections.abc import Callable, Hashable
from heapq import heapify, heappop, heappush


def merge_ids(symbols: list[int], ranks: dict[tuple[int, int], tuple[int, int]]) -> list[int]:
    """symbols after all merges. ranks: pair -> (rank, merged symbol); the lowest rank goes first, the leftmost at a tie."""
    n = len(symbols)
    if n < 2:
        return symbols
    found = ranks.get
    heap = [(r[0], i, r[1], a, b) for i, (a, b) in enumerate(zip(symbols, symbols[1:])) if (r := found((a, b)))]
    if not heap:
        return symbols
    heapify(heap)
    left, right = list(range(-1, n - 1)), list(range(1, n + 1))
    while heap:
        _, i, new, a, b = heappop(heap)
        j = right[i] if symbols[i] == a else n
        if j >= n or symbols[j] != b:
            continue
        symbols[i], symbols[j] = new, -1
        k = right[i] = right[j]
        if k < n:
            left[k] = i
            if r := found((new, symbols[k])):
                heappush(heap, (r[0], i, r[1], new, symbols[k]))
        h = left[i]
        if h >= 0 and (r := found((symbols[h], new))):
            heappush(heap, (r[0], h, r[1], symbols[h], new))
    return [s for s in symbols if s >= 0]


def count_merges(text: str, rank_of: Callable[[str], float | None]) -> tuple[int, list[int]]:
    """(merges made, start of every symbol left) for the characters of text; two neighbours merge if their
    concatenation has a rank. A symbol is a span of text, so the queue holds positions only."""
    n = len(text)
    ends = list(range(1, n + 1))  # where the symbol that starts at i ends; 0 once it is merged away
    left = list(range(-1, n - 1))
    heap = [(r, i, i + 2) for i in range(n - 1) if (r := rank_of(text[i : i + 2])) is not None]
    heapify(heap)
    merges = 0
    while heap:
        _, i, end = heappop(heap)
        j = ends[i]
        if not j or j >= end or ends[j] != end:
            continue
        ends[j], ends[i] = 0, end
        merges += 1
        if end < n:
            left[end] = i
            if (r := rank_of(text[i : ends[end]])) is not None:
                heappush(heap, (r, i, ends[end]))
        h = left[i]
        if h >= 0 and (r := rank_of(text[h:end])) is not None:
            heappush(heap, (r, h, end))
    return merges, [i for i in range(n) if ends[i]]


class Recent(dict):
    """A bounded cache of fn: two generations of at most ``size`` entries; what is used again moves to the young one."""

    def __init__(self, fn: Callable[[Hashable], object], size: int = 250_000):
        super().__init__()
        self.fn, self.size, self.old = fn, size, {}

    def __missing__(self, key):
        value = self.old.get(key)
        if value is None:
            value = self.fn(key)
        if len(self) >= self.size:
            self.old = dict(self)
            self.clear()
        self[key] = value
        return value
