"""Repeated byte strings across a corpus: every string of DEPTH bytes that also starts earlier, whole texts.

A depth-limited radix sort from the most significant digit: suffixes are ordered only through their first DEPTH bytes,
groups of one drop out after each pass, and the groups left at full depth are the repeated windows. To keep passes
small, neighbouring windows travel together. Every window of DEPTH bytes has an anchor, the string of ANCHOR
bytes in it whose hash is smallest (the first at a tie); equal windows have equal anchors at equal places, and the
windows between two changes of anchor form a unit. The passes:

1. digit: the anchor. Units whose anchor occurs once hold no repeated window. Of equal units all but the earliest are
   repeats in full and are done. Earliest units whose anchor also has other units go on, in parts.
2. digit: what PART neighbouring windows, at a fixed place from the anchor, have in common (93 bytes). As before: equal
   parts are done but for the earliest; earliest parts whose digit also has other parts go on, as single windows.
3. digit: the window of DEPTH bytes, to the end. Of equal windows all but the earliest are repeats.

Digits and wholes are compared by hashes of 64 bits each, together with the number of windows. Earlier means a smaller document id, or the same document and an earlier start.

Frequent strings: counts and minima are pre-aggregated before each shuffle, and joins that bring them back are such that
adaptive execution splits hot keys; no group is gathered in one place. Texts are shuffled by document id only.

Defined cases: null is empty; texts shorter than DEPTH have no windows; windows never cross texts; rows with equal
ids count as one document, whose texts should be equal; an empty table gives an empty table; further columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from upkeep.llm.common import cut

DEPTH, ANCHOR, PART = 100, 24, 8
#: Texts are laid end to end in buffers of about so many bytes.
BUFFER = 1 << 19
C1, C2, C3 = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9))
#: An odd multiplier and its inverse modulo 2**64, for hashes of strings by prefix sums.
STEP = 0x5851F42D4C957F2D
UNSTEP = pow(STEP, -1, 1 << 64)


def mixed(x: np.ndarray) -> np.ndarray:
    x = x * C1
    x ^= x >> np.uint64(32)
    x *= C2
    x ^= x >> np.uint64(29)
    return x


class Prefixes:
    """Hashes of substrings of a buffer: sum of mixed byte values times powers of an odd number, modulo 2**64."""

    powers = {1: np.ones(1, np.uint64)}

    def __init__(self, data: np.ndarray, salt: int):
        values = mixed(np.arange(1, 257, dtype=np.uint64) + np.uint64(salt) * C3)[data]
        n = len(data) + 1
        self.sums = np.zeros(n, np.uint64)
        np.cumsum(values * self.power(STEP, n)[: n - 1], out=self.sums[1:])
        self.back = self.power(UNSTEP, n)

    @classmethod
    def power(cls, base: int, n: int) -> np.ndarray:
        have = cls.powers.get(base)
        if have is None or len(have) < n:
            have = np.full(max(n, BUFFER + (BUFFER >> 2)), base & ((1 << 64) - 1), np.uint64)
            have[0] = 1
            cls.powers[base] = have = np.multiply.accumulate(have)
        return have

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mixed((self.sums[end] - self.sums[start]) * self.back[start])


def units(data: np.ndarray, text_of: np.ndarray) -> tuple[np.ndarray, ...]:
    """(start, windows, anchor's place, anchor's hash) of the units in a buffer; text_of: number of the text of each byte."""
    n, none = len(data), (*[np.empty(0, np.int64)] * 3, np.empty(0, np.uint64))
    if n < DEPTH:
        return none
    words = mixed(np.ndarray((n - 7,), "<u8", buffer=data, strides=(1,)).copy())
    m = n - ANCHOR + 1
    h = words[:m] * C1
    for i, c in zip(range(8, ANCHOR, 8), (C2, C3)):
        h += words[i : i + m] * c
    h ^= h >> np.uint64(31)
    h *= C3
    h ^= h >> np.uint64(30)
    least = (h & np.uint64(0xFFFFFFFF00000000)) | np.arange(m, dtype=np.uint64)
    span, width = DEPTH - ANCHOR + 1, 1
    while 2 * width <= span:
        least = np.minimum(least[:-width], least[width:])
        width *= 2
    if span > width:
        least = np.minimum(least[: width - span], least[span - width :])
    anchor = (least & np.uint64(0xFFFFFFFF)).astype(np.int64)
    at = np.flatnonzero(text_of[: n - DEPTH + 1] == text_of[DEPTH - 1 :])
    if not len(at):
        return none
    anchor = anchor[at]
    first = np.flatnonzero(np.concatenate(([True], (np.diff(anchor) != 0) | (np.diff(at) != 1))))
    return at[first], np.diff(np.append(first, len(at))), anchor[first], h[anchor[first]]


def buffers(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, list]]:
    """(bytes, text number by byte, start of each text, document ids, further rows) for batches of (doc_id, text, ...)."""
    rows, size = [], 0
    for batch in batches:
        for row in zip(*(c.to_pylist() for c in batch.columns)):
            rows.append((row[0], (row[1] or "").encode(), *row[2:]))
            size += len(rows[-1][1])
            if size >= BUFFER:
                yield _laid(rows)
                rows, size = [], 0
    if rows:
        yield _laid(rows)


def _laid(rows: list) -> tuple:
    lengths = np.array([len(r[1]) for r in rows], np.int64)
    data = np.frombuffer(b"".join([r[1] for r in rows]), np.uint8)
    starts = np.cumsum(lengths) - lengths
    return data, np.repeat(np.arange(len(rows)), lengths), starts, np.array([r[0] for r in rows]), rows


UNIT = "digit long, unit long, windows int, lead int, doc long, start long"


def _batch(digit, unit, windows, lead, doc, start) -> Iterator[pa.RecordBatch]:
    columns = [digit.view(np.int64), unit.view(np.int64), windows.astype(np.int32), lead.astype(np.int32), doc, start]
    for i in range(0, len(digit), 100_000):
        yield pa.RecordBatch.from_arrays([pa.array(c[i : i + 100_000]) for c in columns], names=["digit", "unit", "windows", "lead", "doc", "start"])


def _anchors(docs: DataFrame) -> DataFrame:
    """The anchor of each unit of all texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for data, text_of, *_ in buffers(batches):
            yield pa.RecordBatch.from_arrays([pa.array(units(data, text_of)[3].view(np.int64))], names=["digit"])

    return docs.mapInArrow(run, "digit long")


def _units(docs: DataFrame) -> DataFrame:
    """The units of all texts: anchor, hash of the whole, windows, bytes before the anchor, where it starts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for data, text_of, starts, ids, _ in buffers(batches):
            at, windows, anchor, digit = units(data, text_of)
            if len(at):
                yield from _batch(digit, Prefixes(data, 1).of(at, at + windows + DEPTH - 1), windows, anchor - at, ids[text_of[at]], at - starts[text_of[at]])

    return docs.mapInArrow(run, UNIT)


def _parts(docs: DataFrame, step: int) -> DataFrame:
    """The units that ``parts`` names in docs (doc, text, parts), cut into parts of ``step`` windows by place from the anchor."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for data, text_of, starts, ids, rows in buffers(batches):
            of = lambda k: np.concatenate([[p[k] for p in r[2]] for r in rows]).astype(np.int64)  # noqa: E731, B023
            begin = of("start") + np.repeat(starts, [len(r[2]) for r in rows])
            count, anchor = of("windows"), of("lead") + begin
            at = np.repeat(begin - (np.cumsum(count) - count), count) + np.arange(count.sum())
            anchor = np.repeat(anchor, count)
            place = (anchor - at) // step
            first = np.flatnonzero(np.concatenate(([True], (np.diff(at) != 1) | (np.diff(anchor) != 0) | (np.diff(place) != 0))))
            windows, at, anchor, place = np.diff(np.append(first, len(at))), at[first], anchor[first], place[first]
            common = anchor - step * place  # what all windows of this place share starts here
            digit = Prefixes(data, 1).of(common, common - step + 1 + DEPTH)
            text = text_of[at]
            yield from _batch(digit, Prefixes(data, 2).of(at, at + windows + DEPTH - 1), windows, anchor - at, ids[text], at - starts[text])

    return docs.mapInArrow(run, UNIT)


def _sorted(seen: DataFrame) -> tuple[DataFrame, DataFrame]:
    """One pass: (spans that are repeats, earliest units whose digit has other units as well)."""
    first = cut(seen.groupBy("digit", "unit", "windows").agg(F.min(F.struct("doc", "start", "lead")).alias("f"), F.count("*").alias("n")), free=True)
    names = {k: f"__{k}" for k in ("digit", "unit", "windows", "f")}
    twice = first.filter("n > 1").select("digit", "unit", "windows", "f").withColumnsRenamed(names)
    same = (F.col("digit") == F.col("__digit")) & (F.col("unit") == F.col("__unit")) & (F.col("windows") == F.col("__windows"))
    later = (F.col("doc") != F.col("__f.doc")) | (F.col("start") != F.col("__f.start"))
    done = cut(seen.join(twice, same).filter(later).select("doc", "start", (F.col("windows") + DEPTH - 1).cast("long").alias("length")), free=True)
    shared = first.groupBy("digit").agg(F.count("*").alias("__n")).filter("__n > 1").select(F.col("digit").alias("__digit"))
    open_ = first.join(shared, F.col("digit") == F.col("__digit")).select("f.doc", "f.start", "windows", "f.lead")
    return done, cut(open_, free=True)


def _with_parts(source: DataFrame, open_: DataFrame) -> DataFrame:
    parts = open_.groupBy(F.col("doc").alias("__doc")).agg(F.collect_list(F.struct("start", "windows", "lead")).alias("parts"))
    return source.join(parts, F.col("doc") == F.col("__doc")).select("doc", "text", "parts")


def repeated_spans(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(doc, start, length): parts of texts that are repeats of earlier ones; parts may overlap or touch."""
    source = docs.select(F.col(key).cast("long").alias("doc"), F.col(text).alias("text"))
    often = _anchors(source).groupBy("digit").agg(F.count("*").alias("n")).filter("n > 1").select(F.col("digit").alias("__digit"))
    often = cut(often, free=True)
    seen = cut(_units(source).join(often, F.col("digit") == F.col("__digit")).drop("__digit"), free=True)
    done, open_ = _sorted(seen)
    for step in (PART, 1):
        seen = cut(_parts(_with_parts(source, open_), step), free=True)
        more, open_ = _sorted(seen)
        done = done.unionByName(more)
    return done


def without_repeats(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, n_bytes, n_removed, n_spans, spans array<struct<start, length>>, kept binary): spans are the maximal runs of
    bytes removed, kept the bytes left."""
    spans = repeated_spans(docs, text, key).groupBy(F.col("doc").alias("__doc")).agg(F.collect_list(F.struct("start", "length")).alias("parts"))
    joined = docs.select(F.col(key), F.coalesce(F.col(text), F.lit("")).alias("text"), F.col(key).cast("long").alias("doc")).join(spans, F.col("doc") == F.col("__doc"), "left").select(key, "text", "parts")
    kind = docs.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                part = batch.slice(i, 256)
                out = [_removed(t.encode(), p) for t, p in zip(part.column(1).to_pylist(), part.column(2).to_pylist())]
                columns = [pa.array([o[k] for o in out], t) for k, t in enumerate((pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.struct([("start", pa.int64()), ("length", pa.int64())])), pa.binary()))]
                yield pa.RecordBatch.from_arrays([part.column(0), *columns], names=[key, "n_bytes", "n_removed", "n_spans", "spans", "kept"])

    return joined.mapInArrow(run, f"`{key}` {kind}, n_bytes long, n_removed long, n_spans long, spans array<struct<start long, length long>>, kept binary")


def _removed(data: bytes, parts: list | None) -> tuple[int, int, int, list, bytes]:
    runs: list[list[int]] = []
    for a, b in sorted({(p["start"], p["start"] + p["length"]) for p in parts or ()}):
        if runs and a <= runs[-1][1]:
            runs[-1][1] = max(runs[-1][1], b)
        else:
            runs.append([a, b])
    edges = [0, *(x for r in runs for x in r), len(data)]
    kept = b"".join([data[a:b] for a, b in zip(edges[::2], edges[1::2])])
    return len(data), len(data) - len(kept), len(runs), [{"start": a, "length": b - a} for a, b in runs], kept
