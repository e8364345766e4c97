"""Score documents by cross-entropy difference of a target and a background language model.

Both are word-bigram models with Dirichlet smoothing: p(w | v) = (c(v, w) + K p(w)) / (c(v) + K), p(w) = (c(w) + A) / (N + A V). They
share one vocabulary: V is the number of distinct words of both models' texts and one for any other. Words and pairs are
known by 64-bit hashes; their counts are exact and stay a table that grows with the corpus. They are matched:
the background texts are as many of the others, chosen by a hash of the id, as bring about the target's number of words.

A document's score is its loss per token under the background model less that under the target model: higher is nearer to
the target. Words are lower-cased; a text starts and ends with a mark of its own.

Each text's loss is that of as many words no model has seen, and a share for each seen word and each seen pair in it: for a word
log(1 + c(w) / K) - log(1 + c(w) / A), as it is read once after another and once before; for a pair -log(1 + c(v, w) / (K p(w))).
Counts and texts meet in a shuffle of packed keys, many to a row, dealt to buckets: pairs that end in a rare word go by that word,
so that its count is found in its bucket too; those that end in a head word go by the pair. A bucket's counts are summed first,
then texts stream past them. Head words and the most frequent pairs have known counts, which are broadcast, so no key is hot.

Defined cases: null, empty and blank texts have no words and score 0; texts of any length are read whole; equal texts get equal
scores; without target texts both models are flat and all scores are 0; an empty table gives an empty table; further
columns are ignored unless named in ``keep``.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import partial, reduce
from itertools import chain

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from upkeep.llm.common import cut

SMOOTH, PRIOR = 20.0, 0.1
#: Background texts are chosen by a hash of so many bits, so that any share of any corpus can be met.
CHOICE_BITS = 60
#: Not 0: the pair of two zeros has key 0 too.
START = 0x5851F42D4C957F2D
#: The target's keys are broadcast up to this many (some tens of MB); beyond, texts are shuffled to them.
BROADCAST_KEYS = 1_000_000
#: Words of at least this share of all tokens are head words: so many at most, 24 bytes each.
HEAD_KEYS = 1 << 20
#: The same for pairs, by their tokens in those tasks that hold them at this share or above.
HEAD_PAIRS = 1 << 15
#: A task's tokens are packed and handed on when it holds so many.
HELD_TOKENS = 1 << 20
#: Buckets are as many that each has about this many tokens, and never fewer than LEAST_BUCKETS.
BUCKET_TOKENS, LEAST_BUCKETS = 1 << 22, 32
PACKED = "bucket int, kind int, h binary, at binary, last binary, n binary, pair binary, m binary, c binary"
#: Tokens are dealt with in so many turns, by their last word, so that a turn's rows are few on disk.
TURNS = 2
#: Kinds of packed rows, in the order a bucket is read.
COUNTS, TEXTS, SUMS = range(3)


def _kinds(text: str) -> np.ndarray:
    words = text.lower().encode().split()
    return np.fromiter(chain((START,), map(xxhash.xxh3_64_intdigest, words), (START,)), np.uint64, len(words) + 2)


def _pairs(kinds: np.ndarray) -> np.ndarray:
    mixed = (kinds[:-1] * np.uint64(0x9E3779B97F4A7C15)) ^ (kinds[1:] * np.uint64(0xC2B2AE3D27D4EB4F))
    mixed = (mixed ^ (mixed >> np.uint64(31))) * np.uint64(0xD6E8FEB86659FD93)
    return mixed ^ (mixed >> np.uint64(32))


def _held(batches: Iterator[pa.RecordBatch], once: bool = False) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(tags of texts, tokens of each, place of its text, last word and pair of each token), of HELD_TOKENS or so, for rows (text, tag).

    once: a text whose tag is held already is left out."""
    each, tags, n, there = [], [], 0, set()

    def tokens():
        size = np.array([len(k) - 1 for k in each])
        whole = np.concatenate(each)
        inner = np.ones(len(whole) - 1, bool)
        inner[np.cumsum(size + 1)[:-1] - 1] = False
        return np.array(tags), size, np.repeat(np.arange(len(each)), size), whole[1:][inner], _pairs(whole)[inner]

    for batch in batches:
        for text, tag in zip(batch.column(0), batch.column(1).to_pylist()):
            if once and tag in there:
                continue
            there.add(tag)
            each.append(_kinds(text.as_py()))
            tags.append(tag)
            n += len(each[-1]) - 1
            if n >= HELD_TOKENS:
                yield tokens()
                each, tags, n, there = [], [], 0, set()
    if each:
        yield tokens()


def _find(ordered: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(places in ordered, whether the keys are there)."""
    if not len(ordered):
        return np.zeros(len(keys), np.int64), np.zeros(len(keys), bool)
    place = np.minimum(np.searchsorted(ordered, keys), len(ordered) - 1)
    return place, ordered[place] == keys


def _added(keys: np.ndarray, *numbers: np.ndarray) -> tuple[np.ndarray, ...]:
    """(distinct keys in order, a place of each in keys, sums of numbers by key)."""
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    starts = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]]) if len(keys) else np.empty(0, np.int64)
    return keys[starts], order[starts], *(np.add.reduceat(x[order], starts) if len(keys) else x for x in numbers)


def _sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(key, t, b, c) of (text, goal): a row without key with the words of target and other texts and all tokens, and one
    for each pair frequent among the tokens held."""
    for goal, size, _, _, pairs in _held(batches):
        keys, _, c = _added(pairs, np.ones(len(pairs), np.int64))
        often = c * HEAD_PAIRS >= len(pairs)
        none = np.zeros(int(often.sum()), np.int64)
        cols = [np.r_[0, keys[often].view(np.int64)], np.r_[(size - 1)[goal].sum(), none], np.r_[(size - 1)[~goal].sum(), none], np.r_[size.sum(), c[often]]]
        yield pa.RecordBatch.from_arrays([pa.array(cols[0], mask=np.arange(len(cols[0])) == 0), *map(pa.array, cols[1:])], names=["key", "t", "b", "c"])


def _counted(often: np.ndarray, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(key, last, t, b, n) of (text, side): counts of words, and of the pairs ``often`` with their last words, in target
    (side 1), background (-1) and all texts."""
    for side, size, _, last, pairs in _held(batches):
        side = np.repeat(side, size)
        hit = _find(often, pairs)[1]
        for keys, words, s in ((last, None, side), (pairs[hit], last[hit], side[hit])):
            kinds, at, t, b, n = _added(keys, (s > 0).astype(np.int64), (s < 0).astype(np.int64), np.ones(len(s), np.int64))
            of = pa.nulls(len(kinds), pa.int64()) if words is None else pa.array(words[at].view(np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(kinds.view(np.int64)), of, pa.array(t), pa.array(b), pa.array(n)], names=["key", "last", "t", "b", "n"])


def _in_turn(turn: int, last: np.ndarray) -> np.ndarray:
    return (last >> np.uint64(10)) % np.uint64(TURNS) == turn


def _signed(batches: Iterator[pa.RecordBatch], turn: int | None = None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(pairs, last words, counts) of (text, goal), of all tokens or a turn's: counts of other texts than the target's are negative."""
    for goal, size, _, last, pairs in _held(batches):
        goal = np.repeat(goal, size)
        if turn is not None:
            mine = _in_turn(turn, last)
            goal, last, pairs = goal[mine], last[mine], pairs[mine]
        for side, sign in ((goal, 1), (~goal, -1)):
            keys, at, c = _added(pairs[side], np.full(int(side.sum()), sign, np.int32))
            yield keys, last[side][at], c


@dataclass(frozen=True)
class Counts:
    """Both models: their texts (text, goal), the words (key, t, b) of target and background texts, a written table, and the
    head: keys in order and counts, of words and of pairs (these with last words)."""

    texts: DataFrame
    words: DataFrame
    totals: dict[str, int]
    kinds: int
    tokens: int
    head: tuple[tuple[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray, np.ndarray]]

    def mass(self, side: str) -> float:
        return self.totals[side] + PRIOR * self.kinds

    @property
    def pairs(self) -> DataFrame:
        """(key, last, t, b) of all pairs. Scoring counts them in its own shuffle instead."""

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for keys, last, c in _signed(batches):
                yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(last.view(np.int64)), pa.array(c.astype(np.int32))], names=["key", "last", "c"])

        rows = self.texts.mapInArrow(run, "key long, last long, c int")
        return rows.groupBy("key", "last").agg(F.sum(F.greatest("c", F.lit(0))).alias("t"), F.sum(F.greatest(-F.col("c"), F.lit(0))).alias("b"))


@dataclass(frozen=True)
class Model:
    """One side, "t" or "b", of the counts."""

    counts: Counts
    side: str

    def losses(self, kinds: np.ndarray, pairs: np.ndarray) -> np.ndarray:
        """Negative log probability of each token after the first mark, for one text."""

        def seen(table: DataFrame, keys: np.ndarray) -> np.ndarray:
            keys = keys.view(np.int64).tolist()
            found = {r["key"]: r[self.side] for r in table.filter(F.col("key").isin(keys)).collect()}
            return np.array([found.get(k, 0) for k in keys], float)

        c = seen(self.counts.words, kinds)
        w = (c[1:] + PRIOR) / self.counts.mass(self.side)
        return -np.log((seen(self.counts.pairs, pairs) + SMOOTH * w) / (c[:-1] + SMOOTH))


def matched_models(docs: DataFrame, target: DataFrame, text: str = "text", key: str = "doc_id") -> tuple[Model, Model]:
    """(target model, background model): target has the keys of the target texts."""
    goal = cut(target.select(F.col(key).alias("__key")).filter("__key is not null").distinct().withColumn("__goal", F.lit(True)))
    goal = F.broadcast(goal) if goal.count() <= BROADCAST_KEYS else goal
    marked = docs.select(F.col(key), F.col(text)).join(goal, F.col(key) == F.col("__key"), "left").select(F.coalesce(F.col(text), F.lit("")).alias("text"), F.coalesce(F.col("__goal"), F.lit(False)).alias("goal"), F.shiftrightunsigned(F.xxhash64(F.col(key), F.lit(5)), 64 - CHOICE_BITS).alias("h"))
    sums = cut(marked.select("text", "goal").mapInArrow(_sums, "key long, t long, b long, c long").groupBy("key").agg(*(F.sum(x).alias(x) for x in "tbc")))
    whole = sums.filter("key is null").first() or {"t": 0, "b": 0, "c": 0}
    chosen = F.col("goal") | (F.col("h") < int(min(1.0, whole["t"] / max(1, whole["b"])) * 2**CHOICE_BITS))
    often = sums.filter(F.col("key").isNotNull() & (F.col("c") * min(HEAD_PAIRS, HEAD_KEYS) >= whole["c"])).select("key").toArrow().column(0).to_numpy()  # HEAD_PAIRS at most
    sides = marked.select("text", F.when(F.col("goal"), 1).when(chosen, -1).otherwise(0).alias("side"))
    counted = sides.mapInArrow(partial(_counted, np.sort(often.view(np.uint64))), "key long, last long, t long, b long, n long")
    counted = cut(counted.groupBy("key", "last").agg(*(F.sum(x).alias(x) for x in "tbn")), free=True)
    words = counted.filter("last is null and t + b > 0").select("key", "t", "b")
    totals = words.agg(F.sum("t").alias("t"), F.sum("b").alias("b"), F.count("*").alias("kinds")).first()

    def ordered(rows: DataFrame) -> list[np.ndarray]:
        got = rows.toArrow()
        keys, t, b, last = (got.column(c).to_numpy() for c in ("key", "t", "b", "last"))
        order = np.argsort(keys.view(np.uint64))
        return [keys.view(np.uint64)[order], np.array([t[order], b[order]], float), last[order]]

    head = ordered(counted.filter(F.col("last").isNull() & (F.col("n") * HEAD_KEYS >= whole["c"])).withColumn("last", F.lit(0).cast("long")))[:2]
    pairs = ordered(counted.filter("last is not null"))
    texts = marked.filter(chosen).select("text", "goal")
    counts = Counts(texts, words, {m: totals[m] or 0 for m in "tb"}, totals["kinds"] + 1, whole["c"], (tuple(head), (*pairs[:2], pairs[2].view(np.uint64))))
    return Model(counts, "t"), Model(counts, "b")


def _packed(buckets: int, kind: int, by_word: np.ndarray, last: np.ndarray, pairs: np.ndarray, c: np.ndarray | None = None, tags: np.ndarray | None = None, at: np.ndarray | None = None) -> Iterator[dict]:
    """A row of PACKED for each bucket. by_word: tokens that go by their last word; c: counts of distinct pairs; tags and
    at: texts and the tokens' places among them. Each pair is written once, m times in a row, and so is each last word, for n pairs;
    texts' pairs that don't go by their last word are written without it."""
    bucket = np.where(by_word, (last >> np.uint64(20)) % np.uint64(buckets), buckets + (pairs >> np.uint64(20)) % np.uint64(buckets)).astype(np.uint16 if buckets < 1 << 15 else np.uint32)
    order = np.argsort(pairs)
    if c is not None or by_word.any():
        order = order[np.argsort(last[order], kind="stable")]
    order = order[np.argsort(bucket[order], kind="stable")]
    numbers, starts = np.unique(bucket[order], return_index=True)
    for number, part in zip(numbers.tolist(), np.split(order, starts[1:])):
        if c is None and number >= buckets:
            part = part[np.argsort(pairs[part], kind="stable")]
        keys = pairs[part]
        first = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
        row = {"bucket": number, "kind": kind, "pair": keys[first].tobytes()}
        if c is not None:
            row["c"] = c[part].astype(np.int32).tobytes()
        if c is not None or number < buckets:
            words, n = np.unique(last[part[first]], return_counts=True)
            row |= {"last": words.tobytes(), "n": n.astype(np.uint32).tobytes()}
        if tags is not None:
            met, place = np.unique(at[part], return_inverse=True)
            row |= {"h": tags[met].tobytes(), "at": place.astype(np.uint16 if len(met) < 1 << 16 else np.uint32).tobytes(), "m": np.diff(np.r_[first, len(part)]).astype(np.uint32).tobytes()}
        yield row


def score(docs: DataFrame, models: tuple[Model, Model], text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns of keep, n_tokens long, target_loss, background_loss and score double (per token)."""
    counts = models[0].counts
    mass = np.array([[counts.mass("t")], [counts.mass("b")]])
    shared = docs.sparkSession.sparkContext.broadcast(counts.head)
    buckets = max(LEAST_BUCKETS, -(-counts.tokens // BUCKET_TOKENS))
    packed = pa.schema([("bucket", pa.int32()), ("kind", pa.int32()), *((c, pa.binary()) for c in ("h", "at", "last", "n", "pair", "m", "c"))])

    def of_words(c: np.ndarray) -> np.ndarray:
        return np.log1p(c / SMOOTH) - np.log1p(c / PRIOR)

    def of_pairs(c: np.ndarray, words: np.ndarray) -> np.ndarray:
        return -np.log1p(c * mass / (SMOOTH * (words + PRIOR)))

    def head_counts(keys: np.ndarray) -> np.ndarray:
        place, there = _find(shared.value[0][0], keys)
        return np.where(there, shared.value[0][1][:, place] if there.any() else 0.0, 0.0)

    def of_model(turn: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for pairs, last, c in _signed(batches, turn):
            left = ~_find(shared.value[1][0], pairs)[1]
            pairs, last, c = pairs[left], last[left], c[left]
            for row in _packed(buckets, COUNTS, ~_find(shared.value[0][0], last)[1], last, pairs, c):
                yield pa.RecordBatch.from_pylist([row], packed)

    def of_texts(turn: int, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (words, word_counts), (heads, pair_counts, ends) = shared.value
        word_shares, pair_shares = of_words(word_counts), of_pairs(pair_counts, head_counts(ends))
        for tags, size, at, last, pairs in _held(batches, once=True):
            mine = _in_turn(turn, last)
            at, last, pairs = at[mine], last[mine], pairs[mine]
            place, known = _find(words, last)
            spot, done = _find(heads, pairs)
            sums = [np.bincount(at[known], word_shares[m][place[known]], len(tags)) + np.bincount(at[done], pair_shares[m][spot[done]], len(tags)) for m in (0, 1)]
            row = {"bucket": int(tags[0]) % buckets, "kind": SUMS, "h": tags.tobytes(), "n": (size - 1).astype(np.int64).tobytes(), "pair": sums[0].tobytes(), "c": sums[1].tobytes()}
            yield pa.RecordBatch.from_pylist([row], packed)
            left = ~done
            for row in _packed(buckets, TEXTS, ~known[left], last[left], pairs[left], None, tags, at[left]):
                yield pa.RecordBatch.from_pylist([row], packed)

    def met(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """(h, t, b, n, copies): sums of shares of texts, bucket after bucket."""
        bucket, held, table = None, [], None

        def summed(parts: list) -> list:
            """[(pairs, last words, target counts, background counts)] in one, pairs in order."""
            pairs, last, t, b = (np.concatenate(x) for x in zip(*parts))
            pairs, at, t, b = _added(pairs, t, b)
            return [(pairs, last[at], t, b)]

        def shares() -> tuple:
            """(words in order, shares of them, pairs in order, shares of them) of the bucket's counts."""
            empty = np.empty(0, np.uint64)
            pairs, last, t, b = summed(held)[0] if held else (empty, empty, np.empty(0), np.empty(0))
            c = np.array([t, b], float).reshape(2, -1)
            if bucket >= buckets:
                return empty, np.empty((2, 0)), pairs, of_pairs(c, head_counts(last))
            words, _, t, b = _added(last, *c)
            w = np.array([t, b]).reshape(2, -1)
            return words, of_words(w), pairs, of_pairs(c, w[:, _find(words, last)[0]] if len(words) else c)

        for batch in batches:
            for row in range(batch.num_rows):
                get = lambda name, kind: np.frombuffer(batch.column(name)[row].as_buffer(), kind)  # noqa: E731, B023
                number, kind = batch.column("bucket")[row].as_py(), batch.column("kind")[row].as_py()
                if number != bucket:
                    bucket, held, table = number, [], None
                if kind == SUMS:
                    h, n = get("h", np.int64), get("n", np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(h), pa.array(get("pair", float)), pa.array(get("c", float)), pa.array(n), pa.array(np.ones(len(h), np.int64))], names=["h", "t", "b", "n", "copies"])
                    continue
                pairs = get("pair", np.uint64)
                last = np.repeat(get("last", np.uint64), get("n", np.uint32)) if kind == COUNTS or bucket < buckets else np.empty(0, np.uint64)
                if kind == COUNTS:
                    c = get("c", np.int32).astype(np.int64)
                    held.append((pairs, last, np.maximum(c, 0), np.maximum(-c, 0)))
                    if sum(len(x[0]) for x in held[1:]) > max(BUCKET_TOKENS, len(held[0][0])):
                        held = summed(held)
                    continue
                if table is None:
                    table, held = shares(), []
                words, word_shares, keys, pair_shares = table
                h = get("h", np.int64)
                at, often = get("at", np.uint16 if len(h) < 1 << 16 else np.uint32), get("m", np.uint32)
                added = np.zeros((2, len(pairs)))
                for ordered, share, sought in ((words, word_shares, last), (keys, pair_shares, pairs)):
                    if len(sought):
                        place, there = _find(ordered, sought)
                        added[:, there] += share[:, place[there]]
                sums = [np.bincount(at, np.repeat(x, often), len(h)) for x in added]
                none = pa.array(np.zeros(len(h), np.int64))
                yield pa.RecordBatch.from_arrays([pa.array(h), pa.array(sums[0]), pa.array(sums[1]), none, none], names=["h", "t", "b", "n", "copies"])

    hashed = docs.select(*keep, F.coalesce(F.col(text), F.lit("")).alias("__text")).withColumn("__h", F.xxhash64("__text"))
    texts, parts = hashed.filter("__text != ''").select("__text", "__h"), []
    for turn in range(TURNS):
        rows = counts.texts.mapInArrow(partial(of_model, turn), PACKED).unionByName(texts.mapInArrow(partial(of_texts, turn), PACKED))
        rows = rows.repartition(2 * buckets, "bucket").sortWithinPartitions("bucket", "kind")
        sums = rows.mapInArrow(met, "h long, t double, b double, n long, copies long").groupBy("h").agg(*(F.sum(c).alias(c) for c in ("t", "b", "n", "copies")))
        # Copies of a text in several tasks have each brought its keys.
        parts.append(cut(sums.select("h", *(F.col(c) / F.col("copies") for c in "tb"), (F.col("n") / F.col("copies")).cast("long")).toDF("h", "t", "b", "n"), free=True))
    sums = reduce(DataFrame.unionByName, parts).groupBy("h").agg(F.sum("t"), F.sum("b"), F.max("n")).toDF("__k", "__t", "__b", "__n")
    flat = [float(-np.log(PRIOR / counts.mass(m.side))) for m in models]  # the loss of a word never seen after another
    loss = [F.when(F.col("n_tokens") > 0, F.lit(x) + F.col(f"__{m}") / (F.col("n_tokens") + 1)).otherwise(0.0) for m, x in zip("tb", flat)]
    out = hashed.drop("__text").join(sums, F.col("__h") == F.col("__k"), "left").withColumn("n_tokens", F.coalesce("__n", F.lit(0).cast("long")))
    out = out.select(*keep, "n_tokens", loss[0].alias("target_loss"), loss[1].alias("background_loss"))
    return out.withColumn("score", F.col("background_loss") - F.col("target_loss"))
