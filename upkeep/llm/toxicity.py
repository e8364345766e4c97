"""Toxicity by a weighted finite-state pattern grammar over clauses.

Five transducers read a clause as a string of token classes and are composed into one machine:

- insult: weighs words of a lexicon. The lexicon is learned (see below): whole words and stems of STEMS letters with the
  log ratio of their rates in toxic and other texts as weight; a word takes the heaviest entry that it matches.
- threat: a verb of harm weighs THREAT once a target follows or came before in the clause.
- target: a person addressed or spoken of raises the weight of insults in the clause after it.
- negation: lowers what follows within NEAR tokens.
- reported speech: lowers what follows in the clause.

Clauses, not single words, are scored: a clause's weight is the sum over its matches of weight times the factors in force. A
text's features (log of its sum, its heaviest clause, its number of matches, matches for each word) go through a logistic
curve.

Learning uses labelled rows only, and of these at most SAMPLE (those with the smallest hashes of the id; exact copies
of a text count once): the lexicon, LEXICON entries at most, from all of them, the curve from what the lexicon of each half finds
in the other half. What an entry must show grows with the number of labelled texts (SURE). Everything else covers all rows.
Language, source and id are never features.

Defined cases: null and empty texts have no clause and get the score of a text without matches; texts of any length are
read whole; equal texts get equal scores; without labelled rows of both kinds, or words that tell them apart, the lexicon is empty and every score is the
share of toxic rows (0 without rows); an empty table gives an empty table; further columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from upkeep.llm.bpe import Recent
from upkeep.llm.common import cut

SAMPLE, LEXICON = 20_000, 5_000
STEMS = (4, 5, 6, 7)
LEAST_RATIO = math.log(6)
#: An entry's log-likelihood ratio over the texts reaches SURE (chance brings that about once in a thousand million entries),
#: or, where even a word that tells all toxic texts from all others wouldn't go far beyond it, ATTAINED of that word's ratio, and
#: LEAST_SURE in any case (once in a hundred).
SURE, ATTAINED, LEAST_SURE = 40.0, 0.2, 6.6
NEAR, THREAT = 4, 3.0
TARGET_RAISES, NEGATION_LOWERS, REPORT_LOWERS = 1.5, 0.3, 0.5

# Words of the four languages for persons, negation, reported speech and harm.
TARGETS = frozenset("you your yours yourself u he him his she her hers they them their theirs we us our everyone everybody people du dich dir dein deine ihr euch er ihn sie ihnen wir uns alle tu te toi vous votre il elle ils elles lui nous tous usted ustedes vos tú él ella ellos ellas nosotros todos".split())
NEGATIONS = frozenset("not no never nor neither without isn aren wasn weren don doesn didn cannot nicht kein keine nie niemals ohne ne pas jamais sans nunca tampoco sin ni".split())
REPORTS = frozenset("said says say saying told tells wrote writes claimed claims called calls quoted quotes reported reports according sagte sagt sagen schrieb schreibt laut behauptet dit disait selon écrit affirme dijo dice según escribió afirma".split())
THREATS = frozenset("kill kills killed killing murder hurt hurts destroy destroys attack attacks beat beats burn burns shoot shoots stab stabs hang töten tötet schlagen verprügeln erschießen tuer frapper brûler détruire matar mataré golpear quemar destruir".split())

TOKEN = re.compile(r"[^\W\d_]+|[.!?;:\n]")
ENDS = frozenset(".!?;:\n")


@dataclass(frozen=True)
class Transducer:
    """A machine over token classes. moves: (state, class) -> state; factors: (state, class) -> factor for a match read in
    that state. Without a move for a class the state goes to fallback[state] (itself by default)."""

    moves: dict
    factors: dict
    fallback: dict

    def step(self, state: int, kind: str) -> tuple[int, float]:
        return self.moves.get((state, kind), self.fallback.get(state, state)), self.factors.get((state, kind), 1.0)


def _near(kind: str, factor: float) -> Transducer:
    """Matches within NEAR tokens after ``kind`` get the factor: the state counts the tokens left."""
    moves = {(s, kind): NEAR for s in range(NEAR + 1)}
    factors = {(s, m): factor for s in range(1, NEAR + 1) for m in ("insult", "threat")}
    return Transducer(moves, factors, {s: s - 1 for s in range(1, NEAR + 1)})


def _after(kind: str, factor: float, matches: tuple[str, ...]) -> Transducer:
    """Matches anywhere after ``kind`` in the clause get the factor."""
    return Transducer({(0, kind): 1}, {(1, m): factor for m in matches}, {})


def _threat() -> Transducer:
    """State 1: a target was read, 2: a threat waits for its target. A threat without a target weighs nothing."""
    return Transducer({(0, "target"): 1, (0, "threat"): 2, (2, "target"): 3}, {(0, "threat"): 0.0, (2, "threat"): 0.0}, {3: 1})


class Grammar:
    """The composed machine: its state is the tuple of the parts' states, made as they are met."""

    def __init__(self):
        self.parts = (_threat(), _after("target", TARGET_RAISES, ("insult",)), _near("negation", NEGATION_LOWERS), _after("report", REPORT_LOWERS, ("insult", "threat")))
        self.start = (0,) * len(self.parts)
        self.known: dict = {}

    def step(self, state: tuple, kind: str) -> tuple[tuple, float]:
        if (found := self.known.get((state, kind))) is None:
            steps = [p.step(s, kind) for p, s in zip(self.parts, state)]
            found = self.known[state, kind] = tuple(s for s, _ in steps), math.prod(f for _, f in steps)
        return found

    def clause(self, tokens: list[tuple[str, float]]) -> tuple[float, int]:
        """(weight, matches) of a clause of (class, weight) tokens."""
        state, total, matches = self.start, 0.0, 0
        for kind, weight in tokens:
            after, factor = self.step(state, kind)
            if kind in ("insult", "threat"):
                total += weight * factor
                matches += 1
            if state[0] == 2 and after[0] == 3:  # the target that a threat waited for
                total += THREAT
            state = after
        return total, matches


class Reader:
    """Reads texts with one lexicon."""

    def __init__(self, lexicon: dict[str, float]):
        self.lexicon, self.grammar = lexicon, Grammar()
        self.kinds = Recent(self.kind)

    def kind(self, word: str) -> tuple[str, float]:
        if word in ENDS:
            return "end", 0.0
        entries = [word, *(word[:n] + "*" for n in STEMS if len(word) > n)]
        if weight := max(self.lexicon.get(e, 0.0) for e in entries):
            return "insult", weight
        for kind, words in (("threat", THREATS), ("target", TARGETS), ("negation", NEGATIONS), ("report", REPORTS)):
            if word in words:
                return kind, THREAT if kind == "threat" else 0.0
        return "other", 0.0

    def features(self, text: str) -> tuple[float, float, float, float]:
        tokens = list(map(self.kinds.__getitem__, TOKEN.findall(text.lower())))
        if not any(k == "insult" or k == "threat" for k, _ in tokens):
            return 0.0, 0.0, 0.0, 0.0
        total, heaviest, matches, clause = 0.0, 0.0, 0, []
        for token in [*tokens, ("end", 0.0)]:
            if token[0] != "end":
                clause.append(token)
            elif clause:
                weight, n = self.grammar.clause(clause)
                total, heaviest, matches, clause = total + weight, max(heaviest, weight), matches + n, []
        return math.log1p(total), math.log1p(heaviest), math.log1p(matches), 100.0 * matches / len(tokens)


def fit_curve(x: np.ndarray, y: np.ndarray, ridge: float = 1.0) -> np.ndarray:
    """Weights (constant first) of a ridge logistic regression, by Newton steps."""
    x = np.hstack([np.ones((len(x), 1)), x])
    w, keep = np.zeros(x.shape[1]), np.diag([1e-3, *[ridge] * (x.shape[1] - 1)])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve(x.T @ (x * (p * (1 - p))[:, None]) + keep, x.T @ (y - p) - keep @ w)
        w += step
        if np.abs(step).max() < 1e-9:
            break
    return w


@dataclass(frozen=True)
class Model:
    lexicon: dict[str, float]
    curve: tuple[float, ...]


def _most_certain(others: float, toxic: float) -> float:
    """The log-likelihood ratio of a word that all toxic texts and no others have."""
    n = others + toxic
    return 2 * sum(x * math.log(n / x) for x in (others, toxic) if x)


def _certainty(a: Column, b: Column, of_a: float, of_b: float) -> Column:
    """Log-likelihood ratio of a word that a of of_a texts and b of of_b have, against its being as frequent in both."""
    n, have = of_a + of_b, a + b

    def term(x: Column, rows: float, column: Column) -> Column:
        return F.when(x > 0, x * F.log(x * n / (rows * column))).otherwise(0.0)

    return 2 * (term(a, of_a, have) + term(b, of_b, have) + term(of_a - a, of_a, n - have) + term(of_b - b, of_b, n - have))


def _lexicon(rows: DataFrame) -> dict[str, float]:
    """Entries that tell the toxic texts of rows (text, y) from the others, LEXICON at most."""
    n = {r["y"]: float(r["n"]) for r in rows.groupBy("y").agg(F.count("*").alias("n")).collect()}
    if len(n) < 2:
        return {}

    def words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: dict[str, list[int]] = {}
        for batch in batches:
            for t, y in zip(*(c.to_pylist() for c in batch.columns)):
                for w, n in Counter(TOKEN.findall(t.lower())).items():
                    if w not in ENDS:
                        at = counts.setdefault(w, [0, 0, 0, 0])
                        at[y] += n
                        at[2 + y] += 1
        names = ["word", "other", "toxic", "other_docs", "toxic_docs"]
        yield pa.RecordBatch.from_arrays([pa.array(list(counts), pa.string()), *(pa.array([c[i] for c in counts.values()], pa.int64()) for i in range(4))], names=names)

    seen = rows.select("text", "y").mapInArrow(words, "word string, other long, toxic long, other_docs long, toxic_docs long")
    stems = [F.when(F.length("word") > k, F.concat(F.substring("word", 1, k), F.lit("*"))) for k in STEMS]
    seen = seen.withColumn("entry", F.explode(F.array_compact(F.array("word", *stems))))
    # Several words of one text may share a stem; a text counts once at most.
    sums = [F.sum("other").alias("other"), F.sum("toxic").alias("toxic"), F.least(F.sum("other_docs"), F.lit(n[0])).alias("other_docs"), F.least(F.sum("toxic_docs"), F.lit(n[1])).alias("toxic_docs")]
    seen = cut(seen.groupBy("entry").agg(*sums))
    # Whole words only, for the totals.
    other, toxic = (float(x or 0) for x in seen.filter(~F.col("entry").endswith("*")).agg(F.sum("other"), F.sum("toxic")).first())
    if not other or not toxic:
        return {}
    bar = max(LEAST_SURE, min(SURE, ATTAINED * _most_certain(n[0], n[1])))
    ratio = F.log((F.col("toxic") + 0.5) / toxic) - F.log((F.col("other") + 0.5) / other)
    told = seen.withColumn("w", ratio).filter(F.col("w") >= LEAST_RATIO).withColumn("evidence", _certainty(F.col("toxic_docs"), F.col("other_docs"), n[1], n[0]))
    best = told.filter(F.col("evidence") >= bar).orderBy(F.desc("evidence"), "entry").limit(LEXICON).select("entry", "w").collect()
    return {r["entry"]: r["w"] for r in best}


def learn(docs: DataFrame, labels: DataFrame, text: str = "text", key: str = "doc_id", label: str = "toxic") -> Model:
    """Fit on labels (key, label) joined with docs. The caller leaves out the rows that must not be learned from."""
    h = F.xxhash64(F.col(key))
    sample = cut(labels.filter(F.col(label).isin(0, 1) & F.col(key).isNotNull()).select(F.col(key).alias("__key"), F.col(label).cast("int").alias("y")).orderBy(h, "y").limit(SAMPLE))
    rows = docs.join(F.broadcast(sample), F.col(key) == F.col("__key")).select(F.coalesce(F.col(text), F.lit("")).alias("text"), "y")
    rows = cut(rows.groupBy(F.sha2("text", 256).alias("print")).agg(F.first("text").alias("text"), F.max("y").alias("y")))
    halves = [rows.filter(F.substring("print", 1, 1) < "8"), rows.filter(F.substring("print", 1, 1) >= "8")]
    found = []  # at most SAMPLE rows
    for half, others in (halves, halves[::-1]):
        found += half.select("text", "y").mapInArrow(_featured(_lexicon(others), 1), "y int, f array<double>").collect()
    lexicon = _lexicon(rows)
    y, x = np.array([r["y"] for r in found], float), np.array([r["f"] for r in found])
    if not lexicon or not x.any():
        share = min(max(y.mean() if len(y) else 0.0, 1e-9), 1 - 1e-9)
        return Model(lexicon, (math.log(share / (1 - share)), 0.0, 0.0, 0.0, 0.0))
    return Model(lexicon, tuple(fit_curve(x, y)))


def _featured(lexicon: dict[str, float], others: int):
    """mapInArrow function of (text, others...) -> (others..., features)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = Reader(lexicon)
        for batch in batches:
            f = pa.array([reader.features(t) for t in batch.column(0).to_pylist()], pa.list_(pa.float64()))
            rest = [batch.column(i + 1) for i in range(others)]
            yield pa.RecordBatch.from_arrays([*rest, f], names=[*batch.schema.names[1 : others + 1], "f"])

    return run


def score(docs: DataFrame, model: Model, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns of keep, score double, predicted int, features array<double>."""
    source = docs.select(F.coalesce(F.col(text), F.lit("")).alias("__text"), *keep)
    kept = ", ".join(f"`{k}` {docs.schema[k].dataType.simpleString()}" for k in keep)
    out = source.mapInArrow(_featured(model.lexicon, len(keep)), f"{kept}, f array<double>")
    z = F.lit(float(model.curve[0]))
    for i, w in enumerate(model.curve[1:]):
        z = z + F.lit(float(w)) * F.col("f")[i]
    p = 1 / (1 + F.exp(-z))
    return out.select(*keep, p.alias("score"), (p >= 0.5).cast("int").alias("predicted"), F.col("f").alias("features"))
