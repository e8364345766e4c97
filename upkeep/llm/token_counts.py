"""Count the tokens of texts for a piece model (a ``sentencepiece`` file of kind BPE) without making identifiers.

A text starts as its characters; the count is what these symbols weigh minus the merges that the queue of
``upkeep.llm.bpe.count_merges`` makes. A character outside the vocabulary weighs its UTF-8 bytes, as the model falls back
to bytes. No piece of such a vocabulary has a space mark after another character (checked when the file is read), so
no merge crosses the start of a run of space marks, and each run with what follows it is counted by itself and remembered.

Defined cases: a null text counts as empty; an empty text has no tokens and is not over a limit; texts of any length are
counted whole; equal texts give equal rows; further columns are ignored unless named in ``keep``.
"""

from __future__ import annotations

import functools
import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from upkeep.llm.bpe import Recent, count_merges

MARK = "▁"
RUNS = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")
SLICE_ROWS = 256


class PieceCounter:
    def __init__(self, payload: bytes):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_proto=payload)
        # The library gives no access to its normaliser's settings, so they are tried: spaces stay, one mark leads.
        if model.encode("a  b", out_type=str)[:1] == ["a"] or model.normalize("  ﬁ Ａ  ") != f"{MARK}{MARK}{MARK}ﬁ{MARK}Ａ{MARK}{MARK}":
            raise ValueError("this piece model normalises texts, which PieceCounter doesn't do")
        ids = range(model.get_piece_size())
        self.ranks = {model.id_to_piece(i): -model.get_score(i) for i in ids if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i))}
        if any(MARK in p.lstrip(MARK) for p in self.ranks) or any(model.is_unused(i) for i in ids) or not any(model.is_byte(i) for i in ids):
            raise ValueError("this piece model has pieces that PieceCounter doesn't know")
        self.cache = Recent(self.run)

    def run(self, text: str) -> int:
        """Tokens of one run: initial symbols by weight, less the merges."""
        merges, starts = count_merges(text, self.ranks.get)
        known = self.ranks
        return sum(1 if c in known else len(c.encode()) for c in text) - merges

    def count(self, text: str) -> int:
        if not text:
            return 0
        text = MARK + text.replace(" ", MARK)
        return sum(map(self.cache.__getitem__, RUNS.findall(text)))


@functools.lru_cache(maxsize=2)
def _counter(digest: str, payload: bytes) -> PieceCounter:
    return PieceCounter(payload)


def count_tokens(docs: DataFrame, model_path: str, limit: int = 4096, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns of keep, n_bytes long, n_tokens long, over_limit boolean."""
    spark = docs.sparkSession
    with open(model_path, "rb") as f:
        payload = f.read()
    PieceCounter(payload)
    shared, digest = spark.sparkContext.broadcast(payload), hashlib.sha256(payload).hexdigest()
    body = F.coalesce(F.col(text), F.lit(""))
    source = docs.select(*keep, F.octet_length(body).cast("long").alias("n_bytes"), body.alias("__text"))
    kept = [f for f in source.schema.fields if f.name != "__text"]
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in kept] + ["n_tokens long"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = _counter(digest, shared.value)
        for batch in batches:
            last = batch.num_columns - 1
            for at in range(0, batch.num_rows, SLICE_ROWS):
                part = batch.slice(at, SLICE_ROWS)
                counts = pa.array([counter.count(t) for t in part.column(last).to_pylist()], pa.int64())
                yield pa.RecordBatch.from_arrays([*(part.column(i) for i in range(last)), counts], names=[*(f.name for f in kept), "n_tokens"])

    return source.mapInArrow(run, schema).withColumn("over_limit", F.col("n_tokens") > limit)
