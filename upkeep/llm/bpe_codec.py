"""Encode texts to byte-pair identifiers and decode them again.

The tokenizer file is the ``tokenizers`` JSON format, with the parts that word-level BPE files use: NFC, white-space
and lower-case normalisers, a split pattern followed by a byte-level alphabet, an end-of-word suffix, and added tokens
that are found in the raw text. A file with any other part is refused, so no text is ever encoded differently
from what its file says. The file's bytes are broadcast (a few MB, fixed by the file).

Defined cases: a null text counts as empty; an empty text has no identifiers and decodes to the empty string; texts of
any length are encoded whole; equal texts give equal rows; an empty table gives an empty table; further columns of the
input are ignored unless named in ``keep``.
"""

from __future__ import annotations

import functools
import hashlib
import json
import struct
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from upkeep.llm.bpe import Recent, merge_ids

#: White space of the Unicode property, which the file's patterns mean; str.split() also splits at 0x1C to 0x1F.
SPACES = r"[\t-\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]+"
ODD_SPACES = regex.compile(r"[\x1c-\x1f]")
SLICE_ROWS = 128
#: Remembered words, as bytes of identifiers: with two generations of each, some 130 MB a worker.
PIECES, CHUNKS = 60_000, 250_000


def byte_alphabet() -> list[str]:
    """The printable character that stands for each byte: itself if printable in Latin-1, else the next free from 256."""
    plain = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    spare = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


class WordCodec:
    """Encoder and decoder of one tokenizer file."""

    def __init__(self, payload: bytes):
        spec = json.loads(payload)
        model = spec["model"]
        steps = spec["normalizer"]["normalizers"]
        pre = spec["pre_tokenizer"]["pretokenizers"]
        if (
            [s["type"] for s in steps] != ["NFC", "Replace", "Lowercase"]
            or steps[1]["pattern"] != {"Regex": "\\s+"} or steps[1]["content"] != " "
            or [p["type"] for p in pre] != ["Split", "ByteLevel"]
            or pre[0]["behavior"] != "Removed" or not pre[0]["invert"] or pre[1]["add_prefix_space"] or pre[1]["use_regex"]
            or model["type"] != "BPE" or model["byte_fallback"] or model["continuing_subword_prefix"] or model["dropout"]
            or spec["decoder"] is not None or any(t["normalized"] or t["lstrip"] or t["rstrip"] or t["single_word"] for t in spec["added_tokens"])
        ):
            raise ValueError("this tokenizer file has parts that WordCodec doesn't know")
        vocab = model["vocab"]
        named = {i: s for s, i in vocab.items()} | {t["id"]: t["content"] for t in spec["added_tokens"]}
        self.strings = [named.get(i, "") for i in range(max(named) + 1)]
        suffix = model["end_of_word_suffix"] or ""
        pairs = (m.split(" ") if isinstance(m, str) else m for m in model["merges"])
        self.ranks = {(vocab[a], vocab[b]): (r, vocab[a + b]) for r, (a, b) in enumerate(pairs)}
        letters = byte_alphabet()
        self.inner = [vocab[c] for c in letters]
        self.last = [vocab[c + suffix] for c in letters]
        self.pattern = regex.compile(pre[0]["pattern"]["Regex"])
        self.spaces = regex.compile(SPACES)
        self.added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.cut_added = regex.compile("(" + "|".join(regex.escape(t) for t in sorted(self.added, key=len, reverse=True)) + ")") if self.added else None
        self.pieces = Recent(self.piece, PIECES)
        self.chunks = Recent(self.chunk, CHUNKS)

    def piece(self, word: str) -> bytes:
        raw = word.encode()
        symbols = [self.inner[b] for b in raw]
        symbols[-1] = self.last[raw[-1]]
        ids = merge_ids(symbols, self.ranks)
        return struct.pack(f"<{len(ids)}I", *ids)

    def chunk(self, chunk: str) -> bytes:
        """Identifiers of what stands between two spaces."""
        return b"".join([self.pieces[m[0]] for m in self.pattern.finditer(chunk)])

    def plain(self, text: str) -> list[bytes]:
        if not text.isascii():
            text = unicodedata.normalize("NFC", text)
            text = text.replace("Σ", "σ")  # lower case here goes by single characters, so no final sigma
        text = text.lower()
        words = text.split() if not ODD_SPACES.search(text) else [w for w in self.spaces.split(text) if w]
        return list(map(self.chunks.__getitem__, words))

    def encode(self, text: str) -> bytes:
        """Identifiers as little-endian unsigned 32-bit integers."""
        if self.cut_added is None or "<" not in text:
            return b"".join(self.plain(text))
        parts = []
        for i, part in enumerate(self.cut_added.split(text)):
            parts += [struct.pack("<I", self.added[part])] if i % 2 else self.plain(part)
        return b"".join(parts)

    def decode(self, ids: bytes) -> str:
        """Vocabulary strings one after the other, with a space between them as the file has no decoder."""
        return " ".join(map(self.strings.__getitem__, np.frombuffer(ids, "<u4").tolist()))


@functools.lru_cache(maxsize=2)
def _codec(digest: str, payload: bytes) -> WordCodec:
    return WordCodec(payload)


def encode(docs: DataFrame, tokenizer_path: str, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The columns of keep, n_tokens long, ids binary (little-endian unsigned 32-bit), decoded string."""
    spark = docs.sparkSession
    with open(tokenizer_path, "rb") as f:
        payload = f.read()
    WordCodec(payload)
    shared, digest = spark.sparkContext.broadcast(payload), hashlib.sha256(payload).hexdigest()
    source = docs.select(*keep, F.coalesce(F.col(text), F.lit("")).alias("__text"))
    kept = [f for f in source.schema.fields if f.name != "__text"]
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in kept] + ["n_tokens long", "ids binary", "decoded string"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = _codec(digest, shared.value)
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE_ROWS):
                part = batch.slice(at, SLICE_ROWS)
                done = [codec.encode(t) for t in part.column(part.num_columns - 1).to_pylist()]
                columns = [part.column(i) for i in range(part.num_columns - 1)]
                columns += [pa.array([len(i) // 4 for i in done], pa.int64()), pa.array(done, pa.binary()), pa.array(list(map(codec.decode, done)), pa.string())]
                yield pa.RecordBatch.from_arrays(columns, names=[*(f.name for f in kept), "n_tokens", "ids", "decoded"])

    return source.mapInArrow(run, schema)
