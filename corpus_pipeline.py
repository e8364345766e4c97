"""A text corpus from raw documents to token identifiers, in stages that each call one operator of ``upkeep.llm``.

Quality rules drop what they reject; line dedup drops repeated lines (and documents of nothing else); near-dedup keeps the
document with the smallest id of each group; mixing repeats or leaves out documents so that sources come near their target
words; encoding returns identifiers and the decoded text. All but the last return the columns of documents.
"""

from __future__ import annotations

from upkeep import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from upkeep.llm import bpe_codec, host_quality, line_dedup, mixing, setsketch
from upkeep.llm.common import cut, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a verdict to stay. A null or blank text has no words and goes; a null source is a host of its own; equal
    rows share their verdict; an empty table stays empty; all columns stay."""
    return host_quality.keep_good(docs)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without lines that repeat an earlier one. A document of such lines only goes; null and blank texts stay as they
    are; rows with one id count as one document, so they lose the same lines; an empty table stays empty."""
    return line_dedup.drop_lines(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that with the smallest id, of each group linked at 80 percent of five-word shingles. Texts without words are
    linked with nothing and stay; rows with one id stay or go together, null ids stay; an empty table stays empty."""
    return setsketch.drop_near_duplicates(docs, words=5, percent=80)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows as often as their source's target asks for. Texts without words stay once; a null source is a source; rows with one
    id are taken equally often, each by itself; an empty table stays empty."""
    return mixing.take_mix(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row of identifiers and decoded text for every row. Null texts count as empty and have no identifiers; texts of any length
    are encoded whole; an empty table stays empty."""
    return bpe_codec.encode(docs, _tokenizer_assets.path("word_bpe_49k.json"), keep=("doc_id", "lang", "source"))


STAGES = [("quality rules", quality), ("line dedup", lines), ("MinHash near-dedup", near), ("mixing sources to target weights", mix), ("BPE encoding and decoding", encode)]

#: Neither the sketches nor the merges can be written in SQL; tests hold the operators of the stages against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each stage's rows are written and read again, as the next one's input."""
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
