"""Mix sources to target weights by hash-threshold histograms, in DataFrame functions only.

A source's target is its share of all words by weight, at most MAX_REPEATS times its own words; what a source can't take
goes to the others by weight. Each source is repeated whole as often as fits; for the rest a threshold on a hash of
the document id decides. The threshold is found without sorting documents: words are summed by source and the hash's
first ten bits, the bucket in which the sum passes the budget is the only one refined by the next ten bits, and so on
down to single hash values. Documents at or below the threshold are taken once more.

Sources are ordered by code point, null last, and weigh WEIGHTS in turn unless weights are given; the table of sources
(a row each) is ranked in one task, as weights are set for each of them.

Defined cases: a null or blank text has size 0 and is taken with 0 words; a source without words has target 0; documents
with equal or null ids share one hash and are decided together, row by row; an empty table gives an empty table; further columns are
ignored by ``plan_mix`` and kept by ``take_mix``, whatever their names, but for names that start with two underscores.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from upkeep.llm.common import cut, join_small, n_words_of

WEIGHTS = (5, 2, 1)
MAX_REPEATS = 3
BITS, STEP = 60, 10


def _targets(sizes: DataFrame, weights: tuple[int, ...], share: float) -> DataFrame:
    """(__source, __source_size, __target): the capped shares by filling up, all at once.

    Ordered by cap over weight, the sources that reach their cap come first; the level of the others is what is left
    over their weight. The first source that the level of its own suffix doesn't fill marks the boundary."""
    by_source = sizes.groupBy("__source").agg(F.sum("__size").alias("__source_size"))
    place = F.row_number().over(Window.orderBy(F.col("__source").asc_nulls_last())) - 1
    w = F.element_at(F.array(*(F.lit(float(x)) for x in weights)), (place % len(weights) + 1).cast("int"))
    s = by_source.withColumn("__w", w).withColumn("__cap", (MAX_REPEATS * F.col("__source_size")).cast("double"))
    fill = Window.orderBy(F.col("__cap") / F.col("__w"), F.col("__source").asc_nulls_last())
    before, after, whole = fill.rowsBetween(Window.unboundedPreceding, -1), fill.rowsBetween(0, Window.unboundedFollowing), Window.partitionBy()
    s = s.withColumn("__level", (F.sum("__source_size").over(whole) * F.lit(share) - F.coalesce(F.sum("__cap").over(before), F.lit(0.0))) / F.sum("__w").over(after))
    s = s.withColumn("__final", F.min(F.when(F.col("__level") * F.col("__w") <= F.col("__cap"), F.struct(F.col("__cap") / F.col("__w"), F.col("__level").alias("level")))).over(whole)["level"])
    return s.select("__source", "__source_size", F.least(F.col("__cap"), F.coalesce(F.col("__final") * F.col("__w"), F.col("__cap"))).alias("__target"))


def _sized(docs: DataFrame, source: str, text: str, key: str) -> DataFrame:
    """docs with __source, __size and __h, a hash of the key of BITS bits."""
    h = F.conv(F.substring(F.md5(F.coalesce(F.col(key).cast("string"), F.lit(""))), 1, BITS // 4), 16, 10).cast("long")
    return docs.select("*", F.col(source).alias("__source"), n_words_of(F.col(text)).alias("__size"), h.alias("__h"))


def _rules(sizes: DataFrame, weights: tuple[int, ...], share: float) -> DataFrame:
    """(__source, __source_size, __target, __whole, __limit): a row per source, written. Documents are taken __whole times, and
    once more if their hash is at most __limit. sizes: (__source, __size, __h), written."""
    sources = cut(_targets(sizes, weights, share))
    sources = cut(
        sources.withColumn("__whole", F.coalesce(F.floor(F.try_divide(F.col("__target"), F.col("__source_size"))), F.lit(0)))
        .withColumn("__rest", F.col("__target") - F.col("__whole") * F.col("__source_size"))
    )
    # Histogram by histogram. edge: for each source the first bits of the boundary bucket, and the words below it.
    edge = sources.select("__source", "__rest", F.lit(0).cast("long").alias("__bucket"), F.lit(0).cast("long").alias("__below"))
    part = sizes
    for bits in range(STEP, BITS + 1, STEP):
        part = join_small(part.select("__source", "__size", "__h"), edge, ["__source"]).filter(F.shiftright("__h", BITS - bits + STEP) == F.col("__bucket"))
        bucket = F.shiftright("__h", BITS - bits)
        sums = part.groupBy("__source", "__rest", "__below", bucket.alias("__b")).agg(F.sum("__size").alias("__n"))
        upto = F.col("__below") + F.sum("__n").over(Window.partitionBy("__source").orderBy("__b"))
        reached = sums.withColumn("__upto", upto).groupBy("__source", "__rest").agg(F.min_by(F.struct("__b", "__upto", "__n"), F.when(F.col("__upto") >= F.col("__rest"), F.col("__b"))).alias("e"), F.max_by(F.struct("__b", "__upto", "__n"), "__b").alias("z"))
        e = F.when(F.col("e.__upto") >= F.col("__rest"), F.col("e")).otherwise(F.col("z"))  # else rounding: the last bucket
        edge = cut(reached.select("__source", "__rest", e.alias("e")).select("__source", "__rest", F.col("e.__b").alias("__bucket"), (F.col("e.__upto") - F.col("e.__n")).alias("__below"), F.col("e.__upto").alias("__upto")))
        last, edge = edge, edge.drop("__upto")
    # The document on the boundary goes where it brings the sum nearer to the target.
    nearer = (F.col("__upto") - F.col("__rest")) < (F.col("__rest") - F.col("__below"))
    limit = last.select(F.col("__source").alias("__of"), F.when(nearer, F.col("__bucket")).otherwise(F.col("__bucket") - 1).alias("__limit"))
    return cut(sources.join(limit, F.col("__source").eqNullSafe(F.col("__of")), "left").drop("__of", "__rest"))


def _copies() -> Column:
    extra = F.col("__h") <= F.coalesce(F.col("__limit"), F.lit(-1))
    return F.least(F.lit(MAX_REPEATS), F.col("__whole") + F.when(extra, 1).otherwise(0)).cast("long")


def plan_mix(docs: DataFrame, source: str = "source", text: str = "text", key: str = "doc_id", weights: tuple[int, ...] = WEIGHTS, share: float = 1.0) -> DataFrame:
    """(key, __source, size, source_size, target, copies): how often each document is taken, for all documents."""
    sizes = cut(_sized(docs.select(key, source, text), source, text, key).select(key, "__source", "__size", "__h"))
    out = join_small(sizes, _rules(sizes, weights, share), ["__source"])
    return out.select(key, "__source", F.col("__size").alias("size"), F.col("__source_size").alias("source_size"), F.col("__target").alias("target"), _copies().alias("copies"))


def take_mix(docs: DataFrame, source: str = "source", text: str = "text", key: str = "doc_id", weights: tuple[int, ...] = WEIGHTS, share: float = 1.0) -> DataFrame:
    """docs' rows, each as often as the mix takes it; every document without words is kept once. Texts are read twice and not
    shuffled: what is joined to a row is its source's threshold."""
    rules = _rules(cut(_sized(docs.select(key, source, text), source, text, key).select("__source", "__size", "__h")), weights, share)
    joined = join_small(_sized(docs, source, text, key), rules.select("__source", "__whole", "__limit"), ["__source"])
    many = F.when(F.col("__size") == 0, 1).otherwise(_copies()).cast("int")
    return joined.withColumn("__copy", F.explode(F.array_repeat(F.lit(1), many))).select(*docs.columns)
