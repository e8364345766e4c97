"""Quality rules with a host-level verdict, in DataFrame functions only.

Every document is measured by rules on its own text. Failures are summed by host, each host's failure rate is shrunk
towards the rate of all hosts by a beta prior fitted to the hosts themselves (method of moments), and the verdict on a
host goes back to its documents: on a host whose shrunk rate is high, a document goes if it fails any minor rule;
elsewhere, only if it fails a minor rule by a wide margin. A document that fails no rule always stays.

Rules. Base (the document goes): fewer than MIN_WORDS words, or more than MAX_REPEATED percent of its words in 8-word
windows that occur twice or more in it. Minor: more than MAX_SYMBOLS symbols of ``#*$%&|<>`` per 100 words; more than
MAX_DUP_LINES repeated lines per 100 lines with a word; mean word length outside 3 to 12 (wide margin: four times the
first two limits at least).

Defined cases: a null or blank text has no words and fails the base rule; a null host is a host of its own; repeated rows
count each; texts of any length are measured whole (the windows of a text are compared by 64-bit hashes within the
text); an empty table gives an empty table; other columns of the input don't matter; ``judge`` leaves them out and
``keep_good`` keeps them, whatever their names, but for names that start with two underscores.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from upkeep.llm.common import BLANKS, bind, cut, join_small, words_of

WINDOW = 8
MIN_WORDS, MAX_REPEATED, MAX_SYMBOLS, MAX_DUP_LINES, WIDE = 20, 30, 10, 30, 4
#: A host with a shrunk failure rate of at least this is strict.
STRICT_RATE = 0.5
#: A prior is as strong as this many documents at most, so that equal rates on all hosts don't hide a new host's own.
MAX_PRIOR = 1000.0

SYMBOLS = "#*$%&|<>"
MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines")


def measure(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with the columns of MEASURES in a struct column ``__m``."""
    at = docs.withColumn("__t", F.coalesce(F.col(text), F.lit("")))
    at = bind(at, "__h", F.transform(words_of(F.col("__t")), lambda w: F.xxhash64(w)))
    # Hashes of 2, 4 and 8 neighbours by doubling; the last seven mean nothing.
    eight = "aggregate(array(1, 2, 4), __h, (a, k) -> zip_with(a, slice(a, k + 1, size(a)), (x, y) -> xxhash64(x, y)))"
    at = bind(at, "__w", F.expr(f"slice({eight}, 1, greatest(size(__h) - {WINDOW - 1}, 0))"))
    repeated = F.size(F.array_distinct("__w")) < F.size("__w")
    # Only for texts with a repeated window: positions of such windows, by sorting (hash, position).
    at = bind(at, "__s", F.when(repeated, F.expr("sort_array(transform(__w, (h, i) -> struct(h, i)))")))
    at = bind(at, "__p", F.expr("array_sort(array_distinct(flatten(filter(zip_with(__s, slice(__s, 2, size(__s)), (p, q) -> if(p.h = q.h, array(p.i, q.i), null)), x -> x is not null))))"))
    covered = F.expr(f"aggregate(zip_with(__p, slice(__p, 2, size(__p)), (p, q) -> least({WINDOW}, coalesce(q - p, {WINDOW}))), 0L, (s, x) -> s + x)")
    at = bind(at, "__l", F.filter(F.split("__t", "\n"), lambda x: F.btrim(x, F.lit(BLANKS)) != ""))
    long = lambda c: c.cast("long")
    found = F.struct(
        long(F.size("__h")).alias("n_words"),
        long(F.length(F.translate("__t", BLANKS, ""))).alias("word_chars"),
        long(F.length("__t") - F.length(F.translate("__t", SYMBOLS, ""))).alias("n_symbols"),
        long(F.size("__l") - F.size(F.array_distinct("__l"))).alias("n_dup_lines"),
        long(F.coalesce(covered, F.lit(0))).alias("n_repeat_words"),
        long(F.size("__l")).alias("n_lines"),
    )
    return bind(at, "__m", found).drop("__t", "__h", "__w", "__s", "__p", "__l")


def rules(m: str = "__m") -> dict[str, Column]:
    c = lambda name: F.col(f"{m}.{name}")
    n = c("n_words")
    length = (c("word_chars") < 3 * n) | (c("word_chars") > 12 * n)
    over = lambda k: (100 * c("n_symbols") > k * MAX_SYMBOLS * n) | (100 * c("n_dup_lines") > k * MAX_DUP_LINES * c("n_lines"))
    return {
        "base": (n < MIN_WORDS) | (100 * c("n_repeat_words") > MAX_REPEATED * n),
        "minor": over(1) | length,
        "wide": over(WIDE),
    }


def host_rates(flags: DataFrame, host: str) -> DataFrame:
    """(host, host_docs, host_failed, host_rate, host_strict): flags has a row per document with __fails boolean."""
    by_host = flags.groupBy(host).agg(F.count("*").alias("host_docs"), F.sum(F.col("__fails").cast("long")).alias("host_failed"))
    by_host = by_host.withColumn("__rate", F.col("host_failed") / F.col("host_docs"))
    p = F.sum("host_failed") / F.sum("host_docs")
    prior = by_host.agg(p.alias("__mean"), F.var_pop("__rate").alias("__var"), F.count("*").alias("__hosts"))
    # Moments of a beta law: mean m, variance v => strength m (1 - m) / v - 1.
    strength = F.least(F.lit(MAX_PRIOR), F.greatest(F.lit(1.0), F.coalesce(F.try_divide(F.col("__mean") * (1 - F.col("__mean")), F.col("__var")) - 1, F.lit(MAX_PRIOR))))
    prior = prior.select("__mean", strength.alias("__strength"))
    rated = by_host.join(F.broadcast(prior), F.lit(True))  # one row
    rate = (F.col("host_failed") + F.col("__mean") * F.col("__strength")) / (F.col("host_docs") + F.col("__strength"))
    return rated.select(host, "host_docs", "host_failed", rate.alias("host_rate"), (rate >= STRICT_RATE).alias("host_strict"))


def judge(docs: DataFrame, text: str = "text", host: str = "source", keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """One row per document: keys, the measures, base_failed, minor_failed, host_rate, host_strict, kept.

    The texts are read once: what is carried on is a few numbers for each document."""
    flags = measure(docs.select(*keys, host, text), text).drop(text)
    r = rules()
    flags = flags.select(*keys, F.col(host).alias("__host"), *(f"__m.{m}" for m in MEASURES), r["base"].alias("base_failed"), r["minor"].alias("minor_failed"), r["wide"].alias("__wide"))
    flags = cut(flags)
    hosts = cut(host_rates(flags.select("__host", (F.col("base_failed") | F.col("minor_failed")).alias("__fails")), "__host"))
    out = join_small(flags, hosts, ["__host"])
    kept = ~F.col("base_failed") & ~(F.col("minor_failed") & (F.col("host_strict") | F.col("__wide")))
    return out.withColumn("kept", kept).withColumnRenamed("__host", "host").drop("__wide", "host_docs", "host_failed")


def keep_good(docs: DataFrame, text: str = "text", host: str = "source") -> DataFrame:
    """The rows of docs whose verdict is kept, with docs' columns. Texts are measured once and not shuffled: rows are written
    with their verdicts, of which the hosts' rates need two narrow columns."""
    r = rules()
    flags = (F.col(host).alias("__host"), (r["base"] | r["wide"]).alias("__out"), r["minor"].alias("__minor"), (r["base"] | r["minor"]).alias("__fails"))
    flagged = cut(measure(docs, text).select(*(F.col(f"`{c}`") for c in docs.columns), *flags))
    hosts = cut(host_rates(flagged.select("__host", "__fails"), "__host").select("__host", F.col("host_strict").alias("__strict")))
    joined = join_small(flagged.filter(~F.col("__out")), hosts, ["__host"], "left")
    return joined.filter(~F.col("__minor") | ~F.coalesce(F.col("__strict"), F.lit(False))).select(*docs.columns)
