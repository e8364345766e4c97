"""Line dedup by a deletion-neighbourhood join over words, in DataFrame functions only.

A line is its sequence of words; white space between them doesn't matter. A line goes if an earlier line (smaller document
id, or same document and smaller line number) has the same words, or comes from it by
inserting, deleting or replacing one word (both of MIN_NEAR words or more).

1. Equal lines form a class, known by two hashes, its length and its earliest line.
2. A line within one edit of another shares its first or its last half with it, to within a word. Classes whose halves no
   other class shares emit no variants; they can't have a neighbour.
3. The others emit their deletion neighbourhood as hashed keys: the line itself, and the line without its i-th word
   for each i. Lines that agree without their i-th word differ in that word at most; a line that equals another's variant
   lacks one word of it. Variants are joined by key with each key's earliest members (by i, intact, and any), so a key that
   very many lines share costs each of them one row.
4. The edit distance of each found pair is verified on the words: common prefix and suffix together leave one word at most.

Variant hashes are exclusive-ors of one hash per word and place, so that all variants of a line cost one prefix scan.

Defined cases: null and blank texts and blank lines have no lines to remove and stay as they are; lines of any length count
whole; repeated rows with equal ids count as one document; an empty table gives an empty table; further columns are
ignored by ``find_lines`` and kept by ``drop_lines``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from upkeep.llm.common import BLANK_RUN, BLANKS, bind, cut, words_of

MIN_NEAR = 8


def _half(side: int, length: str) -> Column:
    """Key of the first or last ``length`` words."""
    part = f"slice(w, 1, {length})" if side == 0 else f"slice(w, n - {length} + 1, {length})"
    return F.expr(f"xxhash64({side}, {length}, {part})")


def _lines(docs: DataFrame) -> DataFrame:
    """(doc, line, n, h1, h2, halves array<long>) for each line with a word."""
    rows = docs.select("doc", F.posexplode(F.split("text", "\n")).alias("line", "t")).withColumn("t", F.btrim("t", F.lit(BLANKS))).filter("t != ''")
    rows = bind(rows, "w", F.split("t", BLANK_RUN)).withColumn("n", F.size("w"))
    # The two lengths of halves are one where n is even.
    keys = [F.array(*(_half(s, f"((n - {k}) div 2)") for s in (0, 1) for k in ks)) for ks in ((1, 2), (1,))]
    halves = F.when(F.col("n") < MIN_NEAR, None).when(F.col("n") % 2 == 1, keys[0]).otherwise(keys[1])
    return rows.select("doc", "line", "n", F.xxhash64("w").alias("h1"), F.xxhash64(F.lit(11), "w").alias("h2"), halves.alias("halves"))


def _variants(lines: DataFrame) -> DataFrame:
    """(key, rest, i, doc, line): the line itself (i = -1) and the line without word i, for each i; rest words are left."""
    x = lines.withColumn("a", F.expr("transform(w, (x, i) -> xxhash64(x, i))")).withColumn("b", F.expr("transform(w, (x, i) -> xxhash64(x, i - 1))"))
    # Inclusive prefix exclusive-or by doubling: one fold over the steps 1, 2, 4, ... below n.
    scan = "zip_with(p, concat(array_repeat(0L, shiftleft(1, k)), slice(p, 1, n - shiftleft(1, k))), (x, y) -> x ^ y)"
    x = x.withColumn("p", F.expr(f"aggregate(sequence(0, 30), zip_with(a, b, (x, y) -> x ^ y), (p, k) -> if(n > shiftleft(1, k), {scan}, p))"))
    x = x.withColumn("all_a", F.expr("aggregate(a, 0L, (s, x) -> s ^ x)")).withColumn("all_b", F.expr("aggregate(b, 0L, (s, x) -> s ^ x)"))
    x = x.withColumn("v", F.expr("zip_with(a, p, (x, y) -> x ^ y)"))
    x = x.select("doc", "line", F.explode(F.expr("concat(array(struct(all_a as key, n as rest, -1 as i)), transform(v, (x, i) -> struct(x ^ all_b as key, n - 1 as rest, i as i)))")).alias("k"))
    return x.select("k.key", "k.rest", "k.i", "doc", "line")


def _near(active: DataFrame) -> DataFrame:
    """(doc, line) of lines in active (doc, line, n, w) that have an earlier one within one edit."""
    made = _variants(active)
    at = F.struct("doc", "line")
    same = made.groupBy("key", "rest", "i").agg(F.min(at).alias("least"), F.count("*").alias("c"))
    keyed = same.groupBy("key", "rest").agg(F.min(F.when(F.col("i") < 0, F.col("least"))).alias("intact"), F.min(F.when(F.col("i") >= 0, F.col("least"))).alias("cut"), F.sum("c").alias("all"), F.collect_list(F.when((F.col("c") > 1) & (F.col("i") >= 0), F.struct("i", "least"))).alias("by_i"))
    keyed = cut(keyed.filter("all > 1").filter("intact is not null or size(by_i) > 0").drop("all").withColumnsRenamed({"key": "__key", "rest": "__rest"}), free=True)
    joined = made.join(keyed, (F.col("key") == F.col("__key")) & (F.col("rest") == F.col("__rest")))
    mates = F.when(F.col("i") < 0, F.array("cut")).otherwise(F.array(F.col("intact"), F.expr("get(filter(by_i, x -> x.i = i), 0).least")))
    pairs = joined.withColumn("mate", F.explode(F.array_compact(mates))).filter(F.col("mate") < F.struct("doc", "line"))
    pairs = cut(pairs.select("doc", "line", F.col("mate.doc").alias("doc2"), F.col("mate.line").alias("line2")).distinct(), free=True)
    one = active.select(F.col("doc").alias("d"), F.col("line").alias("l"), "w")
    x = pairs.join(one, (F.col("doc") == F.col("d")) & (F.col("line") == F.col("l"))).drop("d", "l").withColumnRenamed("w", "w1")
    x = x.join(one, (F.col("doc2") == F.col("d")) & (F.col("line2") == F.col("l"))).drop("d", "l").withColumnRenamed("w", "w2")
    return x.filter(one_edit("w1", "w2")).select("doc", "line").distinct()


def one_edit(a: str, b: str) -> Column:
    """At most one word inserted, deleted or replaced between two arrays of words."""
    short, long = f"least(size({a}), size({b}))", f"greatest(size({a}), size({b}))"
    same = lambda x, y: f"coalesce(nullif(array_position(zip_with({x}, {y}, (p, q) -> coalesce(p = q, false)), false), 0) - 1, {long})"
    return F.expr(f"{long} - {short} <= 1 and least({same(a, b)} + {same(f'reverse({a})', f'reverse({b})')}, {short}) >= {long} - 1")


def find_lines(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(doc, line, near): the lines that go, by number from 0; near tells a near copy from an equal one."""
    source = docs.select(F.col(key).alias("doc"), F.col(text).alias("text"))
    lines = cut(_lines(source))
    classes = lines.groupBy("h1", "h2", "n").agg(F.min(F.struct("doc", "line")).alias("f"), F.first("halves").alias("halves"))
    classes = cut(classes.select("f.doc", "f.line", "halves"), free=True)
    halves = classes.select("doc", "line", F.explode("halves").alias("half"))
    shared = halves.groupBy("half").agg(F.count("*").alias("c")).filter("c > 1").select(F.col("half").alias("h"))
    active = halves.join(shared, F.col("half") == F.col("h")).select("doc", "line").distinct()
    by_doc = active.groupBy(F.col("doc").alias("d")).agg(F.collect_list("line").alias("lines"))
    found = source.join(by_doc, F.col("doc") == F.col("d")).select("doc", F.split("text", "\n").alias("t"), F.explode("lines").alias("line"))
    active = cut(found.select("doc", "line", words_of(F.expr("t[line]")).alias("w")).withColumn("n", F.size("w")).dropDuplicates(["doc", "line"]), free=True)
    near = _near(active).withColumn("near", F.lit(True))
    first = classes.select(F.col("doc").alias("d"), F.col("line").alias("l"))
    equal = lines.select("doc", "line").join(first, (F.col("doc") == F.col("d")) & (F.col("line") == F.col("l")), "left_anti").withColumn("near", F.lit(False))
    return equal.distinct().unionByName(near)


def report(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, n_lines, n_equal, n_near, gone): lines with a word, lines that go as equal and as near copies, and their numbers."""
    gone = find_lines(docs, text, key).groupBy(F.col("doc").alias("__doc")).agg(F.count_if(~F.col("near")).alias("n_equal"), F.count_if("near").alias("n_near"), F.sort_array(F.collect_list("line")).alias("gone"))
    n = F.size(F.filter(F.split(F.coalesce(F.col(text), F.lit("")), "\n"), lambda x: F.btrim(x, F.lit(BLANKS)) != "")).cast("long")
    out = docs.select(F.col(key), n.alias("n_lines")).join(gone, F.col(key) == F.col("__doc"), "left")
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    return out.select(key, "n_lines", zero("n_equal"), zero("n_near"), F.coalesce(F.col("gone"), F.array().cast("array<int>")).alias("gone"))


def drop_lines(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """docs without the lines that go. A document goes too if it had words and has none left."""
    gone = find_lines(docs, text, key).groupBy(F.col("doc").alias("__doc")).agg(F.collect_set("line").alias("__gone"))
    x = docs.join(gone, docs[key] == F.col("__doc"), "left").withColumn("__lines", F.split(text, "\n"))
    stay = F.expr("transform(array_sort(array_except(sequence(0, size(__lines) - 1), __gone)), i -> __lines[i])")
    left = F.when(F.col("__gone").isNull(), F.col(text)).otherwise(F.array_join(stay, "\n"))
    x = x.withColumn("__left", left).filter(F.col("__gone").isNull() | F.col("__left").rlike(r"[^\x20\x09-\x0D]"))
    return x.select(*(F.col("__left").alias(c) if c == text else F.col(c) for c in docs.columns))
