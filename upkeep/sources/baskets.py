"""Baskets: one row per transaction with its sorted distinct item codes, and the views that make them from the tables.

A view gives facts (tid, item) and, where transactions may be empty, the table of all tids. Items get codes from a dictionary
before baskets are gathered, so the one shuffle by tid moves integers.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from upkeep.sources.tables import keep, load

#: A dictionary of at most so many items is joined by broadcast; a larger one by shuffle.
BROADCAST_ITEMS = 200_000


@dataclass(frozen=True)
class View:
    facts: DataFrame
    tids: DataFrame | None = None


def _lines(spark: SparkSession, sf_dir: str, columns: tuple[str, ...]) -> DataFrame:
    part = load(spark, sf_dir, "part").select("p_partkey", *columns)
    return load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(part, F.col("l_partkey") == F.col("p_partkey"))


def _orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("tid"))


def order_facets(spark: SparkSession, sf_dir: str) -> View:
    """Type, name and size of every part of an order."""
    facets = F.array(F.concat(F.lit("T:"), "p_type"), F.concat(F.lit("W:"), "p_name"), F.concat(F.lit("S:"), F.col("p_size").cast("string")))
    return View(_lines(spark, sf_dir, ("p_type", "p_name", "p_size")).select(F.col("l_orderkey").alias("tid"), F.explode(facets).alias("item")), _orders(spark, sf_dir))


def order_brands(spark: SparkSession, sf_dir: str) -> View:
    return View(_lines(spark, sf_dir, ("p_brand",)).select(F.col("l_orderkey").alias("tid"), F.col("p_brand").alias("item")), _orders(spark, sf_dir))


def order_parts(spark: SparkSession, sf_dir: str) -> View:
    lines = load(spark, sf_dir, "lineitem")
    return View(lines.select(F.col("l_orderkey").alias("tid"), F.format_string("P%09d", "l_partkey").alias("item")), _orders(spark, sf_dir))


def customer_brands(spark: SparkSession, sf_dir: str) -> View:
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return View(_lines(spark, sf_dir, ("p_brand",)).join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("o_custkey").alias("tid"), F.col("p_brand").alias("item")))


def user_day_events(spark: SparkSession, sf_dir: str) -> View:
    """Event types and deciles of props.k for each user and day; tid is user * 100000 + day number."""
    e = load(spark, sf_dir, "events")
    tid = F.col("user_id") * 100_000 + F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date"))
    decile = F.floor(F.try_divide(F.get_json_object("props", "$.k").try_cast("int"), F.lit(10))).cast("string")
    return View(e.select(tid.alias("tid"), F.explode(F.array(F.concat(F.lit("E:"), "event_type"), F.concat(F.lit("K:"), decile))).alias("item")))


def document_terms(spark: SparkSession, sf_dir: str) -> View:
    """Words of three ASCII letters or more."""
    d = load(spark, sf_dir, "documents")
    words = F.regexp_extract_all(F.lower("text"), F.lit("[a-z]{3,}"), F.lit(0))
    return View(d.select(F.col("doc_id").alias("tid"), F.explode(F.array_distinct(words)).alias("item")), d.select(F.col("doc_id").alias("tid")))


VIEWS = {f.__name__: f for f in (order_facets, order_brands, order_parts, customer_brands, user_day_events, document_terms)}


def dictionary(facts: DataFrame) -> DataFrame:
    """(code, item): codes in code-point order of the items.

    The ranking is a range sort with one count per partition, not a window over all items in one task."""
    items = facts.filter(F.col("item").isNotNull()).select("item").distinct().orderBy("item")
    items = keep(items.withColumn("__p", F.spark_partition_id()).withColumn("__i", F.monotonically_increasing_id()))
    sizes = items.groupBy("__p").agg(F.count("*").alias("__n"), F.min("__i").alias("__first"))
    offsets = sizes.withColumn("__before", F.coalesce(F.sum("__n").over(Window.orderBy("__p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))  # a row per partition
    return items.join(F.broadcast(offsets), "__p").select((F.col("__i") - F.col("__first") + F.col("__before")).cast("int").alias("code"), "item")


def extend_dictionary(items: DataFrame, facts: DataFrame) -> DataFrame:
    """items with the new ones of facts behind, so that old codes stay valid."""
    top = items.agg(F.coalesce(F.max("code"), F.lit(-1))).first()[0]
    fresh = dictionary(facts.join(items.select("item"), "item", "left_anti"))
    return items.select("code", "item").unionByName(fresh.select((F.col("code") + top + 1).cast("int").alias("code"), "item"))


def encode(view: View, items: DataFrame) -> DataFrame:
    """Baskets (tid, items): codes sorted, repeats within a basket count once, tids without items stay as empty baskets."""
    names = items.select(F.col("code"), F.col("item").alias("__item"))
    names = F.broadcast(names) if items.count() <= BROADCAST_ITEMS else names
    coded = view.facts.join(names, F.col("item") == F.col("__item")).groupBy("tid").agg(F.sort_array(F.collect_set("code")).alias("items"))
    if view.tids is None:
        return coded
    empty = F.coalesce("items", F.array().cast("array<int>")).alias("items")
    return view.tids.join(coded.withColumnRenamed("tid", "__tid"), F.col("tid") == F.col("__tid"), "left").select("tid", empty)


def baskets_from_rows(rows: DataFrame, tid: str, item: str) -> tuple[DataFrame, DataFrame]:
    """(baskets, dictionary) of any table with a transaction and an item column; null items are ignored, their tids stay."""
    facts = rows.select(F.col(tid).cast("long").alias("tid"), F.col(item).cast("string").alias("item"))
    items = keep(dictionary(facts))
    return keep(encode(View(facts.filter("item is not null"), facts.select("tid").distinct()), items)), items


def load_view(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame]:
    """(baskets, dictionary) of a view, both written once."""
    view = VIEWS[name](spark, sf_dir)
    items = keep(dictionary(view.facts))
    return keep(encode(view, items)), items


def labelled(itemsets: DataFrame, items: DataFrame, column: str = "items", out: str = "itemset") -> DataFrame:
    """itemsets with a column out: the labels of the codes in column, as text a|b|c in code-point order."""
    names = items.select(F.col("code").alias("__code"), F.col("item").alias("__item"))
    ids = itemsets.select(F.col(column).alias("__items")).distinct()
    spelt = ids.select("__items", F.explode("__items").alias("__c")).join(names, F.col("__c") == F.col("__code"))
    spelt = spelt.groupBy("__items").agg(F.array_join(F.array_sort(F.collect_list("__item")), "|").alias(out))
    return itemsets.join(spelt, F.col(column) == F.col("__items")).drop("__items")
