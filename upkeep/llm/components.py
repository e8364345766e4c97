"""Connected components of a table of links, by alternating star contractions.

Each round rewires links towards smaller ids (large stars, then small stars) until every node has a single link, to
the smallest id of its component. A node with very many links is no burden: minima are pre-aggregated, and the join that
brings them back is one that adaptive execution splits.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from upkeep.llm.common import cut


def _star(links: DataFrame, large: bool) -> DataFrame:
    """links (a, b) with a > b. One contraction; a link to one's own minimum stays."""
    both = links.select(F.col("a").alias("u"), F.col("b").alias("v"))
    if large:  # every larger neighbour of u is linked to the smallest neighbour of u, u included
        both = both.unionByName(links.select(F.col("b").alias("u"), F.col("a").alias("v")))
    low = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
    joined = both.join(low.withColumnRenamed("u", "w"), F.col("u") == F.col("w"))
    if large:
        out = joined.filter(F.col("v") > F.col("u")).select(F.col("v").alias("a"), F.col("m").alias("b"))
    else:
        out = joined.select(F.col("v").alias("a"), F.col("m").alias("b")).filter(F.col("a") > F.col("b"))
        out = out.unionByName(low.select(F.col("u").alias("a"), F.col("m").alias("b")))
    return out.filter(F.col("a") > F.col("b")).distinct()


def _is_done(links: DataFrame) -> bool:
    """Every node has one link, to a node that has no smaller one itself."""
    rows, nodes = links.agg(F.count("*"), F.count_distinct("a")).first()
    if rows != nodes:
        return False
    up = links.select(F.col("a").alias("__a"))
    return not links.join(up, F.col("b") == F.col("__a"), "left_semi").limit(1).count()


def components(links: DataFrame) -> DataFrame:
    """(node, component): the smallest node reachable, for every node with a link. links: columns a, b, any order."""
    at = links.filter(F.col("a") != F.col("b")).select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    at = cut(at)
    while not _is_done(at):
        at = cut(_star(_star(at, True), False))
    roots = at.select(F.col("b").alias("node")).distinct().select("node", F.col("node").alias("component"))
    return at.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(roots)
