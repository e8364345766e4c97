"""What is kept between updates: large itemsets with their counts, the number of baskets, the threshold, the dictionary and the
pair hash table. Versions are written whole; a version counts once its last file, the summary, is there."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from upkeep.functions.support import Support
from upkeep.sources.tables import ITEMSETS


@dataclass(frozen=True)
class State:
    itemsets: DataFrame
    items: DataFrame
    n: int
    support: Support
    buckets: DataFrame | None = None
    n_buckets: int = 0
    k_max: int | None = None

    @staticmethod
    def empty(spark: SparkSession, support, items: DataFrame) -> State:
        return State(spark.createDataFrame([], ITEMSETS), items, 0, Support.of(support))

    def level(self, k: int) -> DataFrame:
        return self.itemsets.filter(F.col("k") == k)

    def at_support(self, support) -> State:
        """The state for a higher threshold. Counts of sets below the old one aren't known, so a lower one is refused."""
        wanted = Support.of(support)
        if wanted.fraction < self.support.fraction:
            raise ValueError("the state holds no counts below its own threshold; mine again for a lower one")
        if wanted == self.support:
            return self
        return replace(self, itemsets=self.itemsets.filter(F.col("sup") >= wanted.at_least(self.n)), support=wanted)

    def save(self, path: str, version: int) -> None:
        at = f"{path}/v={version}"
        self.itemsets.write.mode("errorifexists").partitionBy("k").parquet(f"{at}/itemsets")
        self.items.write.mode("errorifexists").parquet(f"{at}/items")
        if self.buckets is not None:
            self.buckets.write.mode("errorifexists").parquet(f"{at}/buckets")
        spark = self.itemsets.sparkSession
        row = [(version, self.n, self.support.num, self.support.den, self.n_buckets, self.k_max)]
        spark.createDataFrame(row, "version int, n long, num long, den long, n_buckets int, k_max int").coalesce(1).write.mode("errorifexists").parquet(f"{at}/summary")

    @staticmethod
    def load(spark: SparkSession, path: str, version: int) -> State:
        at = f"{path}/v={version}"
        s = spark.read.parquet(f"{at}/summary").first()
        itemsets = spark.read.schema(ITEMSETS).parquet(f"{at}/itemsets").select("k", "items", "sup")
        buckets = spark.read.parquet(f"{at}/buckets") if s["n_buckets"] else None
        return State(itemsets, spark.read.parquet(f"{at}/items"), s["n"], Support(s["num"], s["den"]), buckets, s["n_buckets"], s["k_max"])
