"""Upkeep of large itemsets from a stream: each micro-batch of changes is an update of the stored state.

A batch's number is the version of the state that it leads to, so a batch that is delivered again does nothing. Records that
come late are changes like any other: the same transaction with more items, a modification.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from upkeep.plans.general import maintain
from upkeep.plans.scratch import mine
from upkeep.plans.state import State
from upkeep.sources.delta import Delta


def _exists(spark: SparkSession, path: str) -> bool:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(p)


#: Between two whole tables of baskets so many batches only add what they touched and inserted.
COMPACT_EVERY = 10


class Upkeep:
    """State and baskets under ``path``, one version for each batch; a batch writes in proportion to its changes, and the table of
    baskets is written whole at every COMPACT_EVERY-th. Changes are (tid, op, items): op 'insert' or 'delete'."""

    def __init__(self, spark: SparkSession, path: str, items: DataFrame, support, pair_buckets: int = 0, reserve: str = "auto"):
        self.spark, self.path, self.items, self.support, self.pair_buckets, self.reserve = spark, path, items, support, pair_buckets, reserve

    def done(self, version: int) -> bool:
        return _exists(self.spark, f"{self.path}/v={version}/summary/_SUCCESS")

    def state(self, version: int) -> State:
        return State.load(self.spark, self.path, version)

    def baskets(self, version: int) -> DataFrame:
        """The last compacted table without what later batches touched, and what they inserted and no still later one touched."""
        base = version - version % COMPACT_EVERY
        read = lambda what, v: self.spark.read.schema("tid long, items array<int>" if what != "touched" else "tid long").parquet(f"{self.path}/{what}/v={v}")
        last = None  # tid -> last batch that touched it
        for v in range(base + 1, version + 1):
            part = read("touched", v).withColumn("__v", F.lit(v))
            last = part if last is None else last.unionByName(part)
        if last is None:
            return read("baskets", base)
        last = last.groupBy(F.col("tid").alias("__last")).agg(F.max("__v").alias("__v"))
        out = read("baskets", base).join(last.select("__last"), F.col("tid") == F.col("__last"), "left_anti")
        for v in range(base + 1, version + 1):
            still = last.filter(F.col("__v") == v).select("__last")
            out = out.unionByName(read("inserted", v).join(still, F.col("tid") == F.col("__last"), "left_semi"))
        return out

    def begin(self, baskets: DataFrame) -> None:
        """Version 0, from a first table of baskets."""
        if not self.done(0):
            baskets.select("tid", "items").write.mode("overwrite").parquet(f"{self.path}/baskets/v=0")
            self._save(mine(self.baskets(0), self.items, self.support, self.pair_buckets)[0], 0)

    def _save(self, state: State, version: int) -> None:
        p = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.path}/v={version}")
        p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)  # a half-written version
        state.save(self.path, version)

    def apply(self, changes: DataFrame, batch: int) -> None:
        """For foreachBatch: batch number n leads from version n to n + 1."""
        version = batch + 1
        if self.done(version):
            return
        before = self.baskets(batch)
        gone = changes.filter("op = 'delete'").select(F.col("tid").alias("__tid"))
        touched = changes.select(F.col("tid").alias("__tid")).distinct()
        here = before.join(touched, F.col("tid") == F.col("__tid"), "left_semi")
        fresh = changes.filter("op = 'insert'").select("tid", "items").withColumnsRenamed({"tid": "__t", "items": "__i"})
        # An inserted transaction that is there already gets more items: it is deleted and inserted again.
        merged = fresh.groupBy("__t").agg(F.flatten(F.collect_list("__i")).alias("__i")).join(here, F.col("__t") == F.col("tid"), "left").join(gone, F.col("__t") == F.col("__tid"), "left")
        kept_items = F.when(F.col("__tid").isNull(), F.coalesce("items", F.array().cast("array<int>"))).otherwise(F.array().cast("array<int>"))
        plus = merged.select(F.col("__t").alias("tid"), F.sort_array(F.array_distinct(F.concat("__i", kept_items))).alias("items"))
        delta = Delta.of(here, before.join(touched, F.col("tid") == F.col("__tid"), "left_anti"), plus)
        new, _ = maintain(self.state(batch), delta, reserve=self.reserve, pair_buckets=self.pair_buckets)
        delta.plus.write.mode("overwrite").parquet(f"{self.path}/inserted/v={version}")
        touched.withColumnRenamed("__tid", "tid").write.mode("overwrite").parquet(f"{self.path}/touched/v={version}")
        if version % COMPACT_EVERY == 0:
            self.spark.read.schema("tid long, items array<int>").parquet(f"{self.path}/inserted/v={version}").unionByName(delta.kept).write.mode("overwrite").parquet(f"{self.path}/baskets/v={version}")
        self._save(new, version)

    def run(self, stream: DataFrame, checkpoint: str, seconds: int = 600) -> int:
        """All that is there now; returns the last version. Raises where that takes longer than the given seconds; the
        next run goes on after the last whole version."""
        q = stream.writeStream.foreachBatch(self.apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
        if not q.awaitTermination(seconds):
            q.stop()
            raise TimeoutError(f"the stream isn't done after {seconds} s")
        version = 0
        while self.done(version + 1):
            version += 1
        return version


def session_stream(events: DataFrame, gap: str = "4 hours", late: str = "1 day") -> DataFrame:
    """Baskets of event types by user and session; events later than ``late`` are dropped."""
    e = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)
    return e.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.collect_set("event_type").alias("items"), F.count("*").alias("n"))


def without_repeats(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Each event once, though it be delivered again within the watermark."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])
