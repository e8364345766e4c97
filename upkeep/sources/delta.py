"""Updates of a basket table: what is deleted, what stays, what is inserted; made by splits, from a change log or from old and
new versions of baskets."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from upkeep.sources.baskets import extend_dictionary
from upkeep.sources.tables import keep


@dataclass(frozen=True)
class Delta:
    """Baskets (tid, items). A modified transaction is in minus with its old items and in plus with its new ones."""

    minus: DataFrame
    kept: DataFrame
    plus: DataFrame
    n_minus: int
    n_plus: int

    @staticmethod
    def of(minus: DataFrame, kept: DataFrame, plus: DataFrame, durable: bool = True) -> Delta:
        """durable: write the two small parts, which every level reads, once."""
        if durable:
            minus, plus = keep(minus.select("tid", "items")), keep(plus.select("tid", "items"))
        return Delta(minus, kept.select("tid", "items"), plus, minus.count(), plus.count())

    @property
    def before(self) -> DataFrame:
        return self.kept.unionByName(self.minus)

    @property
    def after(self) -> DataFrame:
        """A bag: equal baskets of different transactions stay apart."""
        return self.kept.unionByName(self.plus)


def validate(delta: Delta, database: DataFrame) -> None:
    """Deleted transactions must be in the database with the same items, and no part may hold a tid twice."""
    for name, part in (("deleted", delta.minus), ("inserted", delta.plus)):
        if part.groupBy("tid").count().filter("count > 1").limit(1).count():
            raise ValueError(f"a transaction is {name} twice")
    old = database.select(F.col("tid").alias("__tid"), F.col("items").alias("__items"))
    if delta.minus.join(old, (F.col("tid") == F.col("__tid")) & (F.col("items") == F.col("__items")), "left_anti").limit(1).count():
        raise ValueError("a deleted transaction isn't in the database")


def compact(delta: Delta) -> Delta:
    """Without modifications that change nothing: equal baskets of one tid leave both deltas and go to the kept part."""
    p = delta.plus.select(F.col("tid").alias("__tid"), F.col("items").alias("__items"))
    same = keep(delta.minus.join(p, (F.col("tid") == F.col("__tid")) & (F.col("items") == F.col("__items")), "left_semi"))
    tids = same.select("tid")
    return Delta.of(delta.minus.join(tids, "tid", "left_anti"), delta.kept.unionByName(same), delta.plus.join(tids, "tid", "left_anti"))


def split_by(baskets: DataFrame, minus: Column, plus: Column) -> Delta:
    """Rows where minus holds are deleted, where plus holds inserted, the others stay. No shuffle."""
    m, p = F.coalesce(minus, F.lit(False)), F.coalesce(plus, F.lit(False))
    return Delta.of(baskets.filter(m), baskets.filter(~m & ~p), baskets.filter(~m & p))


def residue_split(baskets: DataFrame, j: int, k: int) -> Delta:
    """By tid modulo 100 + k: below j deleted, from 100 inserted."""
    r = F.pmod("tid", F.lit(100 + k))
    return split_by(baskets, r < j, r >= 100)


def time_split(baskets: DataFrame, times: DataFrame, oldest: float, newest: float) -> Delta:
    """times (tid, at): the given shares of transactions with the oldest times are deleted, with the newest inserted. The
    two points in time are exact percentiles (a row each)."""
    t = times.select(F.col("tid").alias("__tid"), F.unix_micros(F.col("at").cast("timestamp")).alias("__at"))
    low, high = t.agg(F.percentile("__at", F.lit(oldest)), F.percentile("__at", F.lit(1 - newest))).first()
    timed = keep(baskets.join(t, F.col("tid") == F.col("__tid")).select("tid", "items", "__at"))
    return split_by(timed, F.col("__at") < F.lit(low), F.col("__at") > F.lit(high))


def drift_split(baskets: DataFrame, j: int, k: int, code: int) -> Delta:
    """A residue split that deletes only baskets with the item and inserts only baskets without it; the others of the first
    class stay, the others of the last are left out."""
    r, has = F.pmod("tid", F.lit(100 + k)), F.array_contains("items", code)
    return Delta.of(baskets.filter((r < j) & has), baskets.filter((r < 100) & ~((r < j) & has)), baskets.filter((r >= 100) & ~has))


def modify_split(baskets: DataFrame, m: int, r: int, old: int, new: int) -> Delta:
    """Transactions with tid % m == r are issued again with item old replaced by new."""
    hit = (F.pmod("tid", F.lit(m)) == r) & F.array_contains("items", old)
    changed = F.sort_array(F.array_distinct(F.transform("items", lambda x: F.when(x == old, F.lit(new)).otherwise(x))))
    return Delta.of(baskets.filter(hit), baskets.filter(~hit), baskets.filter(hit).select("tid", changed.alias("items")))


def delta_from_updates(before: DataFrame, after: DataFrame) -> Delta:
    """From two versions of the baskets: what differs, by tid."""
    a = after.select(F.col("tid").alias("__tid"), F.col("items").alias("__items"))
    both = keep(before.join(a, F.col("tid") == F.col("__tid"), "full_outer"))
    same = F.col("items").eqNullSafe(F.col("__items"))
    plus = both.filter(~same & F.col("__tid").isNotNull()).select(F.col("__tid").alias("tid"), F.col("__items").alias("items"))
    return Delta.of(both.filter(~same & F.col("tid").isNotNull()), both.filter(same), plus)


def net_changes(log: DataFrame) -> DataFrame:
    """(tid, op, items) of a change log (tid, op, items, seq): the last record of each transaction counts."""
    last = log.groupBy("tid").agg(F.max_by(F.struct("op", "items"), "seq").alias("l"))
    return last.select("tid", "l.op", "l.items")


def encode_log(log: DataFrame, items: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(log with codes for labels, dictionary): items first seen in the log get codes behind the old ones, which stay valid."""
    told = log.select("tid", "seq", F.explode("items").alias("item"))
    items = keep(extend_dictionary(items, told))
    names = items.select("code", F.col("item").alias("__item"))
    coded = told.join(names, F.col("item") == F.col("__item")).groupBy(F.col("tid").alias("__tid"), F.col("seq").alias("__seq")).agg(F.sort_array(F.collect_set("code")).alias("__codes"))
    found = log.join(coded, (F.col("tid") == F.col("__tid")) & (F.col("seq") == F.col("__seq")), "left")
    empty = F.when(F.col("items").isNotNull(), F.coalesce("__codes", F.array().cast("array<int>")))
    return found.select("tid", "op", empty.alias("items"), "seq"), items


def delta_from_log(log: DataFrame, database: DataFrame) -> Delta:
    """From a log with coded items (tid, op, items, seq), against the database before it: ops 'insert' and 'modify' bring items,
    'delete' takes the transaction out. The log is broadcast nowhere: it is joined by tid and may be of any size."""
    net = keep(net_changes(log).select(F.col("tid").alias("__tid"), F.col("op").alias("__op"), F.col("items").alias("__items")))
    touched = net.select("__tid")
    minus = database.join(touched, F.col("tid") == F.col("__tid"), "left_semi")
    kept = database.join(touched, F.col("tid") == F.col("__tid"), "left_anti")
    plus = net.filter(F.col("__op") != "delete").select(F.col("__tid").alias("tid"), F.coalesce("__items", F.array().cast("array<int>")).alias("items"))
    return Delta.of(minus, kept, plus)


def unchanged(updated: DataFrame, plus: DataFrame) -> DataFrame:
    """The unchanged part, from the updated database and the inserted transactions."""
    return updated.join(plus.select("tid"), "tid", "left_anti")
