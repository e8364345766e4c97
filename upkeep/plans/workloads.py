"""The experiments on the given tables: each function takes (spark, sf_dir) and returns a table."""

from __future__ import annotations

import weakref
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from upkeep.plans.deletions import maintain_deletions
from upkeep.plans.general import chain, maintain, maintain_basic, maintain_insertions
from upkeep.plans.ledger import Ledger, break_even, ledger_rows, ledger_summary, linearity, pruned_rows
from upkeep.plans.rules import derive_rules, diff_itemsets, diff_rules, measures
from upkeep.plans.scratch import brute_force, fp_reference, mine
from upkeep.plans.state import State
from upkeep.sources import baskets as bk
from upkeep.sources import delta as dl
from upkeep.sources.generator import generate
from upkeep.sources.tables import keep, load

FACETS, BRANDS = ("order_facets", "1/100"), ("order_brands", "2/100")

_made: weakref.WeakKeyDictionary = weakref.WeakKeyDictionary()


def once(spark: SparkSession, key: tuple, make: Callable):
    """What several experiments of one session start from (basket views, first states) is made once; it lies in files."""
    held = _made.setdefault(spark, {})
    if key not in held:
        held[key] = make()
    return held[key]


def view(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame]:
    return once(spark, (sf_dir, name), lambda: bk.load_view(spark, sf_dir, name))


def split(spark: SparkSession, sf_dir: str, name: str, j: int, k: int) -> dl.Delta:
    return once(spark, (sf_dir, name, j, k), lambda: dl.residue_split(view(spark, sf_dir, name)[0], j, k))


def first_state(spark: SparkSession, sf_dir: str, name: str, support: str, delta: dl.Delta, key: tuple, pair_buckets: int = 4096) -> State:
    return once(spark, (sf_dir, name, support, pair_buckets, *key), lambda: mine(delta.before, view(spark, sf_dir, name)[1], support, pair_buckets)[0])


def spelt(spark: SparkSession, sf_dir: str, name: str, state: State) -> DataFrame:
    return bk.labelled(state.itemsets, view(spark, sf_dir, name)[1]).select("k", "itemset", "sup")


def start(spark, sf_dir, name, support, j, k, pair_buckets=4096) -> tuple[State, dl.Delta]:
    delta = split(spark, sf_dir, name, j, k)
    return first_state(spark, sf_dir, name, support, delta, (j, k), pair_buckets), delta


def maintained(name: str, support: str, j: int, k: int, method=maintain, **options) -> Callable[[SparkSession, str], DataFrame]:
    """The large sets after a residue split, by a maintainer."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        state, delta = start(spark, sf_dir, name, support, j, k)
        return spelt(spark, sf_dir, name, method(state, delta, **options)[0])

    return query


def from_scratch(name: str, support: str, j: int, k: int, **options) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        delta = split(spark, sf_dir, name, j, k)
        return spelt(spark, sf_dir, name, mine(delta.after, view(spark, sf_dir, name)[1], support, **options)[0])

    return query


def drifted(spark: SparkSession, sf_dir: str, item: str, name: str = "order_facets", support: str = "1/100") -> tuple[State, dl.Delta]:
    baskets, items = view(spark, sf_dir, name)
    code = items.filter(F.col("item") == item).first()["code"]
    delta = once(spark, (sf_dir, name, "drift", item), lambda: dl.drift_split(baskets, 20, 20, code))
    return first_state(spark, sf_dir, name, support, delta, ("drift", item)), delta


def maintain_drift(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spelt(spark, sf_dir, "order_facets", maintain(*drifted(spark, sf_dir, "T:ECONOMY"))[0])


def maintain_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The oldest and the newest twentieth of orders by date."""
    baskets, _ = view(spark, sf_dir, "order_brands")
    times = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("tid"), F.col("o_orderdate").alias("at"))
    delta = dl.time_split(baskets, times, 0.05, 0.05)
    state = mine(delta.before, view(spark, sf_dir, "order_brands")[1], BRANDS[1])[0]
    return spelt(spark, sf_dir, "order_brands", maintain(state, delta)[0])


def modify_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every tenth order with Brand#1 is issued again with Brand#2 instead."""
    baskets, items = view(spark, sf_dir, "order_brands")
    code = {r["item"]: r["code"] for r in items.filter(F.col("item").isin("Brand#1", "Brand#2")).collect()}
    delta = dl.modify_split(baskets, 10, 3, code["Brand#1"], code["Brand#2"])
    state = mine(delta.before, items, BRANDS[1])[0]
    return spelt(spark, sf_dir, "order_brands", maintain(state, delta)[0])


def maintain_empty(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With nothing before, all baskets are inserted."""
    baskets, items = view(spark, sf_dir, "order_brands")
    none = baskets.limit(0)
    return spelt(spark, sf_dir, "order_brands", maintain(State.empty(spark, BRANDS[1], items), dl.Delta.of(none, none, baskets))[0])


def maintain_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five updates in a row: each time one residue class of ten goes and one comes."""
    baskets, items = view(spark, sf_dir, "order_brands")
    r = F.pmod("tid", F.lit(15))
    deltas = [dl.Delta.of(baskets.filter(r == i), baskets.filter((r > i) & (r < 10 + i)), baskets.filter(r == 10 + i)) for i in range(5)]
    state = mine(baskets.filter(r < 10), items, BRANDS[1])[0]
    return spelt(spark, sf_dir, "order_brands", chain(state, deltas))


def window_upkeep(spark: SparkSession, sf_dir: str, days: int = 7) -> DataFrame:
    """A window of days over users' daily events moves on by one day, until the last day of events."""
    baskets, items = view(spark, sf_dir, "user_day_events")
    day = F.pmod("tid", F.lit(100_000))
    first, last = baskets.agg(F.min(day), F.max(day)).first()
    deltas = [dl.Delta.of(baskets.filter(day == first + i), baskets.filter((day > first + i) & (day < first + i + days)), baskets.filter(day == first + i + days)) for i in range(last - first - days + 1)]
    state = mine(baskets.filter((day >= first) & (day < first + days)), items, "5/100")[0]
    return spelt(spark, sf_dir, "user_day_events", chain(state, deltas))


# --- comparisons of methods ---


def run_methods(state: State, delta: dl.Delta, items: DataFrame, pair_buckets: int = 4096, reserve: str = "auto") -> list[tuple[State, Ledger]]:
    after = delta.after
    return [
        mine(after, items, state.support),
        mine(after, items, state.support, pair_buckets),
        maintain(state, delta, reserve=reserve),
        maintain(state, delta, reserve=reserve, pair_buckets=pair_buckets),
    ]


METHODS = ("level-wise", "hashed level-wise", "maintainer", "hashed maintainer")


def four_methods(name: str, support: str, j: int, k: int) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        state, delta = start(spark, sf_dir, name, support, j, k)
        out = None
        for s, ledger in run_methods(state, delta, view(spark, sf_dir, name)[1]):
            row = s.itemsets.agg(F.count("*").alias("n_itemsets"), F.sum("sup").alias("total_sup")).select(F.lit(ledger.method).alias("method"), "n_itemsets", "total_sup")
            out = row if out is None else out.unionByName(row)
        return out

    return query


def all_ledgers(spark: SparkSession, sf_dir: str, name: str = "order_facets", support: str = "2/100", j: int = 5, k: int = 5) -> list[Ledger]:
    state, delta = start(spark, sf_dir, name, support, j, k)
    return once(spark, (sf_dir, name, support, j, k, "ledgers"), lambda: [x for _, x in run_methods(state, delta, view(spark, sf_dir, name)[1], reserve="never")])


def candidates_per_level(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Candidates looked for in the unchanged part (maintainers) or in the whole updated database (others), by level."""
    rows = ledger_rows(spark, all_ledgers(spark, sf_dir)).filter(F.col("part").isin("unchanged", "updated"))
    names = {m: m.replace(" ", "_").replace("-", "_") for m in METHODS}
    return rows.groupBy("k").pivot("method", list(METHODS)).agg(F.sum("n_cands")).na.fill(0).withColumnsRenamed(names)


def candidate_totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ledger_summary(ledger_rows(spark, all_ledgers(spark, sf_dir)), "level-wise", "hashed level-wise")


def scans_per_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = ledger_rows(spark, all_ledgers(spark, sf_dir))
    return rows.groupBy("method", "part").agg(F.count_if("scanned").alias("scans"), F.sum("rows_scanned").alias("rows_scanned"), F.sum(F.col("rows_scanned") * F.col("n_cands")).alias("cost"))


def sweep(points: list[tuple[int, int]], which: int, name: str = BRANDS[0], support: str = BRANDS[1]) -> Callable[[SparkSession, str], DataFrame]:
    """The large sets' number and sum of counts for each update size, by the maintainer; x is the which-th of (deleted, inserted)."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = None
        for point in points:
            state, delta = start(spark, sf_dir, name, support, *point)
            new, ledger = maintain(state, delta)
            row = new.itemsets.agg(F.count("*").alias("n_itemsets"), F.sum("sup").alias("total_sup")).select(F.lit(point[which]).alias("x"), "n_itemsets", "total_sup")
            out = row if out is None else out.unionByName(row)
        return out

    return query


UPDATE_SIZES = [(x, x) for x in (1, 5, 10, 20, 30, 40)]
DELETE_SIZES = [(x, 10) for x in (1, 5, 8, 10, 15, 20, 30, 40)]
PRUNE_POINTS = ((10, 5), (10, 8), (10, 10), (10, 12), (10, 20))
INSERT_SIZES = [(10, x) for x in (1, 5, 8, 10, 12, 15, 20, 40)]


def point_ledgers(spark: SparkSession, sf_dir: str, point: tuple[int, int], plan: str) -> list[Ledger]:
    """Ledgers of the four methods for one update of brands, made once a session."""

    def run() -> list[Ledger]:
        state, delta = start(spark, sf_dir, *BRANDS, *point)
        items, after = view(spark, sf_dir, BRANDS[0])[1], delta.after
        runs = [mine(after, items, BRANDS[1]), mine(after, items, BRANDS[1], 4096), maintain(state, delta, plan=plan), maintain(state, delta, pair_buckets=4096, plan=plan)]
        return [ledger for _, ledger in runs]

    return once(spark, (sf_dir, "ledgers", point, plan), run)


def size_costs(points: list[tuple[int, int]], which: int) -> Callable[[SparkSession, str], DataFrame]:
    """For each update size and method, step by step as published: candidates looked for in the unchanged part (or the whole
    database) and cost, rows read times candidates."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = [(p[which], x.method, x.total("unchanged", "updated"), x.cost()) for p in points for x in point_ledgers(spark, sf_dir, p, "levels")]
        return spark.createDataFrame(rows, "x int, method string, candidates long, cost long")

    return query


def size_seconds(points: list[tuple[int, int]], which: int) -> Callable[[SparkSession, str], DataFrame]:
    """Seconds of the four methods, the maintainers in few passes, and the speed-up of each over the level-wise miner."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = []
        for p in points:
            ledgers = point_ledgers(spark, sf_dir, p, "auto")
            rows += [(p[which], x.method, x.seconds, ledgers[0].seconds / x.seconds) for x in ledgers]
        return spark.createDataFrame(rows, "x int, method string, seconds double, speed_up double")

    return query


PAIRS = [("maintainer", "level-wise"), ("hashed maintainer", "hashed level-wise")]


def update_break_even(spark: SparkSession, sf_dir: str) -> DataFrame:
    return break_even(size_costs(UPDATE_SIZES, 0)(spark, sf_dir), "x", "cost", PAIRS)


def update_break_even_seconds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return break_even(size_seconds(UPDATE_SIZES, 0)(spark, sf_dir), "x", "seconds", PAIRS)


def prune_power_by_step(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each prune removes as insertions grow past deletions: the small sets go all at once."""
    rows = None
    for point in PRUNE_POINTS:
        state, delta = start(spark, sf_dir, *BRANDS, *point)
        _, ledger = maintain(state, delta, plan="levels")
        part = pruned_rows(spark, [ledger]).groupBy("step").agg(F.sum("n_gone").alias("n_gone")).select(F.lit(point[1]).alias("x"), "step", "n_gone")
        seen = spark.createDataFrame([(point[1], "counted_in_unchanged", ledger.total("unchanged"))], "x int, step string, n_gone long")
        part = part.unionByName(seen)
        rows = part if rows is None else rows.unionByName(part)
    return rows


SHARES = (1, 2, 3, 4)


def _scaled(baskets: DataFrame, items: DataFrame) -> list[tuple[int, list[tuple[State, Ledger]]]]:
    """The four methods on a quarter, a half, three quarters and all of the orders' brands, a tenth out and a tenth in."""
    out = []
    for q in SHARES:
        delta = dl.residue_split(keep(baskets.filter(F.pmod(F.floor(F.col("tid") / 110), F.lit(4)) < q)), 10, 10)
        out.append((q, run_methods(mine(delta.before, items, BRANDS[1], 4096)[0], delta, items)))
    return out


def scale_up(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for q, runs in once(spark, (sf_dir, "scaled"), lambda: _scaled(*view(spark, sf_dir, BRANDS[0]))):
        for state, ledger in runs:
            row = state.itemsets.agg(F.count("*").alias("n_itemsets"), F.sum("sup").alias("total_sup")).select(F.lit(q).alias("share"), F.lit(ledger.method).alias("method"), "n_itemsets", "total_sup")
            out = row if out is None else out.unionByName(row)
    return out


def scale_up_seconds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds of the call's own runs, from the tables on: none are taken from an earlier query of the session."""
    runs = _scaled(*bk.load_view(spark, sf_dir, BRANDS[0]))
    return spark.createDataFrame([(q, x.method, x.seconds) for q, four in runs for _, x in four], "share int, method string, seconds double")


def scale_up_fit(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Slope and r2 of each method's seconds over the size."""
    return linearity(scale_up_seconds(spark, sf_dir).groupBy("method"), "share", "seconds")


def four_methods_quest(support: str) -> Callable[[SparkSession, str], DataFrame]:
    """The four methods on generated data with drift, T10.I4 with 1,000 items and 2,100 patterns of which deleted and inserted
    baskets use 2,000 each; ten thousand baskets, so a tenth of the published size. Reads no table."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        delta, items = once(spark, ("quest",), lambda: generate(spark, "T10.I4.D10-0.5+0.5", n_items=1000, n_patterns=2100, p=2000, q=2000))
        state = mine(delta.before, items, support, 4096)[0]
        rows = []
        for _, x in run_methods(state, delta, items, reserve="never"):
            rows.append((x.method, x.total("unchanged", "updated"), x.cost(), x.seconds))
        return spark.createDataFrame(rows, "method string, candidates long, cost long, seconds double")

    return query


def quest_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes and mean basket of generated data with drift."""
    delta, _ = generate(spark, "T10.I4.D4-0.4+0.4", n_items=1000, n_patterns=300, p=280, q=280)
    parts = [df.select(F.lit(n).alias("part"), F.size("items").alias("t")) for n, df in (("deleted", delta.minus), ("kept", delta.kept), ("inserted", delta.plus))]
    return parts[0].unionByName(parts[1]).unionByName(parts[2]).groupBy("part").agg(F.count("*").alias("baskets"), F.avg("t").alias("mean_size"))


def exactness(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Itemsets of the maintainer by both plans and of mining from scratch: their number, sum of counts, and how many aren't shared."""
    state, delta = start(spark, sf_dir, *BRANDS, 20, 5)
    mined = mine(delta.after, view(spark, sf_dir, BRANDS[0])[1], BRANDS[1])[0].itemsets.select("items", "sup")
    out = None
    for plan in ("levels", "ahead"):
        a = maintain(state, delta, plan=plan)[0].itemsets.select("items", "sup")
        apart = a.exceptAll(mined).unionByName(mined.exceptAll(a)).agg(F.count("*").alias("differences"))
        row = a.agg(F.count("*").alias("n_itemsets"), F.sum("sup").alias("total_sup")).join(apart).select(F.lit(plan).alias("plan"), "n_itemsets", "total_sup", "differences")
        out = row if out is None else out.unionByName(row)
    return out


# --- rules ---


def _rules(spark: SparkSession, sf_dir: str, updated: bool) -> tuple[DataFrame, State]:
    state, delta = start(spark, sf_dir, *FACETS, 5, 5)
    state = once(spark, (sf_dir, "rules", updated), lambda: maintain(state, delta)[0]) if updated else state
    return derive_rules(state.itemsets, "6/10"), state


def _named(spark: SparkSession, sf_dir: str, rules: DataFrame) -> DataFrame:
    items = view(spark, sf_dir, FACETS[0])[1]
    return bk.labelled(bk.labelled(rules, items, "body", "body_text"), items, "head", "head_text").drop("body", "head").withColumnsRenamed({"body_text": "body", "head_text": "head"})


def rules_of(updated: bool) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        named = _named(spark, sf_dir, _rules(spark, sf_dir, updated)[0])
        return named.select("body", "head", "sup", "sup_body", F.round("confidence", 6).alias("confidence"))

    return query


def topk_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The twenty rules of the highest confidence (to six places), then support, in a total order."""
    return rules_of(False)(spark, sf_dir).orderBy(F.desc("confidence"), F.desc("sup"), "body", "head").limit(20)


def rule_changes(spark: SparkSession, sf_dir: str) -> DataFrame:
    changed = diff_rules(_rules(spark, sf_dir, False)[0], _rules(spark, sf_dir, True)[0])
    return _named(spark, sf_dir, changed).select("body", "head", *(F.coalesce(c, F.lit(0)).alias(c) for c in ("old_sup", "new_sup")), "status")


def itemset_changes(spark: SparkSession, sf_dir: str) -> DataFrame:
    changed = diff_itemsets(_rules(spark, sf_dir, False)[1].itemsets, _rules(spark, sf_dir, True)[1].itemsets)
    return bk.labelled(changed, view(spark, sf_dir, FACETS[0])[1]).select("itemset", *(F.coalesce(c, F.lit(0)).alias(c) for c in ("old_sup", "new_sup")), "status")


def rule_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    rules, state = _rules(spark, sf_dir, True)
    named = _named(spark, sf_dir, measures(rules, state.n))
    return named.select("body", "head", *(F.round(c, 6).alias(c) for c in ("lift", "leverage", "conviction")))


# --- logs ---


def orders_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A change log made from orders: all are inserted, every seventh is modified, every eleventh deleted later."""
    o = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("tid"), F.array("o_orderstatus", "o_orderpriority").alias("items"))
    insert = o.select("tid", F.lit("insert").alias("op"), "items", F.col("tid").alias("seq"))
    modify = o.filter(F.pmod("tid", F.lit(7)) == 0).select("tid", F.lit("modify").alias("op"), F.array(F.lit("X"), F.col("items")[1]).alias("items"), (F.col("tid") + 10_000_000).alias("seq"))
    delete = o.filter(F.pmod("tid", F.lit(11)) == 0).select("tid", F.lit("delete").alias("op"), F.lit(None).cast("array<string>").alias("items"), (F.col("tid") + 20_000_000).alias("seq"))
    return insert.unionByName(modify).unionByName(delete)


def log_net_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dl.net_changes(orders_log(spark, sf_dir)).select("tid", "op", F.array_join("items", "|").alias("items"))


def log_upkeep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Large sets of orders' status and priority after a change log: a quarter of the orders is inserted by it, every seventh gets a
    status that no order had, every eleventh is deleted."""
    base = load(spark, sf_dir, "orders").filter(F.pmod("o_orderkey", F.lit(4)) != 0)
    rows = base.select("o_orderkey", F.explode(F.array("o_orderstatus", "o_orderpriority")).alias("item"))
    baskets, items = bk.baskets_from_rows(rows, "o_orderkey", "item")
    state = mine(baskets, items, "5/100")[0]
    log = orders_log(spark, sf_dir).filter((F.col("op") != "insert") | (F.pmod("tid", F.lit(4)) == 0))
    log, items = dl.encode_log(log, items)
    new, _ = maintain(replace(state, items=items), dl.delta_from_log(log, baskets))
    return bk.labelled(new.itemsets, items).select("k", "itemset", "sup")


def unchanged_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The unchanged transactions, from the updated database and the inserted ones."""
    delta = split(spark, sf_dir, *(BRANDS[0], 5, 5))
    return dl.unchanged(delta.after, delta.plus).select("tid", F.size("items").alias("n_items"))


def mine_fp(spark: SparkSession, sf_dir: str) -> DataFrame:
    baskets, items = view(spark, sf_dir, BRANDS[0])
    return bk.labelled(fp_reference(baskets, 0.01999), items).select("k", "itemset", "sup")


def mine_brute(spark: SparkSession, sf_dir: str) -> DataFrame:
    baskets, items = view(spark, sf_dir, BRANDS[0])
    return bk.labelled(brute_force(baskets, BRANDS[1], 3), items).select("k", "itemset", "sup")


def counted_by(how: str) -> Callable[[SparkSession, str], DataFrame]:
    """Counts of all pairs of brands, by one strategy."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        from upkeep.operators.counting import count_support

        baskets, items = view(spark, sf_dir, BRANDS[0])
        few = items.select("code")
        pairs = keep(few.join(few.withColumnRenamed("code", "c2"), F.col("code") < F.col("c2")).select(F.array("code", "c2").alias("items")))
        return bk.labelled(count_support(baskets, pairs, 2, how), items).select("itemset", F.col("cnt").alias("sup"))

    return query


def deletions(screen: bool) -> Callable[[SparkSession, str], DataFrame]:
    return maintained(*BRANDS, 5, 0, method=maintain_deletions, screen=screen)


insert_only = maintained(*BRANDS, 0, 5, method=maintain_insertions)
basic = maintained(*BRANDS, 20, 5, method=maintain_basic)
