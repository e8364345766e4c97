"""All queries of the methods and the operators around them, and the SQL of their results."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from upkeep import oracle as o
from upkeep.functions import sqlsurface
from upkeep.operators import relational
from upkeep.plans import workloads as w
from upkeep.plans.deletions import maintain_deletions
from upkeep.plans.general import maintain
from upkeep.plans.ledger import ledger_rows
from upkeep.plans.scratch import mine
from upkeep.sources import golden
from upkeep.sources.baskets import labelled
from upkeep.streaming.stream import Upkeep

# --- worked examples ---


def _example(kind: str, what: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    items = golden.items(spark)
    state, _ = mine(golden.rows(spark, 1, 2, 3, 4, 5), items, "1/4")
    delta = golden.delta(spark, kind)
    new, ledger = maintain_deletions(state, delta) if kind == "deletion" else maintain(state, delta, plan="levels")
    if what == "itemsets":
        return labelled(new.itemsets, items).select("k", "itemset", "sup")
    _, base = mine(delta.after, items, "1/4")
    return ledger_rows(spark, [ledger, base]).select("method", "k", "part", "n_cands")


def _values(rows: list[tuple], columns: str) -> str:
    return f"SELECT * FROM (VALUES {', '.join(str(r) for r in rows)}) t({columns})"


def _golden_sql(where: str) -> str:
    facts = " UNION ALL ".join(f"SELECT {t} AS tid, '{c}' AS item" for t, s in golden.BASKETS.items() for c in s)
    return o.itemsets("", 1, 4, 3, f"tid IN ({where})", facts=facts)


def _ledger_sql(method: str, deleted: list, inserted: list | None, unchanged: list, updated: list) -> str:
    parts = [(method, "deleted", deleted), (method, "unchanged", unchanged), ("level-wise", "updated", updated)] + ([(method, "inserted", inserted)] if inserted else [])
    rows = [(m, k + 1, p, n) for m, p, ns in parts for k, n in enumerate(ns)]
    return f"SELECT method, CAST(k AS INT) AS k, part, CAST(n AS BIGINT) AS n_cands FROM ({_values(rows, 'method, k, part, n')})"


# --- functions for SQL users ---


def sql_rules_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Itemsets queried in SQL through the registered view and functions."""
    state, _ = w.start(spark, sf_dir, *w.BRANDS, 5, 5)
    sqlsurface.register_functions(spark)
    sqlsurface.register_views(labelled(state.itemsets, w.view(spark, sf_dir, w.BRANDS[0])[1]).select("k", "itemset", "items", "sup"))
    w.view(spark, sf_dir, w.BRANDS[0])[1].createOrReplaceTempView("uk_items")
    return spark.sql(f"SELECT itemset, sup FROM itemsets WHERE k = 2 AND sup >= support_cut({state.n}, 22, 1000) AND contains_set(items, array((SELECT code FROM uk_items WHERE item = 'Brand#1')))")


def udf_itemset_key(spark: SparkSession, sf_dir: str) -> DataFrame:
    key = F.pandas_udf(sqlsurface.itemset_text, "string")
    return relational.load(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.sort_array(F.collect_set("l_partkey")).alias("items")).select("l_orderkey", key("items").alias("itemset"))


def udaf_support(spark: SparkSession, sf_dir: str) -> DataFrame:
    mean = F.pandas_udf(sqlsurface.mean_size, "double")
    b = relational.load(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.collect_set("l_partkey").alias("items"))
    return b.groupBy((F.col("l_orderkey") % 10).alias("class")).agg(F.round(mean("items"), 6).alias("mean_size"))


def udtf_subsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    sqlsurface.register_functions(spark)
    b = relational.load(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.collect_set(F.col("l_partkey").cast("int")).alias("items"))
    b.createOrReplaceTempView("uk_baskets")
    return spark.sql("SELECT l_orderkey, subset[0] AS a, subset[1] AS b FROM uk_baskets, LATERAL subsets_of(items, 2)")


def stream_upkeep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders' brands kept up to date from a stream of files: two batches, each taking one class of orders out and one in."""
    import uuid

    from upkeep.sources.tables import shared_dir

    baskets, items = w.view(spark, sf_dir, w.BRANDS[0])
    root = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    r = F.pmod("tid", F.lit(12))
    for i in range(2):
        part = baskets.filter((r == i) | (r == 10 + i)).select("tid", F.when(r == i, "delete").otherwise("insert").alias("op"), "items")
        part.coalesce(1).write.mode("append").parquet(f"{root}/changes")
    keeper = Upkeep(spark, f"{root}/state", items, w.BRANDS[1])
    keeper.begin(baskets.filter(r < 10))
    stream = spark.readStream.schema("tid long, op string, items array<int>").option("maxFilesPerTrigger", 1).parquet(f"{root}/changes")
    last = keeper.run(stream, f"{root}/checkpoint")
    return labelled(keeper.state(last).itemsets, items).select("k", "itemset", "sup")


# --- the table of queries ---

FACETS, BRANDS = w.FACETS[0], w.BRANDS[0]

QUERIES = {
    "ex_delete_itemsets": partial(_example, "deletion", "itemsets"),
    "ex_delete_ledger": partial(_example, "deletion", "ledger"),
    "ex_general_itemsets": partial(_example, "general", "itemsets"),
    "ex_general_ledger": partial(_example, "general", "ledger"),
    "maintain_facets_s1": w.maintained(FACETS, "1/100", 5, 5),
    "maintain_facets_s2": w.maintained(FACETS, "2/100", 5, 5),
    "maintain_facets_s3": w.maintained(FACETS, "3/100", 5, 5),
    "maintain_hashed_s1": w.maintained(FACETS, "1/100", 5, 5, pair_buckets=4096),
    "maintain_hashed_s2": w.maintained(FACETS, "2/100", 5, 5, pair_buckets=4096),
    "maintain_drift": w.maintain_drift,
    "maintain_time": w.maintain_time,
    "maintain_levels_s1": w.maintained(FACETS, "1/100", 5, 5, plan="levels"),
    "maintain_levels_hashed_s2": w.maintained(FACETS, "2/100", 5, 5, plan="levels", pair_buckets=4096),
    "maintain_strong_reserve": w.maintained(BRANDS, "2/100", 20, 5, plan="levels"),
    "maintain_never_reserve": w.maintained(BRANDS, "2/100", 20, 5, reserve="never"),
    "maintain_always_reserve": w.maintained(BRANDS, "2/100", 5, 20, reserve="always"),
    "maintain_strong_insert": w.maintained(BRANDS, "2/100", 5, 20, plan="levels"),
    "maintain_from_plus": w.maintained(BRANDS, "2/100", 5, 20, candidates_from_plus=True),
    "maintain_fused": w.maintained(FACETS, "2/100", 5, 5, fused_deltas=True),
    "maintain_basic": w.basic,
    "maintain_rebuilt_buckets": w.maintained(BRANDS, "2/100", 20, 5, pair_buckets=512, bucket_source="rebuild"),
    "maintain_customers": w.maintained("customer_brands", "60/100", 5, 5),
    "maintain_parts": w.maintained("order_parts", "1/1000", 5, 5),
    "maintain_documents": w.maintained("document_terms", "20/100", 5, 5),
    "maintain_empty": w.maintain_empty,
    "maintain_chain": w.maintain_chain,
    "delete_only_plain": w.deletions(False),
    "delete_only_screened": w.deletions(True),
    "delete_only_general": w.maintained(BRANDS, "2/100", 5, 0),
    "insert_only": w.insert_only,
    "modify_baskets": w.modify_baskets,
    "window_upkeep": w.window_upkeep,
    "stream_upkeep": stream_upkeep,
    "mine_level_wise": w.from_scratch(FACETS, "2/100", 5, 5),
    "mine_hashed": w.from_scratch(FACETS, "2/100", 5, 5, pair_buckets=4096),
    "mine_fp": w.mine_fp,
    "mine_brute": w.mine_brute,
    "four_methods_s2": w.four_methods(FACETS, "2/100", 5, 5),
    "four_methods_s1": w.four_methods(FACETS, "1/100", 5, 5),
    "four_methods_s1_5": w.four_methods(FACETS, "15/1000", 5, 5),
    "four_methods_s2_5": w.four_methods(FACETS, "25/1000", 5, 5),
    "four_methods_s3": w.four_methods(FACETS, "3/100", 5, 5),
    "four_methods_brands": w.four_methods(BRANDS, "2/100", 20, 20),
    "update_size_sweep": w.sweep(w.UPDATE_SIZES, 0),
    "delete_size_sweep": w.sweep(w.DELETE_SIZES, 0),
    "insert_size_sweep": w.sweep(w.INSERT_SIZES, 1),
    "candidates_per_level": w.candidates_per_level,
    "candidate_totals": w.candidate_totals,
    "scans_per_part": w.scans_per_part,
    "update_size_costs": w.size_costs(w.UPDATE_SIZES, 0),
    "delete_size_costs": w.size_costs(w.DELETE_SIZES, 0),
    "insert_size_costs": w.size_costs(w.INSERT_SIZES, 1),
    "update_break_even": w.update_break_even,
    "update_size_seconds": w.size_seconds(w.UPDATE_SIZES, 0),
    "update_break_even_seconds": w.update_break_even_seconds,
    "prune_power_by_step": w.prune_power_by_step,
    "scale_up": w.scale_up,
    "scale_up_seconds": w.scale_up_seconds,
    "four_methods_quest_s1": w.four_methods_quest("1/100"),
    "four_methods_quest_s2": w.four_methods_quest("2/100"),
    "four_methods_quest_s3": w.four_methods_quest("3/100"),
    "scale_up_fit": w.scale_up_fit,
    "quest_profile": w.quest_profile,
    "exactness": w.exactness,
    "rules_before": w.rules_of(False),
    "rules_after": w.rules_of(True),
    "rule_changes": w.rule_changes,
    "rule_measures": w.rule_measures,
    "itemset_changes": w.itemset_changes,
    "log_net_delta": w.log_net_delta,
    "log_upkeep": w.log_upkeep,
    "unchanged_part": w.unchanged_part,
    "topk_rules": w.topk_rules,
    **{f"count_{how}": w.counted_by(how) for how in ("prefix", "division", "trie", "bitmap", "loop")},
    "sql_rules_view": sql_rules_view,
    "udf_itemset_key": udf_itemset_key,
    "udaf_support": udaf_support,
    "udtf_subsets": udtf_subsets,
    **relational.QUERIES,
}


def _points(points: list[tuple[int, int]], which: int) -> str:
    return o.totals(BRANDS, 2, 100, 3, {str(p[which]): o.in_updated(*p) for p in points}, "x")


def _methods(view: str, num: int, depth: int, j: int, k: int, den: int = 100) -> str:
    names = ", ".join(f"('{m}')" for m in w.METHODS)
    return f"WITH {o.mined(view, num, den, depth, o.in_updated(j, k))}\nSELECT method, count(*)::BIGINT AS n_itemsets, sum(sup)::BIGINT AS total_sup FROM m_all, (VALUES {names}) t(method) GROUP BY method"


def _brand_itemsets(j: int, k: int, where: str | None = None) -> str:
    return o.itemsets(BRANDS, 2, 100, 3, where or o.in_updated(j, k))


def _size_costs(points: list[tuple[int, int]], which: int) -> str:
    ctes = ",\n".join(f"{o.candidates(BRANDS, 2, 100, 3, *p, reserve=True, name=f'c{i}')},\n{o.costs(f'c{i}', f't{i}')}" for i, p in enumerate(points))
    rows = " UNION ALL ".join(f"SELECT CAST({p[which]} AS INT) AS x, * FROM t{i}" for i, p in enumerate(points))
    return f"""WITH {ctes}, curve AS (SELECT x, method, CAST(sum(n_cands) FILTER (part IN ('unchanged', 'updated')) AS BIGINT) AS candidates, CAST(sum(n_cands * n_rows) AS BIGINT) AS cost FROM ({rows}) GROUP BY x, method)"""


def _prunes(points: tuple[tuple[int, int], ...]) -> str:
    ctes = ",\n".join(o.candidates(BRANDS, 2, 100, 3, *p, reserve=True, name=f"c{i}") for i, p in enumerate(points))
    rows = " UNION ALL ".join(
        f"SELECT CAST({p[1]} AS INT) AS x, gone AS step FROM c{i}_all WHERE gone IS NOT NULL UNION ALL SELECT {p[1]}, 'to_reserve' FROM c{i}_all WHERE part = 'R'" for i, p in enumerate(points)
    )
    counted = " UNION ALL ".join(f"SELECT CAST({p[1]} AS INT), 'counted_in_unchanged', CAST(count(*) FILTER (gone IS NULL AND part <> 'P') AS BIGINT) FROM c{i}_all" for i, p in enumerate(points))
    return f"WITH {ctes}\nSELECT x, step, CAST(count(*) AS BIGINT) AS n_gone FROM ({rows}) GROUP BY x, step UNION ALL {counted}"


_LEDGERS = f"WITH {o.candidates(FACETS, 2, 100, 6, 5, 5, reserve=False)},\n{o.costs('c', 't')}"
_PER_METHOD = ", ".join(f"CAST(coalesce(sum(n_cands) FILTER (method = '{m}'), 0) AS BIGINT) AS {m.replace(' ', '_').replace('-', '_')}" for m in w.METHODS)
_TOTAL = "max(total) FILTER (method = '{}') OVER ()"
_EVEN = " UNION ALL ".join(f"SELECT '{a}' AS ours, '{b}' AS theirs, min(a.x) FILTER (a.cost >= b.cost) AS break_even FROM curve a JOIN curve b ON a.x = b.x AND a.method = '{a}' AND b.method = '{b}'" for a, b in w.PAIRS)
_OLD, _NEW = o.mined(FACETS, 1, 100, 7, o.in_old(5, 5), name="a"), o.mined(FACETS, 1, 100, 7, o.in_updated(5, 5), name="b")
_BOTH = f"WITH {_OLD},\n{_NEW}"
_RA, _RB = o.rules("a", 6, 10, "ra"), o.rules("b", 6, 10, "rb")
_CHANGED = "CASE WHEN {n} IS NULL THEN 'obsolete' WHEN {o} IS NULL THEN 'new' ELSE 'unchanged' END AS status"
_DAY = "(SELECT max(tid % 100000) FROM (" + o.FACTS["user_day_events"] + "))"
_WINDOW = o.itemsets("user_day_events", 5, 100, 5, f"tid % 100000 > {_DAY} - 7")
_TIME = "(SELECT quantile_cont(epoch_us(o_orderdate), {q}) FROM orders)"
_COUNTED = f"""WITH f AS (SELECT DISTINCT tid, item FROM ({o.FACTS[BRANDS]}))
SELECT a.item || '|' || b.item AS itemset, CAST(count(*) AS BIGINT) AS sup FROM f a JOIN f b ON a.tid = b.tid AND a.item < b.item GROUP BY ALL"""
_MODIFIED = f"""SELECT tid, CASE WHEN item = 'Brand#1' AND tid % 10 = 3 THEN 'Brand#2' ELSE item END AS item FROM ({o.FACTS[BRANDS]})"""

SQL = {
    "ex_delete_itemsets": _golden_sql("2, 3, 4, 5"),
    "ex_general_itemsets": _golden_sql("2, 3, 4, 5, 6"),
    "ex_delete_ledger": _ledger_sql("screened deletion maintainer", [5, 1, 0], None, [0, 5, 4], [5, 6, 4]),
    "ex_general_ledger": _ledger_sql("maintainer", [5, 2], [4, 1], [0, 1], [5, 6]),
    "maintain_facets_s1": o.itemsets(FACETS, 1, 100, 7, o.in_updated(5, 5)),
    "maintain_facets_s2": o.itemsets(FACETS, 2, 100, 6, o.in_updated(5, 5)),
    "maintain_facets_s3": o.itemsets(FACETS, 3, 100, 5, o.in_updated(5, 5)),
    "maintain_hashed_s1": o.itemsets(FACETS, 1, 100, 7, o.in_updated(5, 5)),
    "maintain_hashed_s2": o.itemsets(FACETS, 2, 100, 6, o.in_updated(5, 5)),
    "maintain_levels_s1": o.itemsets(FACETS, 1, 100, 7, o.in_updated(5, 5)),
    "maintain_levels_hashed_s2": o.itemsets(FACETS, 2, 100, 6, o.in_updated(5, 5)),
    "maintain_drift": f"WITH has AS (SELECT DISTINCT tid AS t FROM ({o.FACTS[FACETS]}) WHERE item = 'T:ECONOMY'), "
    + o.mined(FACETS, 1, 100, 7, "((tid % 120 < 100 AND NOT (tid % 120 < 20 AND tid IN (SELECT t FROM has))) OR (tid % 120 >= 100 AND tid NOT IN (SELECT t FROM has)))")
    + "\nSELECT k, itemset, sup FROM m_all",
    "maintain_time": _brand_itemsets(0, 0, f"tid IN (SELECT o_orderkey FROM orders WHERE epoch_us(o_orderdate) >= {_TIME.format(q=0.05)})"),
    "maintain_strong_reserve": _brand_itemsets(20, 5),
    "maintain_never_reserve": _brand_itemsets(20, 5),
    "maintain_always_reserve": _brand_itemsets(5, 20),
    "maintain_strong_insert": _brand_itemsets(5, 20),
    "maintain_from_plus": _brand_itemsets(5, 20),
    "maintain_fused": o.itemsets(FACETS, 2, 100, 6, o.in_updated(5, 5)),
    "maintain_basic": _brand_itemsets(20, 5),
    "maintain_rebuilt_buckets": _brand_itemsets(20, 5),
    "maintain_customers": o.itemsets("customer_brands", 60, 100, 4, o.in_updated(5, 5)),
    "maintain_parts": o.itemsets("order_parts", 1, 1000, 3, o.in_updated(5, 5)),
    "maintain_documents": o.itemsets("document_terms", 20, 100, 9, o.in_updated(5, 5)),
    "maintain_empty": _brand_itemsets(0, 0, "true"),
    "maintain_chain": _brand_itemsets(0, 0, "tid % 15 >= 5"),
    "delete_only_plain": _brand_itemsets(5, 0),
    "delete_only_screened": _brand_itemsets(5, 0),
    "delete_only_general": _brand_itemsets(5, 0),
    "insert_only": _brand_itemsets(0, 5),
    "modify_baskets": o.itemsets(BRANDS, 2, 100, 3, "true", facts=_MODIFIED),
    "window_upkeep": _WINDOW,
    "stream_upkeep": _brand_itemsets(0, 0, "tid % 12 >= 2"),
    "mine_level_wise": o.itemsets(FACETS, 2, 100, 6, o.in_updated(5, 5)),
    "mine_hashed": o.itemsets(FACETS, 2, 100, 6, o.in_updated(5, 5)),
    "mine_fp": o.itemsets(BRANDS, 1999, 100_000, 3, "true"),
    "mine_brute": _brand_itemsets(0, 0, "true"),
    "four_methods_s2": _methods(FACETS, 2, 6, 5, 5),
    "four_methods_brands": _methods(BRANDS, 2, 3, 20, 20),
    "update_size_sweep": _points(w.UPDATE_SIZES, 0),
    "delete_size_sweep": _points(w.DELETE_SIZES, 0),
    "insert_size_sweep": _points(w.INSERT_SIZES, 1),
    "exactness": f"WITH {o.mined(BRANDS, 2, 100, 3, o.in_updated(20, 5))}\nSELECT plan, count(*)::BIGINT AS n_itemsets, sum(sup)::BIGINT AS total_sup, CAST(0 AS BIGINT) AS differences FROM m_all, (VALUES ('levels'), ('ahead')) t(plan) GROUP BY plan",
    "candidates_per_level": f"{_LEDGERS}\nSELECT CAST(k AS INT) AS k, {_PER_METHOD} FROM t WHERE part IN ('unchanged', 'updated') GROUP BY k",
    "candidate_totals": f"""{_LEDGERS}, s AS (SELECT method, CAST(sum(n_cands) AS BIGINT) AS total FROM t WHERE part IN ('unchanged', 'updated') GROUP BY method)
SELECT method, total, total / {_TOTAL.format("level-wise")} AS ratio_to_level_wise, 1 - total / {_TOTAL.format("level-wise")} AS reduction_from_level_wise,
total / {_TOTAL.format("hashed level-wise")} AS ratio_to_hashed_level_wise, 1 - total / {_TOTAL.format("hashed level-wise")} AS reduction_from_hashed_level_wise FROM s""",
    "scans_per_part": f"{_LEDGERS}\nSELECT method, part, CAST(count(*) FILTER (n_cands > 0) AS BIGINT) AS scans, CAST(sum(CASE WHEN n_cands > 0 THEN n_rows ELSE 0 END) AS BIGINT) AS rows_scanned, CAST(sum(n_cands * n_rows) AS BIGINT) AS cost FROM t GROUP BY method, part",
    "update_size_costs": f"{_size_costs(w.UPDATE_SIZES, 0)}\nSELECT * FROM curve",
    "delete_size_costs": f"{_size_costs(w.DELETE_SIZES, 0)}\nSELECT * FROM curve",
    "insert_size_costs": f"{_size_costs(w.INSERT_SIZES, 1)}\nSELECT * FROM curve",
    "update_break_even": f"{_size_costs(w.UPDATE_SIZES, 0)}\n{_EVEN}",
    "prune_power_by_step": _prunes(w.PRUNE_POINTS),
    "scale_up": "WITH " + ",\n".join(o.mined(BRANDS, 2, 100, 3, f"{o.in_updated(10, 10)} AND (tid // 110) % 4 < {q}", name=f"m{q}") for q in w.SHARES) + "\n"
    + " UNION ALL ".join(f"SELECT CAST({q} AS INT) AS share, method, count(*)::BIGINT AS n_itemsets, sum(sup)::BIGINT AS total_sup FROM m{q}_all, (VALUES {', '.join(chr(40) + repr(m) + chr(41) for m in w.METHODS)}) t(method) GROUP BY method" for q in w.SHARES),
    "four_methods_s1": _methods(FACETS, 1, 7, 5, 5),
    "four_methods_s1_5": _methods(FACETS, 15, 6, 5, 5, 1000),
    "four_methods_s2_5": _methods(FACETS, 25, 6, 5, 5, 1000),
    "four_methods_s3": _methods(FACETS, 3, 5, 5, 5),
    "rules_before": f"WITH {_OLD},\n{_RA}\nSELECT * FROM ra",
    "rules_after": f"WITH {_NEW},\n{_RB}\nSELECT * FROM rb",
    "rule_changes": f"{_BOTH},\n{_RA},\n{_RB}\nSELECT body, head, coalesce(ra.sup, 0) AS old_sup, coalesce(rb.sup, 0) AS new_sup, {_CHANGED.format(n='rb.sup', o='ra.sup')} FROM ra FULL JOIN rb USING (body, head)",
    "rule_measures": f"""WITH {_NEW},
{_RB}
SELECT body, head, round(rb.sup / sup_body * n / h.sup, 6) AS lift, round(rb.sup / n - sup_body / n * h.sup / n, 6) AS leverage,
CASE WHEN rb.sup = sup_body THEN NULL ELSE round((1 - h.sup / n) / (1 - rb.sup / sup_body), 6) END AS conviction FROM rb JOIN b_all h ON h.itemset = head, b_n""",
    "itemset_changes": f"{_BOTH}\nSELECT itemset, coalesce(a_all.sup, 0) AS old_sup, coalesce(b_all.sup, 0) AS new_sup, {_CHANGED.format(n='b_all.sup', o='a_all.sup')} FROM a_all FULL JOIN b_all USING (itemset)",
    "topk_rules": f"WITH {_OLD},\n{_RA}\nSELECT body, head, sup, sup_body, confidence FROM (SELECT *, row_number() OVER (ORDER BY confidence DESC, sup DESC, body, head) AS place FROM ra) WHERE place <= 20",
    "log_net_delta": """SELECT o_orderkey AS tid, CASE WHEN o_orderkey % 11 = 0 THEN 'delete' WHEN o_orderkey % 7 = 0 THEN 'modify' ELSE 'insert' END AS op,
CASE WHEN o_orderkey % 11 = 0 THEN NULL WHEN o_orderkey % 7 = 0 THEN 'X|' || o_orderpriority ELSE o_orderstatus || '|' || o_orderpriority END AS items FROM orders""",
    "log_upkeep": o.itemsets("", 5, 100, 3, "tid % 11 <> 0", facts="SELECT o_orderkey AS tid, unnest([CASE WHEN o_orderkey % 7 = 0 THEN 'X' ELSE o_orderstatus END, o_orderpriority]) AS item FROM orders", tids="SELECT o_orderkey AS tid FROM orders"),
    "unchanged_part": f"""SELECT o_orderkey AS tid, CAST(count(DISTINCT item) AS INT) AS n_items FROM orders LEFT JOIN ({o.FACTS[BRANDS]}) ON tid = o_orderkey
WHERE o_orderkey % 105 >= 5 AND o_orderkey % 105 < 100 GROUP BY o_orderkey""",
    **{f"count_{how}": _COUNTED for how in ("prefix", "division", "trie", "bitmap", "loop")},
    "sql_rules_view": f"WITH {o.mined(BRANDS, 2, 100, 2, o.in_old(5, 5))}\nSELECT itemset, sup FROM m_all WHERE k = 2 AND sup >= ceil((SELECT n FROM m_n) * 22 / 1000) AND list_contains(string_split(itemset, '|'), 'Brand#1')",
    "udf_itemset_key": "SELECT l_orderkey, string_agg(CAST(l_partkey AS VARCHAR), '|' ORDER BY l_partkey) AS itemset FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) GROUP BY l_orderkey",
    "udaf_support": "SELECT l_orderkey % 10 AS class, round(avg(n), 6) AS mean_size FROM (SELECT l_orderkey, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY 1) GROUP BY 1",
    "udtf_subsets": "WITH f AS (SELECT DISTINCT l_orderkey, CAST(l_partkey AS INT) AS p FROM lineitem) SELECT a.l_orderkey AS l_orderkey, a.p AS a, b.p AS b FROM f a JOIN f b ON a.l_orderkey = b.l_orderkey AND a.p < b.p",
    **relational.SQL,
}


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two-sided maintainer on orders' facets."""
    return QUERIES["maintain_facets_s2"](spark, sf_dir)
