"""Relational operators around the methods, on the given tables: each a function (spark, sf_dir) -> table, with SQL of the same
result beside it. They make baskets, read results and prepare deltas."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from upkeep.sources.tables import load

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    """Register a function with the SQL of its result."""

    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def _lines(spark, sf_dir):
    part = load(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type")
    return load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_quantity").join(part, F.col("l_partkey") == F.col("p_partkey"))


BRANDS = "(SELECT l_orderkey AS tid, p_brand AS item FROM lineitem JOIN part ON l_partkey = p_partkey)"


@query("SELECT l_orderkey, l_partkey FROM lineitem WHERE l_quantity >= 45")
def scan_pruned(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").filter("l_quantity >= 45").select("l_orderkey", "l_partkey")


@query("SELECT p_partkey, 'T:' || p_type AS type_item, 'S:' || CAST(p_size AS VARCHAR) AS size_item FROM part")
def project_facets(spark, sf_dir):
    return load(spark, sf_dir, "part").select("p_partkey", F.concat(F.lit("T:"), "p_type").alias("type_item"), F.concat(F.lit("S:"), F.col("p_size").cast("string")).alias("size_item"))


@query(f"SELECT tid FROM {BRANDS} WHERE item IN ('Brand#1', 'Brand#2') GROUP BY tid HAVING count(DISTINCT item) = 2")
def filter_contains_set(spark, sf_dir):
    baskets = _lines(spark, sf_dir).groupBy(F.col("l_orderkey").alias("tid")).agg(F.collect_set("p_brand").alias("items"))
    return baskets.filter(F.forall(F.array(F.lit("Brand#1"), F.lit("Brand#2")), lambda x: F.array_contains("items", x))).select("tid")


@query("SELECT o_orderkey, o_orderpriority FROM orders WHERE o_orderdate >= TIMESTAMP '1995-01-01' AND o_orderdate < TIMESTAMP '1995-07-01' AND o_orderpriority LIKE '%-%' AND o_orderstatus IS NOT DISTINCT FROM 'O'")
def filter_date_range(spark, sf_dir):
    o = load(spark, sf_dir, "orders")
    return o.filter((F.col("o_orderdate") >= F.lit("1995-01-01").cast("timestamp_ntz")) & (F.col("o_orderdate") < F.lit("1995-07-01").cast("timestamp_ntz")) & F.col("o_orderpriority").like("%-%") & F.col("o_orderstatus").eqNullSafe(F.lit("O"))).select("o_orderkey", "o_orderpriority")


@query(f"SELECT tid, item, CAST(count(*) AS BIGINT) AS n FROM {BRANDS} GROUP BY ALL")
def join_order_parts(spark, sf_dir):
    return _lines(spark, sf_dir).groupBy(F.col("l_orderkey").alias("tid"), F.col("p_brand").alias("item")).agg(F.count("*").alias("n"))


@query("""SELECT r_name, n_name, p_type, CAST(count(*) AS BIGINT) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey GROUP BY ALL""")
def join_star_5way(spark, sf_dir):
    l = _lines(spark, sf_dir)
    o, c, n, r = (load(spark, sf_dir, t) for t in ("orders", "customer", "nation", "region"))
    geo = c.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    x = l.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(geo, F.col("o_custkey") == F.col("c_custkey"))
    return x.groupBy("r_name", "n_name", "p_type").agg(F.count("*").alias("n"))


@query("SELECT a.p_brand AS a, b.p_brand AS b FROM (SELECT DISTINCT p_brand FROM part) a JOIN (SELECT DISTINCT p_brand FROM part) b ON a.p_brand < b.p_brand")
def join_pairs_theta(spark, sf_dir):
    p = load(spark, sf_dir, "part").select("p_brand").distinct()
    return p.select(F.col("p_brand").alias("a")).join(p.select(F.col("p_brand").alias("b")), F.col("a") < F.col("b"))


@query("""SELECT a.event_id AS event_id, b.event_id AS next_id FROM events a JOIN events b ON a.user_id = b.user_id
AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR""")
def join_interval_events(spark, sf_dir):
    """Events of one user within six hours; the bucket key is the user and the six-hour slot, of this and the next."""
    e = load(spark, sf_dir, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    six = 6 * 3600 * 1_000_000
    a = e.select(F.col("event_id"), F.col("user_id"), F.col("at"), F.explode(F.array(F.floor(F.col("at") / six), F.floor(F.col("at") / six) + 1)).alias("slot"))
    b = e.select(F.col("event_id").alias("next_id"), F.col("user_id").alias("u"), F.col("at").alias("at2"), F.floor(F.col("at") / six).alias("s"))
    j = a.join(b, (F.col("user_id") == F.col("u")) & (F.col("slot") == F.col("s")) & (F.col("at2") > F.col("at")) & (F.col("at2") <= F.col("at") + six))
    return j.select("event_id", "next_id")


@query("""SELECT e.event_id, (SELECT max(p.ts) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND p.ts <= e.ts) AS last_purchase
FROM events e""")
def join_asof_events(spark, sf_dir):
    """The latest purchase of the same user at or before each event: one sort by user and time."""
    e = load(spark, sf_dir, "events")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    return e.select("event_id", F.max(F.when(F.col("event_type") == "purchase", F.col("ts"))).over(w).alias("last_purchase"))


@query(f"SELECT DISTINCT tid FROM {BRANDS} WHERE item IN (SELECT item FROM {BRANDS} GROUP BY item HAVING count(DISTINCT tid) >= 600)")
def semi_large_items(spark, sf_dir):
    f = _lines(spark, sf_dir).select(F.col("l_orderkey").alias("tid"), F.col("p_brand").alias("item"))
    large = f.groupBy("item").agg(F.count_distinct("tid").alias("n")).filter("n >= 600")
    return f.join(large, "item", "left_semi").select("tid").distinct()


@query("SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def anti_unchanged(spark, sf_dir):
    l = load(spark, sf_dir, "lineitem").select("l_orderkey")
    return load(spark, sf_dir, "orders").select("o_orderkey").join(l, F.col("o_orderkey") == F.col("l_orderkey"), "left_anti")


@query("SELECT o_orderkey, CAST(count(l_orderkey) AS BIGINT) AS n_lines FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey")
def outer_empty_baskets(spark, sf_dir):
    l = load(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("n"))
    return load(spark, sf_dir, "orders").select("o_orderkey").join(l, F.col("o_orderkey") == F.col("l_orderkey"), "left").select("o_orderkey", F.coalesce("n", F.lit(0)).alias("n_lines"))


@query(f"SELECT item, CAST(count(DISTINCT tid) AS BIGINT) AS sup FROM {BRANDS} GROUP BY item")
def item_supports(spark, sf_dir):
    f = _lines(spark, sf_dir).select("l_orderkey", F.col("p_brand").alias("item")).distinct()
    return f.groupBy("item").agg(F.count("*").alias("sup"))


@query("SELECT l_orderkey, CAST(count(DISTINCT l_partkey) AS BIGINT) AS n_parts FROM lineitem GROUP BY l_orderkey")
def distinct_items_per_order(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count_distinct("l_partkey").alias("n_parts"))


@query("SELECT p_type, p_brand, CAST(count(*) AS BIGINT) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY ROLLUP (p_type, p_brand)")
def agg_rollup(spark, sf_dir):
    return _lines(spark, sf_dir).rollup("p_type", "p_brand").agg(F.count("*").alias("n"))


@query("SELECT p_type, p_brand, CAST(count(*) AS BIGINT) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY CUBE (p_type, p_brand)")
def agg_cube(spark, sf_dir):
    return _lines(spark, sf_dir).cube("p_type", "p_brand").agg(F.count("*").alias("n"))


@query("SELECT p_type, p_brand, CAST(count(*) AS BIGINT) AS n, CAST(grouping(p_type) AS INT) AS g FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY GROUPING SETS ((p_type), (p_brand), ())")
def agg_grouping_sets(spark, sf_dir):
    _lines(spark, sf_dir).createOrReplaceTempView("order_line_parts")
    return spark.sql("SELECT p_type, p_brand, count(*) AS n, CAST(grouping(p_type) AS INT) AS g FROM order_line_parts GROUP BY GROUPING SETS ((p_type), (p_brand), ())")


@query(f"""SELECT item, CAST(count(DISTINCT tid) FILTER (tid % 105 < 5) AS BIGINT) AS d_minus, CAST(count(DISTINCT tid) FILTER (tid % 105 >= 100) AS BIGINT) AS d_plus,
CAST(count(DISTINCT tid) FILTER (tid % 105 < 100) AS BIGINT) AS sup FROM {BRANDS} GROUP BY item""")
def change_counts_one_pass(spark, sf_dir):
    f = _lines(spark, sf_dir).select(F.col("l_orderkey").alias("tid"), F.col("p_brand").alias("item")).distinct()
    r = F.pmod("tid", F.lit(105))
    return f.groupBy("item").agg(F.count_if(r < 5).alias("d_minus"), F.count_if(r >= 100).alias("d_plus"), F.count_if(r < 100).alias("sup"))


@query("SELECT round(regr_slope(o_totalprice, o_custkey), 6) AS slope, CAST(count(*) AS BIGINT) AS n FROM orders")
def agg_regression(spark, sf_dir):
    return load(spark, sf_dir, "orders").agg(F.round(F.regr_slope("o_totalprice", "o_custkey"), 6).alias("slope"), F.count("*").alias("n"))


@query()
def approx_items(spark, sf_dir):
    """Rough number of items, for planning only."""
    return load(spark, sf_dir, "lineitem").agg(F.approx_count_distinct("l_partkey").alias("n_items"))


@query("""SELECT p_type, CAST(count(*) FILTER (l_returnflag = 'A') AS BIGINT) AS a, CAST(count(*) FILTER (l_returnflag = 'N') AS BIGINT) AS n,
CAST(count(*) FILTER (l_returnflag = 'R') AS BIGINT) AS r FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_type""")
def pivot_flags(spark, sf_dir):
    l = load(spark, sf_dir, "lineitem").select("l_partkey", "l_returnflag").join(load(spark, sf_dir, "part").select("p_partkey", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    out = l.groupBy("p_type").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))).na.fill(0)
    return out.withColumnsRenamed({"A": "a", "N": "n", "R": "r"})


@query("""SELECT c_mktsegment, p_brand, n, rank, pct FROM (SELECT *, CAST(row_number() OVER w AS INT) AS rank, round(percent_rank() OVER w, 6) AS pct FROM (
SELECT c_mktsegment, p_brand, CAST(count(*) AS BIGINT) AS n FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY ALL)
WINDOW w AS (PARTITION BY c_mktsegment ORDER BY n DESC, p_brand)) WHERE rank <= 3""")
def window_topn_per_segment(spark, sf_dir):
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").join(load(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey"))
    n = _lines(spark, sf_dir).join(o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("c_mktsegment", "p_brand").agg(F.count("*").alias("n"))
    w = Window.partitionBy("c_mktsegment").orderBy(F.desc("n"), "p_brand")
    return n.select("*", F.row_number().over(w).alias("rank"), F.round(F.percent_rank().over(w), 6).alias("pct")).filter("rank <= 3")


MONTHLY = "SELECT strftime(o_orderdate, '%Y-%m') AS month, CAST(count(*) AS BIGINT) AS n FROM orders GROUP BY 1"


def _monthly(spark, sf_dir):
    return load(spark, sf_dir, "orders").groupBy(F.date_format("o_orderdate", "yyyy-MM").alias("month")).agg(F.count("*").alias("n"))


@query(f"SELECT month, n, coalesce(n - lag(n) OVER (ORDER BY month), 0) AS change, first_value(n) OVER (ORDER BY month) AS first_n FROM ({MONTHLY})")
def window_lag_support(spark, sf_dir):
    w = Window.orderBy("month")
    return _monthly(spark, sf_dir).select("month", "n", F.coalesce(F.col("n") - F.lag("n").over(w), F.lit(0)).alias("change"), F.first("n").over(w).alias("first_n"))


DAILY = "SELECT strftime(ts, '%Y-%m-%d') AS day, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1"


@query(f"SELECT day, CAST(sum(n) OVER (ORDER BY day ROWS BETWEEN 6 PRECEDING AND CURRENT ROW) AS BIGINT) AS week_n FROM ({DAILY})")
def window_rows_frame(spark, sf_dir):
    d = load(spark, sf_dir, "events").groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day")).agg(F.count("*").alias("n"))
    return d.select("day", F.sum("n").over(Window.orderBy("day").rowsBetween(-6, 0)).alias("week_n"))


@query("""SELECT event_id, CAST(count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS BIGINT) AS day_n FROM events""")
def window_range_frame(spark, sf_dir):
    e = load(spark, sf_dir, "events").withColumn("at", F.unix_micros(F.col("ts").cast("timestamp")))
    return e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("at").rangeBetween(-86_400_000_000, 0)).alias("day_n"))


@query(f"""SELECT a.item AS a, b.item AS b, CAST(count(DISTINCT a.tid) AS BIGINT) AS sup FROM {BRANDS} a JOIN {BRANDS} b ON a.tid = b.tid AND a.item < b.item
GROUP BY ALL ORDER BY sup DESC, a, b LIMIT 10""")
def topk_pairs(spark, sf_dir):
    items = _lines(spark, sf_dir).groupBy("l_orderkey").agg(F.array_sort(F.collect_set("p_brand")).alias("items"))
    first = items.select("items", F.posexplode("items").alias("p", "a")).select("a", F.explode(F.expr("slice(items, p + 2, size(items))")).alias("b"))
    return first.groupBy("a", "b").agg(F.count("*").alias("sup")).orderBy(F.desc("sup"), "a", "b").limit(10)


def _brand_keys(spark, sf_dir, where):
    return load(spark, sf_dir, "part").filter(where).select("p_brand", "p_type")


@query("SELECT p_brand, p_type FROM part WHERE p_size <= 10 INTERSECT SELECT p_brand, p_type FROM part WHERE p_size > 40")
def set_intersect(spark, sf_dir):
    return _brand_keys(spark, sf_dir, "p_size <= 10").intersect(_brand_keys(spark, sf_dir, "p_size > 40"))


@query("SELECT p_brand, p_type FROM part WHERE p_size <= 10 EXCEPT ALL SELECT p_brand, p_type FROM part WHERE p_size > 40")
def set_except(spark, sf_dir):
    return _brand_keys(spark, sf_dir, "p_size <= 10").exceptAll(_brand_keys(spark, sf_dir, "p_size > 40"))


@query("SELECT p_brand, p_type FROM part WHERE p_size <= 10 UNION ALL SELECT p_brand, p_type FROM part WHERE p_size > 40")
def set_union_all(spark, sf_dir):
    return _brand_keys(spark, sf_dir, "p_size <= 10").unionByName(_brand_keys(spark, sf_dir, "p_size > 40"))


@query("SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]{3,}')) AS term FROM documents")
def str_document_terms(spark, sf_dir):
    words = F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]{3,}"), F.lit(0)))
    return load(spark, sf_dir, "documents").select("doc_id", F.explode(words).alias("term"))


@query(f"SELECT tid, string_agg(item, '|' ORDER BY item) AS itemset FROM (SELECT DISTINCT * FROM {BRANDS}) GROUP BY tid")
def str_itemset_key(spark, sf_dir):
    return _lines(spark, sf_dir).groupBy(F.col("l_orderkey").alias("tid")).agg(F.array_join(F.array_sort(F.collect_set("p_brand")), "|").alias("itemset"))


@query(f"""SELECT month, item, CAST(count(DISTINCT tid) AS BIGINT) AS sup FROM {BRANDS} JOIN (SELECT o_orderkey, strftime(o_orderdate, '%Y-%m') AS month FROM orders) ON tid = o_orderkey GROUP BY ALL""")
def date_monthly_support(spark, sf_dir):
    o = load(spark, sf_dir, "orders").select("o_orderkey", F.date_format("o_orderdate", "yyyy-MM").alias("month"))
    f = _lines(spark, sf_dir).select("l_orderkey", F.col("p_brand").alias("item")).distinct()
    return f.join(o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("month", "item").agg(F.count("*").alias("sup"))


@query(f"SELECT a.tid AS tid, a.item || '|' || b.item AS pair FROM (SELECT DISTINCT * FROM {BRANDS}) a JOIN (SELECT DISTINCT * FROM {BRANDS}) b ON a.tid = b.tid AND a.item < b.item")
def arr_pairs(spark, sf_dir):
    b = _lines(spark, sf_dir).groupBy(F.col("l_orderkey").alias("tid")).agg(F.array_sort(F.collect_set("p_brand")).alias("items"))
    p = b.select("tid", F.explode(F.expr("flatten(transform(items, (x, i) -> transform(slice(items, i + 2, size(items)), y -> concat(x, '|', y))))")).alias("pair"))
    return p


@query(f"""SELECT tid, CAST((1 << count(DISTINCT item)) - 2 AS BIGINT) AS n_subsets FROM {BRANDS} GROUP BY tid""")
def arr_subsets(spark, sf_dir):
    """Proper subsets of each basket: listed for two to six items, counted for one and for more."""
    from upkeep.functions.itemsets import proper_subsets

    b = _lines(spark, sf_dir).groupBy(F.col("l_orderkey").alias("tid")).agg(F.array_sort(F.collect_set("p_brand")).alias("items"))
    listed = F.size(F.array_distinct(proper_subsets("items"))).cast("long")
    return b.select("tid", F.when(F.size("items").between(2, 6), listed).otherwise(F.expr("shiftleft(1L, size(items)) - 2")).alias("n_subsets"))


@query(f"SELECT tid, bool_or(item IN ('Brand#3', 'Brand#4')) AS hit FROM {BRANDS} GROUP BY tid")
def arr_overlap(spark, sf_dir):
    b = _lines(spark, sf_dir).groupBy(F.col("l_orderkey").alias("tid")).agg(F.collect_set("p_brand").alias("items"))
    return b.select("tid", F.arrays_overlap("items", F.array(F.lit("Brand#3"), F.lit("Brand#4"))).alias("hit"))


@query(f"SELECT tid, item, CAST(count(*) AS BIGINT) AS n FROM {BRANDS} GROUP BY ALL HAVING count(*) > 1")
def map_item_counts(spark, sf_dir):
    n = _lines(spark, sf_dir).groupBy(F.col("l_orderkey").alias("tid"), F.col("p_brand").alias("item")).agg(F.count("*").alias("n"))
    m = n.groupBy("tid").agg(F.map_from_entries(F.collect_list(F.struct("item", "n"))).alias("m"))
    return m.select("tid", F.explode(F.map_filter("m", lambda k, v: v > 1)).alias("item", "n"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events")
def json_props(spark, sf_dir):
    return load(spark, sf_dir, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("""SELECT bucket, CAST(count(*) AS BIGINT) AS cnt FROM (SELECT CAST((a.l_partkey * 92821 + b.l_partkey * 68917) % 4096 AS INT) AS bucket FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) a
JOIN (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey) GROUP BY bucket""")
def pair_bucket_counts(spark, sf_dir):
    from upkeep.operators.buckets import bucket_counts

    baskets = load(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.sort_array(F.collect_set(F.col("l_partkey").cast("int"))).alias("items"))
    return bucket_counts(baskets, 4096)


@query("SELECT p_brand, CAST(count(DISTINCT p_size) AS BIGINT) AS n_sizes FROM part GROUP BY p_brand")
def bit_bitmap_count(spark, sf_dir):
    p = load(spark, sf_dir, "part")
    return p.groupBy("p_brand").agg(F.bitmap_count(F.bitmap_construct_agg(F.bitmap_bit_position("p_size"))).alias("n_sizes"))


@query("""SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_orderkey = o_orderkey AND p_brand = 'Brand#5')
AND o_totalprice > (SELECT avg(o_totalprice) FROM orders)""")
def sql_exists_contains(spark, sf_dir):
    for t in ("orders", "lineitem", "part"):
        load(spark, sf_dir, t).createOrReplaceTempView(f"uk_{t}")
    return spark.sql("""WITH mean AS (SELECT avg(o_totalprice) AS m FROM uk_orders)
        SELECT o_orderkey FROM uk_orders WHERE o_totalprice > (SELECT m FROM mean)
        AND EXISTS (SELECT 1 FROM uk_lineitem JOIN uk_part ON l_partkey = p_partkey WHERE l_orderkey = o_orderkey AND p_brand = 'Brand#5')""")


@query("SELECT o_orderkey, o_custkey FROM orders WHERE (o_orderkey * 7919 + 13) % 10 = 3")
def sample_residue(spark, sf_dir):
    """A sample that every run repeats."""
    return load(spark, sf_dir, "orders").filter((F.col("o_orderkey") * 7919 + 13) % 10 == 3).select("o_orderkey", "o_custkey")


@query("SELECT user_id, date_trunc('day', ts) AS start, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY ALL")
def tumbling_counts(spark, sf_dir):
    e = load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    g = e.groupBy("user_id", F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return g.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("SELECT start, CAST(count(*) AS BIGINT) AS n FROM (SELECT unnest([time_bucket(INTERVAL 6 HOUR, ts), time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 6 HOUR]) AS start FROM events) GROUP BY start")
def sliding_counts(spark, sf_dir):
    e = load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    g = e.groupBy(F.window("ts", "12 hours", "6 hours").alias("w")).agg(F.count("*").alias("n"))
    return g.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("""SELECT user_id, min(ts) AS start, CAST(count(*) AS BIGINT) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM (
SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 4 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s""")
def session_baskets(spark, sf_dir):
    e = load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    g = e.groupBy("user_id", F.session_window("ts", "4 hours").alias("w")).agg(F.count("*").alias("n"))
    return g.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")
