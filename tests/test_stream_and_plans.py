import weakref

from pyspark.sql import functions as F

from upkeep import catalog
from upkeep.operators.counting import count_support
from upkeep.plans import workloads as w
from upkeep.plans.rules import same_itemsets
from upkeep.plans.scratch import mine
from upkeep.sources.tables import load
from upkeep.streaming.stream import Upkeep, session_stream


def test_stream_equals_batch_and_skips_replays(spark, sf_dir, tmp_path):
    baskets, items = w.view(spark, sf_dir, "order_brands")
    r = F.pmod("tid", F.lit(12))
    keeper = Upkeep(spark, str(tmp_path / "s"), items, "2/100")
    keeper.begin(baskets.filter(r < 10))
    changes = baskets.filter((r == 0) | (r == 10)).select("tid", F.when(r == 0, "delete").otherwise("insert").alias("op"), "items")
    changes.coalesce(1).write.parquet(str(tmp_path / "c"))
    stream = spark.readStream.schema("tid long, op string, items array<int>").parquet(str(tmp_path / "c"))
    assert keeper.run(stream, str(tmp_path / "k")) == 1
    want = mine(baskets.filter((r > 0) & (r <= 10)), items, "2/100")[0]
    assert same_itemsets(keeper.state(1).itemsets, want.itemsets)
    keeper.apply(changes, 0)
    assert not keeper.done(2)
    # A second batch touches what the first one inserted; tables aren't written whole in between.
    more = baskets.filter((r == 1) | (r == 10) | (r == 11)).select("tid", F.when(r == 11, "insert").otherwise("delete").alias("op"), "items")
    keeper.apply(more, 1)
    want = mine(baskets.filter((r > 1) & (r < 10) | (r == 11)), items, "2/100")[0]
    assert same_itemsets(keeper.state(2).itemsets, want.itemsets)
    assert keeper.baskets(2).count() == baskets.filter((r > 1) & (r < 10) | (r == 11)).count()
    assert not (tmp_path / "s" / "baskets" / "v=2").exists() and (tmp_path / "s" / "baskets" / "v=0").exists()


def test_late_and_repeated_events_drop(spark, tmp_path):
    from upkeep.streaming.stream import without_repeats

    def at(name, rows):
        e = spark.createDataFrame(rows, "event_id long, day int")
        e.select("event_id", F.expr("timestamp_ntz'2024-01-01 10:00:00' + make_dt_interval(day)").alias("ts")).coalesce(1).write.parquet(str(tmp_path / "e" / name))

    at("a", [(1, 0), (2, 0), (1, 0), (3, 9)])
    stream = spark.readStream.schema("event_id long, ts timestamp_ntz").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "e" / "*"))

    def run():
        q = without_repeats(stream, "1 day").writeStream.format("parquet").option("path", str(tmp_path / "o")).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
        assert q.awaitTermination(120)

    run()
    at("b", [(3, 9), (4, 9), (5, 1)])  # a repeat, a new one, and one that is eight days late
    run()
    assert sorted(x["event_id"] for x in spark.read.parquet(str(tmp_path / "o")).collect()) == [1, 2, 3, 4]


def test_pairs_of_long_levels_are_made_in_blocks(spark, monkeypatch):
    from upkeep.operators import candidates

    level = spark.createDataFrame([([i], i, 50 - i) for i in range(40)], "items array<int>, d_plus long, d_minus long")
    want = {(tuple(x["items"]), x["b_plus"], x["b_minus"]) for x in candidates.extend_candidates(level, 2).collect()}
    monkeypatch.setattr(candidates, "BROADCAST_LEVEL", 10)
    blocks = candidates.extend_candidates(level, 2)
    assert {(tuple(x["items"]), x["b_plus"], x["b_minus"]) for x in blocks.collect()} == want and len(want) == 780
    assert "NestedLoop" not in plan_of(blocks) and "Cartesian" not in plan_of(blocks)


def test_session_stream_equals_its_batch_twin(spark, sf_dir, tmp_path):
    e = load(spark, sf_dir, "events")
    e.coalesce(1).write.parquet(str(tmp_path / "e"))
    stream = spark.readStream.schema(e.schema).parquet(str(tmp_path / "e"))
    q = session_stream(stream).writeStream.format("memory").queryName("sessions").outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = {(r["user_id"], r["n"], tuple(sorted(r["items"]))) for r in spark.table("sessions").collect()}
    assert got == {(r["user_id"], r["n"], tuple(sorted(r["items"]))) for r in session_stream(e).collect()}


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_scans_read_what_they_need(spark, sf_dir):
    plan = plan_of(catalog.QUERIES["scan_pruned"](spark, sf_dir))
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThanOrEqual(l_quantity,45.0)]" in plan and "ReadSchema: struct<l_orderkey:bigint,l_partkey:bigint,l_quantity:double>" in plan


def test_counting_shuffles_no_baskets(spark, sf_dir):
    baskets, _ = w.view(spark, sf_dir, "order_brands")
    sets = spark.createDataFrame([([0, 1],), ([1, 2],)], "items array<int>")
    plan = plan_of(count_support(baskets, sets, 2, "prefix"))
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan and "Python" not in plan and "ReadSchema: struct<items:array<int>>" in plan


def test_ledger_shapes(spark, sf_dir):
    ledgers = {x.method: x for x in w.all_ledgers(spark, sf_dir)}
    plain, hashed, ours, both = (ledgers[m] for m in w.METHODS)
    assert ours.total("unchanged") < plain.total("updated") and both.total("unchanged") <= ours.total("unchanged") and hashed.total("updated") <= plain.total("updated")
    assert ours.cost() < plain.cost()


def test_every_sql_has_its_query():
    assert set(catalog.SQL) <= set(catalog.QUERIES)


def test_table_function_runs_on_every_order(spark, sf_dir):
    f = load(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").cast("int").alias("p")).distinct()
    want = f.withColumnRenamed("p", "a").join(f.withColumnRenamed("p", "b"), "l_orderkey").filter("a < b")
    got = catalog.QUERIES["udtf_subsets"](spark, sf_dir)
    assert {tuple(r) for r in got.collect()} == {tuple(r) for r in want.collect()} and got.filter("l_orderkey >= 300").count()


def test_window_moves_to_the_last_day(spark, tmp_path):
    rows = [(d * 10 + u, u, d, ("view", "buy", "click")[(d // 7 + u) % 3], f'{{"k": {10 * (d % 3)}}}') for d in range(14) for u in range(4)]
    e = spark.createDataFrame(rows, "event_id long, user_id long, d int, event_type string, props string")
    e = e.withColumn("ts", F.expr("timestamp_ntz'2024-01-01 10:00:00' + make_dt_interval(d)"))
    e.select("event_id", "ts", "user_id", "event_type", F.lit(1.0).alias("value"), "props").write.parquet(str(tmp_path / "events.parquet"))
    baskets, items = w.view(spark, str(tmp_path), "user_day_events")
    last = baskets.agg(F.max(F.pmod("tid", F.lit(100_000)))).first()[0]
    want = w.spelt(spark, str(tmp_path), "user_day_events", mine(baskets.filter(F.pmod("tid", F.lit(100_000)) > last - 7), items, "5/100")[0])
    got = w.window_upkeep(spark, str(tmp_path))
    assert got.count() and {tuple(r) for r in got.collect()} == {tuple(r) for r in want.collect()}


def test_subsets_of_all_baskets(spark, sf_dir):
    f = load(spark, sf_dir, "lineitem").join(load(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey"))
    want = {r["l_orderkey"]: 2 ** r["n"] - 2 for r in f.groupBy("l_orderkey").agg(F.count_distinct("p_brand").alias("n")).collect()}
    got = {r["tid"]: r["n_subsets"] for r in catalog.QUERIES["arr_subsets"](spark, sf_dir).collect()}
    assert got == want and min(got.values()) == 0 and max(got.values()) > 62


def records_by_stage(spark):
    """Input records of the tasks of each stage, by its number."""
    sc = spark.sparkContext
    found = sc._jsc.sc().statusStore().stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), sc._jvm.java.util.ArrayList())
    stages = [found.apply(i) for i in range(found.size())]
    return {x.stageId(): x.inputRecords() for x in stages}


def test_scale_up_seconds_reads_the_tables_after_scale_up(spark, sf_dir, monkeypatch):
    monkeypatch.setattr(w, "_made", weakref.WeakKeyDictionary())  # what other tests have made is left alone
    monkeypatch.setattr(w, "SHARES", (1,))
    assert w.scale_up(spark, sf_dir).count() == 4
    rows = sum(load(spark, sf_dir, t).count() for t in ("part", "orders", "lineitem"))
    last = max(records_by_stage(spark))
    got = w.scale_up_seconds(spark, sf_dir).collect()
    assert sum(n for k, n in records_by_stage(spark).items() if k > last) >= rows
    assert [(x["share"], x["method"]) for x in got] == [(1, m) for m in w.METHODS] and all(x["seconds"] > 0 for x in got)
