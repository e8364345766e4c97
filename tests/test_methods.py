"""The maintainers against brute force on small random databases, with boundary and special cases."""

import random
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from upkeep.functions.support import Support
from upkeep.operators.candidates import extend_candidates
from upkeep.operators.counting import STRATEGIES, count_support
from upkeep.plans import ahead
from upkeep.plans.deletions import maintain_deletions
from upkeep.plans.general import maintain, maintain_insertions
from upkeep.plans.rules import derive_rules, diff_itemsets, same_itemsets
from upkeep.plans.scratch import brute_force, mine
from upkeep.plans.state import State
from upkeep.sources import delta as dl
from upkeep.sources.generator import baskets as generated
from upkeep.sources.generator import generate, parse_setting, patterns


def table(spark, rows):
    return spark.createDataFrame([(t, sorted(i)) for t, i in rows.items()], "tid long, items array<int>")


def dictionary(spark, n):
    return spark.createDataFrame([(i, chr(97 + i)) for i in range(n)], "code int, item string")


def plain(rows, s):
    """Large sets by listing all."""
    n, cut = len(rows), Support.of(s).at_least(len(rows))
    counts = {}
    for items in rows.values():
        for k in range(1, len(items) + 1):
            for x in combinations(sorted(items), k):
                counts[x] = counts.get(x, 0) + 1
    return {x: c for x, c in counts.items() if n and c >= cut}


def found(state):
    return {tuple(r["items"]): r["sup"] for r in state.itemsets.collect()}


def test_support_is_exact():
    s = Support.of("7/100")
    assert s.at_least(100) == 7 and 0.07 * 100 > 7
    assert (s.at_least(-100), s.at_most(-1), s.at_least(-1), s.below(100), s.at_most(99)) == (-7, -1, 0, 6, 6)
    with pytest.raises(TypeError):
        Support.of(0.07)
    with pytest.raises(ValueError):
        Support(0, 1)


CASES = [(seed, minus, plus) for seed, (minus, plus) in enumerate([(8, 2), (2, 8), (5, 5), (9, 0), (0, 9)])]


@pytest.mark.parametrize("seed,minus,plus", CASES)
def test_random_updates(spark, seed, minus, plus):
    r = random.Random(seed)
    rows = {t: set(r.sample(range(7), r.randint(0, 5))) for t in range(30 + plus)}
    old = {t: i for t, i in rows.items() if t < 30}
    gone = {t: i for t, i in old.items() if t < minus}
    kept = {t: i for t, i in old.items() if t >= minus}
    fresh = {t: i for t, i in rows.items() if t >= 30}
    s, items = ("1/5", "1/3", "3/10", "1/4", "1/6")[seed], dictionary(spark, 7)
    delta = dl.Delta.of(table(spark, gone), table(spark, kept), table(spark, fresh))
    state, _ = mine(delta.before, items, s, pair_buckets=7)
    assert found(state) == plain(old, s)
    want = plain(kept | fresh, s)
    runs = {"auto": {"plan": "levels"}, "ahead": {"plan": "ahead"}, "ahead, hashed": {"plan": "ahead", "pair_buckets": 7}, "basic": {"bounds": False}, "always": {"reserve": "always"}, "fused": {"fused_deltas": True}, "hashed": {"pair_buckets": 7, "plan": "levels"}, "one bucket": {"pair_buckets": 1, "bucket_source": "rebuild"}}
    for name, options in runs.items():
        new, ledger = maintain(state, delta, **options)
        assert found(new) == want, name
        if name == "auto":
            assert not [x for x in ledger.pruned if x[2] == "reserved"]
        if name == "ahead":
            assert ledger.passes["unchanged"] <= max(1, len({x[1] for x in ledger.rows})) if kept and "unchanged" in ledger.passes else True
    if plus >= minus:
        assert found(maintain(state, delta, candidates_from_plus=True)[0]) == want
    if not plus:
        for screen in (True, False):
            assert found(maintain_deletions(state, delta, screen=screen)[0]) == want
    if not minus:
        assert found(maintain_insertions(state, delta)[0]) == want


def test_boundary_with_nothing_before(spark):
    rows = {1: {0}, 2: {1}, 3: {0, 1}, 4: {2}}
    none, items = table(spark, {0: {0}}).limit(0), dictionary(spark, 3)
    for plan in ("levels", "ahead"):
        new, _ = maintain(State.empty(spark, "1/2", items), dl.Delta.of(none, none, table(spark, rows)), plan=plan)
        assert found(new) == {(0,): 2, (1,): 2}


def test_too_many_sets_go_by_levels(spark, monkeypatch):
    rows, items = {t: {t % 3, 3 + t % 2} for t in range(20)}, dictionary(spark, 5)
    delta = dl.Delta.of(*(table(spark, {t: i for t, i in rows.items() if lo <= t < hi}) for lo, hi in ((0, 4), (4, 15), (15, 20))))
    state, _ = mine(delta.before, items, "1/4")
    fast, ledger = maintain(state, delta)
    assert ledger.passes
    monkeypatch.setattr(ahead, "LOCAL_SETS", 4)
    slow, ledger = maintain(state, delta)
    assert not ledger.passes and found(slow) == found(fast) == plain({t: i for t, i in rows.items() if t >= 4}, "1/4")


def test_all_deleted_and_nothing_changed(spark):
    rows, items = {1: {0, 1}, 2: {0}}, dictionary(spark, 2)
    b = table(spark, rows)
    state, _ = mine(b, items, "1/2")
    none = b.limit(0)
    assert found(maintain(state, dl.Delta.of(b, none, none))[0]) == {} == found(maintain_deletions(state, dl.Delta.of(b, none, none))[0])
    assert maintain(state, dl.Delta.of(none, b, none))[0] is state
    with pytest.raises(ValueError):
        state.at_support("1/3")
    assert found(state.at_support("1/1")) == {(0,): 2}
    with pytest.raises(ValueError):
        dl.validate(dl.Delta.of(table(spark, {7: {0}}), b, none), b)


def test_counting_strategies_agree(spark):
    r = random.Random(3)
    b = table(spark, {t: set(r.sample(range(9), r.randint(0, 6))) for t in range(300)})
    sets = spark.createDataFrame([(list(x),) for x in combinations(range(9), 3)][:40], "items array<int>")
    all_ = [{tuple(x["items"]): x["cnt"] for x in count_support(b, sets, 3, how).collect()} for how in STRATEGIES]
    assert all(x == all_[0] for x in all_) and len(all_[0]) == 40


def test_bounds_hold(spark):
    level = spark.createDataFrame([([a, b], a + b, 10 - a) for a, b in combinations(range(4), 2)], "items array<int>, d_plus long, d_minus long")
    got = {tuple(r["items"]): (r["b_plus"], r["b_minus"]) for r in extend_candidates(level, 3).collect()}
    assert got == {x: (min(a + b for a, b in combinations(x, 2)), min(10 - a for a, b in combinations(x, 2))) for x in combinations(range(4), 3)}


def test_rules_and_changes(spark):
    b, items = table(spark, {1: {0, 1}, 2: {0, 1}, 3: {0}, 4: {1, 2}}), dictionary(spark, 3)
    state, _ = mine(b, items, "1/2")
    rules = {(tuple(r["body"]), tuple(r["head"])): r["confidence"] for r in derive_rules(state.itemsets, "2/3").collect()}
    assert rules == {((0,), (1,)): 2 / 3, ((1,), (0,)): 2 / 3}
    assert not derive_rules(state.itemsets, "67/100").count()
    other = mine(b.filter("tid < 4"), items, "1/1")[0]
    status = {tuple(r["items"]): r["status"] for r in diff_itemsets(state.itemsets, other.itemsets).collect()}
    assert status == {(0,): "unchanged", (1,): "obsolete", (0, 1): "obsolete"}
    assert same_itemsets(state.itemsets, brute_force(b, "1/2", 3))


def test_state_is_kept(spark, tmp_path):
    b, items = table(spark, {1: {0, 1}, 2: {0, 1}, 3: {0}}), dictionary(spark, 2)
    state, _ = mine(b, items, "1/2", pair_buckets=5)
    state.save(str(tmp_path), 1)
    back = State.load(spark, str(tmp_path), 1)
    assert (back.n, back.support, back.n_buckets) == (3, Support(1, 2), 5) and same_itemsets(back.itemsets, state.itemsets)
    with pytest.raises(Exception):
        state.save(str(tmp_path), 1)


def test_deltas(spark):
    b = table(spark, {t: {t % 3} for t in range(40)})
    after = table(spark, {t: {t % 3} if t % 10 else {2} for t in range(5, 45)})
    d = dl.delta_from_updates(b, after)
    assert {r["tid"] for r in d.minus.collect()} == {0, 1, 2, 3, 4, 10, 30} and {r["tid"] for r in d.plus.collect()} == {10, 30, 40, 41, 42, 43, 44}
    assert not d.after.exceptAll(after).count()
    same = dl.compact(dl.Delta.of(b.filter("tid < 3"), b.filter("tid >= 3"), b.filter("tid < 2")))
    assert (same.n_minus, same.n_plus) == (1, 0)


def test_generator(spark):
    assert parse_setting("T10.I4.D100-5+5").minus == 5
    with pytest.raises(ValueError):
        generate(spark, "T5.I2.D1", n_patterns=10, p=3, q=3)
    listed = [(k, *x) for k, x in enumerate(patterns(30, 50, 3, seed=2))]
    one = generated(spark, 0, 500, 6, listed, seed=9)
    two = generated(spark.newSession(), 0, 500, 6, listed, seed=9).repartition(7)
    assert not one.exceptAll(two).count() and one.count() == 500
    own = [(k, [40 + k % 3], 1 / 3, 0.0) for k in range(3)]
    assert {i for r in generated(spark, 0, 100, 4, own, seed=1).collect() for i in r["items"]} <= {40, 41, 42}
    assert 2 < one.agg(F.avg(F.size("items"))).first()[0] < 8
