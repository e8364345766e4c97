import pytest

from upkeep.plans.deletions import maintain_deletions
from upkeep.plans.general import maintain, maintain_basic
from upkeep.plans.scratch import mine
from upkeep.sources import golden


def found(state):
    return {"".join(golden.NAMES[i] for i in r["items"]): r["sup"] for r in state.itemsets.collect()}


OLD = {"A": 3, "B": 3, "C": 2, "D": 3, "AB": 2}
DELETED = {"A": 2, "B": 2, "C": 2, "D": 3, "AB": 1, "AC": 1, "AD": 1, "BC": 1, "BD": 1, "CD": 1, "ABC": 1}
GENERAL = {"A": 2, "B": 2, "C": 3, "D": 4, "CD": 2}


@pytest.fixture(scope="module")
def old(spark):
    return mine(golden.rows(spark, 1, 2, 3, 4, 5), golden.items(spark), "1/4", pair_buckets=16)[0]


def test_first_state(old):
    assert found(old) == OLD and old.n == 5


@pytest.mark.parametrize("screen", [False, True])
def test_deletion(spark, old, screen):
    new, ledger = maintain_deletions(old, golden.delta(spark, "deletion"), screen=screen)
    assert found(new) == DELETED and new.n == 4
    assert ledger.levels("unchanged") == [0, 5, 4]
    assert ledger.levels("deleted") == ([5, 1, 0] if screen else [5, 6, 4])


@pytest.mark.parametrize("kind,want,levels", [("deletion", DELETED, [0, 5, 4]), ("general", GENERAL, [0, 1])])
def test_two_sided(spark, old, kind, want, levels):
    assert found(maintain(old, golden.delta(spark, kind), plan="ahead")[0]) == want
    new, ledger = maintain(old, golden.delta(spark, kind), plan="levels")  # the trace is that of the published steps
    assert found(new) == want
    assert ledger.levels("unchanged") == levels
    if kind == "general":
        assert ledger.levels("deleted") == [5, 2] and ledger.scans()["unchanged"] == 1
    assert found(maintain_basic(old, golden.delta(spark, kind))[0]) == want
    assert found(maintain(old, golden.delta(spark, kind), pair_buckets=16)[0]) == want
    assert found(maintain(old, golden.delta(spark, kind), pair_buckets=7, bucket_source="rebuild")[0]) == want


@pytest.mark.parametrize("kind,want,levels", [("deletion", DELETED, [5, 6, 4]), ("general", GENERAL, [5, 6])])
def test_from_scratch(spark, kind, want, levels):
    state, ledger = mine(golden.delta(spark, kind).after, golden.items(spark), "1/4")
    assert found(state) == want and ledger.levels("updated") == levels
