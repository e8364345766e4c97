"""Large groups of near copies: exact result, and joins that don't grow with the square of a group."""

import random

from upkeep.llm import setsketch
from upkeep.llm.components import components  # noqa: F401  (the module under test uses it)


def variants(n, lengths, edits, seed=3):
    """n texts made from one by replacing words: those with many edits are linked with nothing."""
    rng = random.Random(seed)
    base = [f"w{rng.randrange(10**6)}" for _ in range(lengths)]
    out = []
    for i in range(n):
        words = list(base)
        for at in rng.sample(range(lengths), edits(i)):
            words[at] = f"v{rng.randrange(200 if i % 2 else 10**6)}"
        out.append((i, " ".join(words)))
    return out


def exact(rows, words, percent):
    sets = [{" ".join(t.split()[k : k + words]) for k in range(len(t.split()) - words + 1)} for _, t in rows]
    low = list(range(len(rows)))
    for i, a in enumerate(sets):
        for j in range(i):
            both = len(a & sets[j])
            if 100 * both >= percent * (len(a) + len(sets[j]) - both):
                x, y = low[i], low[j]
                low = [min(x, y) if v in (x, y) else v for v in low]
    return dict(enumerate(low))


def join_rows(spark, since):
    """The most rows any join made, over the SQL executions from number ``since`` on."""
    store, most = spark._jsparkSession.sharedState().statusStore(), 0
    runs = store.executionsList()
    for k in range(runs.size()):
        number = runs.apply(k).executionId()
        if number < since:
            continue
        values, nodes = store.executionMetrics(number), store.planGraph(number).allNodes()
        for i in range(nodes.size()):
            node = nodes.apply(i)
            if "Join" in node.name():
                for m in (node.metrics().apply(j) for j in range(node.metrics().size())):
                    if m.name() == "number of output rows" and values.contains(m.accumulatorId()):
                        most = max(most, int(values.apply(m.accumulatorId()).replace(",", "")))
    return most


def last_run(spark):
    runs = spark._jsparkSession.sharedState().statusStore().executionsList()
    return max((runs.apply(k).executionId() for k in range(runs.size())), default=-1) + 1


def test_a_group_of_near_copies_is_exact(spark):
    rows = variants(260, 120, lambda i: i % 13)
    found = setsketch.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), words=4)
    got = {r["doc_id"]: r["component_id"] for r in found.collect()}
    assert got == exact(rows, 4, 80) and 1 < len(set(got.values())) < 200


def test_unlinked_near_copies_dont_meet_pairwise(spark):
    rows = variants(2000, 150, lambda i: 5 + i % 7)
    since = last_run(spark)
    found = setsketch.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), words=4)
    alone = sum(r["kept"] for r in found.collect())
    assert alone > 1000
    # Of the texts' 294,000 shingles and 128,000 band values, no join makes a small multiple; all pairs are 2,000,000.
    assert join_rows(spark, since) < 600_000
