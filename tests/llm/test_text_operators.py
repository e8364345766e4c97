"""Each text operator against a plain version, on a small table with nulls, empty and long texts, ties and repeated rows."""

import collections
import hashlib
import math
import struct

from upkeep import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from upkeep.llm import bpe_codec, host_quality, line_dedup, lm_scoring, mixing, passages, setsketch, token_counts, toxicity
from upkeep.llm.components import components

WORDS = "the quick brown fox jumps over a lazy dog while seven wizards quietly boil eleven odd jugs of grape juice for their king".split()
LONG = " ".join(WORDS[(i * 7 + i // 5) % len(WORDS)] + ("x" * (i % 4)) for i in range(400))
TEXTS = [
    None, "", "   \n\t ", "one two", LONG, LONG, LONG.replace("seven", "eight", 2), LONG + " tail words here", "İstanbul ΣΑΣ <|endoftext|> naïve é 😀",
    "First line of several words that repeats itself here\n" + LONG[:300], "First line of several words that repeats itself here\nOther text then",
    "First line of several words that mirrors itself here\nmore", "a" * 5000, "\n".join(["same line again and again today"] * 6),
    "### *** $$$ " * 30, " ".join(WORDS * 3), "x\x1cy z\x85w",
]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, ("a", "b", None)[i % 3], i, "clash") for i, t in enumerate(TEXTS)]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, rep long, node string").repartition(3)


@pytest.fixture(scope="module")
def empty(docs):
    return docs.limit(0)


def words(t):
    return (t or "").encode().split()


def rows(df, key="doc_id"):
    return {r[key]: r for r in df.collect()}


def test_encoding_is_the_library_s(docs, empty):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    t = Tokenizer.from_file(path)
    for r in bpe_codec.encode(docs, path).collect():
        ids = t.encode(TEXTS[r["doc_id"]] or "", add_special_tokens=False).ids
        assert list(struct.unpack(f"<{len(r['ids']) // 4}I", bytes(r["ids"]))) == ids and r["n_tokens"] == len(ids)
        assert r["decoded"] == t.decode(ids, skip_special_tokens=False)
    assert not bpe_codec.encode(empty, path).count()


def test_decode_is_a_round_trip():
    codec = bpe_codec.WordCodec(open(_tokenizer_assets.path("word_bpe_49k.json"), "rb").read())
    assert codec.decode(codec.encode("Some plain words, and 42 more!")).replace("</w>", "").replace(" ", "") == "someplainwords,and42more!"


def test_counts_are_the_library_s(docs, empty):
    import sentencepiece

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    s = sentencepiece.SentencePieceProcessor(model_file=path)
    for r in token_counts.count_tokens(docs, path, limit=100).collect():
        n = len(s.encode(TEXTS[r["doc_id"]] or ""))
        assert (r["n_tokens"], r["over_limit"], r["n_bytes"]) == (n, n > 100, len((TEXTS[r["doc_id"]] or "").encode()))
    assert not token_counts.count_tokens(empty, path).count()


def test_quality_measures(docs, empty):
    got = rows(host_quality.judge(docs))
    for i, t in enumerate(TEXTS):
        w = words(t)
        seen = collections.Counter(tuple(w[k : k + 8]) for k in range(len(w) - 7))
        covered = {p for k in range(len(w) - 7) if seen[tuple(w[k : k + 8])] > 1 for p in range(k, k + 8)}
        lines = [x for x in (t or "").split("\n") if x.encode().split()]
        r = got[i]
        assert (r["n_words"], r["n_repeat_words"], r["n_dup_lines"]) == (len(w), len(covered), len(lines) - len(set(lines)))
        assert r["word_chars"] == sum(len(x.decode()) for x in w) and r["n_symbols"] == sum(c in "#*$%&|<>" for c in t or "")
        assert r["base_failed"] == (len(w) < 20 or 100 * len(covered) > 30 * len(w)) and not (r["kept"] and r["base_failed"])
    kept = {i for i, r in got.items() if r["kept"]}
    assert {r["doc_id"] for r in host_quality.keep_good(docs).collect()} == kept
    assert host_quality.keep_good(docs).columns == docs.columns and not host_quality.judge(empty).count()


def test_pivot_index_in_dense_groups(spark):
    """Thousands of links, many of them near the threshold, and a group that holds a third of all vectors."""
    import numpy as np

    from upkeep.llm.pivot_index import _retrieved, near_vectors

    rng = np.random.default_rng(8)
    base = rng.normal(size=(200, 32))
    x = np.concatenate([base, base[0] + rng.normal(scale=0.21, size=(400, 32)), base[rng.integers(1, 60, 600)] + rng.normal(scale=0.2, size=(600, 32))])
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    close = u @ u.T >= 0.95
    np.fill_diagonal(close, False)
    got = rows(near_vectors(df), "vec_id")
    assert close.sum() > 20_000 and ((u @ u.T)[close] < 0.96).mean() > 0.05
    assert sum(r["n_links"] for r in got.values()) >= 0.9 * close.sum() and all(got[i]["n_links"] <= close[i].sum() for i in got)
    # Retrieval goes by counts of shared pivots alone, each pair in one list.
    p = np.array([[1, 2, 3], [2, 3, 4], [4, 5, 6], [3, 2, 9]])
    lists = {q: {(i, j) for i, j in zip(*(z.tolist() for z in _retrieved(p, p, q, 2))) if i < j} for q in (2, 3, 4)}
    assert lists == {2: {(0, 1), (0, 3), (1, 3)}, 3: set(), 4: set()}


def test_mix(docs, empty):
    got = rows(mixing.plan_mix(docs))
    sizes = collections.Counter()
    for i, t in enumerate(TEXTS):
        assert got[i]["size"] == len(words(t))
        sizes[("a", "b", None)[i % 3]] += len(words(t))
    # Shares by weight, the excess handed on until none is above three times its size.
    weights, cap = {"a": 5, "b": 2, None: 1}, {s: 3 * n for s, n in sizes.items()}
    target, open_, left = {}, set(sizes), float(sum(sizes.values()))
    while open_:
        level = left / sum(weights[s] for s in open_)
        full = {s for s in open_ if level * weights[s] > cap[s]}
        for s in full or open_:
            target[s] = cap[s] if full else level * weights[s]
        left -= sum(cap[s] for s in full)
        open_ = open_ - full if full else set()
    for i, r in got.items():
        s = ("a", "b", None)[i % 3]
        assert r["source_size"] == sizes[s] and abs(r["target"] - target[s]) < 1e-6 and 0 <= r["copies"] <= 3
    for s in sizes:
        taken = sum(r["copies"] * r["size"] for i, r in got.items() if ("a", "b", None)[i % 3] == s)
        assert abs(taken - target[s]) <= max(len(words(t)) for t in TEXTS)
    # Repeated and null ids, and columns that the operators name themselves.
    own = ("size long, copies long, source_size long, target double, host long, host_strict boolean, host_rate double, host_docs long, host_failed long, kept boolean, base_failed boolean, "
        "component_id long, n_shingles long, digest string, item long, comp long, doc long, line long, near boolean, gone boolean, n long, w long, h long, a long, b long")  # fmt: skip
    few = [(1, "a b c d", "x"), (2, "a b", "x"), (2, "c d e f g", "x"), (None, "q", "y"), (None, "q r s t u v w", "y"), (5, LONG, None)]
    clash = docs.sparkSession.createDataFrame([(*r, *([None] * (own.count(",") + 1))) for r in few], f"doc_id long, text string, source string, {own}")
    planned = sorted((str(r["doc_id"]), r["size"], r["copies"]) for r in mixing.plan_mix(clash).collect())
    taken = mixing.take_mix(clash)
    assert taken.columns == clash.columns and collections.Counter((str(r["doc_id"]), len(words(r["text"]))) for r in taken.collect()) == collections.Counter({(i, n): c for i, n, c in planned if c})
    for stage in (host_quality.keep_good, line_dedup.drop_lines, setsketch.drop_near_duplicates):
        out = stage(clash)
        assert out.columns == clash.columns and out.count() <= 6, stage
    assert mixing.take_mix(docs).count() == sum(r["copies"] if r["size"] else 1 for r in got.values())
    assert not mixing.plan_mix(empty).count()


def test_line_dedup(docs, empty):
    got = rows(line_dedup.report(docs))
    assert got[10]["gone"] == [0] and got[10]["n_equal"] == 1
    assert got[11]["gone"] == [0] and got[11]["n_near"] == 1
    assert got[13]["gone"] == [1, 2, 3, 4, 5] and got[0]["n_lines"] == 0 and got[5]["n_equal"] == 1
    left = rows(line_dedup.drop_lines(docs))
    assert left[10]["text"] == "Other text then" and 5 not in left and left[0]["text"] is None and left[2]["text"] == TEXTS[2]
    assert not line_dedup.report(empty).count()


def test_short_lines_repeat_too(spark):
    texts = ["All rights reserved.\nHome\nfirst of its kind", "Home\nAll  rights reserved.\n\nother words", " Home ", "all rights reserved."]
    got = rows(line_dedup.report(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")))
    assert [got[i]["gone"] for i in range(4)] == [[], [0, 1], [0], []] and got[1]["n_equal"] == 2


def test_one_edit(spark):
    cases = [("a b c", "a b c", True), ("a b c", "a x c", True), ("a b c", "a c", True), ("a b c", "x a b c", True), ("a b c", "b a c", False), ("a b c d", "a d", False), ("a a a", "a a", True)]
    df = spark.createDataFrame([(x.split(), y.split(), z) for x, y, z in cases], "a array<string>, b array<string>, z boolean")
    assert all(r["z"] == r["got"] for r in df.withColumn("got", line_dedup.one_edit("a", "b")).collect())


def test_near_duplicates(docs, empty):
    def shingles(t):
        w = (t or "").encode().lower().split() if (t or "").isascii() else words("".join(c.lower() if c.isascii() else c for c in t))
        return {tuple(w[k : k + 4]) for k in range(max(1, len(w) - 3))} if w else set()

    sets = [shingles(t) for t in TEXTS]
    low = list(range(len(TEXTS)))
    for _ in TEXTS:
        for a, x in enumerate(sets):
            for b, y in enumerate(sets):
                if x and y and 100 * len(x & y) >= 80 * len(x | y):
                    low[a] = low[b] = min(low[a], low[b])
    got = rows(setsketch.near_duplicates(docs, words=4))
    assert {i: (r["n_shingles"], r["component_id"], r["kept"]) for i, r in got.items()} == {i: (len(s), low[i], low[i] == i) for i, s in enumerate(sets)}
    assert {r["doc_id"] for r in setsketch.drop_near_duplicates(docs, words=4).collect()} == set(low)
    assert not setsketch.near_duplicates(empty, words=4).count()


def test_likelihood_follows_similarity():
    import numpy as np

    rng = np.random.default_rng(1)
    for share in (0.3, 0.8):
        common = rng.integers(0, 2**63, int(1000 * share), dtype=np.uint64)
        a, b = (np.concatenate([common, rng.integers(0, 2**63, 1000 - len(common), dtype=np.uint64)]) for _ in "ab")
        x, y = setsketch.sketch(a), setsketch.sketch(b)
        more, less = np.array([(x > y).sum()]), np.array([(x < y).sum()])
        j = setsketch.likely_similarity(len(x) - more - less, more, less, np.array([1000.0]), np.array([1000.0]))[0]
        assert abs(j - len(common) / (2000 - len(common))) < 0.08
    merged = np.maximum(setsketch.sketch(a), setsketch.sketch(b))
    assert (merged == setsketch.sketch(np.union1d(a, b))).all()


def test_components(spark):
    links = spark.createDataFrame([(1, 2), (3, 2), (9, 8), (8, 7), (5, 5), (20, 3), (2, 1)] + [(100, i) for i in range(101, 160)], "a long, b long")
    got = {r["node"]: r["component"] for r in components(links).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 20: 1, 7: 7, 8: 7, 9: 7} | {i: 100 for i in range(100, 160)}
    assert not components(links.limit(0)).count()


def test_repeated_bytes(spark, docs, empty):
    seen, want = set(), {}
    for i, t in enumerate(TEXTS):
        b = (t or "").encode()
        gone = set()
        for p in range(len(b) - 99):
            w = b[p : p + 100]
            if w in seen:
                gone |= set(range(p, p + 100))
            seen.add(w)
        kept = bytes(c for p, c in enumerate(b) if p not in gone)
        runs = sum(p - 1 not in gone for p in gone)
        want[i] = (len(b), len(gone), runs, hashlib.sha256(kept).hexdigest())
    got = rows(passages.without_repeats(docs))
    assert {i: (r["n_bytes"], r["n_removed"], r["n_spans"], hashlib.sha256(bytes(r["kept"])).hexdigest()) for i, r in got.items()} == want
    assert not passages.without_repeats(empty).count()


def test_units_cover_every_window():
    import numpy as np

    data = np.frombuffer((LONG * 2).encode(), np.uint8)
    text_of = np.repeat([0, 1], [len(LONG), len(data) - len(LONG)])
    start, windows, anchor, _ = passages.units(data, text_of)
    covered = [p for s, n in zip(start, windows) for p in range(s, s + n)]
    assert covered == [p for p in range(len(data) - 99) if text_of[p] == text_of[p + 99]]
    assert all(s + n - 1 <= a and a + passages.ANCHOR <= s + passages.DEPTH for s, n, a in zip(start, windows, anchor))


def test_toxicity_grammar(spark, docs, empty):
    reader = toxicity.Reader({"oaf": 4.0, "vile*": 3.0})
    plain, aimed, denied, said, apart = (reader.features(t)[0] for t in ("What an oaf came.", "You are an oaf.", "He is not an oaf.", "She said oaf.", "You. An oaf."))
    assert aimed > plain > denied and said < plain and apart == plain
    assert reader.features("Kill you")[0] > reader.features("Kill time")[0] == 0
    assert reader.features("vilest vileness")[2] > reader.features("vile deeds")[2] == 0.0
    labelled = [(1000 + i, ("oaf and dolt " if i % 2 else "calm and mild ") + " ".join(WORDS[i % 20 :]), i % 2) for i in range(80)]
    train = spark.createDataFrame(labelled, "doc_id long, text string, toxic int")
    model = toxicity.learn(train.select("doc_id", "text"), train.select("doc_id", "toxic"))
    assert {"oaf", "dolt"} <= set(model.lexicon) and "calm" not in model.lexicon
    got = rows(toxicity.score(docs.unionByName(train.select("doc_id", "text"), allowMissingColumns=True), model))
    assert all(got[1000 + i]["predicted"] == i % 2 for i in range(80)) and all(0 <= r["score"] <= 1 for r in got.values()) and got[0]["score"] == got[1]["score"]
    # Fewer labels still teach; a text of both kinds of words goes by its clauses.
    few = toxicity.learn(train.select("doc_id", "text"), train.filter("doc_id < 1040").select("doc_id", "toxic"))
    assert {"oaf", "dolt"} <= set(few.lexicon)
    none = toxicity.learn(docs, train.limit(0).select("doc_id", "toxic"))
    assert not none.lexicon and not toxicity.score(empty, model).count()


def plain_clause(words, lexicon):
    """A clause's weight by looking back and forth from each match, without machines."""
    weight = lambda w: max([lexicon.get(w, 0.0), *(lexicon.get(w[:k] + "*", 0.0) for k in toxicity.STEMS if len(w) > k)])
    is_ = lambda w, group: not weight(w) and w in group
    total = 0.0
    last_target_for_wait = None
    for i, w in enumerate(words):
        denied = any(is_(x, toxicity.NEGATIONS) for x in words[max(0, i - toxicity.NEAR) : i])
        aimed, said = any(is_(x, toxicity.TARGETS) for x in words[:i]), any(is_(x, toxicity.REPORTS) for x in words[:i])
        factor = (toxicity.NEGATION_LOWERS if denied else 1.0) * (toxicity.REPORT_LOWERS if said else 1.0)
        if weight(w):
            total += weight(w) * factor * (toxicity.TARGET_RAISES if aimed else 1.0)
        elif is_(w, toxicity.THREATS):
            if aimed:
                total += toxicity.THREAT * factor
            elif last_target_for_wait is None and any(is_(x, toxicity.TARGETS) for x in words[i + 1 :]):
                total += toxicity.THREAT
                last_target_for_wait = i
    return total


def test_toxicity_grammar_against_a_plain_one():
    import random

    lexicon, r = {"oaf": 4.0, "vile*": 3.0}, random.Random(4)
    some = ["oaf", "vileness", "you", "him", "not", "never", "said", "kill", "burn", "a", "calm", "day", "and"]
    reader = toxicity.Reader(lexicon)
    for _ in range(400):
        words_ = [r.choice(some) for _ in range(r.randint(1, 12))]
        assert abs(reader.features(" ".join(words_))[0] - math.log1p(plain_clause(words_, lexicon))) < 1e-9, words_
    for group in ("TARGETS", "NEGATIONS", "REPORTS"):  # each part changes scores
        word = {"TARGETS": "you", "NEGATIONS": "not", "REPORTS": "said"}[group]
        assert reader.features(f"{word} an oaf")[0] != reader.features("what an oaf")[0], group


def test_lm_scores(spark, docs, empty):
    target = spark.createDataFrame([(i,) for i in (4, 5, 6, 7)], "doc_id long")
    models = lm_scoring.matched_models(docs, target)
    got = rows(lm_scoring.score(docs, models))
    assert got[4]["score"] == got[5]["score"] > got[14]["score"] and got[0]["score"] == got[1]["score"] == 0.0
    # One text by hand.
    t, b = models
    kinds = lm_scoring._kinds(TEXTS[3])
    want = [sum(m.losses(kinds, lm_scoring._pairs(kinds))) / 3 for m in (t, b)]
    assert abs(got[3]["target_loss"] - want[0]) < 1e-4 and abs(got[3]["background_loss"] - want[1]) < 1e-4
    assert not lm_scoring.score(empty, models).count()


@pytest.mark.parametrize("head", [0, 1 << 14])
def test_lm_counts_are_exact(spark, monkeypatch, head):
    """Against plain counts over a vocabulary that no table of fixed size could hold apart; the sums don't depend on the head."""
    monkeypatch.setattr(lm_scoring, "HEAD_KEYS", head)
    texts = [" ".join(f"w{i}_{j}" for j in range(4_000)) for i in range(40)] + ["A b a b", "a b c", "never seen", "A b a b", None]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    target = spark.createDataFrame([(i,) for i in [*range(0, 40, 2), 40]], "doc_id long")
    models = lm_scoring.matched_models(df, target)
    counts = models[0].counts
    pairs, kinds = collections.Counter(), collections.Counter()
    for i in [*range(0, 40, 2), 40]:
        w = ["", *texts[i].lower().split(), ""]
        pairs.update(zip(w, w[1:]))
        kinds.update(w[1:])
    assert counts.totals["t"] == sum(kinds.values()) and counts.kinds > 150_000
    assert counts.words.filter("t > 0").count() == len(kinds) and counts.pairs.filter("t > 0").count() == len(pairs)
    assert {r["t"]: r["count"] for r in counts.pairs.filter("t > 0").groupBy("t").count().collect()} == collections.Counter(pairs.values())
    got = rows(lm_scoring.score(df, models))
    for i in (0, 1, 40, 41, 42):
        k = lm_scoring._kinds(texts[i])
        if i != 1:
            p = lambda v, w: (pairs[v, w] + 20 * (kinds[w] + 0.1) / (sum(kinds.values()) + 0.1 * counts.kinds)) / (kinds[v] + 20)
            w = ["", *texts[i].lower().split(), ""]
            assert abs(got[i]["target_loss"] + sum(math.log(p(a, b)) for a, b in zip(w, w[1:])) / (len(w) - 1)) < 1e-5
        if i > 1:
            assert abs(got[i]["background_loss"] - models[1].losses(k, lm_scoring._pairs(k)).mean()) < 1e-5
    assert got[40]["score"] == got[43]["score"] and got[44]["score"] == 0.0 and got[44]["n_tokens"] == 0


def test_pivot_index(spark):
    import numpy as np

    from upkeep.llm.pivot_index import near_vectors

    rng = np.random.default_rng(5)
    base = rng.normal(size=(60, 16))
    vectors = [b for b in base] + [base[i % 20] + rng.normal(scale=0.1, size=16) for i in range(120)] + [base[3], base[3] * 2.5]
    data = [(i, [float(np.float32(x)) for x in v], 1) for i, v in enumerate(vectors)] + [(900, None, 0), (901, [0.0] * 16, 0), (902, [float("nan")] + [1.0] * 15, 0), (903, [1.0, 2.0], 0), (904, [], 0), (905, [None] + [1.0] * 15, 0)]
    df = spark.createDataFrame(data, "vec_id long, embedding array<float>, label int")
    x = np.array([d[1] for d in data[:182]])
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    close = x @ x.T >= 0.95
    np.fill_diagonal(close, False)
    got = rows(near_vectors(df), "vec_id")
    assert sum(got[i]["n_links"] for i in range(182)) >= 0.9 * close.sum() and all(got[i]["n_links"] <= close[i].sum() for i in range(182))
    assert got[180]["component_id"] == got[181]["component_id"] == got[3]["component_id"] == 3
    assert all(got[i]["n_links"] == 0 and got[i]["kept"] for i in range(900, 906))
    assert not near_vectors(df.limit(0)).count()
