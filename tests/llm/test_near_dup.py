"""Near duplicates against brute force."""

import itertools

import pytest
from llm_frames import frame, none, odd, prose  # noqa: F401

from joinsize.llm import components, near_dup


def shingles(text, k):
    words = (text or "").encode().lower().split()
    if not words:
        return frozenset()
    return frozenset(tuple(words[i : i + k]) for i in range(len(words) - k + 1)) if len(words) >= k else frozenset([tuple(words)])


def brute(rows, k, percent):
    sets = {i: shingles(t, k) for i, t in rows}
    up = {i: i for i in sets}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in itertools.combinations(sets, 2):
        x, y = sets[a], sets[b]
        if x and y and 100 * len(x & y) >= percent * len(x | y):
            a, b = root(a), root(b)
            up[max(a, b)] = min(a, b)
    return {i: (len(s), root(i), root(i) == i) for i, s in sets.items()}


def family(n, seed, edits):
    """Copies of one text, each with edits of its own at random places."""
    import random

    rnd, base, out = random.Random(seed), prose(150, seed).split(), []
    for i in range(n):
        words = list(base)
        for _ in range(rnd.randint(0, edits)):
            words[rnd.randrange(len(words))] = rnd.choice(["x", "of", f"w{rnd.randrange(40)}"])
        out.append(" ".join(words))
    return out


@pytest.mark.parametrize("rule", [near_dup.NearDup(), near_dup.NearDup(words=5, percent=80, chunks=12)])
def test_components_by_brute_force(spark, rule):
    texts = family(60, 1, 9) + family(25, 2, 4) + family(25, 3, 14) + [prose(80, 50 + i) for i in range(30)] + ["one two", "ONE  two", "one", "", None, " \t "]
    texts += texts[:5]
    rows = list(enumerate(texts))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in near_dup.clustered(frame(spark, [(i, t, None, None) for i, t in rows], clash=True), rule).collect()}
    assert got == brute(rows, rule.words, rule.percent)


def test_odd_rows(spark, odd, none):
    rows = near_dup.clustered(odd).collect()
    assert len(rows) == odd.count()
    null = [r for r in rows if r["doc_id"] is None]
    assert null and all(r["component_id"] is None and r["kept"] for r in null)
    by = {r["doc_id"]: r for r in rows}
    assert by[5]["component_id"] == 4 and not by[5]["kept"] and by[2]["n_shingles"] == 0
    kept = near_dup.keep_one(odd)
    assert kept.columns == odd.columns and kept.where("doc_id = 6").count() == 1 and kept.where("doc_id = 5").count() == 0 and kept.where("doc_id is null").count() == 1
    assert near_dup.clustered(none).count() == 0 and near_dup.keep_one(none).count() == 0


def test_rows_of_one_id_go_by_their_own_text(spark):
    a, b, c = (prose(60, i) for i in (11, 12, 13))
    kept = near_dup.keep_one(frame(spark, [(1, a, None, "s"), (2, a, None, "s"), (2, b, None, "s"), (3, a, None, "s"), (3, c, None, "s"), (4, c, None, "s")], clash=True))
    assert sorted((r["doc_id"], r["text"]) for r in kept.collect()) == sorted([(1, a), (2, b), (3, c)])


def test_keys_meet_within_the_guaranteed_distance():
    import random

    import numpy as np

    rule = near_dup.NearDup()
    s, rnd = near_dup.Shingler(rule), random.Random(5)
    for _ in range(300):
        a = np.array([rnd.getrandbits(64) for _ in range(rule.places)], dtype=np.uint64)
        b = a.copy()
        for at in rnd.sample(range(rule.places), rule.guaranteed):
            b[at] ^= np.uint64(rnd.getrandbits(64) | 1)
        x, y = s.keys(np.stack([a, b]))
        assert set(x.tolist()) & set(y.tolist())


def test_components_of_chains(spark):
    import random

    ids = [random.Random(7).getrandbits(62) + i for i in range(200)]
    edges = [(ids[i], ids[i + 1]) for i in range(99)] + [(ids[150], ids[i]) for i in range(151, 200)]
    got = components.components(spark.createDataFrame(edges, "a long, b long")).collect()
    assert len({r["label"] for r in got if r["node"] in ids[:100]}) == 1 and len({r["label"] for r in got}) == 2
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_rounds_leave_one_table_of_labels(spark):
    from joinsize.llm.common import settled
    from joinsize.llm.components import components

    before = set(settled())
    edges = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 103), (103, 101)], "a long, b long")
    labels = components(edges)
    assert {r["node"]: r["label"] for r in labels.collect()} == {i: 0 for i in range(41)} | {i: 100 for i in (100, 101, 103)}
    assert len(set(settled()) - before) == 2


def test_texts_of_no_id_are_not_dealt_out(spark):
    """The join by id sees the texts that it keeps, whose ids may be null, negative or repeated, and hardly any others."""
    docs = frame(spark, [(i, f"text {i}", "en", "s") for i in [None, -7, 2**62, *range(4000), 5]]).select("doc_id", "text")
    ids = spark.createDataFrame([(i,) for i in [-7, 2**62, *range(0, 4000, 5)]], "doc_id long")
    kept = [r["doc_id"] for r in near_dup.may_be_in(docs, ids).collect()]
    wanted = {-7, 2**62, *range(0, 4000, 5)}
    assert sorted(i for i in kept if i in wanted) == sorted([*wanted, 5])
    assert len(kept) <= len(wanted) + 1 + 5
    assert near_dup.may_be_in(docs, ids.limit(0)).count() == 0


def test_sets_of_no_pair_are_not_dealt_out(spark):
    """Each side of the join by class sees the sets that its pairs ask for, and hardly any others."""
    sets = spark.createDataFrame([(i, [i, i + 1]) for i in range(3000)], "class long, set array<long>")
    pairs = spark.createDataFrame([(7, i) for i in range(8, 600)] + [(700, 701)], "a long, b long")
    joined = near_dup.with_sets(pairs, sets)
    assert sorted((r["a"], r["b"], tuple(r["as"]), tuple(r["bs"])) for r in joined.collect()) == sorted((a, b, (a, a + 1), (b, b + 1)) for a, b in [(7, i) for i in range(8, 600)] + [(700, 701)])
    assert joined._jdf.queryExecution().optimizedPlan().toString().count("LeftSemi") == 2
    assert near_dup.may_be_in(sets, pairs.select(pairs["a"].alias("class")), "class").count() <= 4
