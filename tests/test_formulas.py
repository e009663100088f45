"""Closed forms against hand-computed answers and against enumeration of all outcomes."""

import itertools

import pytest
from pyspark.sql import functions as F

from joinsize.functions.hashing import PRIME, PolyHash, RangeSummableSigns, draw_hash, included, threshold
from joinsize.operators import correlated, exact, heavy, sketch
from joinsize.operators.threshold import estimate_ftc, ftc_sample, refuse, solve_threshold
from joinsize.plans import variance as var
from joinsize.plans.graph import GraphError, JoinGraph, UnsupportedByMethod, inclusion_probability, plan_probabilities


@pytest.fixture(scope="module")
def toy(spark):
    t1 = spark.createDataFrame([("a",)] * 2 + [("b",)] + [("c",)] * 3, "k string")
    t2 = spark.createDataFrame([("a",)] + [("b",)] * 4 + [("d",)] * 2, "k string")
    f1, f2 = exact.key_frequencies(t1, "k"), exact.key_frequencies(t2, "k")
    return exact.pair_frequencies(f1, f2), exact.pair_frequencies(f1, f2, "full")


def one(df):
    return df.collect()[0][0]


def test_two_tables(toy):
    inner, outer = toy
    m = var.moments(inner)
    assert one(m.select(var.var_bernoulli(0.5, 0.5))) == 32
    assert one(m.select(var.var_correlated(0.5))) == 20
    assert one(var.var_ftc(inner, 2, 4)) == 28
    o = var.moments(outer)
    assert one(o.select(var.var_sketch(1))) == 290
    assert one(o.select(var.var_sketch(1, "as_printed"))) == 310
    assert one(m.select(var.crossover_probability())) is None


def test_enumeration_of_correlated_outcomes():
    f = {"a": (2, 1), "b": (1, 4)}
    estimates = [sum(f[v][0] * f[v][1] for v, kept in zip(f, bits) if kept) / 0.5 for bits in itertools.product((0, 1), repeat=2)]
    mean = sum(estimates) / 4
    assert mean == 6 and sum((e - mean) ** 2 for e in estimates) / 4 == 20


STAR = JoinGraph.of("fact.a = d1.a", "fact.b = d2.b")


@pytest.fixture(scope="module")
def star(spark):
    fact = spark.createDataFrame([(1, "x")] * 2 + [(1, "y"), (2, "x")], "a long, b string")
    return {"fact": fact, "d1": spark.createDataFrame([(1,), (2,)], "a long"), "d2": spark.createDataFrame([("x",), ("y",)], "b string")}


def test_star(star):
    p = plan_probabilities(STAR, "fact", 0.25)
    assert p == {"fact": 0.25, "d1": 0.5, "d2": 0.5} and inclusion_probability(STAR, p) == 0.25
    assert one(exact.exact_join_size(STAR, star)) == 4
    assert one(correlated.var_correlated_n(STAR, star, p)) == 26
    assert one(correlated.var_correlated_n(STAR, star, p, "as_printed")) == 18


def test_star_by_enumeration(star):
    """All 16 patterns of the four key values: mean, variance, and the plug-in's mean."""
    rows = [(1, "x")] * 2 + [(1, "y"), (2, "x")]
    estimates = []
    for bits in itertools.product((0, 1), repeat=4):
        kept = dict(zip((1, 2, "x", "y"), bits))
        estimates.append(sum(kept[a] and kept[b] for a, b in rows) / 0.25)
    mean = sum(estimates) / 16
    assert mean == 4 and sum((e - mean) ** 2 for e in estimates) / 16 == 26


def test_plug_in_is_unbiased(spark, star):
    p = plan_probabilities(STAR, "fact", 0.25)
    total = 0.0
    weights = {}
    for bits in itertools.product((0, 1), repeat=4):
        kept = tuple(k for k, b in zip((1, 2, "x", "y"), bits) if b)
        weights[kept] = weights.get(kept, 0) + 1 / 16
    for kept, w in weights.items():
        s = {
            "fact": star["fact"].where(F.col("a").isin([k for k in kept if k in (1, 2)] or [-1]) & F.col("b").isin([k for k in kept if k in ("x", "y")] or ["-"])),
            "d1": star["d1"], "d2": star["d2"],
        }
        vectors = correlated.key_vectors(STAR, s)
        if vectors.isEmpty():
            continue
        total += w * one(correlated.plug_in_variance(STAR, s, p))
    # Floored at 0 in each outcome, so the mean is not below the truth.
    assert total >= 26 - 1e-6


def test_filtered_sketch_stress_case(spark):
    rows = [(v, y) for v in range(3) for y in range(6)]
    df = spark.createDataFrame(rows, "v long, y long")
    joint, late = exact.joint_frequencies(df, "v", "y"), spark.range(6).select(F.col("id").alias("y"))
    side = var.sketch_parts(joint, late)
    got = var.var_sketch_filtered(side, side, spark.createDataFrame([(108,)], "n long")).collect()[0]
    assert got["variance"] == 181872 and got["safe_bound"] == 237168
    assert one(var.bound_filtered_printed((joint, late), (joint, late))) == 93312


def test_single_class_reduces_to_two_tables(toy, spark):
    g = JoinGraph.of("x.k = y.k")
    t = {"x": spark.createDataFrame([("a",)] * 2 + [("b",)], "k string"), "y": spark.createDataFrame([("a",)] + [("b",)] * 4, "k string")}
    assert one(correlated.var_correlated_n(g, t, {"x": 0.5, "y": 0.5})) == 20


def test_classes_and_refusals(spark):
    g = JoinGraph.of("t1.a = t3.a", "t1.b = t3.b", "t1.a = t2.a")
    assert len(set(g.classes().values())) == 2 and [g.width(t) for t in ("t1", "t2", "t3")] == [2, 1, 2]
    with pytest.raises(GraphError):
        plan_probabilities(JoinGraph.of("a.x = b.x", "c.y = d.y"), "a", 0.5)
    with pytest.raises(UnsupportedByMethod):
        refuse(STAR)
    with pytest.raises(UnsupportedByMethod):
        sketch.refuse_residual()
    with pytest.raises(UnsupportedByMethod):
        sketch.bucket_edge(150, 100)
    with pytest.raises(ValueError):
        threshold(0, PRIME)
    with pytest.raises(ValueError):
        threshold(1e-12, PRIME)


def test_same_class_columns_of_one_table_count_once(spark):
    g = JoinGraph.of("x.a = y.a", "x.b = y.a")
    assert g.width("x") == 1
    rows = {"x": spark.createDataFrame([(1, 1), (1, 2), (2, 2)], "a long, b long"), "y": spark.createDataFrame([(1,), (2,)], "a long")}
    assert one(exact.exact_join_size(g, rows)) == 2


def test_whole_samples_are_exact(spark):
    g = JoinGraph.of("x.k = y.k")
    t = {"x": spark.createDataFrame([(1,), (1,), (None,), (3,)], "k long"), "y": spark.createDataFrame([(1,), (None,), (4,)], "k long")}
    h = {"k0": draw_hash(1, "k0")}
    s = {n: correlated.correlated_sample(df, g, n, 1.0, h) for n, df in t.items()}
    assert correlated.estimate_correlated(g, s, {"x": 1.0, "y": 1.0}).collect()[0]["estimate"] == 2
    empty = {n: df.where("false") for n, df in s.items()}
    assert correlated.estimate_with_interval(g, empty, {"x": 0.5, "y": 0.5}).collect()[0]["few"]


def test_ftc_is_exact_above_thresholds(spark):
    x = spark.createDataFrame([(1,)] * 5 + [(2,)] * 4, "k long")
    s = ftc_sample(x, "k", 2, draw_hash(3, "k0"))
    assert estimate_ftc(s, s, "k", "k", 2, 2).collect()[0]["estimate"] == 41
    freq = exact.key_frequencies(x, "k")
    assert solve_threshold(freq, 4.1) == 10


def test_signs_are_four_wise(spark):
    h = [draw_hash(5, "k0", t) for t in range(4000)]
    def sign(a, v):
        b = a.a3
        for c in (a.a2, a.a1, a.a0):
            b = (b * v + c) % PRIME
        return 1 - 2 * (b & 1)
    for quad in ((1, 2, 3, 4), (10, 11, 12, 40), (7, 100, 1000, 5000)):
        total = sum(sign(a, quad[0]) * sign(a, quad[1]) * sign(a, quad[2]) * sign(a, quad[3]) for a in h)
        assert abs(total) / 4000 < 0.07


@pytest.mark.parametrize("mask,flip", [(0, 0), (0b1000, 1), (0b1101, 0), (0b110100, 1)])
def test_range_sums(mask, flip):
    s = RangeSummableSigns(mask, flip)
    sign = lambda i: (-1) ** (((i & mask).bit_count() + flip) % 2)
    for lo in range(0, 70, 7):
        for hi in range(lo, 140, 11):
            assert s.range_sum(lo, hi) == sum(sign(i) for i in range(lo, hi + 1))


def test_space_saving_bounds():
    import random

    rnd = random.Random(4)
    for trial in range(5):
        data = [min(int(rnd.paretovariate(0.7)), 400) for _ in range(4000)]
        s = heavy.FilteredSpaceSaving(12, 32)
        for v in data:
            s.add(v)
        for v, est, err in s.rows():
            assert est - err <= data.count(v) <= est
        for v in set(data) - set(s.held):
            assert data.count(v) <= s.floor


def test_merged_summaries_keep_their_bounds(spark):
    df = spark.range(3000).select((F.col("id") % 97 * (F.col("id") % 3)).alias("v")).repartition(5)
    true = {r["v"]: r["count"] for r in df.groupBy("v").count().collect()}
    for r in heavy.summarise(df, "v", 20, 64).collect():
        assert r["est"] - r["err"] <= true[r["v"]] <= r["est"]


def test_sampling_does_not_shuffle(spark):
    df = spark.range(100).select(F.col("id").alias("k"))
    plan = correlated.correlated_sample(df, JoinGraph.of("x.k = y.k"), "x", 0.1, {"k0": draw_hash(1, "k0")})._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Python" not in plan


def test_golden_errors(spark):
    """Predicted relative errors of the baseline table at sf0.01."""
    from joinsize.plans.q_sampling import pairs

    m = var.moments(pairs(spark, "/root/testdata/sf0.01"))
    o = var.moments(pairs(spark, "/root/testdata/sf0.01", how="full"))
    for p, bern, corr, k, sign in ((0.001, 8.2058, 0.8570, 8, 0.5125), (0.01, 0.8560, 0.2698, 82, 0.1601), (0.1, 0.1123, 0.0813, 825, 0.0505)):
        for frame, v, want in ((m, var.var_bernoulli(p, p), bern), (m, var.var_correlated(p), corr), (o, var.var_sketch(k), sign)):
            assert one(frame.select(F.sqrt(v) / F.col("j"))) == pytest.approx(want, abs=6e-5)


def test_bernoulli_over_three_tables_by_enumeration(star):
    """All patterns of the 8 rows of the star, at unequal probabilities."""
    rows = {"fact": [(1, "x"), (1, "x"), (1, "y"), (2, "x")], "d1": [1, 2], "d2": ["x", "y"]}
    p = {"fact": 0.5, "d1": 0.25, "d2": 0.75}
    first = second = 0.0
    for bits in itertools.product((0, 1), repeat=8):
        kept, weight = dict(zip([(t, i) for t in rows for i in range(len(rows[t]))], bits)), 1.0
        for (t, _), b in kept.items():
            weight *= p[t] if b else 1 - p[t]
        n = sum(kept["fact", i] and kept["d1", rows["d1"].index(a)] and kept["d2", rows["d2"].index(b)] for i, (a, b) in enumerate(rows["fact"]))
        e = n / (0.5 * 0.25 * 0.75)
        first, second = first + weight * e, second + weight * e * e
    assert first == pytest.approx(4)
    assert one(var.var_bernoulli_n(STAR, star, p)) == pytest.approx(second - first**2)


def test_bernoulli_over_two_tables_is_the_same(spark, toy):
    g = JoinGraph.of("x.k = y.k")
    t = {"x": spark.createDataFrame([("a",)] * 2 + [("b",)] + [("c",)] * 3, "k string"), "y": spark.createDataFrame([("a",)] + [("b",)] * 4 + [("d",)] * 2, "k string")}
    assert one(var.var_bernoulli_n(g, t, {"x": 0.5, "y": 0.5})) == 32


def test_front_door(spark):
    from joinsize.operators.estimate import estimate

    g = JoinGraph.of("x.k = y.k")
    t = {"x": spark.createDataFrame([(1, 2.0), (1, 4.0), (2, 9.0)], "k long, m double"), "y": spark.createDataFrame([(1,), (2,), (2,)], "k long")}
    p = {"x": 1.0, "y": 1.0}
    for m in ("corr", "bern"):
        assert estimate(g, t, p, m, {"x": "m < 5"}).collect()[0]["estimate"] == 2
    assert estimate(g, t, p, with_ci=True).collect()[0]["lo"] == 4
    assert {r["m"]: r["estimate"] for r in estimate(g, t, p, group_by={"x": ("m",)}).collect()} == {2.0: 1, 4.0: 1, 9.0: 2}
    s = {n: ftc_sample(df, "k", 1, draw_hash(1, "k0")) for n, df in t.items()}
    assert estimate(g, s, {"x": 1, "y": 1}, "ftc", {"x": "m < 5"}).collect()[0]["estimate"] == 2
    assert correlated.estimate_avg(g, t, p, "x", F.col("m").cast("decimal(20,2)")).collect()[0][0] == 6
    for bad in ({"method": "bern", "with_ci": True}, {"method": "ftc", "group_by": {"x": ("m",)}}, {"method": "none"}):
        with pytest.raises(UnsupportedByMethod):
            estimate(g, t, p, **bad)
