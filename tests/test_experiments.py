"""What the experiments say: which method wins, and how errors move with each parameter."""

import pytest
from pyspark.sql import functions as F

from joinsize.plans import q_measures as q
from joinsize.plans import trials

D = "/root/testdata/sf0.01"


def table(spark, name, d=D):
    return [r.asDict() for r in q.QUERIES[name](spark, d).collect()]


@pytest.fixture(scope="module")
def memory(spark):
    return {(r["method"], r["p"]): r["relative_error"] for r in table(spark, "w2_memory")}


def test_errors_fall_with_memory_and_order(memory):
    for m in ("bern", "ftc", "corr"):
        errors = [memory[m, p] for p in q.PS]
        assert errors[0] > errors[3] > errors[-1]
    assert memory["bern", 0.01] > memory["ftc", 0.01] > memory["sign", 0.01]
    assert memory["bern", 0.01] > memory["corr", 0.01] > memory["sign", 0.01]


def test_predicted_beside_observed(spark):
    for r in table(spark, "variance_agreement"):
        assert r["observed"] == pytest.approx(r["predicted"], rel=0.15)


def test_no_bias(spark):
    for r in table(spark, "bias_report"):
        assert abs(r["bias"]) < 4 * r["standard_error"]


def test_memory_uses_the_budget_and_all_trials(spark):
    rows = table(spark, "w2_memory")
    assert {(r["method"], r["p"]) for r in rows} == {(m, p) for m in q.ALL for p in q.PS}
    assert all(r["trials"] == 500 for r in rows)
    # Sketches of the budget's atoms: 825 at p = 0.1, where the closed form gives 0.0505.
    assert {r["p"]: r["relative_error"] for r in rows if r["method"] == "sign"}[0.1] == pytest.approx(0.0505, rel=0.1)


def test_replication_favours_bernoulli_above_a_small_p(spark):
    """The curves cross: the correlated sample is ahead at the smallest probability, Bernoulli's at all others."""
    r = {(x["method"], x["p"]): x["relative_error"] for x in table(spark, "w3_replicated")}
    assert r["corr", 0.001] < r["bern", 0.001]
    assert all(r["bern", p] < r["corr", p] for p in q.PS[2:])
    ratios = [r["bern", p] / r["corr", p] for p in q.PS]
    assert ratios == sorted(ratios, reverse=True)


def test_padding_hurts_the_sketch_alone(spark, memory):
    padded = {(x["method"], x["p"]): x["relative_error"] for x in table(spark, "w4_padded")}
    assert padded["corr", 0.01] == memory["corr", 0.01]
    # Sketches have 195 atoms of the larger table's budget instead of 82, and are worse all the same: both errors are
    # those of the closed form, from the same frequencies but 24000 customers instead of 1500.
    f = [r["n"] for r in spark.read.parquet(f"{D}/orders.parquet").groupBy("o_custkey").agg(F.count("*").alias("n")).collect()]
    size, squares = sum(f), sum(x * x for x in f)
    for errors, customers, atoms in ((memory, 1500, 82), (padded, 24_000, 195)):
        predicted = ((squares * customers + size**2 - 2 * squares) / atoms) ** 0.5 / size
        assert errors["sign", 0.01] == pytest.approx(predicted, rel=0.1)
    assert padded["sign", 0.01] > 1.5 * memory["sign", 0.01]
    for x in table(spark, "w4_padded"):
        assert abs(x["mean_ratio"] - 1) < 5 * x["relative_error"] / 500**0.5


def test_padding_covers_every_probability(spark):
    """Sketches, too, get the budget of every probability."""
    rows = table(spark, "w4_padded")
    assert sorted((r["method"], r["p"]) for r in rows) == sorted((m, p) for m in q.ALL for p in q.PS)
    assert all(r["trials"] == 500 for r in rows)


def test_thresholds_meet_their_size(spark):
    """Also where some values are sure."""
    from joinsize.operators import exact, threshold
    from joinsize.plans.q_sampling import hot_orders

    f = exact.key_frequencies(hot_orders(spark, D), "o_custkey").cache()
    n = f.agg(F.sum("f")).first()[0]
    ps = [0.001, 0.05, 0.1, 0.3, 0.9]
    row = threshold.thresholds(f, ps, "k").first()
    top = f.agg(F.max("f")).first()[0]
    assert row["k_2"] < top
    for i, p in enumerate(ps):
        assert abs(row[f"k_{i}"] - threshold.solve_threshold(f, p * n)) <= 1
        if row[f"k_{i}"] > 20:
            assert threshold.expected_size(f, row[f"k_{i}"]).first()[0] == pytest.approx(p * n, rel=0.03)


def test_bits_of_a_bucket_are_signs_of_their_own(spark):
    """Products of a redraw's thirty atoms: the join size on average, uncorrelated, and as the closed form says in spread."""
    import numpy as np

    counts = spark.createDataFrame([(i, 1 + i % 4) for i in range(60)], "v long, x long").cache()
    one = trials.sketch_trials([(counts, {"k0": "v"}), (counts, {"k0": "v"})], {1.0: 1}, 3, 5)
    assert one.count() == 3
    redraws = trials.drawn(spark, 3000, 5, ["k0"], "word")
    s = np.array([r["s"] for r in trials.sign_words(counts, redraws, {"k0": "v"}, "s").collect()], dtype=float)
    f = np.array([1 + i % 4 for i in range(60)], dtype=float)
    x = s * s
    size, var = (f**2).sum(), 2 * (f**2).sum() ** 2 - 2 * (f**4).sum()
    assert x.mean() == pytest.approx(size, rel=4 * (var / x.size) ** 0.5 / size)
    assert x.var() == pytest.approx(var, rel=0.1)
    c = np.corrcoef(x.T)
    assert abs(c[np.triu_indices(trials.BITS, 1)]).max() < 5.5 / 3000**0.5


def test_skew_hurts_and_heavy_values_apart_heal(spark):
    none, mid, high = ({(x["method"], x["p"]): x["relative_error"] for x in table(spark, n)} for n in ("w5_no_skew", "w5_medium", "w5_high"))
    assert high["corr", 0.1] > 2 * mid["corr", 0.1]
    apart = {x["case_"]: x["relative_error"] for x in table(spark, "w15_heavy")}
    assert apart["heavy apart"] < 0.5 * apart["plain"]


def test_filters_shrink_samplers_and_inflate_sketches(spark):
    sd = {x["case_"]: x["sd"] for x in table(spark, "w8_sketch_sd")}
    assert sd["nation"] > 2 * sd["none"] and sd["balance"] > sd["nation"]


def test_self_joins_favour_thresholds_under_skew(spark):
    r = {(x["case_"], x["method"], x["p"]): x["relative_error"] for x in table(spark, "w14_self_join")}
    assert r["high", "ftc", 0.01] < r["high", "corr", 0.01]


def test_key_trials_equal_built_samples(spark):
    """A trial by frequencies is the estimate from a sample with that trial's hash."""
    from joinsize.functions.hashing import draw_hash
    from joinsize.operators.correlated import correlated_sample, estimate_correlated
    from joinsize.plans.q_sampling import TWO, tables

    made = {r["trial"]: r["n"] for r in q.BASE.corr(spark, D, [0.1], 3).collect()}
    for t in range(3):
        h = {"k0": draw_hash(q.SEED, "k0", t)}
        s = {n: correlated_sample(df, TWO, n, 0.1, h) for n, df in tables(spark, D, TWO).items()}
        assert estimate_correlated(TWO, s, {"orders": 0.1, "customer": 0.1}).collect()[0]["sample_join"] == made[t]


def test_bernoulli_estimates_are_on_a_lattice(spark):
    assert all(float(r["n"]).is_integer() for r in q.BASE.bern(spark, D, [0.1], 20).collect())


def test_star_by_subsets_is_right_and_the_printed_form_is_not(spark):
    from joinsize.operators.correlated import var_correlated_n
    from joinsize.plans.graph import plan_probabilities
    from joinsize.plans.q_sampling import STAR, tables

    p = plan_probabilities(STAR, "lineitem", 0.01)
    size = 60_000
    t = tables(spark, D, STAR)
    assert var_correlated_n(STAR, t, p).collect()[0][0] ** 0.5 / size == pytest.approx(0.3107, abs=2e-4)
    assert var_correlated_n(STAR, t, p, "as_printed").collect()[0][0] ** 0.5 / size == pytest.approx(0.0464, abs=2e-4)


def test_several_tables(spark):
    """On the chain, whose joins are by unique keys, correlated samples beat Bernoulli's for all p. On the star, where two
    classes of keys make output rows hang together, Bernoulli's come close as p grows. Sketches of the same budget are far
    behind on the chain, whose middle keys are many."""
    r = {(n, x["method"], x["p"]): x["relative_error"] for n in ("w10_star3", "w10_chain3") for x in table(spark, n)}
    assert all(r["w10_chain3", "corr", p] < 0.8 * r["w10_chain3", "bern", p] for p in q.PS)
    assert 0.6 < r["w10_star3", "corr", 0.05] / r["w10_star3", "bern", 0.05] < 1.7
    assert all(r["w10_star3", m, 0.1] < r["w10_star3", m, 0.01] < r["w10_star3", m, 0.001] for m in ("bern", "corr"))
    assert all(r["w10_chain3", "sign", p] > 5 * r["w10_chain3", "corr", p] for p in q.PS[:4])


def test_several_tables_with_filters(spark):
    """Samplers gain as the filter lets more pass; sketches lose most where it lets little pass."""
    r = {(x["method"], x["limit_"]): x["relative_error"] for x in table(spark, "w11_star3_filtered")}
    for m in ("bern", "corr", "sign"):
        assert r[m, 2.0] > r[m, 10.0] > r[m, 50.0]
    assert all(r["sign", x] > 3 * r["corr", x] for x in (2.0, 5.0, 10.0, 20.0, 35.0, 50.0))


def test_star_trials_agree_with_both_closed_forms(spark):
    from joinsize.operators.correlated import var_correlated_n
    from joinsize.plans.graph import plan_probabilities
    from joinsize.plans.q_sampling import STAR, tables
    from joinsize.plans.variance import var_bernoulli_n

    p, t = plan_probabilities(STAR, "lineitem", 0.05), tables(spark, D, STAR)
    r = {x["method"]: x["relative_error"] for x in table(spark, "w10_star3") if x["p"] == 0.05}
    for m, f in (("corr", var_correlated_n), ("bern", var_bernoulli_n)):
        assert r[m] == pytest.approx(f(STAR, t, p).collect()[0][0] ** 0.5 / 60_000, rel=0.2)
