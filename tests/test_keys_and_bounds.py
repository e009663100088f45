"""Keys of any type, lists built in the sampling pass, sums beyond 38 digits, checked broadcasts, salted residual joins."""

import datetime
import math

import pytest
from pyspark.sql import functions as F

from joinsize.functions.hashing import PRIME, HashDomainError, choose_hash
from joinsize.operators import correlated, exact, heavy
from joinsize.plans import advice, trials, variance
from joinsize.plans.catalogue import QUERIES
from joinsize.plans.graph import JoinGraph, UnsupportedByMethod
from joinsize.sources.store import SynopsisStore

GRAPH = JoinGraph.of("x.k = y.k")


def close_to_truth(found, true, p, frequencies):
    sd = math.sqrt((1 / p - 1) * sum((a * b) ** 2 for a, b in frequencies))
    assert abs(found - true) < 5 * sd + 1e-9


@pytest.mark.parametrize("make", [lambda i: f"kéy {i}", lambda i: 2**40 + i * PRIME, lambda i: -(2**62) + i, lambda i: datetime.date(1990, 1, 1) + datetime.timedelta(days=i)], ids=["text", "congruent", "negative", "date"])
def test_store_takes_keys_of_any_type(spark, tmp_path, make):
    x = spark.createDataFrame([(make(i), i) for i in range(3000) for _ in range(1 + i % 3)] + [(None, 0)], f"k {'string' if isinstance(make(0), str) else 'date' if isinstance(make(0), datetime.date) else 'long'}, a long")
    y = x.select("k").distinct()
    store = SynopsisStore(spark, str(tmp_path))
    for name, df in (("x", x), ("y", y)):
        entry = store.build(name, df, GRAPH, 0.2, seed=4, attributes=("a",) if name == "x" else ())
        assert entry.hash == "seeded"
    # Inclusion is by value: about a fifth of the values, whatever they are modulo a prime.
    kept = store.read(store.lookup(GRAPH)["y"]).count()
    assert abs(kept - 600) < 5 * math.sqrt(3000 * 0.2 * 0.8)
    close_to_truth(store.estimate(GRAPH).first()["estimate"], 6000, 0.2, [(1 + i % 3, 1) for i in range(3000)])


def test_whole_numbers_of_all_widths_share_buckets(spark):
    df = spark.createDataFrame([(i, i) for i in range(50)], "a int, b long")
    h = choose_hash("int", 3, "k0"), choose_hash("bigint", 3, "k0")
    assert df.where(h[0].bucket(F.col("a")) != h[1].bucket(F.col("b"))).count() == 0
    assert choose_hash("int", 3, "k1") != h[0]


def test_the_arithmetic_hash_refuses_what_it_cannot_tell_apart(spark, tmp_path):
    with pytest.raises(HashDomainError):
        choose_hash("bigint", 1, "k0", "poly")
    with pytest.raises(HashDomainError):
        SynopsisStore(spark, str(tmp_path)).build("x", spark.range(5).withColumnRenamed("id", "k"), GRAPH, 0.5, hash="poly")
    small = spark.range(5).select(F.col("id").cast("int").alias("k"))
    assert SynopsisStore(spark, str(tmp_path)).build("x", small, GRAPH, 0.5, hash="poly").hash == "poly"


def test_composite_keys_of_several_types(spark, tmp_path):
    g = JoinGraph.of("x.k = y.k", "x.t = y.t")
    x = spark.createDataFrame([(i, f"t{i % 7}") for i in range(4000)], "k long, t string")
    store = SynopsisStore(spark, str(tmp_path))
    for name in ("x", "y"):
        store.build(name, x, g, 0.25, seed=2)
    found = store.estimate(g, with_interval=True).first()
    assert found["lo"] - 1000 < 4000 < found["hi"] + 4000 and found["sample_join"] > 0


def test_hybrid_synopses_from_one_pass(spark, tmp_path):
    """Counts of frequent values by text key, listed in the pass that samples; the sample alone is far worse."""
    rows = [(f"v{i}", i) for i in range(2000)] + [("hot", i) for i in range(3000)] + [("warm", i) for i in range(800)]
    x = spark.createDataFrame(rows, "k string, a long").repartition(3, "a")
    store = SynopsisStore(spark, str(tmp_path))
    for name in ("x", "y"):
        entry = store.build(name, x, GRAPH, 0.2, seed=8, attributes=("a",), frequent=50)
        assert (entry.method, entry.passes, entry.rows_in) == ("hybrid", 1, len(rows)) and 0 < entry.rows_kept < len(rows)
    found = store.estimate(GRAPH, method="hybrid").first()
    true = 3000**2 + 800**2 + 2000
    assert found["heavy_values"] >= 2 and found["lo"] - 5 * math.sqrt(4 * 2000) <= true <= found["hi"] + 5 * math.sqrt(4 * 2000)
    assert abs(found["estimate"] - true) < 0.01 * true
    with pytest.raises(UnsupportedByMethod):
        store.estimate(GRAPH, {"x": "a > 3"}, method="hybrid")


def test_one_pass_query(spark):
    r = QUERIES["corr_heavy_one_pass"](spark, "/root/testdata/sf0.01").first()
    light = (r["join_size"] - r["heavy"]) / 0.2
    assert r["heavy_values"] > 0 and r["heavy"] > 0.3 * r["join_size"]
    assert r["lo"] - 0.1 * abs(light) - 0.1 * r["join_size"] <= r["join_size"] <= r["hi"] + 0.1 * r["join_size"]


def test_sums_beyond_38_digits(spark):
    big = spark.createDataFrame([(1, 10**10, 10**10), (2, 3, 4)], "v long, f1 long, f2 long")
    m = variance.moments(big).first()
    assert m["c"] == pytest.approx(1e40) and m["j"] == float(10**20 + 12)
    s = trials.spread(spark.createDataFrame([(2 * 10**18,), (10**18,)], "n long").select((F.col("n").cast("decimal(38,0)") * 10).alias("n")), F.lit(1.0)).first()
    assert s["mean"] == pytest.approx(1.5e19) and s["sd"] == pytest.approx(5e18)
    exact_sum = spark.createDataFrame([(3, 5), (7, None)], "a long, b long").agg(exact.total(F.col("a"), F.col("b")).alias("t")).first()[0]
    assert exact_sum == 15.0


def test_an_empty_sample_is_no_reason_to_broadcast(spark):
    g = JoinGraph.of("x.xk = y.yk", "y.yj = z.zj")
    x, y, z = spark.range(1000).select(F.col("id").alias("xk")), spark.range(1000).select(F.col("id").alias("yk"), F.col("id").alias("yj")), spark.range(1000).select(F.col("id").alias("zj"))
    tables, p = {"x": x, "y": y, "z": z}, {"x": 0.5, "y": 0.25, "z": 0.5}
    none = {t: df.limit(0) for t, df in tables.items()}
    hinted = lambda df: "hint" in df._jdf.queryExecution().logical().toString().lower()
    assert not hinted(advice.join_as_advised(g, tables, advice.advise(g, none, p)))
    steps = advice.advise(g, tables, {t: 1.0 for t in tables})
    assert steps[-1].estimate == 1000 and steps[-1].upper >= 1000 and steps[-1].seen == 1000
    assert hinted(advice.join_as_advised(g, tables, steps))
    assert not hinted(advice.join_as_advised(g, tables, steps, broadcast_bytes=1000))
    assert advice.join_as_advised(g, tables, steps).count() == 1000


def test_residual_joins_are_salted_and_counted(spark):
    """A hot key's rows are few distinct operands; the number of pairs is the same."""
    x = spark.createDataFrame([(1, i % 10) for i in range(500)] + [(2, 3)], "k long, a long")
    y = spark.createDataFrame([(1, i % 4) for i in range(300)] + [(2, 5)], "k long, b long")
    want = x.join(y, "k").where("a < b").count()
    samples, p = {"x": x, "y": y}, {"x": 1.0, "y": 1.0}
    for operands in (None, {"x": ("a",), "y": ("b",)}):
        assert correlated.estimate_residual(GRAPH, samples, p, F.col("a") < F.col("b"), operands=operands).first()["sample_join"] == want


def test_several_filters_in_one_pass(spark):
    x = spark.createDataFrame([(i % 20, i) for i in range(400)], "k long, a long")
    y = spark.createDataFrame([(i, i) for i in range(20)], "k long, b long")
    filters = {"none": {}, "some": {"x": "a < 100", "y": "b > 3"}, "null": {"x": "null > 1"}}
    got = {r["late"]: r["sample_join"] for r in correlated.estimate_filters(GRAPH, {"x": x, "y": y}, {"x": 1.0, "y": 1.0}, filters).collect()}
    assert got == {"none": 400, "some": x.where("a < 100").join(y.where("b > 3"), "k").count(), "null": 0}


def test_lists_without_a_hint(spark):
    """Whether a list of frequent values is broadcast is not decided before its size is known."""
    df = spark.range(10).withColumnRenamed("id", "k")
    plan = heavy.without(df, "k", df.select(F.col("k").alias("v")))._jdf.queryExecution().logical().toString()
    assert "broadcast" not in plan.lower()


def test_recommendation(spark):
    rows = [r.asDict() for r in QUERIES["recommend_method"](spark, "/root/testdata/sf0.01").collect()]
    assert {r["method"] for r in rows if r["recommended"]} == {"sign"} and sum(r["recommended"] for r in rows) == 3
    pairs = spark.createDataFrame([(i, 2, 1) for i in range(100)], "v long, f1 long, f2 long")
    assert {r["method"] for r in advice.recommend(pairs, [0.01], filtered=True).collect()} == {"bern", "corr"}
