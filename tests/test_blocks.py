"""Redraws in blocks of arrays beside plain arithmetic and beside Spark's own columns."""

import time

import numpy as np
from pyspark.sql import functions as F

from joinsize.operators import blocks
from joinsize.plans import trials


def bucket(value, coefficients):
    h = 0
    for c in coefficients:
        h = (h * (int(value) % blocks.PRIME) + int(c)) % blocks.PRIME
    return h


def test_buckets_of_any_value():
    """Negative, huge and ordinary values; coefficients at both ends."""
    values = np.array([-(1 << 62), -1, 0, 1, 65535, 65536, blocks.PRIME - 1, blocks.PRIME, blocks.PRIME + 7, (1 << 62) + 5], dtype=np.int64)
    a = np.concatenate([blocks.coefficients(3, ["k0"], range(20))["k0"], np.full((4, 1), blocks.PRIME - 1), np.zeros((4, 1), np.int64)], axis=1)
    out = np.empty((len(values), a.shape[1]), np.uint32)
    blocks.Buckets(a.shape[1]).into(out, blocks.powers(values), blocks.weights(a))
    assert out.tolist() == [[bucket(v, a[:, j]) for j in range(a.shape[1])] for v in values]


def test_bit_sums_are_exact():
    rng = np.random.default_rng(1)
    for n, most, columns, families in ((2, 1, 1, ["k0"]), (900, 3, 1, ["k0"]), (400, 300, 2, ["k0"]), (1500, 4, 1, ["k0", "y0"])):
        values = {f: rng.integers(0, 1 << 40 if f == "k0" else 9, n) for f in families}
        x, redraws = rng.integers(1, most + 1, (n, columns)), blocks.coefficients(5, families, range(7))
        words = [[np.bitwise_xor.reduce([bucket(values[f][i], redraws[f][:, j]) for f in families]) for j in range(7)] for i in range(n)]
        expected = [[[sum(int(x[i, c]) * (int(words[i][j]) >> b & 1) for i in range(n)) for j in range(7)] for b in range(blocks.BITS)] for c in range(columns)]
        assert blocks.BitSums(values, x).of(redraws).tolist() == expected


def test_sketches_of_blocks_are_those_of_columns(spark, monkeypatch):
    """Several sides, some alike, in several blocks and cases."""
    monkeypatch.setattr(trials, "BLOCK", 40)
    a = spark.createDataFrame([(i, 1 + i % 7) for i in range(150)], "v long, x long")
    b = spark.createDataFrame([(i, i % 5, 1 + i % 3) for i in range(0, 150, 2)], "v long, y long, x long")
    c = spark.createDataFrame([(0, 1), (3, 1)], "y long, x long")
    sides = [(a, {"k0": "v"}), (a, {"k0": "v"}), (b, {"k0": "v", "y0": "y"}), (c, {"y0": "y"})]
    made = {(r["case_"], r["trial"], r["k"]): int(r["n"]) for r in trials.sketch_trials(sides, {0.1: 45, 0.01: 7}, 3, 9, [[0, 1], [0, 2, 3]]).collect()}
    redraws = trials.drawn(spark, 6, 9, ["k0", "y0"], "word")
    s = [{r["word"]: r["s"] for r in trials.sign_words(df.select(*df.columns), redraws, values, "s").collect()} for df, values in sides]
    for case, members in enumerate(([0, 1], [0, 2, 3])):
        for t in range(3):
            atoms = [int(np.prod([s[i][2 * t + w][j] for i in members])) for w in range(2) for j in range(30)]
            assert [made[case, t, float(k)] for k in (45, 7)] == [sum(atoms[:k]) for k in (45, 7)]


def test_many_atoms_take_little_time(spark):
    """825,000 atoms over 20,000 keys, without a row for every key and redraw."""
    df = spark.range(20_000).select(F.col("id").alias("v"), (1 + F.col("id") % 9).alias("x"))
    began = time.time()
    rows = trials.sketch_trials([(df, {"k0": "v"}), (df, {"k0": "v"})], {0.1: 16_500}, 50, 4).collect()
    assert len(rows) == 50 and time.time() - began < 60


def test_bernoulli_trials_are_sums_over_rows(spark, monkeypatch):
    """Also of values whose rows come in several steps, and of those that several tasks share."""
    left = spark.createDataFrame([(i, (i * i) % 37 if i % 3 else 5) for i in range(400)] + [(None, 1), (1, None)], "rid long, v long")
    right = spark.createDataFrame([(1000 + i, i % 41) for i in range(300)], "rid long, v long")
    a, b = ([tuple(r) for r in df.collect() if None not in tuple(r)] for df in (left, right))
    n, ps = 6, [0.2, 0.7, 0.05]
    expected = {}
    for t in range(n):
        h = [{rid: bucket(rid, blocks.coefficients(8, [f], [t])[f][:, 0]) for rid, _ in rows} for f, rows in (("r1", a), ("r2", b))]
        for p in ps:
            kept = [[v for rid, v in rows if h[i][rid] < int(p * blocks.PRIME)] for i, rows in enumerate((a, b))]
            expected[p, t] = sum(kept[1].count(v) for v in kept[0])
    for hot, dealt, values, step in ((1 << 20, 20, 256, 1 << 14), (50, 4, 3, 16)):
        for name, x in (("HOT", hot), ("DEALT", dealt), ("VALUES", values), ("STEP", step)):
            monkeypatch.setattr(trials, name, x)
        assert {(r["p"], r["trial"]): r["n"] for r in trials.bernoulli_trials(left, right, ps, n, 8).collect()} == expected


def test_trials_of_joined_rows(spark):
    """Ids that are repeated, negative, huge or null; one probability that is sure."""
    rows = [(i % 90, -i if i % 3 else i << 40, i % 7) for i in range(700)] + [(None, 1, 1), (1, None, 1)]
    plans, n = {0.5: [0.5, 0.7, 1.0], 0.2: [0.2, 0.4, 0.9]}, 40
    a = blocks.coefficients(9, ["r0", "r1", "r2"], range(n))
    made = {(r["p"], r["trial"]): r["n"] for r in trials.joined_trials(spark.createDataFrame(rows, "r0 long, r1 long, r2 long"), plans, n, 9).collect()}
    expected = {}
    for p, qs in plans.items():
        for t in range(n):
            inside = lambda r: all(bucket(v, a[f"r{i}"][:, t]) < trials.threshold(q, blocks.PRIME) for i, (v, q) in enumerate(zip(r, qs)))  # noqa: E731, B023
            expected[p, t] = sum(None not in r and inside(r) for r in rows)
    assert made == expected


def test_blocks_are_few_however_many_partitions(spark):
    """Rows of small blocks cost more each, so blocks don't follow the partitions of the counts."""
    df = spark.range(4000).select(F.col("id").alias("k0"), F.lit(1).cast("long").alias("x0")).repartition(200, "k0")
    parts = trials.packed(df, ["k0"], ["x0"], 0).collect()
    assert len(parts) <= 4 * spark.sparkContext.defaultParallelism
    assert sorted(int(v) for p in parts for v in blocks.unpack(bytes(p["data"]), 2)[0]) == list(range(4000))
