"""The JVM's kernel beside the one in Python."""

import numpy as np
from pyspark.sql import functions as F

from joinsize.operators import blocks, native
from joinsize.plans import trials


def test_the_kernel_makes_the_same_sums(spark):
    """Counts that are equal, few, all different or zero; one and two families; negative and huge values; odd numbers of redraws."""
    assert native.available(spark)
    rng = np.random.default_rng(2)
    cases = [(1, 1, 1, 1), (1, 1, 500, 2), (2, 1, 3000, 5), (2, 1, 900, 100_000), (1, 2, 700, 3), (3, 2, 2000, 40)]
    for columns, families, rows, most in cases:
        names = ["k0", "y0"][:families]
        values = {"k0": rng.integers(-(1 << 62), 1 << 62, rows), "y0": rng.integers(-3, 4, rows)}
        values = {f: values[f] for f in names}
        x = rng.integers(0 if columns > 1 else 1, most + 1, (rows, columns))
        data = native.planned([f"7:{f}:" for f in names], list(values.values()), x)
        for first, last in ((0, 1), (5, 42)):
            got = spark.range(1).select(native.sums(F.lit(bytearray(data)), F.lit(first).cast("long"), F.lit(last).cast("long"))).first()[0]
            assert np.array_equal(native.unpacked(got, columns), blocks.BitSums(values, x).of(blocks.coefficients(7, names, range(first, last))))


def test_the_kernel_follows_runs_of_values(spark):
    """Values that go up by one, for long, for short and across the prime; values that many rows in a row share."""
    rng = np.random.default_rng(5)
    prime, top = (1 << 31) - 1, (1 << 63) - 1
    alone = [np.arange(prime - 700, prime + 633), np.concatenate([np.arange(-900, 500), np.arange(600, 860), np.arange(1000, 5000, 3)]), np.concatenate([np.arange(top - 1200, top), [top]])]
    cases = [{"k0": v} for v in alone] + [{"k0": np.repeat(np.arange(40), 50), "k1": rng.integers(0, 10_000, 2000)}, {"k0": np.arange(1500), "k1": np.arange(1500) // 9, "y0": np.arange(1500) % 2}]
    for values in cases:
        rows = len(values["k0"])
        for x in (np.ones((rows, 1), np.int64), 1 + (np.arange(rows)[:, None] > 800)):
            data = native.planned([f"7:{f}:" for f in values], list(values.values()), x)
            got = spark.range(1).select(native.sums(F.lit(bytearray(data)), F.lit(3).cast("long"), F.lit(40).cast("long"))).first()[0]
            assert np.array_equal(native.unpacked(got, 1), blocks.BitSums(values, x).of(blocks.coefficients(7, list(values), range(3, 40))))


def test_blocks_hold_values_that_follow_each_other(spark):
    """Blocks are full but for a task's last, and a task's values are in order."""
    import zlib

    df = spark.range(300_000).select(((F.col("id") * 7919) % 300_000).alias("k0"), F.lit(1).cast("long").alias("x0")).repartition(7)
    sizes, steps = [], 0
    for row in trials.packed(df, ["k0"], ["x0"], 0, 7).collect():
        whole = np.frombuffer(zlib.decompress(row["data"])[:32], np.int64)
        rows = int(whole[2])
        values = np.frombuffer(zlib.decompress(row["data"])[32 + 8 + len(b"7:k0:") :][: 8 * rows], np.int64)
        sizes.append(rows)
        steps += int((values[1:] == 1).sum())
    assert sum(sizes) == 300_000 and sum(n < trials.BLOCK for n in sizes) <= trials.PACKERS
    assert steps > 299_000


def test_segments_add_up():
    rng = np.random.default_rng(3)
    for most in (1, 4, 1 << 40):
        x = rng.integers(0, most + 1, (2000, 2))
        rows, ends, times = native.segments([np.arange(2000)], x)
        back = np.zeros_like(x)
        np.add.at(back, rows, np.repeat(times, np.diff(ends, prepend=0), axis=0))
        assert np.array_equal(back, x)


def test_trials_are_the_same_without_the_kernel(spark, monkeypatch):
    """Blocks and ranges of redraws smaller than the job; a filter side; three cases, one of them empty."""
    monkeypatch.setattr(trials, "BLOCK", 700)
    monkeypatch.setattr(trials, "LANES", 3)
    a = spark.range(3000).select((F.col("id") * 7 - 50).alias("v"), (1 + F.col("id") % 9).alias("x"))
    b = spark.range(2000).select(F.col("id").alias("v"), (F.col("id") % 5).alias("y"), F.lit(1).alias("x"))
    c = spark.range(3).select(F.col("id").alias("y"), F.lit(1).alias("x"))
    sides = [(a, {"k0": "v"}), (b.drop("y"), {"k0": "v"}), (b, {"k0": "v", "y0": "y"}), (c, {"y0": "y"}), (c.limit(0), {"y0": "y"})]
    make = lambda: sorted(map(tuple, trials.sketch_trials(sides, {0.1: 200, 0.01: 20}, 7, 3, [[0, 1], [0, 2, 3], [0, 2, 4]]).collect()))
    fast = make()
    monkeypatch.setattr(native, "available", lambda spark: False)
    assert fast and fast == make()
