"""Frequency-threshold coordinated samples (FTC), a baseline that needs all frequencies before it can sample.

A value of frequency F is in the sample of a table with threshold K with probability min(1, F / K), by a hash that the
tables share; all rows of an included value are kept. Thresholds are whole numbers, so that the test is one of integers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import Hash
from ..plans.graph import JoinGraph, UnsupportedByMethod
from .exact import key_frequencies


def refuse(graph: JoinGraph | None = None, *tables: DataFrame) -> None:
    if any(t.isStreaming for t in tables):
        raise UnsupportedByMethod("frequency thresholds need all frequencies first: a stream has none yet")
    if graph is not None and len(graph.tables) > 2:
        raise UnsupportedByMethod("frequency thresholds are defined for two tables")


def ftc_probability(freq: Column, k: int | Column) -> Column:
    return F.least(F.lit(1.0), freq / k)


def in_sample(bucket: Column, freq: Column, k: int | Column, space: int) -> Column:
    return bucket * k <= freq * space


def ftc_sample(df: DataFrame, key: str, k: int, h: Hash) -> DataFrame:
    """All rows of the included values, with the frequency f of their value: a second pass over the table."""
    refuse(None, df)
    freq = key_frequencies(df, key).select("v", "f")
    keys = freq.where(in_sample(h.bucket(F.col("v")), F.col("f"), F.lit(k), h.space))
    return df.join(keys, F.col(key) == F.col("v")).drop("v")


def contribution(f1: str, f2: str, k1, k2, c1: str | None = None, c2: str | None = None, form: str = "horvitz_thompson") -> Column:
    """What a value in both samples adds to the estimate."""
    f1, f2, c1, c2 = F.col(f1), F.col(f2), F.col(c1 or f1), F.col(c2 or f2)
    k1, k2 = (k if isinstance(k, Column) else F.lit(k) for k in (k1, k2))
    if form == "as_printed":
        over1, over2 = f1 >= k1, f2 >= k2
        return F.when(over1 & over2, (c1 * c2).cast("double")).when(over2, (k1 * c2).cast("double")).when(over1, (c1 * k2).cast("double")).otherwise(c1 * c2 * F.greatest(k1 / f1, k2 / f2))
    return c1 * c2 / F.least(F.lit(1.0), f1 / k1, f2 / k2)


def estimate_ftc(s1: DataFrame, s2: DataFrame, key1: str, key2: str, k1: int, k2: int, filters: tuple[Column | None, Column | None] = (None, None), form: str = "horvitz_thompson") -> DataFrame:
    """sampled_values and estimate, from two samples that carry their values' frequencies in f."""
    refuse(None, s1, s2)

    def side(s: DataFrame, key: str, cond: Column | None, n: int) -> DataFrame:
        passed = F.count_if(F.coalesce(cond, F.lit(False))) if cond is not None else F.count(F.lit(1))
        return s.groupBy(F.col(key).alias("v")).agg(F.max("f").alias(f"f{n}"), passed.alias(f"c{n}"))

    both = side(s1, key1, filters[0], 1).join(side(s2, key2, filters[1], 2), "v")
    return both.agg(F.count(F.lit(1)).alias("sampled_values"), F.coalesce(F.sum(contribution("f1", "f2", k1, k2, "c1", "c2", form)), F.lit(0.0)).alias("estimate"))


def expected_size(freq: DataFrame, k: int | Column) -> DataFrame:
    """Expected rows of the sample with threshold k."""
    return freq.agg(F.sum(F.col("f") * ftc_probability(F.col("f"), k)).alias("expected_rows"))


def thresholds(freq: DataFrame, ps: list[float], name: str) -> DataFrame:
    """One row of thresholds, <name>_0 and so on: those whose expected samples have p times all rows, for each p.

    Of n rows, the histogram of frequencies has at most sqrt(2 n) bars. Where bars up to one are sampled in part and those
    above are sure, the threshold is the sum of their squares over what is left of the sample; it is right if it lies
    between that bar and the next."""
    up = Window.orderBy("f")
    bars = freq.groupBy("f").agg(F.count(F.lit(1)).alias("n"))
    all_ = F.sum(F.col("f") * F.col("n")).over(Window.partitionBy())
    bars = bars.select("f", F.sum(F.col("f") * F.col("f") * F.col("n")).over(up).alias("partial"), (all_ - F.sum(F.col("f") * F.col("n")).over(up)).alias("above"), all_.alias("total"), F.lead("f").over(up).alias("next"))

    def best(p: float) -> Column:
        room = F.lit(p) * F.col("total") - F.col("above")
        k = F.col("partial") / F.when(room > 0, room)
        return F.greatest(F.lit(1), F.round(F.coalesce(F.min(F.when((k >= F.col("f")) & (F.col("next").isNull() | (k <= F.col("next"))), k)), F.lit(1.0))).cast("long"))

    return bars.agg(*[best(p).alias(f"{name}_{i}") for i, p in enumerate(ps)])


def solve_threshold(freq: DataFrame, rows: float) -> int:
    """The threshold whose expected sample has so many rows. The histogram of frequencies has few bars: of n rows, at
    most sqrt(2 n); it is solved on the driver."""
    bars = [(r["f"], r["count"]) for r in freq.groupBy("f").count().collect()]
    if not bars:
        return 1
    lo, hi = 1.0, max(1.0, sum(f * f * n for f, n in bars) / max(rows, 1e-9))
    for _ in range(80):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if sum(f * min(1.0, f / mid) * n for f, n in bars) > rows else (lo, mid)
    return max(1, round(hi))
