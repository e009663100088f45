"""Closed forms of the estimators' variances, from frequency tables.

Each comes as corrected (what the estimator really has) and, where they differ, as_printed. Sums over frequencies are
exact decimals that become doubles in the last step, or doubles where they have more than 38 digits (`total`)."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.exact import COUNT, counted, total
from ..operators.threshold import ftc_probability
from .graph import JoinGraph


def moments(pairs: DataFrame, f1: str = "f1", f2: str = "f2") -> DataFrame:
    """One row of sums over values: j (f1 f2), a (f1^2), b (f2^2), c (f1^2 f2^2), d (f1^2 f2), e (f1 f2^2), n1, n2."""
    x, y = F.col(f1), F.col(f2)
    return pairs.agg(
        total(x, y).alias("j"), total(x, x).alias("a"), total(y, y).alias("b"), total(x, x, y, y).alias("c"),
        total(x, x, y).alias("d"), total(x, y, y).alias("e"), total(x).alias("n1"), total(y).alias("n2"),
    )


J, A, B, C, D, E, N1, N2 = ("j", "a", "b", "c", "d", "e", "n1", "n2")


def var_bernoulli(p1: float, p2: float, approx: bool = False) -> Column:
    """Over moments. approx: for small p, what is left when 1 / p - 1 is taken for 1 / p."""
    w1, w2 = (1 / p1, 1 / p2) if approx else (1 / p1 - 1, 1 / p2 - 1)
    return w1 * w2 * F.col(J) + w1 * F.col(E) + w2 * F.col(D)


def var_correlated(p: float, approx: bool = False) -> Column:
    return (1 / p if approx else 1 / p - 1) * F.col(C)


def var_sketch(k: int, form: str = "corrected") -> Column:
    """Over moments of all values of either table. as_printed has the last term once instead of twice."""
    return (F.col(A) * F.col(B) + F.col(J) * F.col(J) - (1 if form == "as_printed" else 2) * F.col(C)) / k


def bound_sketch(k: int) -> Column:
    return 2 * F.col(A) * F.col(B) / k


def bound_sketch_unique(k: int) -> Column:
    """The bound where every key of the second table is unique."""
    return 2 * F.col(N2) * F.col(A) / k


def dvar_dp(method: str, p: float) -> Column:
    """Slope of the variance at p = p1 = p2."""
    if method == "corr":
        return -F.col(C) / (p * p)
    return -2 * (1 / p - 1) / (p * p) * F.col(J) - (F.col(D) + F.col(E)) / (p * p)


def crossover_probability() -> Column:
    """Bernoulli has the smaller variance above this probability; null: nowhere below 1."""
    gain = F.col(C) - (F.col(D) + F.col(E))
    return F.when(gain > 0, F.col(J) / (gain + F.col(J)))


def sketch_beats_correlated(p: float, k: int) -> Column:
    """Where the second table's keys are unique: whether 2 n2 / k is below 1 / p."""
    return 2 * F.col(N2) / k < 1 / p


def var_ftc(pairs: DataFrame, k1: int, k2: int, f1c: str = "f1", f2c: str = "f2", approx: str | None = None) -> DataFrame:
    """Variance of the coordinated threshold sample. approx: 'unique' for f2 = 1, 'probabilistic' if no value is sure."""
    x, y = F.col(f1c), F.col(f2c)
    if approx == "unique":
        return pairs.agg(((k2 - 1) * total(x, x)).alias("variance"))
    if approx == "probabilistic":
        ratio = F.greatest(k1 / F.col("f1"), k2 / F.col("f2"))
    else:
        ratio = 1 / F.least(ftc_probability(F.col("f1"), F.lit(k1)), ftc_probability(F.col("f2"), F.lit(k2)))
    return pairs.agg(F.coalesce(F.sum((ratio - 1) * x.cast("double") * x * y * y), F.lit(0.0)).alias("variance"))


def var_bernoulli_n(graph: JoinGraph, tables: dict[str, DataFrame], p: dict[str, float], filters: dict | None = None) -> DataFrame:
    """Any number of tables: every set of tables adds the product of (1 / p - 1) over it, times the squared numbers of
    output rows that hold a combination of its rows. Rows with equal keys are counted, not enumerated."""
    names = graph.tables
    rows = None
    for i, t in enumerate(names):
        df, keys = counted(tables[t], graph.columns(t), (filters or {}).get(t))
        df = df.withColumnRenamed("n", f"n{i}")
        rows = df if rows is None else rows.join(df, [k for k in keys if k in rows.columns])
    out = None
    for members in range(1, 1 << len(names)):
        inside = [i for i in range(len(names)) if members >> i & 1]
        keys = [k for k in graph.class_names() if any(k in graph.columns(names[i]) for i in inside)]
        rest = reduce(lambda x, y: x * y, [F.col(f"n{i}") for i in range(len(names)) if i not in inside], F.lit(1).cast(COUNT))
        combos = [F.col(f"n{i}") for i in inside]
        weight = 1.0
        for i in inside:
            weight *= 1 / p[names[i]] - 1
        groups = rows.groupBy(*keys, *[f"n{i}" for i in inside]).agg(F.sum(rest.cast(COUNT)).alias("g"))
        one = groups.agg((weight * total(*combos, F.col("g"), F.col("g"))).alias("v"))
        out = one if out is None else out.unionByName(one)
    return out.agg(F.sum("v").alias("variance"))


def sketch_parts(joint: DataFrame, admissible: DataFrame | None) -> DataFrame:
    """One side of a filtered sketch variance: tag, w, v, y, x. joint has v, y, x; admissible has y, or is None for a
    side without a filter. The side's matrix over keys is the sum of w * X X' over its tags."""
    if admissible is None:
        return joint.groupBy("v").agg(F.sum("x").alias("x")).select(F.lit("f").alias("tag"), F.lit(1).cast(COUNT).alias("w"), "v", F.lit(0).cast("long").alias("y"), "x")
    size = admissible.agg(F.count(F.lit(1)).cast(COUNT).alias("w"))
    passed = joint.join(admissible, "y", "left_semi")
    all_ = joint.crossJoin(F.broadcast(size)).select(F.lit("x").alias("tag"), "w", "v", F.col("y").cast("long").alias("y"), "x")
    sums = passed.groupBy("v").agg(F.sum("x").alias("x")).select(F.lit("c").alias("tag"), F.lit(2).cast(COUNT).alias("w"), "v", F.lit(0).cast("long").alias("y"), "x")
    some = passed.select(F.lit("y").alias("tag"), F.lit(-2).cast(COUNT).alias("w"), "v", F.col("y").cast("long").alias("y"), "x")
    return all_.unionByName(sums).unionByName(some)


def var_sketch_filtered(side1: DataFrame, side2: DataFrame, size: DataFrame, k: int = 1) -> DataFrame:
    """variance (exact) and safe_bound of the filtered sketch estimate. size: one row, n, the filtered join's size."""
    sq = F.col("w") * (F.col("x").cast(COUNT) * F.col("x"))
    trace = lambda s, n: s.agg(total(F.col("w"), F.col("x"), F.col("x")).alias(n))
    per_key = lambda s, n: s.groupBy("v").agg(F.sum(sq).alias(n))
    diagonal = per_key(side1, "m1").join(per_key(side2, "m2"), "v").agg(total(F.col("m1"), F.col("m2")).alias("dd"))
    left = side1.select(F.col("tag").alias("t1"), F.col("w").alias("w1"), "v", F.col("y").alias("y1"), F.col("x").alias("x1"))
    right = side2.select(F.col("tag").alias("t2"), F.col("w").alias("w2"), "v", F.col("y").alias("y2"), F.col("x").alias("x2"))
    cross = left.join(right, "v").groupBy("t1", "t2", "w1", "w2", "y1", "y2").agg(F.sum((F.col("x1").cast(COUNT) * F.col("x2")).cast(COUNT)).alias("g"))
    inner = cross.agg(total(F.col("w1"), F.col("w2"), F.col("g"), F.col("g")).alias("ii"))
    one = trace(side1, "t1")
    for part in (trace(side2, "t2"), diagonal, inner, size.select(F.coalesce("n", F.lit(0)).cast("double").alias("jj"))):
        one = one.crossJoin(F.broadcast(part))
    exact = F.col("t1") * F.col("t2") + 2 * F.col("ii") - 2 * F.col("dd") - F.col("jj") * F.col("jj")
    safe = 3 * F.col("t1") * F.col("t2") - F.col("jj") * F.col("jj")
    return one.select((exact / k).alias("variance"), (safe / k).alias("safe_bound"))


def printed_side(joint: DataFrame, admissible: DataFrame | None, name: str) -> DataFrame:
    """A side of the printed bound: |R| times the squared joint counts, plus the squared filtered counts; without a
    filter, the squared frequencies."""
    square = lambda n: total(F.col(n), F.col(n))
    if admissible is None:
        return joint.groupBy("v").agg(F.sum("x").alias("x")).agg(square("x").alias(name))
    size = admissible.agg(F.count(F.lit(1)).cast("double").alias("r"))
    own = joint.agg(square("x").alias("s"))
    passed = joint.join(admissible, "y", "left_semi").groupBy("v").agg(F.sum("x").alias("x")).agg(square("x").alias("q"))
    return own.crossJoin(F.broadcast(size)).crossJoin(F.broadcast(passed)).select((F.col("r") * F.col("s") + F.col("q")).alias(name))


def bound_filtered_printed(side1: tuple[DataFrame, DataFrame | None], side2: tuple[DataFrame, DataFrame | None], k: int = 1) -> DataFrame:
    """The printed bound of the filtered variance. It is not one where the join key has several values."""
    return printed_side(*side1, "s1").crossJoin(F.broadcast(printed_side(*side2, "s2"))).select((2 * F.col("s1") * F.col("s2") / k).alias("bound"))
