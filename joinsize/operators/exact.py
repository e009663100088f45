"""True join sizes and the frequency tables that everything else is computed from.

Joins are never materialised: every table becomes counts by its class values, and counts are multiplied along the join
graph, with classes summed out as soon as no other table has them. A key with a billion rows is one row a side."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.graph import GraphError, JoinGraph

COUNT = "decimal(38,0)"


def total(*factors: Column) -> Column:
    """Sum of products of whole numbers, as a double: from exact decimals where all of them, and their sum, have at most
    38 digits, else from doubles. 0 over no rows."""
    exact = reduce(F.try_multiply, [f.cast(COUNT) for f in factors])
    rough = reduce(lambda a, b: a * b, [f.cast("double") for f in factors])
    whole = F.when(F.count_if(exact.isNull() & rough.isNotNull()) == 0, F.try_sum(exact))
    return F.coalesce(whole.cast("double"), F.sum(rough), F.lit(0.0))


def key_frequencies(df: DataFrame, key: Column | str, cond: Column | None = None, name: str = "f") -> DataFrame:
    """v, f (rows with the key) and f_c (those that pass cond); null keys join nothing and are left out."""
    key = F.col(key) if isinstance(key, str) else key
    passed = F.count_if(F.coalesce(cond, F.lit(False))) if cond is not None else F.count(F.lit(1))
    return df.select(key.alias("v"), *[F.col(c) for c in df.columns if c != "v"]).where("v is not null").groupBy("v").agg(F.count(F.lit(1)).alias(name), passed.alias(f"{name}_c"))


def joint_frequencies(df: DataFrame, key: Column | str, *attributes: Column | str) -> DataFrame:
    """v, y (or y0, y1, ...) and x, the rows that have both."""
    col = lambda c: F.col(c) if isinstance(c, str) else c
    names = ["y"] if len(attributes) == 1 else [f"y{i}" for i in range(len(attributes))]
    return df.select(col(key).alias("v"), *[col(a).alias(n) for a, n in zip(attributes, names)]).where("v is not null").groupBy("v", *names).agg(F.count(F.lit(1)).alias("x"))


def one_row_per_class(df: DataFrame, columns: dict[str, list[str]]) -> DataFrame:
    """Class columns beside the table's own: rows with null keys, or unequal keys of one class, join nothing."""
    for k, cols in columns.items():
        df = df.where(F.col(cols[0]).isNotNull())
        for other in cols[1:]:
            df = df.where(F.col(cols[0]) == F.col(other))
    return df.withColumns({k: F.col(cols[0]) for k, cols in columns.items()})


def counted(df: DataFrame, columns: dict[str, list[str]], cond: Column | str | None = None, extra: tuple[str, ...] = (), measure: Column | None = None) -> tuple[DataFrame, tuple[str, ...]]:
    """Rows (or a measure's sum) by class value, with further grouping columns if asked for."""
    if cond is not None:
        df = df.where(cond)
    keys = (*columns, *extra)
    n = F.sum(measure) if measure is not None else F.count(F.lit(1)).cast(COUNT)
    return one_row_per_class(df, columns).groupBy(*keys).agg(n.alias("n")), keys


def multiply(parts: list[tuple[DataFrame, tuple[str, ...]]], keep: tuple[str, ...] = ()) -> DataFrame:
    """Sum of products of counts over all class values, grouped by `keep`: the size of the join."""
    (acc, cols), rest = parts[0], list(parts[1:])
    while rest:
        at = next((i for i, (_, c) in enumerate(rest) if set(c) & set(cols)), None)
        if at is None:
            raise GraphError("the join graph is not connected")
        df, more = rest.pop(at)
        shared = [c for c in more if c in cols]
        right = df.withColumnRenamed("n", "__m")
        acc = acc.join(right, shared).withColumn("n", F.col("n") * F.col("__m"))
        needed = {c for _, cs in rest for c in cs} | set(keep)
        cols = tuple(c for c in dict.fromkeys((*cols, *more)) if c in needed)
        acc = acc.groupBy(*cols).agg(F.sum("n").alias("n")) if cols else acc.agg(F.sum("n").alias("n"))
    if set(cols) != set(keep):
        acc = acc.groupBy(*keep).agg(F.sum("n").alias("n")) if keep else acc.agg(F.sum("n").alias("n"))
    return acc


def join_size(graph: JoinGraph, tables: dict[str, DataFrame], filters: dict[str, Column | str] | None = None, group_by: dict[str, tuple[str, ...]] | None = None, measure: tuple[str, Column] | None = None) -> DataFrame:
    """n: rows of the filtered join, or the sum of a measure of one table over them, grouped by columns of the tables."""
    filters, group_by = filters or {}, group_by or {}
    if any(c == "n" for g in group_by.values() for c in g):
        raise ValueError("the result's count is called n: rename the column to group by")
    parts = [counted(tables[t], graph.columns(t), filters.get(t), group_by.get(t, ()), measure[1] if measure and measure[0] == t else None) for t in graph.tables]
    return multiply(parts, tuple(c for g in group_by.values() for c in g))


def exact_join_size(graph: JoinGraph, tables: dict[str, DataFrame], filters: dict[str, Column | str] | None = None) -> DataFrame:
    return join_size(graph, tables, filters).select(F.coalesce("n", F.lit(0)).cast("long").alias("join_size"))


def pair_frequencies(f1: DataFrame, f2: DataFrame, how: str = "inner") -> DataFrame:
    """v, f1, f1_c, f2, f2_c from two frequency tables."""
    a = f1.select("v", F.col("f").alias("f1"), F.col("f_c").alias("f1_c"))
    b = f2.select("v", F.col("f").alias("f2"), F.col("f_c").alias("f2_c"))
    return a.join(b, "v", how).fillna(0, ["f1", "f1_c", "f2", "f2_c"])
