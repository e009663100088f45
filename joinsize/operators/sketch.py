"""Sign sketches of tables, averaged over independent atoms, with sketches of filter ranges.

An atom of a table is the sum, over its rows, of the product of the signs of its join keys and of the attributes that
late filters may speak of. The product of the tables' atoms has the join size as its mean. A filter is one more table,
that of the admissible values, and has an atom, too.

Tables are first reduced to frequencies, so the signs are drawn once per key and atom; partial sums leave one row an atom
and task for the shuffle."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import SignFamily, drawn, drawn_hash
from ..plans.graph import UnsupportedByMethod


def atoms(spark: SparkSession, k: int, seed: int, families) -> DataFrame:
    """k rows with the coefficients of each family's signs: for a broadcast."""
    return drawn(spark, k, seed, families, "atom")


def sign(family: str, value: Column) -> Column:
    return SignFamily(drawn_hash(family)).sign(value)


def compact(df: DataFrame, columns: dict[str, Column]) -> DataFrame:
    """Rows by the values that have signs: <family> columns and f. Rows with a null among them join nothing."""
    named = df.select(*[c.alias(f) for f, c in columns.items()])
    whole = reduce(lambda a, b: a & b, [F.col(f).isNotNull() for f in columns])
    return named.where(whole).groupBy(*columns).agg(F.count(F.lit(1)).alias("f"))


def sign_sketch(df: DataFrame, columns: dict[str, Column], atoms: DataFrame, by: tuple[str, ...] = ("atom",)) -> DataFrame:
    """atom, value: sum over rows of the product of the signs of `columns`, family by family."""
    small = df if df.isStreaming else compact(df, columns)
    if df.isStreaming:
        small = df.select(*[c.alias(f) for f, c in columns.items()], F.lit(1).cast("long").alias("f"))
    product = reduce(lambda a, b: a * b, [sign(f, F.col(f)) for f in columns])
    return small.crossJoin(F.broadcast(atoms)).groupBy(*by).agg(F.sum(F.col("f") * product).alias("value"))


def filter_sketch(domain: DataFrame, family: str, atoms: DataFrame) -> DataFrame:
    """atom, value: the signs of the admissible values, each once. domain has them in column y."""
    return domain.select("y").where("y is not null").distinct().crossJoin(F.broadcast(atoms)).groupBy("atom").agg(F.sum(sign(family, F.col("y"))).alias("value"))


def range_domain(spark: SparkSession, *ranges: tuple[int, int]) -> DataFrame:
    """Admissible values of a union of ranges, ends included."""
    parts = [spark.range(lo, hi + 1).select(F.col("id").alias("y")) for lo, hi in ranges]
    return reduce(DataFrame.unionByName, parts).distinct()


def bucket_of(value: Column, width: float) -> Column:
    """The bucket of a real attribute; filters must fall on edges of buckets."""
    return F.floor(value / width).cast("long")


def bucket_edge(limit: float, width: float) -> int:
    edge = limit / width
    if edge != int(edge):
        raise UnsupportedByMethod(f"a filter at {limit} is not on an edge of buckets of {width}")
    return int(edge)


def refuse_residual() -> None:
    raise UnsupportedByMethod("sketches can't answer conditions across tables or over domains that can't be listed")


def products(*sketches: DataFrame) -> DataFrame:
    """atom, product over sketches."""
    out = sketches[0].select("atom", F.col("value").alias("product"))
    for s in sketches[1:]:
        out = out.join(s, "atom").select("atom", (F.col("product").cast("decimal(38,0)") * F.col("value")).alias("product"))
    return out


def estimate_sketch(*sketches: DataFrame, combine: str = "mean", groups: int = 5) -> DataFrame:
    """estimate: mean over atoms of the products, or the median of the means of groups of atoms."""
    each = products(*sketches)
    if combine == "mean":
        return each.agg((F.sum("product").cast("double") / F.count(F.lit(1))).alias("estimate"))
    means = each.groupBy(F.col("atom") % groups).agg((F.sum("product").cast("double") / F.count(F.lit(1))).alias("mean"))
    return means.agg(F.percentile("mean", F.lit(0.5)).alias("estimate"))


def atoms_for_budget(p: float, sizes: list[int]) -> int:
    """As many atoms a table as a sampler of probability p would keep rows of it, on average over the tables."""
    return max(1, int(p * sum(sizes) / len(sizes) + 1e-9))


def add(*sketches: DataFrame) -> DataFrame:
    """The sketch of all rows of several parts of a table."""
    return reduce(DataFrame.unionByName, sketches).groupBy("atom").agg(F.sum("value").alias("value"))
