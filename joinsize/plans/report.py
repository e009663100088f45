"""Measures of accuracy and cost over the trials' results: one row a method and setting."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def relative_error(spreads: DataFrame, truth: Column) -> DataFrame:
    """Standard deviation of the estimates over the true size."""
    return spreads.withColumn("relative_error", F.round(F.col("sd") / truth, 6))


def bias_report(spreads: DataFrame, truth: Column) -> DataFrame:
    """bias: mean over truth, less 1; standard_error: of that."""
    return spreads.select("*", F.round(F.col("mean") / truth - 1, 6).alias("bias"), F.round(F.col("sd") / F.sqrt("trials") / truth, 6).alias("standard_error"))


def estimate_histogram(trials: DataFrame, factor: Column, width: float) -> DataFrame:
    """How many estimates are in each bucket [lower, lower + width)."""
    at = F.floor(F.col("n").cast("double") / factor / width).cast("long")
    return trials.groupBy((at * int(width)).alias("lower")).agg(F.count(F.lit(1)).alias("estimates"))


def q_error(estimate: Column, truth: Column) -> Column:
    """How many times too large or too small; null where an estimate is 0."""
    return F.when(estimate > 0, F.greatest(estimate / truth, truth / estimate))


def space_report(rows: DataFrame, attributes: int) -> DataFrame:
    """synopsis, rows, values: what a sample of so many rows or a sketch of so many atoms keeps."""
    return rows.withColumn("values", F.col("rows") * attributes)
