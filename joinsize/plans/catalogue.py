"""Registered queries of the join-size engine and their SQL twins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import correlated, exact
from . import q_measures, q_sampling, q_sketch

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
for _part in (q_sampling, q_sketch, q_measures):
    QUERIES |= _part.QUERIES
    ORACLES |= _part.ORACLES


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders of customers of the first nations: estimate from samples, and the true size."""
    p = {"orders": 0.5, "customer": 0.5}
    late = {"customer": q_sampling.CITY}
    found = correlated.estimate_correlated(q_sampling.TWO, q_sampling.samples(spark, sf_dir, q_sampling.TWO, p), p, late)
    return found.crossJoin(F.broadcast(exact.exact_join_size(q_sampling.TWO, q_sampling.tables(spark, sf_dir, q_sampling.TWO), late)))
