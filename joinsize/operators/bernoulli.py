"""Independent Bernoulli samples: each row is kept or not for itself."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import Hash, included
from ..plans.graph import JoinGraph
from .exact import join_size


def bernoulli_sample(df: DataFrame, p: float, rid: Column | None = None, hash: Hash | None = None, seed: int = 0) -> DataFrame:
    """Rows kept with probability p, by a hash of the row's identity or, without one, by a random number.

    The hash makes the sample reproducible and safe to replay; random numbers depend on how rows are dealt out."""
    if rid is not None and hash is not None:
        return df.where(included(hash, rid, p))
    return df if p >= 1 else df.where(F.rand(seed) < p)


def estimate_bernoulli(graph: JoinGraph, samples: dict[str, DataFrame], p: dict[str, float], filters: dict[str, Column | str] | None = None) -> DataFrame:
    """sample_join, p_inc and estimate: rows of the samples' join over the product of all probabilities."""
    scale = 1.0
    for t in graph.tables:
        scale *= p[t]
    n = F.coalesce("n", F.lit(0))
    return join_size(graph, samples, filters).select(n.cast("long").alias("sample_join"), F.lit(scale).alias("p_inc"), (n.cast("double") / scale).alias("estimate"))


def bernoulli_step(*p: float) -> float:
    """Every estimate is a multiple of this."""
    out = 1.0
    for x in p:
        out *= x
    return 1 / out
