"""Variants of the tables that the experiments run on, all deterministic functions of keys."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import PRIME, PolyHash


def replicate_rows(df: DataFrame, key: str, h: PolyHash, lo: int = 0, hi: int = 100) -> DataFrame:
    """Each row lo..hi times, as a hash of its key says; about (lo + hi) / 2 copies on average."""
    copies = F.lit(lo) + h.bucket(F.col(key)) % (hi - lo + 1)
    return df.withColumn("copy", F.explode(F.when(copies > 0, F.sequence(F.lit(1).cast("long"), copies))))


def pad_unmatched_keys(df: DataFrame, key: str, extra: int = 15, step: int = 1 << 40) -> DataFrame:
    """extra more rows a row, with keys that no other table has."""
    return df.withColumn("pad", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(extra).cast("long")))).withColumn(key, F.col(key) + F.col("pad") * step).drop("pad")


def dedupe_keys(df: DataFrame, key: str, order: str) -> DataFrame:
    """One row a key, that of the smallest order."""
    return df.withColumn("__n", F.row_number().over(Window.partitionBy(key).orderBy(order))).where("__n = 1").drop("__n")


def plant_hot_key(df: DataFrame, key: str, order: str, h: PolyHash, share: float = 0.1, hot: int | None = None) -> DataFrame:
    """About `share` of the rows get one key, the smallest by default; each key keeps its first row, so the number of
    rows and of keys stays."""
    first = F.row_number().over(Window.partitionBy(key).orderBy(order)) == 1
    target = F.lit(hot).cast("long") if hot is not None else F.col("__hot")
    out = df.withColumn("__first", first)
    if hot is None:
        out = out.crossJoin(F.broadcast(df.agg(F.min(key).alias("__hot"))))
    moved = ~F.col("__first") & (h.bucket(F.col(order)) < int(share * PRIME))
    return out.withColumn(key, F.when(moved, target).otherwise(F.col(key))).select(*df.columns)


def filter_sweep(df: DataFrame, column: str, limits: list[float]) -> list[tuple[float, DataFrame]]:
    """The table under column < limit, for each limit."""
    return [(x, df.where(F.col(column) < x)) for x in limits]
