"""Block matrix join for nearest neighbours.

Queries and data are dealt into blocks, and each pair of a query block and a data block is one task's tile. A tile first
multiplies int8 forms of the unit vectors. Their rounding errors bound the true cosine from both sides:
|a.b - a'.b'| <= |a - a'| |b| + |a'| |b - b'|. A pair whose upper bound is below the k-th best lower bound seen so far can
not be an answer; the surviving pairs are computed again in double precision from the original vectors, and heaps keep
the best k of each query, in the tile and then over all tiles. Nothing is approximate in the result.

Vectors that are null, empty, zero, or hold null or non-finite components take no part, nor do rows with a null id or
pairs of different dimension. Repeated rows of an id are one neighbour, with the best of its scores, and an id is no
neighbour of itself. Ties go to the smaller id.
"""

from __future__ import annotations

import heapq
import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Tiling:
    query_rows: int = 2048
    data_rows: int = 16_384
    step_rows: int = 4096


def usable(vector: Column, nonzero: bool) -> Column:
    """True where a vector takes part."""
    bad = F.exists(vector, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(math.inf)))
    some = F.size(vector) > 0
    return F.coalesce(vector.isNotNull() & some & ~bad & (F.exists(vector, lambda x: x != 0) if nonzero else F.lit(True)), F.lit(False))


def best_first(pairs: DataFrame, k: int, groups: int) -> DataFrame:
    """The k best of each query, through two rounds so that no task gets all tiles of a query."""
    one = pairs.groupBy("query_id", "vec_id", F.pmod(F.xxhash64("vec_id"), F.lit(groups)).alias("group")).agg(F.max("score").alias("score"))
    order = [F.col("score").desc(), F.col("vec_id")]
    first = one.withColumn("rank", F.row_number().over(Window.partitionBy("query_id", "group").orderBy(*order))).where(F.col("rank") <= k)
    last = first.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(*order))).where(F.col("rank") <= k)
    return last.select("query_id", "rank", "vec_id", "score")


def rows(vectors: pd.Series) -> np.ndarray:
    return np.vstack([np.asarray(v, dtype=np.float64) for v in vectors])


class Quantised:
    """Unit vectors, their int8 forms, and what rounding took from each."""

    def __init__(self, v: np.ndarray):
        scale = np.abs(v).max(axis=1, keepdims=True)
        w = v / scale
        unit = w / np.sqrt((w * w).sum(axis=1, keepdims=True))
        self.step = np.abs(unit).max(axis=1) / 127
        self.small = np.rint(unit / self.step[:, None]).astype(np.int8)
        back = self.small * self.step[:, None]
        self.error = np.sqrt(((unit - back) ** 2).sum(axis=1)) + 1e-9
        self.length = np.sqrt((back * back).sum(axis=1))


def products(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Products of int8 rows. Sums of up to 1040 products stay below 2 ** 24, so single precision holds them exactly."""
    kind = np.float32 if a.shape[1] <= 1040 else np.float64
    return a.astype(kind) @ b.astype(kind).T


def cosine(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Of rows paired one by one, in double precision, summed in the order of components.

    Rows are brought near 1 by a power of two first, which changes no digit of the result and keeps squares of huge and
    tiny components in range."""
    a, b = (np.ldexp(x, -np.frexp(np.abs(x).max(axis=1, initial=0))[1][:, None]) for x in (a, b))
    dot, aa, bb = (np.zeros(len(a)) for _ in range(3))
    for i in range(a.shape[1]):
        dot += a[:, i] * b[:, i]
        aa += a[:, i] * a[:, i]
        bb += b[:, i] * b[:, i]
    return dot / (np.sqrt(aa) * np.sqrt(bb))


def tile(q_ids: np.ndarray, q: np.ndarray, d_ids: np.ndarray, d: np.ndarray, k: int, step: int) -> list[tuple[int, int, float]]:
    """The k best of every query among the data rows."""
    heaps: list[list[tuple[float, int]]] = [[] for _ in q_ids]
    held: list[set[int]] = [set() for _ in q_ids]
    qq = Quantised(q)
    floor = np.full(len(q_ids), -np.inf)
    for lo in range(0, len(d_ids), step):
        ids, part = d_ids[lo : lo + step], d[lo : lo + step]
        dq = Quantised(part)
        near = products(qq.small, dq.small) * (qq.step[:, None] * dq.step[None, :])
        slack = qq.error[:, None] + qq.length[:, None] * dq.error[None, :]
        own = q_ids[:, None] == ids[None, :]
        low = np.where(own, -np.inf, near - slack)
        if len(ids) > k and len(np.unique(ids)) == len(ids):
            floor = np.maximum(floor, np.partition(low, len(ids) - k, axis=1)[:, len(ids) - k])
        left, right = np.nonzero((near + slack >= floor[:, None]) & ~own)
        for at in range(0, len(left), 1 << 16):
            i, j = left[at : at + (1 << 16)], right[at : at + (1 << 16)]
            for x, y, s in zip(i.tolist(), ids[j].tolist(), cosine(q[i], part[j]).tolist()):
                heap, item = heaps[x], (s, -y)
                if y in held[x]:
                    old = next(o for o in heap if o[1] == -y)
                    if old < item:
                        heap[heap.index(old)] = item
                        heapq.heapify(heap)
                elif len(heap) < k:
                    heapq.heappush(heap, item)
                    held[x].add(y)
                elif heap[0] < item:
                    held[x].discard(-heapq.heapreplace(heap, item)[1])
                    held[x].add(y)
        full = [h[0][0] if len(h) == k else -np.inf for h in heaps]
        floor = np.maximum(floor, np.asarray(full) - 1e-9)
    return [(int(q_ids[x]), -y, s) for x, heap in enumerate(heaps) for s, y in heap]


def nearest(queries: DataFrame, data: DataFrame, k: int = 5, id_col: str = "vec_id", vector_col: str = "embedding", tiling: Tiling = Tiling()) -> DataFrame:
    """query_id, rank, vec_id, score: the k largest cosines of every query among the rows of data."""

    def side(df: DataFrame) -> DataFrame:
        vector = F.col(vector_col).cast("array<double>")
        return df.select(F.col(id_col).cast("long").alias("id"), vector.alias("v")).where(F.col("id").isNotNull() & usable(F.col("v"), True)).withColumn("dim", F.size("v"))

    q, d = side(queries), side(data)
    n_q, n_d = max(1, -(-q.count() // tiling.query_rows)), max(1, -(-d.count() // tiling.data_rows))
    # Blocks are dealt by a hash of all of the row, so that copies of one vector or one id don't share a block.
    deal = lambda n: F.pmod(F.xxhash64("id", "v"), F.lit(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    q = q.withColumn("qb", deal(n_q)).withColumn("db", every(n_d))
    d = d.withColumn("db", deal(n_d)).withColumn("qb", every(n_q))

    def solve(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(left) and len(right):
            out = tile(left["id"].to_numpy(), rows(left["v"]), right["id"].to_numpy(), rows(right["v"]), k, tiling.step_rows)
        return pd.DataFrame(out, columns=["query_id", "vec_id", "score"])

    pairs = q.groupBy("qb", "db", "dim").cogroup(d.groupBy("qb", "db", "dim")).applyInPandas(solve, "query_id long, vec_id long, score double")
    return best_first(pairs, k, max(1, math.isqrt(n_d)))


def sql(k: int = 5, every: int = 50) -> str:
    """Brute force over embeddings in DuckDB's SQL, components summed in their order."""
    return f"""
with e as materialized (select vec_id, embedding::double[] v from embeddings where vec_id is not null and embedding is not null and len(embedding) > 0
  and len(list_filter(embedding, lambda x: x is null or isnan(x) or isinf(x))) = 0 and len(list_filter(embedding, lambda x: x <> 0)) > 0),
c as (select vec_id, i, v[i] x, len(v) n from e, unnest(range(1, len(v) + 1)) t(i)),
u as (select vec_id, v, list_reduce(list_transform(v, lambda x: x * x), lambda a, b: a + b) s from e),
p as (select q.vec_id query_id, d.vec_id, list_reduce(list_transform(range(1, len(q.v) + 1), lambda i: q.v[i] * d.v[i]), lambda a, b: a + b) / (sqrt(q.s) * sqrt(d.s)) score
  from u q join u d on q.vec_id % {every} = 0 and q.vec_id <> d.vec_id and len(q.v) = len(d.v)),
r as (select *, cast(row_number() over (partition by query_id order by score desc, vec_id) as integer) rank from p)
select query_id, rank, vec_id, score from r where rank <= {k}"""
