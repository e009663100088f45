"""Exact top-k search by a Voronoi join.

Pivots, as many as the square root of the data asks for, part the space into cells. A sample of the data, of bounded size,
is tried by every query first: the k-th best of its scores is a floor that no answer of the query is below. Queries are
grouped by the cells they lie in, and each group is summed up for every pivot p by the largest of q.p - floor(q) and by
the least and largest distance of its queries from p. For a data row o of p's cell,
    q.o  <=  q.p + |q| |o - p|      and      2 q.o  <=  |q|^2 + |o|^2 - (|q - p| - |o - p|)^2   for any pivot,
so the summaries tell the groups that a row can be an answer in. It is replicated to those and no others. Each group is
solved where it lies, in tasks of bounded numbers of queries and data rows: there, cells of data are visited in the order
of their bounds, each by the queries that still may gain from it, while the floors rise.

Scores are inner products of whole numbers. Vectors that are null, empty, or hold null or non-finite components take no
part, nor do rows with a null id or pairs of different dimension. Repeated rows of an id count once, with their best
score; an id is no answer to itself; ties go to the smaller id.
The sample has at most Cells.sample rows and Cells.sample_bytes; it and the summaries are all that goes to the driver.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .blocks import best_first, rows, usable

LEAST = -(2**63)


@dataclass(frozen=True)
class Cells:
    least_pivots: int = 16
    most_pivots: int = 256
    sample: int = 8192
    sample_bytes: int = 32 << 20
    group_rows: int = 512
    query_rows: int = 4096
    chunk_rows: int = 16_384


def whole(v: np.ndarray, factor: int) -> np.ndarray:
    """floor, as doubles: from 2 ** 52 on, doubles are whole already."""
    y = factor * v
    return np.where(np.abs(y) < 2.0**52, np.floor(y), y)


def exact_products(q: np.ndarray, d: np.ndarray) -> np.ndarray:
    """Inner products of whole numbers, exact: in doubles where they stay below 2 ** 53, else in integers of any size.
    What doesn't fit a long is the nearest long."""
    if not len(q) or not len(d) or np.abs(q).max(initial=0) * np.abs(d).max(initial=0) * q.shape[1] < 2.0**53:
        return (q @ d.T).astype(np.int64)
    whole_numbers = np.vectorize(int, otypes=[object])
    out = whole_numbers(q) @ whole_numbers(d).T
    return np.clip(out, -(2**63), 2**63 - 1).astype(np.int64)


def distances(v: np.ndarray, pivots: np.ndarray) -> np.ndarray:
    """Of rows from pivots; never more than a rounding error off, for which `loose` makes room."""
    return np.sqrt(np.maximum((v * v).sum(1)[:, None] + (pivots * pivots).sum(1)[None, :] - 2 * v @ pivots.T, 0))


def loose(bound: np.ndarray, size: np.ndarray) -> np.ndarray:
    """A bound with room for rounding, in proportion to the numbers it was made of."""
    return bound + 1e-6 * (1 + size)


class Space:
    """The pivots of a dimension, the sample, and the groups that queries fall into by their cells."""

    def __init__(self, sample_ids: list[int], sample: np.ndarray, n_data: int, n_queries: int, cells: Cells):
        distinct = np.unique(sample, axis=0)
        spread = np.random.default_rng(1).permutation(len(distinct))
        most = min(cells.most_pivots, max(cells.least_pivots, math.isqrt(n_data)))
        self.pivots, self.ids, self.sample = distinct[spread[:most]], np.asarray(sample_ids, dtype=np.int64), sample
        groups = max(1, min(len(self.pivots), n_queries // cells.group_rows))
        self.group_of = np.zeros(len(self.pivots), dtype=int)
        if len(self.pivots):
            self.group_of[:] = distances(self.pivots, self.pivots[:groups]).argmin(1)

    def floors(self, ids: np.ndarray, q: np.ndarray, k: int) -> np.ndarray:
        """A score that each query has k answers of, at least."""
        out = np.full(len(q), -np.inf)
        for lo in range(0, len(q), 512):
            scores = exact_products(q[lo : lo + 512], self.sample).astype(float)
            scores[ids[lo : lo + 512, None] == self.ids[None, :]] = -np.inf
            if len(self.ids) >= k:
                out[lo : lo + 512] = np.partition(scores, len(self.ids) - k, axis=1)[:, len(self.ids) - k]
        # Scores at the least long may stand for anything below it, and tie there.
        return np.where(out <= LEAST, -np.inf, out)


def nowhere(dim: int) -> Space:
    """For dimensions that the sample has no row of."""
    return Space([], np.zeros((0, dim)), 0, 0, Cells())


@dataclass
class Summary:
    """A group of queries, for every pivot: the largest q.p - floor(q), least and largest distance; and over all of it
    the largest norm, the least floor and the number of queries."""

    gain: np.ndarray
    near: np.ndarray
    far: np.ndarray
    norm: float
    floor: float
    queries: int


def may_answer(group: Summary, v: np.ndarray, pivots: np.ndarray, apart: np.ndarray) -> np.ndarray:
    """The rows of data that some query of the group may have as an answer. apart: their distances from the pivots."""
    if not len(pivots):
        return np.ones(len(v), dtype=bool)
    cell = apart.argmin(1)
    away = apart[np.arange(len(v)), cell]
    norm = np.sqrt((v * v).sum(1))
    size = group.norm * (norm + np.abs(pivots).max() * math.sqrt(v.shape[1]))
    first = loose(group.gain[cell] + group.norm * away, size)
    gap = np.maximum(np.maximum(apart - group.far, group.near - apart), 0).max(1)
    second = loose((group.norm**2 + norm**2 - gap**2) / 2 - group.floor, size + norm**2)
    # What is not a number, as products of huge components aren't, is no bound.
    return ~(first < 0) & ~(second < 0)


def best_of(ids: np.ndarray, scores: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k best ids, each once with its best score; ties go to the smaller id."""
    order = np.lexsort((ids, -scores))
    ids, scores = ids[order], scores[order]
    _, first = np.unique(ids, return_index=True)
    first = np.sort(first)[:k]
    return ids[first], scores[first]


def solve_group(q_ids: np.ndarray, q: np.ndarray, floors: np.ndarray, d_ids: np.ndarray, d: np.ndarray, k: int, step: int = 1024) -> list[tuple[int, int, int]]:
    """(query, row, score) of the k best of every query among the rows, cell by cell in the order of their bounds.

    Rows below a query's floor need not be found, as others have its answers."""
    some = np.random.default_rng(1).permutation(len(d))[: max(1, math.isqrt(len(d)))]
    pivots = np.unique(d[some], axis=0)
    apart = distances(d, pivots)
    cell = apart.argmin(1)
    order = np.argsort(cell, kind="stable")
    starts = np.searchsorted(cell[order], np.arange(len(pivots) + 1))
    away = np.zeros(len(pivots))
    np.maximum.at(away, cell, apart[np.arange(len(d)), cell])
    norms, size = np.sqrt((q * q).sum(1)), np.sqrt((d * d).sum(1)).max()
    bounds = loose(q @ pivots.T + norms[:, None] * away[None, :], norms[:, None] * size)
    visits = np.argsort(-np.where(np.isnan(bounds), np.inf, bounds).max(0))
    floors, held = floors.copy(), [(np.empty(0, dtype=np.int64), np.empty(0, dtype=np.int64)) for _ in q_ids]
    # Cells are taken together until their rows are worth a product of matrices.
    taken, n = [], 0
    for at, c in enumerate(visits):
        taken.append(c)
        n += starts[c + 1] - starts[c]
        if n < step and at < len(visits) - 1:
            continue
        index = np.concatenate([order[starts[x] : starts[x + 1]] for x in taken])
        asks = np.flatnonzero(~(bounds[:, taken].max(1) < floors))
        for lo in range(0, len(asks), 1024):
            part = asks[lo : lo + 1024]
            scores = exact_products(q[part], d[index])
            for i, s in zip(part.tolist(), scores):
                may = np.flatnonzero((s >= floors[i]) & (d_ids[index] != q_ids[i]))
                if len(may):
                    ids, best = best_of(np.concatenate((held[i][0], d_ids[index[may]])), np.concatenate((held[i][1], s[may])), k)
                    held[i] = ids, best
                    if len(best) == k and best[-1] > LEAST:
                        floors[i] = max(floors[i], float(best[-1]))
        taken, n = [], 0
    return [(int(q_ids[i]), int(v), int(s)) for i, (ids, best) in enumerate(held) for v, s in zip(ids, best)]


def replicated(queries: DataFrame, data: DataFrame, k: int, factor: int, id_col: str, vector_col: str, cells: Cells) -> tuple[DataFrame, DataFrame, int]:
    """Queries and data as (dim, to, part, chunk, id, v, ...), dealt to the tasks that solve them, and the data's chunks."""
    spark = data.sparkSession

    def side(df: DataFrame) -> DataFrame:
        kept = df.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).alias("v")).where(F.col("id").isNotNull() & usable(F.col("v"), False))
        return kept.withColumn("dim", F.size("v"))

    q, d = side(queries), side(data)
    n_d, widest = d.agg(F.count(F.lit(1)), F.max("dim")).first()
    n_q = q.count()
    want = min(cells.sample, max(cells.least_pivots, n_d // 8), max(cells.least_pivots, cells.sample_bytes // (8 * (widest or 1))))
    # A share of the ids by hash, a row of each, and no more of them than wanted.
    share = min(1 << 40, int((1 << 40) * 1.2 * want / max(1, n_d)) + (1 << 30))
    picked = d.where(F.pmod(F.xxhash64(F.lit("sample"), "id"), F.lit(1 << 40)) < share).dropDuplicates(["id"]).limit(want).collect()
    by_dim: dict[int, list] = {}
    for r in picked:
        by_dim.setdefault(r["dim"], []).append((r["id"], r["v"]))
    spaces = {m: Space([i for i, _ in x], whole(np.asarray([v for _, v in x], dtype=np.float64), factor), n_d, n_q, cells) for m, x in by_dim.items()}
    held = spark.sparkContext.broadcast(spaces)

    def grouped(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for m, part in batch.groupby("dim"):
                space, v = held.value.get(m) or nowhere(m), whole(rows(part["v"]), factor)
                to = space.group_of[distances(v, space.pivots).argmin(1)] if len(space.pivots) else np.zeros(len(v), dtype=int)
                yield part.assign(to=to.astype("int32"), floor=space.floors(part["id"].to_numpy(), v, k))

    vector = d.schema["v"].dataType.simpleString()
    q = q.mapInPandas(grouped, f"id long, v {vector}, dim int, to int, floor double")

    def summed(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for (m, g), part in batch.groupby(["dim", "to"]):
                v, pivots = whole(rows(part["v"]), factor), (held.value.get(m) or nowhere(m)).pivots
                norm, floor = float(np.sqrt((v * v).sum(1)).max()), part["floor"].to_numpy()
                if len(pivots):
                    apart = distances(v, pivots)
                    yield pd.DataFrame({"dim": m, "to": g, "pivot": range(len(pivots)), "gain": (v @ pivots.T - floor[:, None]).max(0), "near": apart.min(0), "far": apart.max(0), "norm": norm, "floor": floor.min(), "n": len(v)})
                else:
                    yield pd.DataFrame({"dim": [m], "to": [g], "pivot": [0], "gain": [np.inf], "near": [0.0], "far": [np.inf], "norm": [norm], "floor": [-np.inf], "n": [len(v)]})

    spread = q.mapInPandas(summed, "dim int, to int, pivot int, gain double, near double, far double, norm double, floor double, n long")
    found = spread.groupBy("dim", "to", "pivot").agg(F.max("gain").alias("gain"), F.min("near").alias("near"), F.max("far").alias("far"), F.max("norm").alias("norm"), F.min("floor").alias("floor"), F.sum("n").alias("n")).toPandas()
    groups = {}
    for (m, g), x in found.sort_values("pivot").groupby(["dim", "to"]):
        groups.setdefault(int(m), {})[int(g)] = Summary(x["gain"].to_numpy(), x["near"].to_numpy(), x["far"].to_numpy(), float(x["norm"].max()), float(x["floor"].min()), int(x["n"].max()))
    about = spark.sparkContext.broadcast(groups)

    def copies(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for m, part in batch.groupby("dim"):
                pivots, v = (held.value.get(m) or nowhere(m)).pivots, whole(rows(part["v"]), factor)
                apart = distances(v, pivots)
                for g, group in about.value.get(m, {}).items():
                    may = part[may_answer(group, v, pivots, apart)]
                    for task in range(-(-group.queries // cells.query_rows) if len(may) else 0):
                        yield may.assign(to=np.int32(g), part=np.int32(task))

    chunks = max(1, -(-n_d // cells.chunk_rows))
    sent = d.mapInPandas(copies, f"id long, v {vector}, dim int, to int, part int").withColumn("chunk", F.pmod(F.xxhash64("id", "v"), F.lit(chunks)).cast("int"))
    parts = {(m, g): -(-x.queries // cells.query_rows) for m, by in groups.items() for g, x in by.items()}
    number = F.lit(1)
    for (m, g), n in parts.items():
        if n > 1:
            number = F.when((F.col("dim") == m) & (F.col("to") == g), n).otherwise(number)
    asked = q.withColumn("part", F.pmod(F.xxhash64("id", "v"), number).cast("int")).withColumn("chunk", F.explode(F.sequence(F.lit(0), F.lit(chunks - 1))))
    return asked, sent, chunks


def top(queries: DataFrame, data: DataFrame, k: int = 5, factor: int = 256, id_col: str = "vec_id", vector_col: str = "embedding", cells: Cells = Cells()) -> DataFrame:
    """query_id, rank, vec_id, score: the k largest inner products of floor(factor * x) of every query among all rows."""
    asked, sent, chunks = replicated(queries, data, k, factor, id_col, vector_col, cells)

    def solve(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        found: list[tuple[int, int, int]] = []
        if len(left) and len(right):
            found = solve_group(left["id"].to_numpy(), whole(rows(left["v"]), factor), left["floor"].to_numpy(), right["id"].to_numpy(), whole(rows(right["v"]), factor), k)
        return pd.DataFrame(found, columns=["query_id", "vec_id", "score"], dtype="int64")

    keys = ["dim", "to", "part", "chunk"]
    pairs = asked.groupBy(*keys).cogroup(sent.groupBy(*keys)).applyInPandas(solve, "query_id long, vec_id long, score long")
    return best_first(pairs, k, max(1, math.isqrt(chunks)))


def sql(k: int = 5, factor: int = 256, every: int = 50) -> str:
    return f"""
with e as materialized (select vec_id, list_transform(embedding, lambda x: cast(floor({factor} * cast(x as double)) as bigint)) v from embeddings where vec_id is not null and embedding is not null and len(embedding) > 0
  and len(list_filter(embedding, lambda x: x is null or isnan(x) or isinf(x))) = 0),
p as (select q.vec_id query_id, d.vec_id, cast(list_sum(list_transform(range(1, len(q.v) + 1), lambda i: q.v[i] * d.v[i])) as bigint) score
  from e q join e d on q.vec_id % {every} = 0 and q.vec_id <> d.vec_id and len(q.v) = len(d.v)),
r as (select *, cast(row_number() over (partition by query_id order by score desc, vec_id) as integer) rank from p)
select query_id, rank, vec_id, score from r where rank <= {k}"""
