"""Frequent values handled apart from the sample.

A summary of m counters and an array of filter cells follows a stream of keys (filtered space-saving). A value is
monitored once its cell would reach the smallest monitored count; it enters with what the cell has as its error, and the
count of the value that makes room is written to that one's cell. Always est - err <= true count <= est.
Summaries of partitions are merged: where a value is missing from one, that one's largest cell bounds what it may hide.
"""

from __future__ import annotations

import heapq
import zlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.graph import JoinGraph, inclusion_probability
from .exact import COUNT, join_size, total


class FilteredSpaceSaving:
    def __init__(self, m: int, cells: int):
        self.m, self.cells = m, [0] * cells
        self.held: dict[object, list[int]] = {}
        self.heap: list[tuple[int, int, object]] = []
        self.order = 0

    def _cell(self, value) -> int:
        return zlib.crc32(str(value).encode()) % len(self.cells)

    def _push(self, value) -> None:
        self.order += 1
        heapq.heappush(self.heap, (self.held[value][0], self.order, value))

    def _least(self):
        while self.heap[0][2] not in self.held or self.held[self.heap[0][2]][0] != self.heap[0][0]:
            stale = heapq.heappop(self.heap)[2]
            if stale in self.held:
                self._push(stale)
        return self.heap[0]

    def add(self, value, weight: int = 1) -> None:
        if value in self.held:
            self.held[value][0] += weight
            return
        cell = self._cell(value)
        if len(self.held) >= self.m:
            least, _, loser = self._least()
            if self.cells[cell] + weight < least:
                self.cells[cell] += weight
                return
            heapq.heappop(self.heap)
            del self.held[loser]
            at = self._cell(loser)
            self.cells[at] = max(self.cells[at], least)
        # The cell is read after the loser's count is in it: both may share it.
        self.held[value] = [self.cells[cell] + weight, self.cells[cell]]
        self._push(value)

    def rows(self) -> list[tuple]:
        return [(v, est, err) for v, (est, err) in self.held.items()]

    @property
    def floor(self) -> int:
        """No value that isn't monitored occurred more often."""
        return max(self.cells)


def fss_summary(df: DataFrame, key: str, m: int = 1000, cells: int = 8192) -> DataFrame:
    """One summary a partition: v, est, err and the partition's floor; a row without v makes the floor known anyway."""
    kind = df.schema[key].dataType.simpleString()

    def part(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        s = FilteredSpaceSaving(m, cells)
        for batch in batches:
            for v, n in batch["v"].value_counts(sort=False).items():
                s.add(v, int(n))
        out = pd.DataFrame([(*r, s.floor) for r in s.rows()] + [(None, s.floor, 0, s.floor)], columns=["v", "est", "err", "floor"])
        yield out.astype({"v": "Int64"}) if kind in ("bigint", "int") else out

    return df.select(F.col(key).alias("v")).where("v is not null").mapInPandas(part, f"v {kind}, est long, err long, floor long")


def sample_and_summary(df: DataFrame, key: str, hit: Column, m: int = 1000, cells: int = 8192, keep: tuple[str, ...] = ()) -> DataFrame:
    """A sample and the summaries of frequent values from one pass over a table, as one frame to be written once.

    hit: the sample's inclusion test. Rows of the sample have part 'sample' and the columns key and keep; those of a
    partition's summary have part 'summary', the value in key, est, err and floor. `split` takes them apart."""
    kept = df.select(key, *keep)
    fields = ", ".join(f"`{n}` {kind}" for n, kind in kept.dtypes)
    whole = [n for n, x in kept.dtypes if x in ("bigint", "int", "smallint", "tinyint")]

    def part(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        s = FilteredSpaceSaving(m, cells)
        for batch in batches:
            known = batch[batch[key].notna()]
            for v, n in known[key].value_counts(sort=False).items():
                s.add(int(v) if key in whole else v, int(n))
            rows = known[known["__hit"]].drop(columns="__hit")
            # Whole numbers beside nulls come as floats.
            yield rows.astype({n: "Int64" for n in whole}).assign(part="sample", est=pd.array([None] * len(rows), dtype="Int64"), err=pd.array([None] * len(rows), dtype="Int64"), floor=pd.array([None] * len(rows), dtype="Int64"))
        out = pd.DataFrame([(*r, s.floor) for r in s.rows()] + [(None, s.floor, 0, s.floor)], columns=[key, "est", "err", "floor"])
        out = out.assign(part="summary", **{n: pd.Series([None] * len(out), dtype=object) for n in keep})
        yield out.astype({n: "Int64" for n in whole})

    names = [*kept.columns, "part", "est", "err", "floor"]
    ordered = lambda batches: (b[names] for b in part(batches))
    return df.select(*kept.columns, hit.alias("__hit")).mapInPandas(ordered, f"{fields}, part string, est long, err long, floor long")


def split(both: DataFrame, key: str, m: int = 1000) -> tuple[DataFrame, DataFrame]:
    """The sample and the merged list (v, est, err) of what `sample_and_summary` made, once written and read again."""
    listed = both.where("part = 'summary'").select(F.col(key).alias("v"), "est", "err", "floor")
    return both.where("part = 'sample'").drop("part", "est", "err", "floor"), fss_merge(listed, m)


def estimate_one_pass(graph: JoinGraph, samples: dict[str, DataFrame], lists: dict[str, DataFrame], p: dict[str, float], tau: float = 0.1) -> DataFrame:
    """heavy_values, heavy, light, estimate and the interval lo, hi that the lists' errors leave: what is counted too much
    is at most the products of the counts less the products of what is certain of them."""
    a, b = graph.tables
    heavy = frequent_values(lists[a], lists[b], tau)
    over = (F.col("est1") * F.col("est2") - (F.col("est1") - F.col("err1")) * (F.col("est2") - F.col("err2"))).cast(COUNT)
    about = heavy.agg(F.count(F.lit(1)).alias("heavy_values"), F.coalesce(F.sum(over), F.lit(0)).cast("double").alias("overshoot"))
    both = estimate_hybrid(graph, samples, p, heavy).crossJoin(F.broadcast(about))
    return both.select("heavy_values", "heavy", "light", "estimate", (F.col("estimate") - F.col("overshoot")).alias("lo"), F.col("estimate").alias("hi"))


def fss_merge(summaries: DataFrame, m: int = 1000) -> DataFrame:
    """The m largest of all partitions: v, est, err. What is carried is partitions times m rows, whatever was counted."""
    floors = summaries.where("v is null").agg(F.coalesce(F.sum("est"), F.lit(0)).alias("floors"))
    # A value adds est - floor where it is monitored, and the floor of every partition.
    each = summaries.where("v is not null").groupBy("v").agg(F.sum("est").alias("est"), F.sum("err").alias("err"), F.sum("floor").alias("own"))
    out = each.crossJoin(F.broadcast(floors)).select("v", (F.col("est") + F.col("floors") - F.col("own")).alias("est"), (F.col("err") + F.col("floors") - F.col("own")).alias("err"))
    return out.orderBy(F.desc("est"), "v").limit(m)


def summarise(df: DataFrame, key: str, m: int = 1000, cells: int = 8192) -> DataFrame:
    """Frequent values of a table: partition summaries, then their merge."""
    return fss_merge(fss_summary(df, key, m, cells), m)


def exact_frequent(freq: DataFrame, m: int) -> DataFrame:
    """The m most frequent values of a frequency table, as a list without error."""
    return freq.orderBy(F.desc("f"), "v").limit(m).select("v", F.col("f").alias("est"), F.lit(0).cast("long").alias("err"))


def approximate_frequent(df: DataFrame, key: str, m: int, source: str = "approx_top_k") -> DataFrame:
    """The engine's own bounded summaries: approx_top_k, or freqItems, which lists values without counts."""
    known = df.where(F.col(key).isNotNull())
    if source == "freq_items":
        listed = known.freqItems([key], 1 / m).select(F.explode(F.col(f"{key}_freqItems")).alias("v"))
        return listed.select("v", F.lit(None).cast("long").alias("est"), F.lit(None).cast("long").alias("err"))
    top = known.select(F.expr(f"approx_top_k({key}, {m})").alias("top")).select(F.explode("top").alias("t"))
    return top.select(F.col("t.item").alias("v"), F.col("t.count").alias("est"), F.lit(None).cast("long").alias("err"))


def frequent_values(l1: DataFrame, l2: DataFrame, tau: float) -> DataFrame:
    """Values in both lists whose counts are known well enough on both sides."""
    a = l1.select("v", F.col("est").alias("est1"), F.col("err").alias("err1"))
    b = l2.select("v", F.col("est").alias("est2"), F.col("err").alias("err2"))
    return a.join(b, "v").where((F.col("err1") < tau * F.col("est1")) & (F.col("err2") < tau * F.col("est2")))


def without(sample: DataFrame, column: str, heavy: DataFrame) -> DataFrame:
    """Rows of values that aren't in the list. Whether the list is broadcast is left to its size when it runs."""
    return sample.join(heavy.select(F.col("v").alias("__v")), F.col(column) == F.col("__v"), "left_anti")


def light_estimate(graph: JoinGraph, samples: dict[str, DataFrame], heavy: DataFrame, filters=None) -> DataFrame:
    light = {t: without(samples[t], graph.columns(t)["k0"][0], heavy) for t in graph.tables}
    return join_size(graph, light, filters).select(F.coalesce("n", F.lit(0)).cast("long").alias("light"))


def estimate_hybrid(graph: JoinGraph, samples: dict[str, DataFrame], p: dict[str, float], heavy: DataFrame) -> DataFrame:
    """Products of the listed counts, plus the light values' sample join over the probability."""
    known = heavy.agg(F.coalesce(F.sum((F.col("est1") * F.col("est2")).cast(COUNT)), F.lit(0)).cast("double").alias("heavy"))
    both = light_estimate(graph, samples, heavy).crossJoin(F.broadcast(known))
    return both.select("heavy", "light", (F.col("heavy") + F.col("light") / inclusion_probability(graph, p)).alias("estimate"))


def estimate_hybrid_filtered(graph: JoinGraph, samples: dict[str, DataFrame], p: dict[str, float], heavy: DataFrame, bernoulli: dict[str, DataFrame], b: dict[str, float], filters: dict[str, Column | str]) -> DataFrame:
    """With filters, which a list of counts can't answer: heavy values come from Bernoulli samples of the same pass."""
    listed = heavy.select(F.col("v").alias("__v"))
    only = {t: bernoulli[t].join(listed, F.col(graph.columns(t)["k0"][0]) == F.col("__v"), "left_semi") for t in graph.tables}
    scale = 1.0
    for x in b.values():
        scale *= x
    heavy_part = join_size(graph, only, filters).select(F.coalesce("n", F.lit(0)).cast("long").alias("heavy"))
    both = light_estimate(graph, samples, heavy, filters).crossJoin(F.broadcast(heavy_part))
    return both.select("heavy", "light", (F.col("heavy") / scale + F.col("light") / inclusion_probability(graph, p)).alias("estimate"))


def hybrid_error(heavy: DataFrame, pairs: DataFrame, p: float) -> DataFrame:
    """overshoot, how far the listed products may be above the truth, and the variance left in the light values."""
    over = F.col("est1") * F.col("est2") - (F.col("est1") - F.col("err1")) * (F.col("est2") - F.col("err2"))
    bias = heavy.agg(F.coalesce(F.sum(over), F.lit(0)).cast("long").alias("overshoot"))
    light = pairs.join(heavy.select("v"), "v", "left_anti")
    square = total(F.col("f1"), F.col("f1"), F.col("f2"), F.col("f2"))
    return light.agg(((1 / p - 1) * square).alias("variance")).crossJoin(F.broadcast(bias))
