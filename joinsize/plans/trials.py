"""Repeated trials: the same estimate under many redraws, in one job.

Whether a value is in a coordinated sample depends on the value alone, so its trials need only the frequency table:
every value meets every redraw, and sums by redraw are the estimates. Bernoulli trials meet row by row, value after value. All
probabilities of a sweep share one hash per redraw, as samples at smaller probabilities are parts of larger ones.

Results are long: p, trial and n, the join size of the samples; `factor` says what n is divided by for the estimate.
Frames of redraws are a few hundred rows and broadcast; the driver loops over nothing."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import PRIME, drawn, drawn_hash, threshold
from ..operators import blocks, native
from ..operators.blocks import BITS
from ..operators.exact import total
from ..operators.threshold import contribution, in_sample

#: Rows of a block of values that meets a group of redraws.
BLOCK = 1 << 17
#: Rows of a value from which its redraws are dealt to several tasks, and to how many.
HOT, DEALT = 1 << 20, 20
#: Values and rows that Bernoulli trials count at a time.
VALUES, STEP = 256, 1 << 14
#: Tasks that make blocks for the JVM's kernel, the redraws that it takes at a time, and the bits of a value by which a task's
#: values may differ from each other.
PACKERS, LANES, RANGE = 4, 4096, 12


def long_form(wide: DataFrame, spark: SparkSession, n: int, names: dict[str, float]) -> DataFrame:
    """p, trial, n for every redraw; where no row came through, n is 0."""
    all_ = spark.range(n).select(F.col("id").alias("trial")).join(wide, "trial", "left")
    cells = F.array(*[F.struct(F.lit(float(p)).alias("p"), F.coalesce(F.col(c), F.lit(0)).alias("n")) for c, p in names.items()])
    return all_.select("trial", F.explode(cells).alias("cell")).select("cell.p", "trial", "cell.n")


def dealt(df: DataFrame, *keys: str) -> DataFrame:
    """A small table that meets every redraw, over all cores: left alone, Spark puts it into a task or two, as it is small."""
    return df.repartition(4 * df.sparkSession.sparkContext.defaultParallelism, *keys)


def correlated_trials(pairs: DataFrame, ps: list[float], n: int, seed: int, c1: str = "f1", c2: str = "f2") -> DataFrame:
    """pairs: v, f1, f2 and perhaps filtered counts, which c1 and c2 name."""
    spark = pairs.sparkSession
    limits = {f"n{i}": p for i, p in enumerate(ps)}
    met = dealt(pairs, "v").crossJoin(F.broadcast(drawn(spark, n, seed, ["k0"]))).withColumn("h", drawn_hash("k0").bucket(F.col("v"))).where(F.col("h") < threshold(max(ps), PRIME))
    wide = met.groupBy("trial").agg(*[F.sum(F.when(F.col("h") < threshold(p, PRIME), F.col(c1) * F.col(c2)).otherwise(0)).alias(c) for c, p in limits.items()])
    return long_form(wide, spark, n, limits)


class Shared:
    """Sampled rows by value, redraw and probability, of rows that come ordered by value; the sums of products of both
    sides' counts. The last value's counts stay open, as its rows may go on."""

    def __init__(self, seed: int, redraws: range, limits: list[int]):
        self.redraws, self.limits, self.open = redraws, limits, None
        self.right = [blocks.weights(blocks.coefficients(seed, [f], redraws)[f]) for f in ("r1", "r2")]
        self.made, self.sums = blocks.Buckets(len(redraws)), np.zeros((len(limits), len(redraws)), object)

    def counts(self, at: np.ndarray, rid: np.ndarray, side: int, values: int) -> np.ndarray:
        """By limit, value and redraw; the limits fall."""
        width = len(self.redraws)
        out, low, rows = np.zeros((len(self.limits), values * width), np.int64), np.empty((len(at), width), np.uint32), blocks.powers(rid)
        for i in range(0, len(at), blocks.ROWS):
            self.made.into(low[i : i + blocks.ROWS], rows[i : i + blocks.ROWS], self.right[side])
        hit = np.flatnonzero(low.reshape(-1) < self.limits[0])
        low, cell = low.reshape(-1)[hit], at[hit // width] * width + hit % width
        for i, limit in enumerate(self.limits):
            if i:
                kept = low < limit
                low, cell = low[kept], cell[kept]
            out[i] = np.bincount(cell, minlength=values * width)
        return out.reshape(len(self.limits), values, width)

    def close(self, counts: list[np.ndarray]) -> None:
        x, y = counts
        if x.size and y.size:
            safe = int(x.max()) * int(y.max()) * x.shape[1] < 1 << 62
            self.sums += (x * y if safe else x.astype(object) * y).sum(axis=1).astype(object)

    def add(self, v: np.ndarray, rid: np.ndarray, side: np.ndarray) -> None:
        first = np.concatenate([[True], v[1:] != v[:-1]])
        at, n = np.cumsum(first) - 1, int(first.sum())
        counts = [self.counts(at[side == i], rid[side == i], i, n) for i in (0, 1)]
        if self.open and self.open[0] == v[0]:
            for c, old in zip(counts, self.open[1]):
                c[:, :1] += old
        elif self.open:
            self.close(self.open[1])
        self.close([c[:, : n - 1] for c in counts])
        self.open = v[-1], [c[:, n - 1 :].copy() for c in counts]

    def end(self) -> np.ndarray:
        if self.open:
            self.close(self.open[1])
        return self.sums


def bernoulli_trials(left: DataFrame, right: DataFrame, ps: list[float], n: int, seed: int) -> DataFrame:
    """left, right: rid and v of the rows that pass the filters. The factor is p * p.

    Rows of both sides are dealt by value, and each task counts its values' sampled rows under all redraws, so that only sums
    by redraw leave it. Values of more than HOT rows are dealt to DEALT tasks, by groups of redraws."""
    spark = left.sparkSession
    falling = sorted(range(len(ps)), key=lambda i: -ps[i])
    limits, tasks = [threshold(ps[i], PRIME) for i in falling], 4 * spark.sparkContext.defaultParallelism
    long = lambda c: F.col(c).cast("long").alias(c)
    rows = reduce(DataFrame.unionByName, [df.select(long("v"), long("rid"), F.lit(i).cast("byte").alias("side")).dropna() for i, df in enumerate((left, right))])
    hot = rows.groupBy("v").agg(F.count(F.lit(1)).alias("f")).where(F.col("f") > HOT).select("v", F.lit(True).alias("hot"))
    parts = F.when(F.col("hot"), F.sequence(F.lit(0), F.lit(DEALT - 1))).otherwise(F.array(F.lit(-1)))
    dealt = rows.join(F.broadcast(hot), "v", "left").select("v", "rid", "side", F.explode(parts).alias("part"))

    def run(batches):
        known = {}
        for batch in batches:
            for part, some in batch.groupby("part", sort=False):
                if part not in known:
                    known[part] = Shared(seed, range(n) if part < 0 else range(part * n // DEALT, (part + 1) * n // DEALT), limits)
                v, rid, side = (some[c].to_numpy() for c in ("v", "rid", "side"))
                new = np.flatnonzero(np.concatenate([[True], v[1:] != v[:-1]]))
                start = 0
                while start < len(v):
                    # At most VALUES values and STEP rows at a time.
                    later = np.searchsorted(new, start, side="right") + VALUES - 1
                    end = min(start + STEP, int(new[later]) if later < len(new) else len(v))
                    known[part].add(v[start:end], rid[start:end], side[start:end])
                    start = end
        for shared in known.values():
            for i, sums in zip(falling, shared.end()):
                yield pd.DataFrame({"trial": shared.redraws, "at": i, "n": [str(x) for x in sums]})

    made = dealt.repartition(tasks, "v", "part").sortWithinPartitions("part", "v").mapInPandas(run, "trial long, at int, n string")
    wide = made.groupBy("trial").agg(*[F.sum(F.when(F.col("at") == i, F.col("n").cast("long"))).alias(f"n{i}") for i in range(len(ps))])
    return long_form(wide, spark, n, {f"n{i}": p for i, p in enumerate(ps)})


def joined_trials(joined: DataFrame, plans: dict[float, list[float]], n: int, seed: int) -> DataFrame:
    """joined: r0, r1, ..., the ids of the tables' rows that a row of their join is made of. plans: the tables'
    probabilities for each p. The factor is their product.

    A row of the join is in the samples' join if all its ids are sampled, so sums by redraw are all that leaves a task."""
    spark, families = joined.sparkSession, [f"r{i}" for i in range(len(joined.columns))]
    limits = np.array([[threshold(q, PRIME) for q in qs] for qs in plans.values()])
    most, tasks = limits.max(axis=0), 4 * spark.sparkContext.defaultParallelism
    rows = joined.select(*[F.col(f).cast("long").alias(f) for f in families]).dropna()

    def run(batches):
        right = [blocks.weights(a) for a in blocks.coefficients(seed, families, range(n)).values()]
        made, sums = blocks.Buckets(n), np.zeros((len(limits), n), np.int64)
        low = [np.empty((blocks.ROWS, n), np.uint32) for _ in families]
        for batch in batches:
            powers = [blocks.powers(batch[f].to_numpy()) for f in families]
            for start in range(0, len(batch), STEP):
                hits = []
                for i in range(start, min(start + STEP, len(batch)), blocks.ROWS):
                    size = min(blocks.ROWS, len(batch) - i)
                    for out, rows_, redraws in zip(low, powers, right):
                        made.into(out[:size], rows_[i : i + blocks.ROWS], redraws)
                    hit = np.flatnonzero(reduce(np.logical_and, [out[:size] < x for out, x in zip(low, most)]))
                    hits.append(np.stack([hit % n, *[out.reshape(-1)[hit] for out in low]]))
                trial, *h = np.concatenate(hits, axis=1)
                for at, limit in enumerate(limits):
                    kept = reduce(np.logical_and, [x < y for x, y in zip(h, limit)])
                    sums[at] += np.bincount(trial[kept], minlength=n)
        for at, sum_ in enumerate(sums):
            yield pd.DataFrame({"trial": range(n), "at": at, "n": sum_})

    made = rows.repartition(tasks, *families).mapInPandas(run, "trial long, at int, n long")
    wide = made.groupBy("trial").agg(*[F.sum(F.when(F.col("at") == i, F.col("n"))).alias(f"n{i}") for i in range(len(plans))])
    return long_form(wide, spark, n, {f"n{i}": p for i, p in enumerate(plans)})


def threshold_trials(pairs: DataFrame, ks: dict[float, tuple[Column, Column]], n: int, seed: int, c1: str = "f1", c2: str = "f2") -> DataFrame:
    """ks: the two thresholds for each p. n is the estimate itself: the factor is 1."""
    spark = pairs.sparkSession
    limits = {f"n{i}": p for i, p in enumerate(ks)}
    # A row outside the samples of the smallest thresholds is in none.
    low = {f"low{i}": F.least(*side) if len(side) > 1 else side[0] for i, side in enumerate(zip(*ks.values()))}
    met = dealt(pairs.withColumns(low), "v").crossJoin(F.broadcast(drawn(spark, n, seed, ["k0"]))).withColumn("h", drawn_hash("k0").bucket(F.col("v")))
    hit = lambda k1, k2: in_sample(F.col("h"), F.col("f1"), k1, PRIME) & in_sample(F.col("h"), F.col("f2"), k2, PRIME)
    wide = met.where(hit(F.col("low0"), F.col("low1"))).groupBy("trial").agg(*[F.sum(F.when(hit(*ks[p]), contribution("f1", "f2", *ks[p], c1, c2)).otherwise(0.0)).alias(c) for c, p in limits.items()])
    return long_form(wide, spark, n, limits)


def sign_words(counts: DataFrame, redraws: DataFrame, values: dict[str, str], name: str) -> DataFrame:
    """word, and an array of the sums of x times a sign, one sum for each of the word's atoms.

    A sign is a bit of the bucket. Buckets of four values are independent and uniform, so their bits are as good as as many
    hashes; where a row has several signed values, their buckets are combined bit by bit. `operators/blocks.py` makes the
    same sums for many redraws; this form is in Spark's own columns."""
    dealt = counts.repartition(counts.sparkSession.sparkContext.defaultParallelism, *counts.columns)
    h = reduce(lambda a, b: a.bitwiseXOR(b), [drawn_hash(f).bucket(F.col(c)) for f, c in values.items()])
    met = dealt.crossJoin(F.broadcast(redraws)).select("word", "x", h.alias("h"))
    ones = [F.sum(F.col("x") * F.shiftright("h", j).bitwiseAND(F.lit(1).cast("long"))).alias(f"b{j}") for j in range(BITS)]
    sums = met.groupBy("word").agg(F.sum("x").alias("t"), *ones)
    return sums.select("word", F.array(*[F.col("t") - 2 * F.col(f"b{j}") for j in range(BITS)]).alias(name))


def packed(df: DataFrame, families: list[str], columns: list[str], label: int, seed: int | None = None) -> DataFrame:
    """side, data: rows of values and counts in compressed blocks. With a seed, blocks are made for the JVM's kernel, and
    totals are the sums of their counts."""
    fields = "side int, data binary" if seed is None else "side int, totals array<long>, data binary"

    def pack(batches):
        for batch in batches:
            kept = [batch[c].to_numpy() for c in (*families, *columns)]
            for i in range(0, len(batch) if seed is not None else 0, BLOCK):
                values, *x = [c[i : i + BLOCK] for c in kept[: len(families)]], *[c[i : i + BLOCK] for c in kept[len(families) :]]
                x = np.stack(x, axis=1)
                yield pd.DataFrame({"side": [label], "totals": [x.sum(axis=0)], "data": [native.planned([f"{seed}:{f}:" for f in families], values, x)]})
            if seed is not None:
                continue
            order = np.lexsort(list(reversed(kept[: len(families)])))
            for i in range(0, len(order), BLOCK):
                yield pd.DataFrame({"side": [label], "data": [blocks.pack([c[order[i : i + BLOCK]] for c in kept])]})

    def whole(batches):
        parts, rows = [], 0
        for batch in batches:
            parts.append(batch)
            rows += len(batch)
            if rows >= BLOCK:
                all_, full = pd.concat(parts), rows - rows % BLOCK
                yield from pack([all_[:full]])
                parts, rows = [all_[full:]], rows - full
        if rows:
            yield from pack([pd.concat(parts)])

    if seed is not None:
        # Values that follow each other share a block, as the kernel is faster where values go up by one, or stay.
        return df.repartition(PACKERS, F.shiftright(families[0], RANGE)).sortWithinPartitions(*families).mapInPandas(whole, fields)
    tasks = 4 * df.sparkSession.sparkContext.defaultParallelism
    near = df.repartition(tasks, families[0]) if len(families) > 1 else df.coalesce(tasks)
    return near.mapInPandas(whole, fields)


def exact_sum(x: np.ndarray) -> int:
    return int(x.sum()) if x.dtype == object else (int((x >> 31).sum()) << 31) + int((x & (2**31 - 1)).sum())


def sketch_trials(sides: list[tuple[DataFrame, dict[str, str]]], ks: dict[float, int], n: int, seed: int, cases: list[list[int]] | None = None) -> DataFrame:
    """p, k, trial and n, the sum of k atoms' products, for n redraws and each k; the estimate is n / k.

    sides: frequency tables (x and signed values) with the family of each value's signs. A filter is a side, too: its
    admissible values with x = 1. Of a trial's atoms, smaller sketches have the first ones. cases: joins of some of the
    sides each, told apart by a column case_; sides that several of them have are summed once.

    Redraws are dealt to tasks in groups of trials, and every task meets all sides in blocks, so that nothing but the
    results is left of a group. A block's sums are made in the JVM if its kernel is to be had, and in Python if not."""
    spark, words = sides[0][0].sparkSession, -(-max(ks.values()) // BITS)
    groups = min(n, 4 * spark.sparkContext.defaultParallelism)
    fast = native.available(spark)
    alike: dict[tuple, list[int]] = {}
    for i, (_, values) in enumerate(sides):
        alike.setdefault(tuple(sorted(values)), []).append(i)
    tables = []
    for label, (families, members) in enumerate(alike.items()):
        columns = [f"x{i}" for i in members]
        zero = F.lit(0).cast("long")
        each = [sides[i][0].select(*[F.col(sides[i][1][f]).cast("long").alias(f) for f in families], *[(F.col("x").cast("long") if j == i else zero).alias(f"x{j}") for j in members]) for i in members]
        df = each[0] if len(each) == 1 else reduce(DataFrame.unionByName, each).groupBy(*families).agg(*[F.sum(c).alias(c) for c in columns])
        made = packed(df, list(families), columns, label, seed if fast else None)
        tables.append(made if fast else made.select("side", F.array().cast("array<long>").alias("totals"), "data"))
    lists, joins = [(list(f), m) for f, m in alike.items()], cases or [list(range(len(sides)))]
    limits = list(ks.values())

    def run(batches):
        sums, totals, group, coefficients = {}, {i: 0 for _, members in lists for i in members}, None, None

        def room(members):
            for i in members:
                if i not in sums:
                    sums[i] = np.zeros((BITS, len(group) * words), np.int64)

        def meet(side, rows):
            """A block's rows and all redraws of the group."""
            families, members = lists[side]
            x = rows[len(families) :].T
            ready = blocks.BitSums(dict(zip(families, rows)), x)
            room(members)
            for i, t in zip(members, x.sum(axis=0)):
                totals[i] += int(t)
            for lo in range(0, len(group) * words, blocks.WORDS):
                hi = min(lo + blocks.WORDS, len(group) * words)
                made = ready.of({f: coefficients[f][:, lo:hi] for f in families})
                for i, part in zip(members, made):
                    sums[i][:, lo:hi] += part

        # Blocks are as small as the partitions that they were packed from, so they are put together first.
        open_: dict[int, list[np.ndarray]] = {}
        for batch in batches:
            for side, total, data, g, first, last in zip(*[batch[c] for c in ("side", "totals", "data", "group", "first", "last")]):
                if group is None:
                    group = range(g * n // groups, (g + 1) * n // groups)
                if fast:
                    members, lo = lists[side][1], first - group.start * words
                    room(members)
                    for i, part, t in zip(members, native.unpacked(data, len(members)), total):
                        sums[i][:, lo : lo + last - first] += part
                        totals[i] += 0 if lo else int(t)
                    continue
                if coefficients is None:
                    coefficients = blocks.coefficients(seed, sorted({f for fs, _ in lists for f in fs}), range(group.start * words, group.stop * words))
                parts = open_.setdefault(side, [])
                parts.append(blocks.unpack(data, sum(map(len, lists[side]))))
                if sum(part.shape[1] for part in parts) >= BLOCK:
                    meet(side, np.concatenate(open_.pop(side), axis=1))
        for side, parts in open_.items():
            meet(side, np.concatenate(parts, axis=1))
        if group is None:
            return
        signed = {i: totals[i] - 2 * s for i, s in sums.items() if totals[i]}
        for case, members in enumerate(joins):
            if not all(i in signed for i in members):
                continue
            most = reduce(lambda a, b: a * b, [totals[i] for i in members])
            product = reduce(lambda a, b: a * b, [signed[i] if most < 1 << 62 else signed[i].astype(object) for i in members])
            for at, trial in enumerate(group):
                atoms = product[:, at * words : (at + 1) * words].T.reshape(-1)
                yield pd.DataFrame({"case_": case, "at": range(len(limits)), "trial": trial, "n": [str(exact_sum(atoms[:k])) for k in limits]})

    dealt = reduce(DataFrame.unionByName, tables).crossJoin(F.broadcast(spark.range(groups).select(F.col("id").cast("int").alias("group"))))
    start = lambda g: F.expr(f"({g} * {n}L div {groups}) * {words}L")
    met = dealt.repartitionById(groups, F.col("group")).select("*", start("group").alias("first"), start("(group + 1)").alias("last"))
    if fast:
        met = met.withColumn("first", F.explode(F.sequence("first", F.col("last") - 1, F.lit(LANES).cast("long")))).withColumn("last", F.least("last", F.col("first") + LANES))
        met = met.withColumn("data", native.sums(F.col("data"), F.col("first"), F.col("last")))
    made = met.mapInPandas(run, "case_ int, at int, trial long, n string")
    of = lambda values: F.get(F.array(*[F.lit(float(x)) for x in values]), F.col("at"))
    return made.select(*(["case_"] if cases else []), of(ks).alias("p"), of(limits).alias("k"), "trial", F.col("n").cast("decimal(38,0)").alias("n"))


def spread(trials: DataFrame, factor: Column, *keys: str) -> DataFrame:
    """trials, mean and sd of the estimates n / factor, from exact sums while they fit."""
    n = F.col("n")
    sums = trials.groupBy(*keys).agg(F.count(F.lit(1)).alias("trials"), total(n).alias("s1"), total(n, n).alias("s2"))
    mean = F.col("s1") / F.col("trials")
    sd = F.sqrt(F.greatest(F.lit(0.0), F.col("s2") / F.col("trials") - mean * mean))
    return sums.select(*keys, "trials", (mean / factor).alias("mean"), (sd / factor).alias("sd"))


def spread_of_doubles(trials: DataFrame, *keys: str) -> DataFrame:
    """The same for estimates that are no whole numbers."""
    return trials.groupBy(*keys).agg(F.count(F.lit(1)).alias("trials"), F.avg("n").alias("mean"), F.stddev_pop("n").alias("sd"))
