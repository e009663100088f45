"""Join-order advice from estimates of every connected part of a join graph."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.correlated import variance_of
from ..operators.exact import counted, multiply, total
from . import variance
from .graph import GraphError, JoinGraph, class_probabilities

#: Sets of tables grow as a power of two; beyond this many, ask for parts of the graph.
MOST_TABLES = 10


def recommend(pairs: DataFrame, ps: list[float], filtered: bool = False) -> DataFrame:
    """p, method, relative_error (predicted) and recommended, for the budget of each p. pairs: frequencies of all values
    of either table.

    Sketches get as many atoms as p times the mean number of rows, and are left out if filters come late (`filtered`):
    then their variance depends on the filter's domain, and is at least four times as large. Frequency thresholds are
    not recommended: they need all frequencies first, and correlated samples do as well but in self-joins."""
    out = None
    m = variance.moments(pairs)
    n1, n2 = F.col("n1"), F.col("n2")
    for p in ps:
        atoms = F.greatest(F.lit(1), F.floor(F.lit(p) * (n1 + n2) / 2 + 1e-9))
        each = {"bern": variance.var_bernoulli(p, p), "corr": variance.var_correlated(p), "sign": variance.var_sketch(1) / atoms}
        cells = [F.struct(F.lit(p).alias("p"), F.lit(name).alias("method"), (F.sqrt(F.greatest(F.lit(0.0), v)) / F.col("j")).alias("relative_error")) for name, v in each.items() if not (filtered and name == "sign")]
        one = m.select(F.explode(F.array(*cells)).alias("x")).select("x.*")
        out = one if out is None else out.unionByName(one)
    best = F.row_number().over(Window.partitionBy("p").orderBy("relative_error", "method")) == 1
    return out.select("p", "method", F.round("relative_error", 6).alias("relative_error"), best.alias("recommended"))


@dataclass(frozen=True)
class Step:
    """A set of tables with its estimate, an upper confidence bound of that, and the number of key vectors it is from."""

    tables: tuple[str, ...]
    estimate: float
    upper: float = float("inf")
    seen: int = 0


def part_sizes(graph: JoinGraph, samples: dict[str, DataFrame], p: dict[str, float], filters: dict[str, Column | str] | None = None, z: float = 3.0) -> dict[frozenset, Step]:
    """Estimated rows of each connected set of tables, with bounds: one job over the samples, one row a set."""
    names = graph.tables
    if len(names) > MOST_TABLES:
        raise GraphError(f"advice is given for up to {MOST_TABLES} tables")
    rows = None
    sets = []
    for size in range(1, len(names) + 1):
        for some in combinations(names, size):
            part = JoinGraph(tuple(e for e in graph.edges if {e[0].split(".")[0], e[1].split(".")[0]} <= set(some)))
            if size > 1 and (set(part.tables) != set(some) or not part.connected()):
                continue
            # Samples were taken with the whole graph's classes, so those count, joined or not.
            q = {k: x for k, x in class_probabilities(graph, p).items() if any(k in graph.columns(t) for t in some)}
            whole = reduce(lambda a, b: a * b, q.values(), 1.0)
            vectors = multiply([counted(samples[t], graph.columns(t), (filters or {}).get(t)) for t in some], tuple(q))
            about = variance_of(vectors, list(q), q)
            sums = vectors.agg(total(F.col("n")).alias("n"))
            one = sums.crossJoin(F.broadcast(about)).select(F.lit(len(sets)).alias("at"), (F.col("n") / whole).alias("estimate"), F.sqrt("variance").alias("sd"), "vectors")
            sets.append(frozenset(some))
            rows = one if rows is None else rows.unionByName(one)
    return {sets[r["at"]]: Step(tuple(sorted(sets[r["at"]])), r["estimate"], r["estimate"] + z * r["sd"], r["vectors"]) for r in rows.collect()}


def advise(graph: JoinGraph, samples: dict[str, DataFrame], p: dict[str, float], filters: dict[str, Column | str] | None = None) -> list[Step]:
    """The order of joins with the smallest sum of intermediate sizes, left-deep: its sets of two tables and more."""
    sizes = part_sizes(graph, samples, p, filters)
    best: dict[frozenset, tuple[float, tuple[str, ...]]] = {s: (0.0, tuple(s)) for s in sizes if len(s) == 1}
    for s in sorted((s for s in sizes if len(s) > 1), key=len):
        ways = [(best[s - {t}][0] + sizes[s].estimate, (*best[s - {t}][1], t)) for t in sorted(s) if s - {t} in best]
        best[s] = min(ways)
    order = best[frozenset(graph.tables)][1]
    # Which of the first two comes first makes no difference.
    order = (*sorted(order[:2]), *order[2:])
    return [replace(sizes[frozenset(order[: i + 1])], tables=order[: i + 1]) for i in range(1, len(order))]


#: Bytes that a value is taken for: numbers and dates, and all else.
NARROW, WIDE = 16, 512


def row_bytes(df: DataFrame) -> int:
    """What a row may take in memory, on the large side."""
    return sum(NARROW if isinstance(f.dataType, (T.NumericType, T.DateType, T.TimestampType, T.BooleanType)) else WIDE for f in df.schema.fields)


def join_as_advised(graph: JoinGraph, tables: dict[str, DataFrame], steps: list[Step], broadcast_bytes: int = 64 << 20, least_seen: int = 30) -> DataFrame:
    """The join itself in the advised order. A side is hinted for a broadcast only if the upper bound of its rows, at their
    width, is within broadcast_bytes, and the estimate is from at least `least_seen` key vectors: an empty sample says
    little."""
    order = steps[-1].tables
    joined, out = {order[0]}, tables[order[0]]
    for t in order[1:]:
        on = [F.col(a.split(".")[1]) == F.col(b.split(".")[1]) for a, b in graph.edges if {a.split(".")[0], b.split(".")[0]} <= joined | {t} and t in (a.split(".")[0], b.split(".")[0])]
        step = next((s for s in steps if set(s.tables) == joined), None)
        small = step is not None and step.seen >= least_seen and step.upper * row_bytes(out) <= broadcast_bytes
        out = (F.broadcast(out) if small else out).join(tables[t], on)
        joined.add(t)
    return out
