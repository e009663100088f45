"""Correlated samples: a row is kept if the hashes of its join keys are small enough, with hashes that tables share.

Sampling is one narrow pass: no shuffle, no knowledge of frequencies, filters unknown. Values are in or out for all
tables at once, so estimates divide the samples' join by the probability of the joined values alone."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import Hash, included, threshold
from ..plans.graph import JoinGraph, class_probabilities, inclusion_probability
from .exact import COUNT, counted, join_size, multiply, one_row_per_class, total


def inclusion_condition(columns: dict[str, list[str]], p: float, hashes: dict[str, Hash]) -> Column:
    """Every class passes its hash at the m-th root of p, for m classes."""
    return reduce(lambda a, b: a & b, [included(hashes[k], F.col(cols[0]), p ** (1 / len(columns))) for k, cols in columns.items()])


def correlated_sample(df: DataFrame, graph: JoinGraph, table: str, p: float, hashes: dict[str, Hash], keep: tuple[str, ...] | None = None, with_hash: bool = False) -> DataFrame:
    """The rows of a table's sample. keep: the join and filter attributes to carry (all by default).

    with_hash adds h_<class>, from which smaller samples are taken later. Rows with a null key join nothing and go."""
    columns = graph.columns(table)
    kept = one_row_per_class(df, columns).where(inclusion_condition(columns, p, hashes))
    names = list(keep) if keep is not None else df.columns
    extra = [hashes[k].bucket(F.col(c[0])).alias(f"h_{k}") for k, c in columns.items()] if with_hash else []
    return kept.select(*names, *extra)


def shrink(sample: DataFrame, graph: JoinGraph, table: str, p: float, hashes: dict[str, Hash]) -> DataFrame:
    """The sample at a smaller probability out of a stored one: no table is read again."""
    columns = graph.columns(table)
    return sample.where(reduce(lambda a, b: a & b, [F.col(f"h_{k}") < threshold(p ** (1 / len(columns)), hashes[k].space) for k in columns]))


def scaled(n: DataFrame, p_inc: float, *keys: str) -> DataFrame:
    count = F.coalesce("n", F.lit(0))
    return n.select(*keys, count.cast("long").alias("sample_join"), F.lit(p_inc).alias("p_inc"), (count.cast("double") / p_inc).alias("estimate"))


def estimate_correlated(graph: JoinGraph, samples: dict[str, DataFrame], p: dict[str, float], filters: dict[str, Column | str] | None = None, group_by: dict[str, tuple[str, ...]] | None = None) -> DataFrame:
    """sample_join, p_inc and estimate of the filtered join, one row a group."""
    n = join_size(graph, samples, filters, group_by)
    return scaled(n, inclusion_probability(graph, p), *[c for g in (group_by or {}).values() for c in g])


def estimate_filters(graph: JoinGraph, samples: dict[str, DataFrame], p: dict[str, float], filters: dict[str, dict[str, str]]) -> DataFrame:
    """late, sample_join, p_inc and estimate for several sets of filters at once, by their names.

    Each sample is read once: its rows are counted by class values under every set of filters, and one join multiplies."""
    names, rows = list(filters), None
    for i, t in enumerate(graph.tables):
        columns = graph.columns(t)
        counts = [F.count_if(F.expr(filters[f].get(t, "true"))).cast(COUNT).alias(f"__n{i}_{j}") for j, f in enumerate(names)]
        part = one_row_per_class(samples[t], columns).groupBy(*columns).agg(*counts)
        rows = part if rows is None else rows.join(part, [k for k in columns if k in rows.columns])
    product = lambda j: F.sum(reduce(lambda a, b: a * b, [F.col(f"__n{i}_{j}") for i in range(len(graph.tables))]).cast(COUNT))
    wide = rows.agg(*[product(j).alias(f"n{j}") for j in range(len(names))])
    each = wide.select(F.explode(F.array(*[F.struct(F.lit(f).alias("late"), F.col(f"n{j}").alias("n")) for j, f in enumerate(names)])).alias("x")).select("x.late", "x.n")
    return scaled(each, inclusion_probability(graph, p), "late")


def estimate_residual(graph: JoinGraph, samples: dict[str, DataFrame], p: dict[str, float], residual: Column, filters: dict[str, Column | str] | None = None, operands: dict[str, tuple[str, ...]] | None = None, salts: int = 16) -> DataFrame:
    """With a condition across tables: the samples are joined on the classes and then the condition.

    operands: the columns of each table that the condition reads (all by default). Rows that agree on these and on the
    classes are one row with a count, and a key's rows are dealt to `salts` tasks, each with a copy of its partners."""
    filters, operands = filters or {}, operands or {}
    rows = None
    for i, t in enumerate(graph.tables):
        columns = graph.columns(t)
        part = one_row_per_class(samples[t].where(filters[t]) if t in filters else samples[t], columns)
        read = operands.get(t, tuple(c for c in samples[t].columns if c not in columns))
        part = part.groupBy(*columns, *read).agg(F.count(F.lit(1)).cast(COUNT).alias(f"__n{i}"))
        if rows is None:
            rows = part
        else:
            shared = [k for k in columns if k in rows.columns]
            dealt = rows.withColumn("__salt", F.pmod(F.xxhash64(*[c for c in rows.columns if c not in shared]), F.lit(salts)).cast("int"))
            rows = dealt.join(part.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))), [*shared, "__salt"]).drop("__salt")
    n = reduce(lambda a, b: a * b, [F.col(f"__n{i}") for i in range(len(graph.tables))])
    return scaled(rows.where(residual).agg(F.sum(n.cast(COUNT)).alias("n")), inclusion_probability(graph, p))


def estimate_sum(graph: JoinGraph, samples: dict[str, DataFrame], p: dict[str, float], table: str, measure: Column, filters: dict[str, Column | str] | None = None) -> DataFrame:
    """Sum of a table's measure over the join."""
    total = F.coalesce("n", F.lit(0)).cast("double")
    return join_size(graph, samples, filters, measure=(table, measure)).select((total / inclusion_probability(graph, p)).alias("estimate"))


def estimate_avg(graph: JoinGraph, samples: dict[str, DataFrame], p: dict[str, float], table: str, measure: Column, filters: dict[str, Column | str] | None = None) -> DataFrame:
    """Mean of a table's measure over the join; the probability cancels. Null where the samples' join is empty."""
    top = join_size(graph, samples, filters, measure=(table, measure)).select(F.col("n").cast("double").alias("s"))
    return top.crossJoin(F.broadcast(join_size(graph, samples, filters))).select(F.when(F.col("n") > 0, F.col("s") / F.col("n").cast("double")).alias("estimate"))


def estimate_semi(graph: JoinGraph, samples: dict[str, DataFrame], p: dict[str, float], left: str, right: str) -> DataFrame:
    """Rows of `left` that have a partner: the same samples, with the partners counted once."""
    a, keys = counted(samples[left], graph.columns(left))
    b, _ = counted(samples[right], graph.columns(right))
    matched = a.join(b.drop("n"), list(keys), "left_semi")
    return scaled(matched.agg(F.sum("n").alias("n")), inclusion_probability(graph, p))


def key_vectors(graph: JoinGraph, tables: dict[str, DataFrame], filters: dict[str, Column | str] | None = None) -> DataFrame:
    """Rows of the join by the values of all its classes."""
    parts = [counted(tables[t], graph.columns(t), (filters or {}).get(t)) for t in graph.tables]
    return multiply(parts, tuple(graph.class_names()))


def squared_groups(vectors: DataFrame, classes: list[str]) -> DataFrame:
    """For each set of classes (bit k set: class k is in it), the sum of squared join counts grouped by the set."""
    mask = sum((1 - F.grouping(F.col(k))).cast("int") * (1 << i) for i, k in enumerate(classes))
    groups = vectors.cube(*classes).agg(F.sum("n").alias("n"), mask.alias("members"))
    return groups.groupBy("members").agg(total(F.col("n"), F.col("n")).alias("squares"))


def var_correlated_n(graph: JoinGraph, tables: dict[str, DataFrame], p: dict[str, float], form: str = "corrected", filters: dict[str, Column | str] | None = None) -> DataFrame:
    """Variance of the estimate over any number of tables.

    corrected: output rows that agree on some classes only are sampled together too, so every set of classes adds
    the product of (1 / q - 1) over its classes times its squared groups. as_printed: whole vectors only."""
    classes, q = graph.class_names(), class_probabilities(graph, p)
    squares = squared_groups(key_vectors(graph, tables, filters), classes)
    full = (1 << len(classes)) - 1
    if form == "as_printed":
        return squares.where(F.col("members") == full).select(((1 / inclusion_probability(graph, p) - 1) * F.col("squares")).alias("variance"))
    weight = F.lit(0.0)
    for members in range(1, full + 1):
        w = 1.0
        for i, k in enumerate(classes):
            w *= (1 / q[k] - 1) if members >> i & 1 else 1.0
        weight = F.when(F.col("members") == members, F.lit(w)).otherwise(weight)
    return squares.agg(F.sum(weight * F.col("squares")).alias("variance"))


def plug_in_variance(graph: JoinGraph, samples: dict[str, DataFrame], p: dict[str, float], filters: dict[str, Column | str] | None = None) -> DataFrame:
    """An unbiased estimate of that variance from the samples alone, 0 at least; and how many key vectors it saw."""
    return variance_of(key_vectors(graph, samples, filters), graph.class_names(), class_probabilities(graph, p))


def variance_of(vectors: DataFrame, classes: list[str], q: dict[str, float]) -> DataFrame:
    """variance and vectors, from sampled rows counted by key vector."""
    squares = squared_groups(vectors, classes)
    n_sets = 1 << len(classes)
    weight = F.lit(0.0)
    for big in range(n_sets):
        # Pairs that agree on exactly a set come from its supersets by alternating sums.
        w = 0.0
        for small in range(1, n_sets):
            if small & big == small:
                inside = outside = 1.0
                for i, k in enumerate(classes):
                    inside, outside = (inside * q[k], outside) if small >> i & 1 else (inside, outside * q[k] ** 2)
                w += (-1) ** ((big ^ small).bit_count()) * (1 / inside - 1) / (inside * outside)
        weight = F.when(F.col("members") == big, F.lit(w)).otherwise(weight)
    seen = vectors.agg(F.count(F.lit(1)).alias("vectors"))
    return squares.agg(F.greatest(F.lit(0.0), F.coalesce(F.sum(weight * F.col("squares")), F.lit(0.0))).alias("variance")).crossJoin(F.broadcast(seen))


def estimate_with_interval(graph: JoinGraph, samples: dict[str, DataFrame], p: dict[str, float], filters: dict[str, Column | str] | None = None, z: float = 1.96) -> DataFrame:
    """estimate, variance, lo, hi, and few: fewer than 30 key vectors were seen, so the interval is not to be trusted."""
    e, v = estimate_correlated(graph, samples, p, filters), plug_in_variance(graph, samples, p, filters)
    half = z * F.sqrt("variance")
    return e.crossJoin(F.broadcast(v)).select("sample_join", "estimate", "variance", F.greatest(F.lit(0.0), F.col("estimate") - half).alias("lo"), (F.col("estimate") + half).alias("hi"), (F.col("vectors") < 30).alias("few"))
