"""One front door to the sampling estimators."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame

from ..plans.graph import JoinGraph, UnsupportedByMethod
from . import bernoulli, correlated, threshold


def estimate(
    graph: JoinGraph,
    samples: dict[str, DataFrame],
    p: dict[str, float],
    method: str = "corr",
    filters: dict[str, Column | str] | None = None,
    residual: Column | None = None,
    group_by: dict[str, tuple[str, ...]] | None = None,
    with_ci: bool = False,
) -> DataFrame:
    """Estimated size of the filtered join. p: the samples' probabilities, or their thresholds for method 'ftc'.

    Only correlated samples answer conditions across tables, groups and intervals here; what a method can't do it refuses."""
    if method != "corr" and (residual is not None or group_by or with_ci):
        raise UnsupportedByMethod(f"{method} answers filtered counts only")
    if method == "bern":
        return bernoulli.estimate_bernoulli(graph, samples, p, filters)
    if method == "ftc":
        threshold.refuse(graph, *samples.values())
        a, b = graph.tables
        key = {t: next(iter(graph.columns(t).values()))[0] for t in (a, b)}
        from pyspark.sql import functions as F

        late = tuple(None if (filters or {}).get(t) is None else F.expr(filters[t]) if isinstance(filters[t], str) else filters[t] for t in (a, b))
        return threshold.estimate_ftc(samples[a], samples[b], key[a], key[b], int(p[a]), int(p[b]), late)
    if method != "corr":
        raise UnsupportedByMethod(f"there is no method {method}")
    if residual is not None:
        return correlated.estimate_residual(graph, samples, p, residual, filters)
    if with_ci:
        if group_by:
            raise UnsupportedByMethod("intervals are given for one number, not for groups")
        return correlated.estimate_with_interval(graph, samples, p, filters)
    return correlated.estimate_correlated(graph, samples, p, filters, group_by)
