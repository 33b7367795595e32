"""Entry points: nearest_groups for one query point, nearest_group_join for many."""

from __future__ import annotations

from pyspark.sql import DataFrame

from nearest_groups.functions.measures import DEFAULT, Measure
from nearest_groups.functions.metrics import L2, Metric
from nearest_groups.operators import join, search


def nearest_groups(points: DataFrame, q: tuple[float, float], sources: list[str], k: int, method: str = "relational", measure: Measure = DEFAULT, metric: Metric = L2, counters: bool = False, **options):
    """rank, id_1..id_m, spread, reach, dist; with counters=True also (name, value) of the search.

    method: relational, exhaustive, best_first, curve, waves, keyword_tree (points are postings then). Rows are the
    same for all. Fewer groups than k give fewer rows; an empty source gives none.
    """
    if method in ("relational", "exhaustive", "waves"):
        if counters:
            raise ValueError(f"{method} has no search counters")
        return {"relational": search.relational, "exhaustive": search.exhaustive, "waves": search.waves}[method](points, q, sources, k, measure, metric, **options)
    if method == "keyword_tree":
        rows, counted = search.keyword_tree(points, q, sources, k, measure, metric, **options)
    elif method in ("best_first", "curve"):
        rows, counted = search.kernel(points, q, sources, k, method, measure, metric, **options)
    else:
        raise ValueError(f"no such method: {method}")
    return (rows, counted) if counters else rows


def nearest_group_join(queries: DataFrame, points: DataFrame, sources: list[str], k: int, method: str = "relational", measure: Measure = DEFAULT, metric: Metric = L2, counters: bool = False, **options):
    """query_id and the columns of nearest_groups. queries: query_id, x, y.

    method: relational, per_query (inner='best_first' or 'curve'), grouped_best_first, grouped_curve. The per-query
    baseline runs as one job with cells of one query, never as a job for each query.
    """
    if method == "relational":
        return join.relational(queries, points, sources, k, measure, metric, **options)
    if method == "per_query":
        inner = options.pop("inner", "best_first")
        rows, counted = join.grouped(queries, points, sources, k, inner, 1, measure=measure, metric=metric, **options)
    elif method in ("grouped_best_first", "grouped_curve"):
        rows, counted = join.grouped(queries, points, sources, k, method.removeprefix("grouped_"), measure=measure, metric=metric, **options)
    else:
        raise ValueError(f"no such method: {method}")
    return (rows, counted) if counters else rows
