"""Shared parts of searches and joins: positions of sources, composing of groups under a bound, ranking."""

from __future__ import annotations

import functools
import itertools
import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nearest_groups.functions.measures import DEFAULT, Measure, _fold
from nearest_groups.functions.metrics import L2, Metric
from nearest_groups.sources.views import valid

SLACK = 1e-9
DIGITS = 9


def checked(sources: list[str], k: int) -> int:
    if k < 1:
        raise ValueError("k must be at least 1")
    if not sources:
        raise ValueError("at least one source is needed")
    return len(sources)


def positions(points: DataFrame, sources: list[str]) -> DataFrame:
    """pos, object_id, x, y of the named sources only; a source named twice stands at both positions."""
    named = list(dict.fromkeys(sources))
    mine = functools.reduce(lambda found, s: found.when(F.col("source") == s, F.array(*[F.lit(i + 1) for i, t in enumerate(sources) if t == s])), named, F)
    return valid(points.where(F.col("source").isin(named))).select(F.explode(mine).alias("pos"), "object_id", "x", "y")


def member(pos: int, rows: DataFrame, *more: str) -> DataFrame:
    """Rows of one position with columns named by it."""
    return rows.where(F.col("pos") == pos).select(*more, F.col("object_id").alias(f"id_{pos}"), F.col("x").alias(f"x_{pos}"), F.col("y").alias(f"y_{pos}"), F.col("d").alias(f"d_{pos}"))


def pair_distances(done: list[int], metric: Metric) -> list[Column]:
    return [metric.point(F.col(f"x_{a}"), F.col(f"y_{a}"), F.col(f"x_{b}"), F.col(f"y_{b}")) for a, b in itertools.combinations(done, 2)]


def spread_and_reach(m: int, measure: Measure, metric: Metric) -> tuple[Column, Column]:
    every = list(range(1, m + 1))
    pairs = pair_distances(every, metric)
    return (_fold(measure.spread, pairs) if pairs else F.lit(0.0)), _fold(measure.reach, [F.col(f"d_{i}") for i in every])


def low_bound(done: list[int], pending: list[int], measure: Measure, metric: Metric) -> Column:
    """Holds for every completion: pairs with pending members count 0, pending members stand at their nearest."""
    m, pairs = len(done) + len(pending), pair_distances(done, metric)
    if not pairs or (measure.spread == "min" and pending):
        spread = F.lit(0.0)
    elif measure.spread == "avg":
        spread = _fold("sum", pairs) / float(m * (m - 1) / 2)
    else:
        spread = _fold(measure.spread, pairs)
    return measure.of(spread, _fold(measure.reach, [*[F.col(f"d_{i}") for i in done], *[F.col(f"near_{i}") for i in pending]]))


#: A leader's pair limit counts as at least this share of its query's widest one, so that a query uses few grids.
LEAST_SHARE, GRIDS = 1 / 8, 4


def leads(measure: Measure) -> bool:
    """Whether led_groups holds for the measure: the reach is the leader's distance and adds to the spread."""
    return measure.reach == "min" and measure.combine == "sum" and measure.spread in ("max", "sum")


def led_groups(candidates: DataFrame, m: int, measure: Measure, metric: Metric, distinct_members: bool = False, only: Column | None = None) -> DataFrame:
    """The groups by their leader, the member nearest to the query (the first of equals): the others lie within cutoff less
    the leader's distance of it. So a far crowd has narrow pair limits even where its query's nearest outlier has a wide one.

    A leader looks into nine cells of the grid whose width is its limit, rounded up to a power of two; other members stand
    in their query's few grids. Queries without a cutoff have one cell. only: the candidates that may lead, if not all.
    """
    endless = F.col("cutoff") >= F.lit(1e300)
    widest = F.greatest(F.col("cutoff") - F.col("near"), F.lit(0.0))
    limit = F.greatest(F.col("cutoff") - F.col("d"), widest * LEAST_SHARE) * (1 + 1e-9) + SLACK
    top = F.ceil(F.log2(widest * (1 + 1e-9) + SLACK)).cast("int")
    width = F.when(~F.col("endless"), F.pow(F.lit(2.0), F.col("grid")))
    cell = lambda c: F.coalesce(F.floor(F.col(c) / width), F.lit(0)).cast("bigint")
    least = candidates.groupBy("query_id").agg(F.min("d").alias("near"))  # one row a query
    rows = candidates.join(least, "query_id").withColumn("endless", endless)
    around = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)])
    spots = F.when(F.col("endless"), F.slice(around, 5, 1)).otherwise(around)
    leaders = (rows if only is None else rows.where(only)).withColumn("grid", F.when(F.col("endless"), 0).otherwise(F.ceil(F.log2(limit)).cast("int"))).withColumns({"lx": cell("x"), "ly": cell("y")})
    grids = F.when(F.col("endless"), F.array(F.lit(0))).otherwise(F.sequence(top - GRIDS + 1, top))
    others = rows.withColumn("grid", F.explode(grids)).withColumns({"gx": cell("x"), "gy": cell("y")})
    spread, reach = spread_and_reach(m, measure, metric)
    out = None
    for lead in range(1, m + 1):
        keys, done = ["query_id", "grid", "gx", "gy"], [lead]
        groups = member(lead, leaders, "query_id", "cutoff", "endless", "grid", "lx", "ly")
        for pos in (p for p in range(1, m + 1) if p != lead):
            groups = groups.withColumn("c", F.explode(spots)).withColumns({"gx": F.col("lx") + F.col("c.i"), "gy": F.col("ly") + F.col("c.j")}).drop("c")
            groups = groups.join(member(pos, others, *keys), keys).drop("gx", "gy")
            groups = groups.where(F.col(f"d_{pos}") > F.col(f"d_{lead}") if pos < lead else F.col(f"d_{pos}") >= F.col(f"d_{lead}"))
            done.append(pos)
            pairs = _fold(measure.spread, pair_distances(sorted(done), metric))
            groups = groups.where(pairs + F.col(f"d_{lead}") <= F.col("cutoff") + SLACK)
            if distinct_members:
                for other in done[:-1]:
                    groups = groups.where(F.col(f"id_{other}") != F.col(f"id_{pos}"))
        groups = groups.withColumns({"spread": spread, "reach": reach}).withColumn("dist", measure.of(F.col("spread"), F.col("reach")))
        groups = groups.where(F.col("dist") <= F.col("cutoff") + SLACK).select("query_id", *[f"id_{i}" for i in range(1, m + 1)], "spread", "reach", "dist")
        out = groups if out is None else out.unionByName(groups)
    return out


def compose(candidates: DataFrame, m: int, measure: Measure, metric: Metric, distinct_members: bool = False, counts: dict[int, int] | None = None, nearest: dict[int, float] | None = None) -> DataFrame:
    """All groups within their query's cutoff. candidates: query_id, cutoff, pos, object_id, x, y, d.

    Joins one position at a time on the query and, where the measure bounds pairs, on grid cells, so that no nested loop
    is needed. Each step drops what its bound excludes. Where reach is the least distance and adds to the spread, each
    member in turn leads (led_groups); else the smallest position comes first and one pair limit holds for a query.
    counts and nearest: candidates and least distance of each position, where known (nearest: of a single query).
    """
    if m > 1 and nearest is None and leads(measure):
        return led_groups(candidates, m, measure, metric, distinct_members)
    order = sorted(range(1, m + 1), key=lambda i: (counts or {}).get(i, 0))
    near = [f"near_{i}" for i in range(1, m + 1)]
    if nearest is not None:
        rows = candidates.withColumns({f"near_{i}": F.lit(nearest.get(i)).cast("double") for i in range(1, m + 1)})
    else:  # one row a query
        least = candidates.groupBy("query_id").agg(*[F.min(F.when(F.col("pos") == i, F.col("d"))).alias(f"near_{i}") for i in range(1, m + 1)])
        rows = candidates.join(least, "query_id")
    gridded = measure.bounds_pairs() and m > 1
    if gridded:
        # pairs of a group are no farther apart than the cutoff leaves beside the least reach that any group can have
        limit = measure.spread_limit(F.col("cutoff"), _fold(measure.reach, [F.col(n) for n in near]))
        width = F.when(F.col("cutoff") < F.lit(1e300), F.greatest(limit * (1 + 1e-9) + SLACK, F.lit(1e-12)))
        at = lambda c: F.coalesce(F.floor(F.col(c) / width), F.lit(0)).cast("bigint")
        rows = rows.withColumns({"gx": at("x"), "gy": at("y")})
    first = order[0]
    keys = ["query_id"]
    groups = member(first, rows, "query_id", "cutoff", *near, *(["gx", "gy"] if gridded else []))
    for n, pos in enumerate(order[1:], 1):
        side = member(pos, rows, "query_id", *(["gx", "gy"] if gridded else []))
        if gridded:
            around = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)])
            cells = F.when(F.col("cutoff") < F.lit(1e300), around).otherwise(F.slice(around, 5, 1))
            groups = groups.withColumn("c", F.explode(cells)).withColumns({"hx": F.col("gx") + F.col("c.i"), "hy": F.col("gy") + F.col("c.j")}).drop("c")
            side = side.withColumnsRenamed({"gx": "hx", "gy": "hy"})
            keys = ["query_id", "hx", "hy"]
        groups = groups.join(side, keys).drop("hx", "hy")
        groups = groups.where(low_bound(order[: n + 1], order[n + 1 :], measure, metric) <= F.col("cutoff") + SLACK)
        if distinct_members:
            for other in order[:n]:
                groups = groups.where(F.col(f"id_{other}") != F.col(f"id_{pos}"))
    spread, reach = spread_and_reach(m, measure, metric)
    groups = groups.withColumns({"spread": spread, "reach": reach}).withColumn("dist", measure.of(F.col("spread"), F.col("reach")))
    return groups.where(F.col("dist") <= F.col("cutoff") + SLACK).select("query_id", *[f"id_{i}" for i in range(1, m + 1)], "spread", "reach", "dist")


def ranked_groups(groups: DataFrame, m: int, k: int) -> DataFrame:
    """The k first groups of each query: by distance to 9 digits, then ids in the order of the sources."""
    order = Window.partitionBy("query_id").orderBy(F.round("dist", DIGITS), *[f"id_{i}" for i in range(1, m + 1)])
    return groups.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", *[f"id_{i}" for i in range(1, m + 1)], "spread", "reach", "dist")
