"""Relational operators beside the searches: as-of join, nearest neighbours of each row, groups of each window, k smallest."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nearest_groups.functions.measures import DEFAULT, Measure
from nearest_groups.functions.metrics import L2, Metric
from nearest_groups.operators.common import checked, compose, ranked_groups, spread_and_reach
from nearest_groups.operators.join import TOP
from nearest_groups.session import kept_table


def asof(left: DataFrame, right: DataFrame, keys: list[str], time: str, take: list[str], prefix: str = "last_") -> DataFrame:
    """Every left row with the columns `take` of the latest right row of its keys at or before its time; nulls if there is none.

    Both sides stand in one order by key and time, so one window carries the last right row forward: one shuffle on the
    keys and no pairs. Of right rows at one time the largest by `take` counts. Null keys match null keys; a left row
    without a time gets nulls.
    """
    rows = left.select(F.struct("*").alias("row"), *keys, F.col(time).alias("at"), F.lit(1).alias("side"), F.lit(None).cast(right.select(F.struct(*take)).schema[0].dataType).alias("seen"))
    marks = right.where(F.col(time).isNotNull()).select(F.lit(None).cast(rows.schema["row"].dataType).alias("row"), *keys, F.col(time).alias("at"), F.lit(0).alias("side"), F.struct(*take).alias("seen"))
    order = Window.partitionBy(*keys).orderBy(F.col("at").asc_nulls_first(), "side", "seen").rowsBetween(Window.unboundedPreceding, 0)
    both = rows.unionByName(marks).withColumn("last", F.last("seen", ignorenulls=True).over(order))
    return both.where("side = 1").select("row.*", *[F.col(f"last.{c}").alias(f"{prefix}{c}") for c in take])


#: Rows that the fullest grid cell of the first round of lateral_nearest may hold, for each of the k; and its finest grid.
FULL_CELL, FINEST = 32, 24


def lateral_nearest(queries: DataFrame, points: DataFrame, on: str, k: int, metric: Metric = L2) -> DataFrame:
    """query_id, rank, object_id, d: the k points nearest to each query among those that share its column `on`.

    What a lateral join with a limit gives, without its product of queries and points: a query meets the points of the nine
    grid cells around it. It is done if no point outside them can be nearer than its k-th; the others go on with cells four
    times as wide, in the last round with all points of their kind. Of points at one place only the k least ids can be in a row.
    Queries and points without a place have no rows.
    """
    checked(["points"], k)
    placed = "x is not null and y is not null and not isnan(x) and not isnan(y)"
    copy = F.row_number().over(Window.partitionBy("own", "x", "y").orderBy("object_id"))
    rows = points.where(placed).select(F.col(on).alias("own"), "object_id", "x", "y").withColumn("copy", copy).where(F.col("copy") <= k).drop("copy")
    rows = kept_table(rows)
    asked = kept_table(queries.where(placed).select("query_id", F.col("x").alias("qx"), F.col("y").alias("qy"), F.col(on).alias("own")))
    ends = rows.agg(F.min("x"), F.min("y"), F.max("x"), F.max("y")).first()
    order = Window.partitionBy("query_id").orderBy("d", "object_id")
    if ends[0] is None:
        return asked.join(rows, "own").withColumn("d", F.lit(0.0)).select("query_id", F.row_number().over(order).alias("rank"), "object_id", "d")
    side = max(ends[2] - ends[0], ends[3] - ends[1]) or 1.0
    within = lambda c, low, high: F.greatest(F.lit(low), F.least(F.col(c), F.lit(high)))

    def cell(c: Column, low: float, level: int) -> Column:
        return F.floor((c - low) / (side / 2**level)).cast("bigint")

    def gridded(level: int) -> DataFrame:
        return rows.withColumns({"cx": cell(F.col("x"), ends[0], level), "cy": cell(F.col("y"), ends[1], level)})

    most = rows.groupBy("own").count().agg(F.max("count")).first()[0]
    level = min(FINEST, max(0, math.ceil(math.log(most / (2 * k), 4)))) if most > 2 * k else 0
    while level < FINEST and gridded(level).groupBy("own", "cx", "cy").count().agg(F.max("count")).first()[0] > FULL_CELL * k:
        level = min(FINEST, level + 2)
    keys, out = ["query_id", "qx", "qy", "own"], None
    around = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)])
    while True:
        width = side / 2**level * (1 - 1e-9)
        spots = asked.withColumn("c", F.explode(around)).withColumns({"cx": cell(within("qx", ends[0], ends[2]), ends[0], level) + F.col("c.i"), "cy": cell(within("qy", ends[1], ends[3]), ends[1], level) + F.col("c.j")}).drop("c")
        met = spots.join(gridded(level), ["own", "cx", "cy"]).withColumn("d", metric.point(F.col("qx"), F.col("qy"), F.col("x"), F.col("y")))
        met = met.withColumn("n", F.row_number().over(Window.partitionBy(*keys).orderBy("d", "object_id"))).where(F.col("n") <= k).select(*keys, "object_id", "d", "n")
        if level == 0:
            break
        over_x, over_y = (F.abs(F.col(c) - within(c, low, high)) for c, low, high in (("qx", ends[0], ends[2]), ("qy", ends[1], ends[3])))
        safe = F.least(metric.norm(over_x + width, over_y), metric.norm(over_x, over_y + width))
        met = kept_table(met)
        done = kept_table(met.where((F.col("n") == k) & (F.col("d") <= safe)).select(*keys))
        sure = met.join(done, keys, "left_semi")
        out = sure if out is None else out.unionByName(sure)
        asked, level = kept_table(asked.join(done, keys, "left_anti")), max(0, level - 2)
        if asked.isEmpty():
            break
    if level == 0 and (out is None or not asked.isEmpty()):
        out = met if out is None else out.unionByName(met)
    return out.select("query_id", F.row_number().over(order).alias("rank"), "object_id", "d")


def window_groups(offers: DataFrame, q: tuple[float, float], sources: list[str], k: int, width: str = "1 day", measure: Measure = DEFAULT, metric: Metric = L2) -> DataFrame:
    """start, rank, id_1..id_m, spread, reach, dist: the k groups nearest to q among the offers of each window of event time.

    A window is taken for a query of its own: the nearest few offers of each of its sources bound its cutoff, offers beyond
    it are dropped, the rest is joined on grid cells. offers: event_id, source, ts, x, y. Windows without k groups have fewer.
    """
    m = checked(sources, k)
    place = F.array_position(F.array(*map(F.lit, sources)), F.col("source")).cast("int")
    rows = offers.where(F.col("source").isin(sources)).select(F.window("ts", width)["start"].alias("start"), place.alias("pos"), F.col("event_id").alias("object_id"), "x", "y")
    rows = rows.withColumns({"query_id": F.unix_micros("start"), "d": metric.point(F.lit(float(q[0])), F.lit(float(q[1])), F.col("x"), F.col("y"))}).drop("start")
    t = math.ceil(k ** (1 / m)) + 1
    few = rows.withColumn("n", F.row_number().over(Window.partitionBy("query_id", "pos").orderBy("d", "object_id"))).where(F.col("n") <= t)
    wide = None
    for i in range(1, m + 1):
        own = few.where(F.col("pos") == i).select("query_id", F.col("x").alias(f"x_{i}"), F.col("y").alias(f"y_{i}"), F.col("d").alias(f"d_{i}"))
        wide = own if wide is None else wide.join(own, "query_id")  # t^m rows a window
    spread, reach = spread_and_reach(m, measure, metric)
    kth = F.get(F.sort_array(F.collect_list(measure.of(spread, reach))), k - 1)
    bounded = rows.join(wide.groupBy("query_id").agg(kth.alias("kth")), "query_id", "left").withColumn("cutoff", F.coalesce("kth", F.lit(TOP)))
    factor = measure.radius_factor(m)
    if factor < math.inf:
        bounded = bounded.where((F.col("cutoff") >= TOP) | (F.col("d") <= F.col("cutoff") * factor * (1 + 1e-9) + 1e-9))
    found = ranked_groups(compose(bounded.select("query_id", "cutoff", "pos", "object_id", "x", "y", "d"), m, measure, metric), m, k)
    return found.withColumn("start", F.timestamp_micros("query_id")).drop("query_id")


def k_smallest(df: DataFrame, keys: list[str], order: list[str | Column], value: str | Column, k: int, name: str = "smallest") -> DataFrame:
    """keys, array of the k first values by the order: ranked before they are gathered, so no array exceeds k."""
    checked(["rows"], k)
    n = F.row_number().over(Window.partitionBy(*keys).orderBy(*order))
    some = df.withColumn("n", n).where(F.col("n") <= k).select(*keys, "n", F.expr(value).alias("v") if isinstance(value, str) else value.alias("v"))
    return some.groupBy(*keys).agg(F.transform(F.array_sort(F.collect_list(F.struct("n", "v"))), lambda s: s["v"]).alias(name))
