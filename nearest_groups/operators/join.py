"""Nearest-group joins: the k groups of every query point.

Candidates of a query are the points within its cutoff. Cutoffs come from a pyramid of small samples along the
curve; candidates from a join on grids of several widths, where a query uses the grid that fits its radius and
a point stands in the grids in use. Relational groups then join on the query and grid cells; grouped methods hand
each query cell's candidates to a sequential search that the cell's queries share.
"""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nearest_groups.functions import bounds, curves
from nearest_groups.functions.measures import DEFAULT, Measure
from nearest_groups.functions.metrics import L2, Metric
from nearest_groups.index.build import ranked
from nearest_groups.operators.common import SLACK, checked, compose, leads, led_groups, positions, ranked_groups, spread_and_reach
from nearest_groups.operators.search import result_schema
from nearest_groups.plans import kernels
from nearest_groups.session import dropped, kept_table

TOP = 1e300
#: Candidate points that one query cell may bring to a kernel task.
MAX_CELL_POINTS = 2_000_000
MAX_DEPTH = 15


def checked_queries(queries: DataFrame) -> DataFrame:
    return queries.where("query_id is not null and x is not null and y is not null and not isnan(x) and not isnan(y)").select(F.col("query_id").cast("bigint").alias("query_id"), "x", "y")


def _sample_pyramid(rows: DataFrame, size: int, depth: int) -> DataFrame:
    """(pos, level, cell, s, n): up to `size` points of every cell of every level, in one pass over the points.

    A point's hash says from which level down it takes part: a level's share of a source is what gives its cells about
    twice `size` points on average, so a point stands in one or two levels, and level 0 has points of every source.
    """
    sizes = F.broadcast(rows.groupBy("pos").agg(F.count("*").alias("total")))  # a row a source
    share = (F.pmod(F.xxhash64("object_id"), F.lit(1 << 30)) + 1) / float(1 << 30)
    low = F.greatest(F.lit(0), F.ceil(F.log2(share * F.col("total") / float(2 * size)) / 2.0).cast("int"))
    part = rows.join(sizes, "pos").select("pos", F.struct("object_id", "x", "y").alias("p"), curves.zorder(F.col("x"), F.col("y"), depth).alias("z"), low.alias("low")).where(F.col("low") <= depth)
    placed = part.withColumn("level", F.explode(F.sequence(F.col("low"), F.lit(depth))))
    placed = placed.withColumn("cell", F.call_function("shiftright", F.col("z"), (2 * (depth - F.col("level"))).cast("int")))
    order = Window.partitionBy("pos", "level", "cell").orderBy(F.xxhash64("p.object_id"), "p")
    some = placed.withColumn("n", F.row_number().over(order)).where(F.col("n") <= size)
    return some.groupBy("pos", "level", "cell").agg(F.collect_list("p").alias("s")).withColumn("n", F.size("s"))


def sample_depth(rows: DataFrame, m: int, size: int) -> int:
    """So many levels that a cell of the finest has about one sample's points."""
    return min(MAX_DEPTH, max(1, math.ceil(math.log(max(1, rows.count() / m / size), 4))))


def _kth_nearby(asked: DataFrame, pyramid: DataFrame, m: int, k: int, t: int, depth: int, measure: Measure, metric: Metric, distinct: bool) -> DataFrame:
    """query_id, kth: k-th distance among the groups of samples around the place (px, py) of each query; null for fewer than k."""
    finest = curves.zorder(F.col("px"), F.col("py"), depth)
    spots = asked.withColumn("z", finest).withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(depth)))).withColumn("cell", F.call_function("shiftright", F.col("z"), (2 * (depth - F.col("level"))).cast("int")))
    met = spots.join(pyramid, ["level", "cell"]).where((F.col("n") >= t) | (F.col("level") == 0))
    best = met.groupBy("query_id", "x", "y", "px", "py", "pos").agg(F.max_by("s", "level").alias("s"))
    at = lambda p, x, y: metric.point(F.col(x), F.col(y), p["x"], p["y"])
    nearest = F.slice(F.array_sort(F.transform("s", lambda p: F.struct(at(p, "px", "py").alias("there"), at(p, "x", "y").alias("d"), p["x"].alias("x"), p["y"].alias("y"), p["object_id"].alias("id")))), 1, t)
    wide = best.withColumn("s", nearest).groupBy("query_id").agg(*[F.max(F.when(F.col("pos") == i, F.col("s"))).alias(f"s_{i}") for i in range(1, m + 1)])
    for i in range(1, m + 1):
        wide = wide.withColumn(f"e_{i}", F.explode_outer(f"s_{i}")).drop(f"s_{i}")
        wide = wide.withColumns({f"x_{i}": F.col(f"e_{i}.x"), f"y_{i}": F.col(f"e_{i}.y"), f"d_{i}": F.col(f"e_{i}.d"), f"id_{i}": F.col(f"e_{i}.id")}).drop(f"e_{i}")
    spread, reach = spread_and_reach(m, measure, metric)
    missing = F.lit(False)
    for i in range(1, m + 1):
        missing = missing | F.col(f"d_{i}").isNull()
        for j in range(1, i if distinct else 1):
            missing = missing | (F.col(f"id_{i}") == F.col(f"id_{j}"))
    dist = F.when(missing, F.lit(None)).otherwise(measure.of(spread, reach))
    return wide.withColumn("dist", dist).groupBy("query_id").agg(F.get(F.sort_array(F.collect_list("dist")), k - 1).alias("kth"))  # t^m values at most


def cutoffs(queries: DataFrame, rows: DataFrame, m: int, k: int, measure: Measure = DEFAULT, metric: Metric = L2, depth: int | None = None, distinct: bool = False, pyramid: DataFrame | None = None) -> DataFrame:
    """query_id, x, y, cutoff: an upper bound of each query's k-th distance; TOP where the samples make fewer than k groups."""
    t = math.ceil(k ** (1 / m)) + (m if distinct else 1)
    depth = depth or sample_depth(rows, m, 4 * t)
    found = _kth_nearby(queries.withColumns({"px": F.col("x"), "py": F.col("y")}), pyramid if pyramid is not None else _sample_pyramid(rows, 4 * t, depth), m, k, t, depth, measure, metric, distinct)
    return queries.join(found, "query_id", "left").select("query_id", "x", "y", F.coalesce("kth", F.lit(TOP)).alias("cutoff"))


#: Levels of boxes with so many cells at most are broadcast.
BROADCAST_CELLS = 4096


def _box_levels(rows: DataFrame, m: int, depth: int, levels: list[int]) -> DataFrame:
    """(level, cell, n_i, lx_i, ly_i, hx_i, hy_i): points of each position in a cell, and their box; null for none."""
    sides = {"lx": F.min("x"), "ly": F.min("y"), "hx": F.max("x"), "hy": F.max("y")}
    finest = rows.select("pos", curves.zorder(F.col("x"), F.col("y"), depth).alias("z"), "x", "y").groupBy("z", "pos").agg(F.count("*").alias("n"), *[v.alias(c) for c, v in sides.items()])
    placed = finest.withColumn("level", F.explode(F.array(*map(F.lit, levels))))
    placed = placed.withColumn("cell", F.call_function("shiftright", F.col("z"), (2 * (depth - F.col("level"))).cast("int")))
    own = lambda f, c, i: f(F.when(F.col("pos") == i, F.col(c))).alias(f"{c}_{i}")
    how = {"n": F.sum, "lx": F.min, "ly": F.min, "hx": F.max, "hy": F.max}
    return placed.groupBy("level", "cell").agg(*[own(f, c, i) for i in range(1, m + 1) for c, f in how.items()])


def narrowed(bounded: DataFrame, rows: DataFrame, m: int, k: int, measure: Measure = DEFAULT, metric: Metric = L2, depth: int | None = None, distinct: bool = False) -> DataFrame:
    """query_id, x, y, cutoff, a kept table: cutoffs proven by boxes, from the coarsest level of cells down.

    A cell whose counts make k groups bounds the k-th distance by its boxes; each query goes down only into cells within
    its present cutoff. So a query far from a crowd comes to the crowd's edge without a look at the points inside.
    """
    factor = measure.radius_factor(m)
    if factor == math.inf:
        return kept_table(bounded)
    t = math.ceil(k ** (1 / m)) + (m if distinct else 1)
    depth = min(MAX_DEPTH, 1 + (depth or sample_depth(rows, m, 4 * t)))
    levels = sorted({0, *range(depth, 0, -2)})
    boxes = kept_table(_box_levels(rows, m, depth, levels))
    box = [tuple(F.col(f"{c}_{i}") for c in ("lx", "ly", "hx", "hy")) for i in range(1, m + 1)]
    # each position in turn leaves out as many points as there are other members, so that ids differ
    choices, full = F.lit(1.0), F.lit(True)
    for i in range(1, m + 1):
        own = F.coalesce(F.col(f"n_{i}"), F.lit(0)) - (m - 1 if distinct else 0)
        choices, full = choices * own.cast("double"), full & (own > 0)
    worst = F.when(full & (choices >= k), bounds.ceiling_point((F.col("x"), F.col("y")), box, measure, metric))
    gap = F.least(*[bounds.point_gap(F.col("x"), F.col("y"), b, metric) for b in box], F.lit(math.inf))
    front, above = bounded.withColumn("parent", F.lit(0).cast("bigint")), 0
    for level in levels:
        here = boxes.where(F.col("level") == level).withColumn("parent", F.call_function("shiftright", F.col("cell"), F.lit(2 * (level - above)))).drop("level")
        met = front.join(F.broadcast(here) if 4**level <= BROADCAST_CELLS else here, "parent").select("query_id", "x", "y", "cutoff", "cell", worst.alias("worst"), gap.alias("gap"))
        met = met.withColumn("cutoff", F.least("cutoff", F.min("worst").over(Window.partitionBy("query_id"))))
        # queries that have fewer than k groups stay without a cutoff and do not go down
        met = met.where((F.col("cutoff") < TOP) & (F.col("gap") <= F.col("cutoff") * factor * (1 + 1e-9) + SLACK))
        last, front, above = front, kept_table(met.select("query_id", "x", "y", "cutoff", F.col("cell").alias("parent"))), level
        if level:
            dropped(last)
    best = front.groupBy("query_id").agg(F.min("cutoff").alias("best"))
    out = kept_table(bounded.join(best, "query_id", "left").select("query_id", "x", "y", F.least("cutoff", F.coalesce("best", F.lit(TOP))).alias("cutoff")))
    dropped(front, boxes)
    return out


def closer(bounded: DataFrame, near: DataFrame, rows: DataFrame, m: int, k: int, measure: Measure = DEFAULT, metric: Metric = L2, depth: int | None = None, distinct: bool = False, pyramid: DataFrame | None = None) -> DataFrame:
    """Candidates under better cutoffs: groups around each query's nearest candidate bound the k-th distance too.

    Samples around the query alone are far apart where points are sparse; around a point there are others.
    """
    t = math.ceil(k ** (1 / m)) + (m if distinct else 1)
    depth = depth or sample_depth(rows, m, 4 * t)
    place = near.groupBy("query_id").agg(F.min_by(F.struct("x", "y"), F.struct("d", "object_id", "pos")).alias("p"))
    asked = bounded.select("query_id", "x", "y").join(place, "query_id").select("query_id", "x", "y", F.col("p.x").alias("px"), F.col("p.y").alias("py"))
    found = _kth_nearby(asked, pyramid if pyramid is not None else _sample_pyramid(rows, 4 * t, depth), m, k, t, depth, measure, metric, distinct).select("query_id", F.coalesce("kth", F.lit(TOP)).alias("kth"))
    factor = measure.radius_factor(m)
    better = near.join(found, "query_id").withColumn("cutoff", F.least("cutoff", "kth")).drop("kth")
    return better if factor == math.inf else better.where((F.col("cutoff") >= TOP) | (F.col("d") <= F.col("cutoff") * factor * (1 + 1e-9) + SLACK))


#: Leaders that the last cutoff is taken from: the nearest of each source, and one candidate in so many.
PROBES, PROBE_SHARE = 8, 32


def tightened(near: DataFrame, m: int, k: int, measure: Measure = DEFAULT, metric: Metric = L2, distinct: bool = False) -> DataFrame:
    """Candidates under the k-th distance of the groups that a few of them lead: the nearest ones and a share by hash.

    Samples bound a query badly whose nearest candidate stands alone; some candidate in the crowd behind it does better.
    """
    if not leads(measure):
        return near
    place = F.row_number().over(Window.partitionBy("query_id", "pos").orderBy("d", "object_id"))
    marked = near.withColumn("probe", (place <= PROBES) | (F.pmod(F.xxhash64("object_id"), F.lit(PROBE_SHARE)) == 0))
    groups = led_groups(marked, m, measure, metric, distinct, F.col("probe"))
    kth = F.row_number().over(Window.partitionBy("query_id").orderBy("dist"))
    found = groups.select("query_id", "dist").withColumn("n", kth).where(F.col("n") <= k).groupBy("query_id").agg(F.max("dist").alias("kth"), F.count("*").alias("n")).where(F.col("n") == k)
    factor = measure.radius_factor(m)
    better = near.join(found.select("query_id", "kth"), "query_id", "left").withColumn("cutoff", F.least("cutoff", "kth")).drop("kth")
    return better.where((F.col("cutoff") >= TOP) | (F.col("d") <= F.col("cutoff") * factor * (1 + 1e-9) + SLACK))


def candidates(bounded: DataFrame, rows: DataFrame, m: int, measure: Measure = DEFAULT, metric: Metric = L2, most_levels: int = 40, more: tuple[str, ...] = ()) -> DataFrame:
    """query_id, cutoff, pos, object_id, x, y, d of the points within each query's radius, and more of their columns.

    A query stands in the nine cells around it of the grid whose width is the least power of two not under its
    radius; points stand in one cell of each grid in use, which are few. Queries without a cutoff use one cell for all.
    """
    factor = measure.radius_factor(m)
    radius = F.when((F.col("cutoff") < TOP) & F.lit(factor < math.inf), F.col("cutoff") * (factor if factor < math.inf else 1.0) * (1 + 1e-9) + SLACK)
    asked = bounded.withColumn("r", radius).withColumn("level", F.when(F.col("r").isNull(), 9999).otherwise(F.ceil(F.log2(F.greatest("r", F.lit(2.0**-30))))).cast("int"))
    used = sorted(r["level"] for r in asked.select("level").distinct().collect())  # powers of two between the radii: a few dozen at most
    if len(used) > most_levels:
        raise ValueError("radii span too many powers of two")
    width = F.when(F.col("level") < 9999, F.pow(F.lit(2.0), F.col("level")))
    cell = lambda c: F.coalesce(F.floor(F.col(c) / width), F.lit(0)).cast("bigint")
    around = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)])
    spots = F.when(F.col("level") < 9999, around).otherwise(F.slice(around, 5, 1))
    asked = asked.withColumn("c", F.explode(spots)).select("query_id", "cutoff", "r", F.col("x").alias("qx"), F.col("y").alias("qy"), "level", (cell("x") + F.col("c.i")).alias("gx"), (cell("y") + F.col("c.j")).alias("gy"))
    placed = rows.withColumn("level", F.explode(F.array(*map(F.lit, used)) if used else F.array().cast("array<int>"))).withColumns({"gx": cell("x"), "gy": cell("y")})
    met = asked.join(placed, ["level", "gx", "gy"]).withColumn("d", metric.point(F.col("qx"), F.col("qy"), F.col("x"), F.col("y")))
    return met.where(F.col("r").isNull() | (F.col("d") <= F.col("r"))).select("query_id", "cutoff", "pos", "object_id", "x", "y", "d", *more)


def _led_pairs(rows: DataFrame, k: int, metric: Metric) -> DataFrame:
    """x, y, row_1, row_2, id_1, id_2, spread, a kept table: each point as a leader with its k nearest points at the other position.

    rows: row (a number of its own), pos, object_id, x, y. A pair with a farther point has k better ones of the same leader, for
    every query; of points equally far the k of least id do, and those farther by less than rounding stay.
    """
    out = None
    for lead in (1, 2):
        leaders = rows.where(F.col("pos") == lead).select(F.col("row").alias("query_id"), "x", "y")
        others = rows.where(F.col("pos") != lead).withColumn("pos", F.lit(1))
        first = kept_table(cutoffs(leaders, others, 1, k, DEFAULT, metric))
        bounded = narrowed(first, others, 1, k, DEFAULT, metric).withColumn("cutoff", F.col("cutoff") + 2 * SLACK)
        near = candidates(bounded, others, 1, DEFAULT, metric, more=("row",)).select("query_id", "row", "object_id", "d")
        own = Window.partitionBy("query_id")
        near = near.withColumn("same", F.row_number().over(Window.partitionBy("query_id", "d").orderBy("object_id"))).where(F.col("same") <= k)
        near = near.withColumn("n", F.row_number().over(own.orderBy("d", "object_id"))).withColumn("kth", F.max(F.when(F.col("n") <= k, F.col("d"))).over(own))
        near = near.where(F.col("d") <= F.col("kth") + 2 * SLACK).select(F.col("query_id").alias("of"), F.col("row").alias(f"row_{3 - lead}"), F.col("object_id").alias(f"id_{3 - lead}"), F.col("d").alias("spread"))
        mine = rows.where(F.col("pos") == lead).select(F.col("row").alias(f"row_{lead}"), F.col("object_id").alias(f"id_{lead}"), "x", "y")
        pairs = near.join(mine, F.col("of") == F.col(f"row_{lead}")).select("x", "y", "row_1", "row_2", "id_1", "id_2", "spread")
        pairs = kept_table(pairs)
        dropped(first)
        out = pairs if out is None else out.unionByName(pairs)
    return out


#: Pairs that a finest cell has on average in a search among led pairs.
CELL_PAIRS = 8


def _nearest_pairs(queries: DataFrame, pairs: DataFrame, k: int, metric: Metric) -> DataFrame:
    """query_id, id_1, id_2, spread, reach, dist: the pairs that can be among the k of each query, by their leaders.

    A pair's distance is its spread beside its leader's distance. Cells of leaders, from the coarsest down, have a box and their
    least spreads: 2k pairs (k at least, as a pair may have both its members for leaders) bound the k-th distance from above, the
    least spread bounds all of the cell's from below.
    """
    depth = min(MAX_DEPTH, max(1, math.ceil(math.log(max(1, pairs.count() / CELL_PAIRS), 4))))
    placed = kept_table(pairs.withColumn("z", curves.zorder(F.col("x"), F.col("y"), depth)))
    levels = sorted({0, *range(depth, 0, -2)})
    at = lambda level: F.call_function("shiftright", F.col("z"), F.lit(2 * (depth - level)))
    many = placed.select("z", "x", "y", "spread", F.explode(F.array(*[F.struct(F.lit(n).alias("level"), at(n).alias("cell")) for n in levels])).alias("c")).select("c.*", "x", "y", "spread")
    place = F.row_number().over(Window.partitionBy("level", "cell").orderBy("spread"))
    some = many.withColumn("n", place).where(F.col("n") <= 2 * k).groupBy("level", "cell").agg(F.min("spread").alias("least"), F.max("spread").alias("most"), F.count("*").alias("n"))
    boxes = kept_table(many.groupBy("level", "cell").agg(F.min("x").alias("lx"), F.min("y").alias("ly"), F.max("x").alias("hx"), F.max("y").alias("hy")).join(some, ["level", "cell"]))
    box, spot = tuple(F.col(c) for c in ("lx", "ly", "hx", "hy")), tuple(F.col(c) for c in ("x", "y", "x", "y"))
    front, above = queries.select("query_id", "x", "y", F.lit(TOP).alias("cutoff"), F.lit(0).cast("bigint").alias("parent")), 0
    for level in levels:
        here = boxes.where(F.col("level") == level).withColumn("parent", F.call_function("shiftright", F.col("cell"), F.lit(2 * (level - above)))).drop("level")
        worst = F.when(F.col("n") >= 2 * k, metric.box_box_far(spot, box) + F.col("most"))
        low = bounds.point_gap(F.col("x"), F.col("y"), box, metric) + F.col("least")
        met = front.join(F.broadcast(here) if 4**level <= BROADCAST_CELLS else here, "parent").select("query_id", "x", "y", "cutoff", "cell", worst.alias("worst"), low.alias("low"))
        met = met.withColumn("cutoff", F.least("cutoff", F.min("worst").over(Window.partitionBy("query_id"))))
        met = met.where(F.col("low") <= F.col("cutoff") * (1 + 1e-9) + 2 * SLACK)
        last, front, above = front, kept_table(met.select("query_id", "x", "y", "cutoff", F.col("cell").alias("parent"))), level
        if level:
            dropped(last)
    found = front.withColumnsRenamed({"x": "qx", "y": "qy", "parent": "z"}).join(placed, "z").withColumn("d", metric.point(F.col("qx"), F.col("qy"), F.col("x"), F.col("y")))
    found = found.where(F.col("spread") + F.col("d") <= F.col("cutoff") * (1 + 1e-9) + 2 * SLACK)
    found = found.groupBy("query_id", "row_1", "row_2", "id_1", "id_2", "spread").agg(F.min("d").alias("reach"))
    return found.select("query_id", "id_1", "id_2", "spread", "reach", (F.col("spread") + F.col("reach")).alias("dist"))


def relational(queries: DataFrame, points: DataFrame, sources: list[str], k: int, measure: Measure = DEFAULT, metric: Metric = L2, depth: int | None = None, distinct_members: bool = False) -> DataFrame:
    """The default: joins only, top k by a window that Catalyst limits before and after the shuffle.

    Pairs under a measure that leaders bound come from each point's k nearest partners, found once for all queries.
    """
    m = checked(sources, k)
    if m == 2 and leads(measure) and metric is L2 and not distinct_members:
        rows = kept_table(positions(points, sources).withColumn("row", F.monotonically_increasing_id()))
        return ranked_groups(_nearest_pairs(checked_queries(queries), _led_pairs(rows, k, metric), k, metric), m, k)
    rows = kept_table(positions(points, sources))
    size = 4 * (math.ceil(k ** (1 / m)) + (m if distinct_members else 1))
    depth = depth or sample_depth(rows, m, size)
    pyramid = kept_table(_sample_pyramid(rows, size, depth))
    first = kept_table(cutoffs(checked_queries(queries), rows, m, k, measure, metric, depth, distinct_members, pyramid))
    bounded = narrowed(first, rows, m, k, measure, metric, depth, distinct_members)
    near = kept_table(candidates(bounded, rows, m, measure, metric))
    if m > 1:
        wide, near = near, kept_table(closer(bounded, near, rows, m, k, measure, metric, depth, distinct_members, pyramid))
        dropped(wide)
        if leads(measure):
            wide, near = near, kept_table(tightened(near, m, k, measure, metric, distinct_members))
            dropped(wide)
    dropped(rows, pyramid, first, bounded)
    sizes = {r["pos"]: r["count"] for r in near.groupBy("pos").count().collect()}
    return ranked_groups(compose(near, m, measure, metric, distinct_members, sizes), m, k)


def cells(queries: DataFrame, cap: int = 8) -> DataFrame:
    """query_id, x, y, cell_id: leaves of a tree packed over the queries by tiles."""
    rows = checked_queries(queries).select(F.lit("q").alias("source"), F.col("query_id").alias("object_id"), "x", "y")
    n = rows.count()
    leaves = math.ceil(n / cap) or 1
    per = math.ceil(leaves / math.ceil(math.sqrt(leaves))) * cap
    strips = ranked(rows, ["source"], ["x", "y", "object_id"], "r").withColumn("strip", F.floor(F.col("r") / per))
    tiles = ranked(strips.drop("r"), ["strip"], ["y", "x", "object_id"], "t")
    return tiles.select(F.col("object_id").alias("query_id"), "x", "y", F.floor((F.col("strip") * per + F.col("t")) / cap).cast("bigint").alias("cell_id"))


def cells_by_limits(queries: DataFrame, max_area: float, max_num: int, order: int = 16, run: int = 10_000) -> DataFrame:
    """The earlier alternative: queries along the curve are merged until the box's area or their number would be too large."""
    rows = checked_queries(queries).withColumns({"one": F.lit("q"), "key": curves.hilbert(F.col("x"), F.col("y"), order)})
    placed = ranked(rows, ["one"], ["key", "query_id"], "r").withColumn("run", F.floor(F.col("r") / run))

    def cut(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("r")
        out, box, n, number = [], None, 0, 0
        for x, y in zip(pdf["x"], pdf["y"], strict=True):
            new = (x, y, x, y) if box is None else (min(box[0], x), min(box[1], y), max(box[2], x), max(box[3], y))
            if box is not None and (n >= max_num or (new[2] - new[0]) * (new[3] - new[1]) > max_area):
                number, n, new = number + 1, 0, (x, y, x, y)
            box, n = new, n + 1
            out.append(number)
        return pd.DataFrame({"query_id": pdf["query_id"], "x": pdf["x"], "y": pdf["y"], "cell_id": pdf["run"] * run + out})

    return placed.groupBy("run").applyInPandas(cut, "query_id bigint, x double, y double, cell_id bigint")


def grouped(
    queries: DataFrame, points: DataFrame, sources: list[str], k: int, method: str = "best_first", cell_cap: int | str = 8, how: str = "tiles", max_area: float = 0.01,
    measure: Measure = DEFAULT, metric: Metric = L2, leaf_cap: int | None = None, order: int = 16, depth: int | None = None, everything: bool = False, **options,
) -> tuple[DataFrame, DataFrame]:
    """Rows, and counters (cell_id, name, value): one search for each cell of queries.

    cell_cap 1 searches for every query alone; 'auto' takes the capacity that the replication estimate favours.
    """
    m = checked(sources, k)
    rows = kept_table(positions(points, sources))
    asked = checked_queries(queries)
    bounded = kept_table(cutoffs(asked, rows, m, k, measure, metric, depth))
    if cell_cap == "auto":
        from nearest_groups.plans.cost import best_cell_cap

        cell_cap = best_cell_cap(bounded, rows)
    own = asked.withColumn("cell_id", F.col("query_id")) if cell_cap == 1 else cells(queries, cell_cap) if how == "tiles" else cells_by_limits(queries, max_area, cell_cap)
    own = kept_table(own.select("query_id", "x", "y", "cell_id"))
    if everything:
        near = own.select("cell_id").distinct().crossJoin(rows)
    else:
        # the cell's cutoff is the largest of its queries', so candidates of each query at that cutoff, once a cell
        widest = own.join(bounded.select("query_id", "cutoff"), "query_id").withColumn("cutoff", F.max("cutoff").over(Window.partitionBy("cell_id")))
        near = candidates(widest.select("query_id", "x", "y", "cutoff"), rows, m, measure, metric).join(own.select("query_id", "cell_id"), "query_id").select("cell_id", "pos", "object_id", "x", "y").distinct()
    near = kept_table(near)
    cap = leaf_cap or (15 if method == "best_first" else 10)

    def run(qs: pd.DataFrame, ps: pd.DataFrame) -> pd.DataFrame:
        if len(ps) > MAX_CELL_POINTS:
            raise ValueError(f"{len(ps)} candidate points for one query cell; use smaller cells or the relational join")
        qs = qs.sort_values("query_id")
        where = list(zip(qs["x"], qs["y"], strict=True))
        parts = [ps[ps["pos"] == i] for i in range(1, m + 1)]
        if method == "best_first":
            trees = [kernels.tile_tree(p["object_id"], p["x"], p["y"], cap, cap) for p in parts]
            found, count = kernels.best_first(trees, where, k, measure, metric, **options)
        else:
            trees = [kernels.curve_tree(p["object_id"], p["x"], p["y"], cap, cap, order) for p in parts]
            found, count = kernels.curve_expand(trees, where, k, measure, metric, order=order, **options)
        cell = int(qs["cell_id"].iloc[0]) if len(qs) else None
        out = [(q, cell, n + 1, *r[1], r[2], r[3], r[4], None, None) for q, rs in zip(qs["query_id"], found, strict=True) for n, r in enumerate(rs)]
        out += [(None, cell, None, *[None] * m, None, None, None, name, int(value)) for name, value in count.items()]
        ids = [f"id_{i}" for i in range(1, m + 1)]
        return pd.DataFrame(out, columns=["query_id", "cell_id", "rank", *ids, "spread", "reach", "dist", "name", "value"]).astype({"query_id": "Int64", "cell_id": "Int64", "rank": "Int32", "value": "Int64"} | dict.fromkeys(ids, "Int64"))

    both = kept_table(own.groupBy("cell_id").cogroup(near.groupBy("cell_id")).applyInPandas(run, result_schema(m, "query_id bigint, cell_id bigint, ") + ", name string, value bigint"))
    return both.where("rank is not null").drop("name", "value", "cell_id"), both.where("name is not null").select("cell_id", "name", "value")


def knn_join(queries: DataFrame, points: DataFrame, source: str, k: int, metric: Metric = L2) -> DataFrame:
    """One source: the k nearest neighbours of each query."""
    return relational(queries, points, [source], k, DEFAULT, metric)
