"""Nearest-group queries: the k groups, one member of each source, that are closest together and to one point.

Methods, all with equal rows: exhaustive, relational (default), best_first, curve, waves. Kernel methods run the
sequential searches of plans.kernels in one Arrow task over the points that can matter and also give counters;
a budget refuses inputs too large for that.
"""

from __future__ import annotations

import functools
import math
import operator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nearest_groups.functions.bounds import ceiling_point, floor_point, point_gap
from nearest_groups.functions.curves import hilbert_number, zorder_number
from nearest_groups.functions.measures import DEFAULT, Measure
from nearest_groups.functions.metrics import L2, Metric, vector_l2
from nearest_groups.index import store
from nearest_groups.index.build import BOX, box_of, leaf_directory, pack_curve
from nearest_groups.operators.common import SLACK, DIGITS, checked, compose, member, positions, ranked_groups, spread_and_reach
from nearest_groups.plans import kernels
from nearest_groups.session import kept_table

#: Points that one kernel task may be given.
MAX_KERNEL_POINTS = 2_000_000


def result_schema(m: int, lead: str = "") -> str:
    return lead + "rank int, " + ", ".join(f"id_{i} bigint" for i in range(1, m + 1)) + ", spread double, reach double, dist double"


def _at(q: tuple[float, float]) -> tuple[Column, Column]:
    return F.lit(float(q[0])), F.lit(float(q[1]))


def _with_distance(rows: DataFrame, q: tuple[float, float], metric: Metric) -> DataFrame:
    x, y = _at(q)
    return rows.withColumn("d", metric.point(x, y, F.col("x"), F.col("y")))


#: Combinations of points that exhaustive takes one by one, and of blocks.
MAX_PRODUCT, MAX_BLOCKS = 20_000_000, 1_000_000


def _in_blocks(rows: DataFrame, q: tuple[float, float], m: int, k: int, measure: Measure, metric: Metric, distinct_members: bool) -> DataFrame:
    """The rows (pos, object_id, x, y) of blocks that stand in a combination which can give one of the k groups."""
    while True:
        sizes = {r["pos"]: r["count"] for r in rows.groupBy("pos").count().collect()}  # a row a source
        total = math.prod(sizes.get(i, 0) for i in range(1, m + 1))
        if total <= MAX_PRODUCT:
            return rows
        cap = max(1, math.ceil(max(sizes.values()) / max(2, int(MAX_BLOCKS ** (1 / m)))))
        indexed = kept_table(pack_curve(rows.select(F.col("pos").cast("string").alias("source"), "object_id", "x", "y"), cap))
        leaves = kept_table(leaf_directory(indexed).select("source", "leaf_id", "n_objects", *BOX))
        sets, boxes, groups = None, [], F.lit(1.0)
        for i in range(1, m + 1):
            own = leaves.where(F.col("source") == str(i)).select(F.col("leaf_id").alias(f"leaf_{i}"), F.col("n_objects").alias(f"n_{i}"), *[F.col(c).alias(f"{c}_{i}") for c in BOX])
            sets = own if sets is None else sets.crossJoin(own)  # MAX_BLOCKS at most
            boxes.append(tuple(F.col(f"{c}_{i}") for c in BOX))
            groups = groups * F.greatest(F.lit(0), F.col(f"n_{i}") - (i - 1 if distinct_members else 0))
        sets = kept_table(sets.select(*[f"leaf_{i}" for i in range(1, m + 1)], groups.alias("n"), floor_point(_at(q), boxes, measure, metric, "tight").alias("low"), ceiling_point(_at(q), boxes, measure, metric).alias("high")))
        cutoff, found = math.inf, 0.0
        for r in sets.where("n >= 1").orderBy("high").limit(k).collect():
            found += r["n"]
            if found >= k:
                cutoff = r["high"]
                break
        live = sets.where(F.col("low") <= cutoff * (1 + 1e-12) + SLACK)
        used = live.select(F.explode(F.array(*[F.struct(F.lit(str(i)).alias("source"), F.col(f"leaf_{i}").alias("leaf_id")) for i in range(1, m + 1)])).alias("u")).select("u.*").distinct()
        rows = kept_table(indexed.join(used, ["source", "leaf_id"], "left_semi").select(F.col("source").cast("int").alias("pos"), "object_id", "x", "y"))
        left = rows.count()
        if left > 0.9 * sum(sizes.values()):
            return rows


def exhaustive(points: DataFrame, q: tuple[float, float], sources: list[str], k: int, measure: Measure = DEFAULT, metric: Metric = L2, distinct_members: bool = False) -> DataFrame:
    """Every combination: the ground truth. The plan is a product by nature.

    Where the product is over MAX_PRODUCT, blocks of points are combined first, all of them: a combination of blocks whose
    floor is over the k-th distance that other combinations' ceilings prove has no group to give. Points of blocks that
    stand in no other combination go, and finer blocks follow, until the product of the rest is taken as it is. The floor
    counts the farthest block too: else one long block around the query keeps every block that it reaches.
    """
    m = checked(sources, k)
    rows = _with_distance(_in_blocks(positions(points, sources), q, m, k, measure, metric, distinct_members), q, metric)
    groups = member(1, rows)
    for i in range(2, m + 1):
        groups = groups.crossJoin(member(i, rows))
    if distinct_members:
        for i in range(2, m + 1):
            for j in range(1, i):
                groups = groups.where(F.col(f"id_{i}") != F.col(f"id_{j}"))
    spread, reach = spread_and_reach(m, measure, metric)
    groups = groups.withColumns({"spread": spread, "reach": reach}).withColumn("dist", measure.of(F.col("spread"), F.col("reach")))
    ids = [f"id_{i}" for i in range(1, m + 1)]
    best = groups.orderBy(F.round("dist", DIGITS), *ids).limit(k).withColumn("query_id", F.lit(0).cast("bigint"))
    return ranked_groups(best.select("query_id", *ids, "spread", "reach", "dist"), m, k).drop("query_id")


def seed_cutoff(points: DataFrame, q: tuple[float, float], sources: list[str], k: int, measure: Measure = DEFAULT, metric: Metric = L2, distinct_members: bool = False) -> float:
    """An upper bound of the k-th distance from the few nearest members of each source; inf if they make too few groups.

    One job: a partial and a final top-t for each position; at most m * t rows come back.
    """
    m = checked(sources, k)
    t = math.ceil(k ** (1 / m)) + (m if distinct_members else 1)
    rows = _with_distance(positions(points, sources), q, metric)
    order = Window.partitionBy("pos").orderBy("d", "object_id")
    near = rows.withColumn("n", F.row_number().over(order)).where(F.col("n") <= t).drop("n").toPandas()
    best = kernels.Best(q, k, measure, metric)
    parts = [near[near["pos"] == i] for i in range(1, m + 1)]
    if any(p.empty for p in parts):
        return math.inf
    if distinct_members and len(set(sources)) < m:
        return _seed_distinct(parts, q, k, measure, metric)
    best.look([(p["object_id"].to_numpy(), p[["x", "y"]].to_numpy()) for p in parts])
    return best.cutoff


def _seed_distinct(parts: list[pd.DataFrame], q, k: int, measure: Measure, metric: Metric) -> float:
    wide = kernels.Best(q, 1 << 30, measure, metric)
    wide.look([(p["object_id"].to_numpy(), p[["x", "y"]].to_numpy()) for p in parts])
    good = [r for r in wide.rows if len(set(r[1])) == len(r[1])]
    return good[k - 1][-1] if len(good) >= k else math.inf


def within(rows: DataFrame, q: tuple[float, float], radius: float, metric: Metric) -> DataFrame:
    """Rows within the radius; plain ranges on stored x and y come first, which Parquet can skip row groups by."""
    if radius == math.inf:
        return _with_distance(rows, q, metric)
    r = radius * (1 + 1e-12) + SLACK
    boxed = rows.where(F.col("x").between(q[0] - r, q[0] + r) & F.col("y").between(q[1] - r, q[1] + r))
    return _with_distance(boxed, q, metric).where(F.col("d") <= r)


def relational(points: DataFrame, q: tuple[float, float], sources: list[str], k: int, measure: Measure = DEFAULT, metric: Metric = L2, distinct_members: bool = False) -> DataFrame:
    """Seed cutoff, radius filter with the cutoff as a literal, joins under the bound, top k. No Python on the executors."""
    m = checked(sources, k)
    cutoff = seed_cutoff(points, q, sources, k, measure, metric, distinct_members)
    factor = measure.radius_factor(m)
    radius = cutoff * factor if factor < math.inf else math.inf
    near = within(positions(points, sources), q, radius, metric).withColumns({"query_id": F.lit(0).cast("bigint"), "cutoff": F.lit(cutoff)})
    known = near.groupBy("pos").agg(F.count("*").alias("n"), F.min("d").alias("d")).collect()  # a row a source
    groups = compose(near, m, measure, metric, distinct_members, {r["pos"]: r["n"] for r in known}, {r["pos"]: r["d"] for r in known})
    ids = [f"id_{i}" for i in range(1, m + 1)]
    best = groups.orderBy(F.round("dist", DIGITS), *ids).limit(k)
    return ranked_groups(best, m, k).drop("query_id")


def kernel(
    points: DataFrame, q: tuple[float, float], sources: list[str], k: int, method: str = "best_first", measure: Measure = DEFAULT, metric: Metric = L2,
    leaf_cap: int | None = None, fanout: int | None = None, order: int = 16, everything: bool = False, **options,
) -> tuple[DataFrame, DataFrame]:
    """Rows, and counters (name, value), of a sequential search.

    Only points within the seed cutoff's radius go to the task; everything=True sends all, for counts over whole trees.
    """
    m = checked(sources, k)
    factor = measure.radius_factor(m)
    radius = math.inf if everything or factor == math.inf else seed_cutoff(points, q, sources, k, measure, metric) * factor
    rows = within(positions(points, sources), q, radius, metric)
    cap = leaf_cap or (15 if method == "best_first" else 10)

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        if len(pdf) > MAX_KERNEL_POINTS:
            raise ValueError(f"{len(pdf)} points for one kernel task; use the relational method")
        parts = [pdf[pdf["pos"] == i] for i in range(1, m + 1)]
        if method == "best_first":
            trees = [kernels.tile_tree(p["object_id"], p["x"], p["y"], cap, fanout or cap) for p in parts]
            found, count = kernels.best_first(trees, [q], k, measure, metric, **options)
        else:
            trees = [kernels.curve_tree(p["object_id"], p["x"], p["y"], cap, fanout or cap, order, options.get("curve", "hilbert")) for p in parts]
            found, count = kernels.curve_expand(trees, [q], k, measure, metric, order=order, **options)
        out = [(n + 1, *r[1], r[2], r[3], r[4], None, None) for n, r in enumerate(found[0])]
        out += [(None, *[None] * m, None, None, None, name, int(value)) for name, value in count.items()]
        return pd.DataFrame(out, columns=["rank", *[f"id_{i}" for i in range(1, m + 1)], "spread", "reach", "dist", "name", "value"]).astype({"rank": "Int32", "value": "Int64"} | {f"id_{i}": "Int64" for i in range(1, m + 1)})

    both = kept_table(rows.groupBy(F.lit(0).alias("task")).applyInPandas(run, result_schema(m) + ", name string, value bigint"))
    return both.where("rank is not null").drop("name", "value"), both.where("name is not null").select("name", "value")


def stored(
    spark: SparkSession, path: str, q: tuple[float, float], sources: list[str], k: int, method: str = "curve", measure: Measure = DEFAULT, metric: Metric = L2,
    leaf_cap: int = 10, order: int = 16, **options,
) -> tuple[DataFrame, DataFrame]:
    """Rows and counters of a search over an index stored by index.store.build: directory first, then the leaves that can matter.

    The nearest leaves of each source, as many as make k groups, bootstrap the cutoff; the directory names the leaves within
    its radius; only their points are read, by ranges on stored x and y that Parquet skips row groups by. method
    'relational' joins these points; 'best_first' and 'curve' search trees over the leaves as they are stored.
    """
    m = checked(sources, k)
    x, y = _at(q)
    leaves = store.load_leaves(spark, path, list(dict.fromkeys(sources))).withColumn("gap", point_gap(x, y, box_of(), metric))
    need = math.ceil(k ** (1 / m))
    near = Window.partitionBy("source").orderBy("gap", "leaf_id")
    before = F.coalesce(F.sum("n_objects").over(near.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    few = leaves.withColumn("place", F.row_number().over(near)).where(F.col("place") <= need).withColumn("before", before).where(F.col("before") < need)
    first = [(r["source"], r["leaf_id"], *(r[c] for c in BOX)) for r in few.collect()]  # at most `need` leaves a source
    points = store.load(spark, f"{path}/points", list(dict.fromkeys(sources)))
    own = functools.reduce(operator.or_, [(F.col("source") == s) & (F.col("leaf_id") == leaf) for s, leaf, *_ in first], F.lit(False))
    cutoff = seed_cutoff(points.where(own), q, sources, k, measure, metric)
    factor = measure.radius_factor(m)
    radius = cutoff * factor * (1 + 1e-12) + SLACK if factor < math.inf else math.inf
    active = leaves if radius == math.inf else leaves.where(F.col("gap") <= radius)
    ends = active.agg(F.min("x_lo"), F.min("y_lo"), F.max("x_hi"), F.max("y_hi")).first()
    boxed = points if ends[0] is None else points.where(F.col("x").between(ends[0], ends[2]) & F.col("y").between(ends[1], ends[3]))
    chosen = boxed.join(active.select("source", "leaf_id"), ["source", "leaf_id"], "left_semi")
    read = active.agg(F.count("*").alias("value")).select(F.lit("leaves_active").alias("name"), "value")
    if method == "relational":
        return relational(chosen, q, sources, k, measure, metric), read
    rows, counted = kernel(chosen, q, sources, k, method, measure, metric, leaf_cap, None, order, everything=True, **options)
    return rows, counted.unionByName(read)


def waves(
    points: DataFrame, q: tuple[float, float], sources: list[str], k: int, measure: Measure = DEFAULT, metric: Metric = L2,
    leaf_cap: int = 10, order: int = 16, curve: str = "hilbert", max_waves: int = 40,
) -> DataFrame:
    """Expansion by rank sums as DataFrames: waves of doubling width, a new cutoff after each.

    Positions repeat sources by name here, so each must be named once. Leaves and ranks are tables; the driver sees a cutoff and a count.
    """
    m = checked(sources, k)
    if len(set(sources)) < m:
        raise ValueError("waves take each source once")
    indexed = kept_table(pack_curve(points.where(F.col("source").isin(sources)), leaf_cap, order, curve))
    leaves = kept_table(leaf_directory(indexed, order, curve))
    key = int((hilbert_number if curve == "hilbert" else zorder_number)(np.array([q[0]]), np.array([q[1]]), order)[0])
    x, y = _at(q)
    box = tuple(F.col(c) for c in BOX)
    leaves = leaves.withColumns({"away": F.abs(F.col("curve_key") - key), "gap": point_gap(x, y, box, metric)})
    pivots = leaves.groupBy("source").agg(F.min_by("leaf_id", F.struct("away", "leaf_id")).alias("pivot"))
    placed = leaves.join(F.broadcast(pivots), "source")  # one row a source
    side = F.when(F.col("leaf_id") == F.col("pivot"), "P").when(F.col("leaf_id") < F.col("pivot"), "L").otherwise("R")
    factor = measure.radius_factor(m)
    cutoff = seed_cutoff(points, q, sources, k, measure, metric)
    radius = cutoff * factor + SLACK if factor < math.inf else math.inf
    placed = placed.withColumn("side", side).where((F.col("side") == "P") | (F.col("gap") <= radius))
    ranks = Window.partitionBy("source", "side").orderBy("away", "leaf_id")
    active = kept_table(placed.withColumn("rank", F.when(F.col("side") == "P", 0).otherwise(F.row_number().over(ranks))).select("source", "leaf_id", "rank", "gap", *BOX))
    top = None
    low, high, ids = 0, 0, [f"id_{i}" for i in range(1, m + 1)]
    most = active.groupBy("source").agg(F.max("rank").alias("r"))
    last = most.agg(F.sum("r")).first()[0] or 0
    for _ in range(max_waves):
        live = active if radius == math.inf else active.where((F.col("gap") <= cutoff * factor + SLACK) | (F.col("rank") == 0))
        sets = None
        for i, s in enumerate(sources, 1):
            own = live.where(F.col("source") == s).select(F.col("leaf_id").alias(f"leaf_{i}"), F.col("rank").alias(f"r_{i}"), *[F.col(c).alias(f"{c}_{i}") for c in BOX])
            # sums stay within the wave; the last source closes on the rest
            if sets is None:
                sets = own.where(F.col("r_1") <= high).withColumn("total", F.col("r_1")).drop("r_1")
            else:
                sets = sets.crossJoin(own).where(F.col("total") + F.col(f"r_{i}") <= high).withColumn("total", F.col("total") + F.col(f"r_{i}")).drop(f"r_{i}")
        sets = sets.where(F.col("total") >= low)
        floor = floor_point((x, y), [tuple(F.col(f"{c}_{i}") for c in BOX) for i in range(1, m + 1)], measure, metric)
        sets = sets.where(floor <= cutoff + SLACK).select(*[f"leaf_{i}" for i in range(1, m + 1)])
        groups = sets
        for i, s in enumerate(sources, 1):
            own = _with_distance(indexed.where(F.col("source") == s), q, metric).select(F.col("leaf_id").alias(f"leaf_{i}"), F.col("object_id").alias(f"id_{i}"), F.col("x").alias(f"x_{i}"), F.col("y").alias(f"y_{i}"), F.col("d").alias(f"d_{i}"))
            groups = groups.join(own, f"leaf_{i}")
        spread, reach = spread_and_reach(m, measure, metric)
        groups = groups.withColumns({"spread": spread, "reach": reach}).withColumn("dist", measure.of(F.col("spread"), F.col("reach"))).select(*ids, "spread", "reach", "dist")
        groups = groups if top is None else groups.unionByName(top)
        top = kept_table(groups.orderBy(F.round("dist", DIGITS), *ids).limit(k))
        found = top.agg(F.count("*").alias("n"), F.max("dist").alias("d")).first()
        cutoff = min(cutoff, found["d"]) if found["n"] == k else cutoff
        if high >= last:
            break
        low, high = high + 1, max(1, 2 * high + 1)
    return ranked_groups(top.withColumn("query_id", F.lit(0).cast("bigint")), m, k).drop("query_id")


def keyword_tree(posted: DataFrame, q: tuple[float, float], words: list[str], k: int, measure: Measure = DEFAULT, metric: Metric = L2, node_cap: int = 100) -> tuple[DataFrame, DataFrame]:
    """The comparison method: one annotated tree over the postings (doc_id, word, x, y) of all words. Rows and counters."""
    m = checked(words, k)
    known = posted.groupBy("doc_id", "x", "y").agg(F.array_sort(F.collect_set(F.when(F.col("word").isin(words), F.col("word")))).alias("words"))

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        if len(pdf) > MAX_KERNEL_POINTS:
            raise ValueError(f"{len(pdf)} objects for one kernel task")
        bit = {w: i for i, w in enumerate(dict.fromkeys(words))}
        kt = kernels.keyword_tree(pdf["doc_id"].tolist(), pdf["x"], pdf["y"], [{bit[w] for w in ws} for ws in pdf["words"]], node_cap)
        found, count = kernels.keyword_search(kt, q, [bit[w] for w in words], k, measure, metric)
        out = [(n + 1, *r[1], r[2], r[3], r[4], None, None) for n, r in enumerate(found)]
        out += [(None, *[None] * m, None, None, None, name, int(value)) for name, value in count.items()]
        return pd.DataFrame(out, columns=["rank", *[f"id_{i}" for i in range(1, m + 1)], "spread", "reach", "dist", "name", "value"]).astype({"rank": "Int32", "value": "Int64"} | {f"id_{i}": "Int64" for i in range(1, m + 1)})

    both = kept_table(known.groupBy(F.lit(0).alias("task")).applyInPandas(run, result_schema(m) + ", name string, value bigint"))
    return both.where("rank is not null").drop("name", "value"), both.where("name is not null").select("name", "value")


def optimal(indexed: DataFrame, q: tuple[float, float], sources: list[str], cutoff: float, measure: Measure = DEFAULT, metric: Metric = L2) -> DataFrame:
    """What any search must touch for the true cutoff: source, leaves, points within reach; combinations is their product."""
    radius = cutoff * measure.radius_factor(len(sources))
    x, y = _at(q)
    leaves = leaf_directory(indexed.where(F.col("source").isin(sources)))
    inside = leaves.where(point_gap(x, y, tuple(F.col(c) for c in BOX), metric) <= radius + SLACK).groupBy("source").agg(F.count("*").alias("leaves"))
    points = within(indexed.where(F.col("source").isin(sources)), q, radius, metric).groupBy("source").agg(F.count("*").alias("points"))
    both = inside.join(points, "source", "left").withColumn("points", F.coalesce("points", F.lit(0)))
    total = both.agg(F.product("points").cast("bigint").alias("combinations"))
    return both.crossJoin(F.broadcast(total))  # one row


def knn(points: DataFrame, q: tuple[float, float], source: str, k: int, metric: Metric = L2) -> DataFrame:
    """One source: plain nearest neighbours, a partial and a final top k."""
    checked([source], k)
    rows = _with_distance(positions(points, [source]), q, metric)
    best = rows.orderBy(F.round("d", DIGITS), "object_id").limit(k).select(F.lit(0).cast("bigint").alias("query_id"), F.col("object_id").alias("id_1"), F.lit(0.0).alias("spread"), F.col("d").alias("reach"), F.col("d").alias("dist"))
    return ranked_groups(best, 1, k).drop("query_id")


def closest_groups(points: DataFrame, sources: list[str], k: int, metric: Metric = L2, sample: int = 200) -> DataFrame:
    """No query: the k groups whose members are closest together.

    A cutoff comes from the groups around a few members; then pairs are joined on grid cells of that width.
    """
    m = checked(sources, k)
    rows = positions(points, sources)
    some = rows.where("pos = 1").orderBy(F.xxhash64("object_id"), "object_id").limit(3).collect()
    only = Measure(("weighted", 1.0, 0.0))
    cutoff = min([relational_seed(rows, (r["x"], r["y"]), m, k, only, metric, sample) for r in some], default=math.inf)
    near = rows.withColumns({"query_id": F.lit(0).cast("bigint"), "cutoff": F.lit(cutoff), "d": F.lit(0.0)})
    groups = compose(near, m, only, metric, nearest=dict.fromkeys(range(1, m + 1), 0.0))
    ids = [f"id_{i}" for i in range(1, m + 1)]
    return ranked_groups(groups.orderBy(F.round("dist", DIGITS), *ids).limit(k), m, k).drop("query_id", "reach")


def relational_seed(rows: DataFrame, q: tuple[float, float], m: int, k: int, measure: Measure, metric: Metric, most: int) -> float:
    """k-th distance among the groups of the nearest members around q; at most `most` members a position come back."""
    t = min(most, math.ceil(k ** (1 / m)) + 3)
    order = Window.partitionBy("pos").orderBy("d", "object_id")
    near = _with_distance(rows, q, metric).withColumn("n", F.row_number().over(order)).where(F.col("n") <= t).toPandas()
    best = kernels.Best(q, k, measure, metric)
    parts = [near[near["pos"] == i] for i in range(1, m + 1)]
    if any(p.empty for p in parts):
        return math.inf
    best.look([(p["object_id"].to_numpy(), p[["x", "y"]].to_numpy()) for p in parts])
    return best.cutoff


def vectors(points: DataFrame, q: Column, sources: list[str], k: int, distance=None) -> DataFrame:
    """Groups of vectors under the default measure; points: source, object_id, coords. Radius filter, then joins under the bound."""
    distance = distance or vector_l2
    m = checked(sources, k)
    rows = points.where(F.col("source").isin(sources) & F.col("coords").isNotNull()).withColumn("d", distance(F.col("coords"), q))
    t = math.ceil(k ** (1 / m)) + 1
    order = Window.partitionBy("source").orderBy("d", "object_id")
    few = rows.withColumn("n", F.row_number().over(order)).where(F.col("n") <= t).drop("n")

    def joined(part: DataFrame, cutoff: float) -> DataFrame:
        groups = None
        for i, s in enumerate(sources, 1):
            own = part.where(F.col("source") == s).select(F.col("object_id").alias(f"id_{i}"), F.col("coords").alias(f"c_{i}"), F.col("d").alias(f"d_{i}"))
            if groups is None:
                groups = own.withColumns({"spread": F.lit(0.0), "reach": F.col("d_1")})
                continue
            pairs = [distance(F.col(f"c_{j}"), F.col(f"c_{i}")) for j in range(1, i)]
            groups = groups.crossJoin(own).withColumn("spread", F.greatest("spread", *pairs)).withColumn("reach", F.least("reach", f"d_{i}")).where(F.col("spread") <= cutoff + SLACK)
        return groups.withColumn("dist", F.col("spread") + F.col("reach")).where(F.col("dist") <= cutoff + SLACK)

    ids = [f"id_{i}" for i in range(1, m + 1)]
    kth = joined(few, math.inf).orderBy("dist").limit(k).agg(F.count("*").alias("n"), F.max("dist").alias("d")).first()
    cutoff = kth["d"] if kth["n"] == k else math.inf
    best = joined(rows.where(F.col("d") <= cutoff + SLACK), cutoff).orderBy(F.round("dist", DIGITS), *ids).limit(k).withColumn("query_id", F.lit(0).cast("bigint"))
    return ranked_groups(best.select("query_id", *ids, "spread", "reach", "dist"), m, k).drop("query_id")
