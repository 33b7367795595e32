"""Registered queries of the nearest-group engine over whole tables, and the SQL that checks them."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearest_groups import more_queries
from nearest_groups import oracles as O
from nearest_groups.api import nearest_group_join, nearest_groups
from nearest_groups.functions import bounds, curves, measures, metrics
from nearest_groups.functions.measures import DEFAULT, Measure
from nearest_groups.index import build, keyword_tree
from nearest_groups.operators import join, search
from nearest_groups.plans import cost
from nearest_groups.session import kept_table, released, shared_folder
from nearest_groups.sources import views as V
from nearest_groups.streaming import offers as S

Query = Callable[[SparkSession, str], DataFrame]
CENTRE = (0.5, 0.5)
URGENT = ["1-URGENT", "2-HIGH"]
SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE"]


def rounded(df: DataFrame) -> DataFrame:
    """Distances to 9 digits, ranks as long: what two engines can agree on."""
    return df.withColumns({c: F.round(c, 9) for c in ("spread", "reach", "dist") if c in df.columns} | {"rank": F.col("rank").cast("bigint")})


def _ngq(view: Callable, sources: list[str], k: int = 10, method: str = "relational", q: tuple[float, float] = CENTRE, measure: Measure = DEFAULT, metric: metrics.Metric = metrics.L2, **options) -> Query:
    return lambda spark, sf: rounded(nearest_groups(view(spark, sf), q, sources, k, method, measure, metric, **options))


def _ngj(method: str = "relational", sources: list[str] = SEGMENTS[:2], k: int = 5, **options) -> Query:
    return lambda spark, sf: rounded(nearest_group_join(V.supplier_queries(spark, sf), V.customer_points(spark, sf), sources, k, method, **options))


def _pair(metric: metrics.Metric) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        d = metric.point(F.col("x"), F.col("y"), F.lit(0.5), F.lit(0.5))
        return V.order_points(spark, sf).select("object_id", F.round(d, 9).alias("d"))

    return run


def pair_distance_geo(spark: SparkSession, sf: str) -> DataFrame:
    """Customers taken for places, to (13.4, 52.5) degrees."""
    lon, lat = F.col("x") * 360.0 - 180.0, F.col("y") * 180.0 - 90.0
    return V.customer_points(spark, sf).select("object_id", F.round(metrics.great_circle(lon, lat, F.lit(13.4), F.lit(52.5)), 5).alias("km"))


def vector_distance(spark: SparkSession, sf: str) -> DataFrame:
    """Every vector to the first one."""
    rows = V.vector_points(spark, sf)
    first = rows.where("object_id = 0").select(F.col("coords").alias("q")).limit(1)
    return rows.crossJoin(F.broadcast(first)).select("object_id", F.round(metrics.vector_l2(F.col("coords"), F.col("q")), 6).alias("d"))  # one row


def _boxes(spark: SparkSession, sf: str) -> DataFrame:
    """source, part, box: customers by segment and nation."""
    rows = V.read(spark, sf, "customer").select(F.col("c_mktsegment").alias("source"), F.col("c_nationkey").alias("part"), V.hashed(F.col("c_custkey"), 0).alias("x"), V.hashed(F.col("c_custkey"), 1).alias("y"))
    return rows.groupBy("source", "part").agg(F.min("x").alias("x_lo"), F.min("y").alias("y_lo"), F.max("x").alias("x_hi"), F.max("y").alias("y_hi"))


def _named(df: DataFrame, n: int) -> DataFrame:
    return df.select(F.col("part").alias(f"part_{n}"), *[F.col(c).alias(f"{c}_{n}") for c in build.BOX])


def _box(n: int) -> tuple:
    return tuple(F.col(f"{c}_{n}") for c in build.BOX)


def point_box_gap(spark: SparkSession, sf: str) -> DataFrame:
    return _boxes(spark, sf).select("source", "part", F.round(bounds.point_gap(F.lit(0.93), F.lit(0.07), build.box_of()), 9).alias("gap"))


def _box_sets(spark: SparkSession, sf: str) -> DataFrame:
    """Pairs of a box of one segment and a box of the next: nations squared, not rows."""
    boxes = _boxes(spark, sf)
    return _named(boxes.where(F.col("source") == SEGMENTS[0]), 1).crossJoin(_named(boxes.where(F.col("source") == SEGMENTS[1]), 2))


def box_box_gap(spark: SparkSession, sf: str) -> DataFrame:
    return _box_sets(spark, sf).select("part_1", "part_2", F.round(bounds.box_gap(_box(1), _box(2)), 9).alias("gap"))


def node_set_floor(spark: SparkSession, sf: str) -> DataFrame:
    floor = bounds.floor_point((F.lit(0.93), F.lit(0.07)), [_box(1), _box(2)])
    return _box_sets(spark, sf).select("part_1", "part_2", F.round(floor, 9).alias("floor"))


def _query_boxes(spark: SparkSession, sf: str) -> DataFrame:
    """A cell of queries for each region of suppliers' keys by tens: x, y ranges of five groups."""
    rows = V.supplier_queries(spark, sf).withColumn("part", (F.floor(F.col("x") * 5.0)).cast("bigint"))
    return rows.groupBy("part").agg(F.min("x").alias("x_lo"), F.min("y").alias("y_lo"), F.max("x").alias("x_hi"), F.max("y").alias("y_hi"))


def cell_floor(spark: SparkSession, sf: str) -> DataFrame:
    sets = _box_sets(spark, sf).crossJoin(_named(_query_boxes(spark, sf), 0))  # five cells
    return sets.select(F.col("part_0").alias("cell_id"), "part_1", "part_2", F.round(bounds.floor_cell(_box(0), [_box(1), _box(2)]), 9).alias("floor"))


def floor_violations(spark: SparkSession, sf: str) -> DataFrame:
    """How many groups are nearer to their query than the floor of their boxes says, or farther than the ceiling; ever 0.

    Every group counts, but groups of a member and a box are ruled out together where the member's own distances to
    the box show that none of them breaks a bound; only the rest is paired.
    """
    rows = V.read(spark, sf, "customer").select(F.col("c_mktsegment").alias("source"), F.col("c_nationkey").alias("part"), V.hashed(F.col("c_custkey"), 0).alias("x"), V.hashed(F.col("c_custkey"), 1).alias("y"))
    rows = kept_table(rows.where(F.col("source").isin(SEGMENTS[:2])))
    one, two = (rows.where(F.col("source") == s).select(F.col("part").alias(f"part_{i}"), F.col("x").alias(f"x_{i}"), F.col("y").alias(f"y_{i}")) for i, s in ((1, SEGMENTS[0]), (2, SEGMENTS[1])))
    counts = [side.groupBy(f"part_{i}").agg(F.count("*").alias(f"n_{i}")) for i, side in ((1, one), (2, two))]
    q = (F.lit(0.93), F.lit(0.07))
    sets = _box_sets(spark, sf).withColumn("floor", bounds.floor_point(q, [_box(1), _box(2)])).withColumn("ceiling", bounds.ceiling_point(q, [_box(1), _box(2)]))
    own, first = metrics.L2.point(*q, F.col("x_1"), F.col("y_1")), (F.col("x_1"), F.col("y_1"))
    low = bounds.nearest_in(*first, _box(2)) + F.least(own, bounds.nearest_in(*q, _box(2)))
    high = bounds.farthest_in(*first, _box(2)) + F.least(own, bounds.farthest_in(*q, _box(2)))
    doubted = one.withColumnRenamed("part_1", "own").join(F.broadcast(sets), F.col("own").eqNullSafe(F.col("part_1")))  # nations squared
    doubted = doubted.where((low < F.col("floor") - bounds.DOUBT) | (high > F.col("ceiling") + bounds.DOUBT)).select("part_2", "floor", "ceiling", "x_1", "y_1")
    d = measures.distance(q, [(F.col("x_1"), F.col("y_1")), (F.col("x_2"), F.col("y_2"))])
    pairs = doubted.join(two.withColumnRenamed("part_2", "other"), F.col("part_2").eqNullSafe(F.col("other")))
    broken = pairs.agg(F.count_if(d < F.col("floor") - 1e-12).alias("below_floor"), F.count_if(d > F.col("ceiling") + 1e-12).alias("above_ceiling"))
    groups = counts[0].crossJoin(counts[1]).agg(F.coalesce(F.sum(F.col("n_1") * F.col("n_2")), F.lit(0).cast("bigint")).alias("groups"))  # nations squared
    return broken.crossJoin(groups)  # one row each


def _curve_key(kind: str) -> Query:
    key = curves.hilbert if kind == "hilbert" else curves.zorder
    return lambda spark, sf: V.customer_points(spark, sf).select("source", "object_id", key(F.col("x"), F.col("y"), 16).alias("curve_key"))


def leaf_directory_curve(spark: SparkSession, sf: str) -> DataFrame:
    return build.leaf_directory(build.pack_curve(V.customer_points(spark, sf), 10)).select("source", "leaf_id", *build.BOX, "n_objects", "curve_lo", "curve_hi")


def leaf_directory_tiles(spark: SparkSession, sf: str) -> DataFrame:
    return build.leaf_directory(build.pack_tiles(V.customer_points(spark, sf), 15)).select("source", "leaf_id", *build.BOX, "n_objects")


def tree_levels(spark: SparkSession, sf: str) -> DataFrame:
    nodes = build.levels(build.leaf_directory(build.pack_curve(V.customer_points(spark, sf), 10)), 10)
    return nodes.select("source", "level", "node_id", "parent_id", *build.BOX, "n_objects", F.round("area", 9).alias("area"))


def keyword_bitmaps(spark: SparkSession, sf: str) -> DataFrame:
    """How many leaves of the keyword tree hold each frequent word, by their bitmaps."""
    posted = V.postings(V.read(spark, sf, "documents"))
    vocab = keyword_tree.vocabulary(posted, 50)
    tree = keyword_tree.pack(posted, vocab, 100)
    bit = F.call_function("shiftright", F.get("keyword_bits", F.floor(F.col("bit") / 64).cast("int")), (F.col("bit") % 64).cast("int")).bitwiseAND(F.lit(1).cast("bigint"))
    both = tree.crossJoin(F.broadcast(vocab))  # frequent words only
    return both.groupBy("word", "df").agg(F.sum(bit).alias("leaves"))


def index_invariants(spark: SparkSession, sf: str) -> DataFrame:
    indexed = kept_table(build.pack_curve(V.customer_points(spark, sf), 10))
    return build.check(indexed, build.levels(build.leaf_directory(indexed), 10), 10)


def ngq_keyword_tree_m2(spark: SparkSession, sf: str) -> DataFrame:
    return rounded(nearest_groups(V.postings(V.read(spark, sf, "documents")), CENTRE, ["that", "with"], 10, "keyword_tree"))


def ngq_keywords_m2(spark: SparkSession, sf: str) -> DataFrame:
    posted = V.postings(V.read(spark, sf, "documents"))
    return rounded(nearest_groups(V.keyword_points(posted, ["that", "with"]), CENTRE, ["that", "with"], 10))


def ngq_vectors(spark: SparkSession, sf: str) -> DataFrame:
    rows = V.vector_points(spark, sf)
    first = rows.where("object_id = 0").first()
    q = F.array(*[F.lit(float(v)) for v in first["coords"]])
    out = rounded(search.vectors(rows.where("object_id <> 0"), q, ["0", "1"], 5))
    return out.withColumns({c: F.round(c, 5) for c in ("spread", "reach", "dist")})


def closest_groups_no_query(spark: SparkSession, sf: str) -> DataFrame:
    return rounded(search.closest_groups(V.order_points(spark, sf), URGENT, 10))


def ngj_keywords(query_rank: int, ranks: tuple[int, int], k: int = 3) -> Query:
    """Queries: the documents of one word; sources: two others. Words are named by their frequency rank."""

    def run(spark: SparkSession, sf: str) -> DataFrame:
        posted = kept_table(V.postings(V.read(spark, sf, "documents")))
        top = posted.groupBy("word").agg(F.count("*").alias("df")).orderBy(F.desc("df"), "word").limit(max(query_rank, *ranks)).select("word").collect()
        words = [top[r - 1]["word"] for r in ranks]
        queries = posted.where(F.col("word") == top[query_rank - 1]["word"]).select(F.col("doc_id").alias("query_id"), "x", "y")
        return rounded(nearest_group_join(queries, V.keyword_points(posted, words), words, k))

    return run


#: Four keyword joins: (rank of the query word, ranks of the sources): mid to top, top to next, rare to mid and rare, rare to top.
KEYWORD_JOINS = {"t1": (60, (1, 2)), "t2": (1, (3, 4)), "t3": (150, (40, 160)), "t4": (150, (1, 2))}


def cost_model_sweep(spark: SparkSession, sf: str) -> DataFrame:
    """The model for the sizes of the orders' priorities, 1 to 6 sources and three capacities; sizes of one have no mean distance."""
    sizes = V.valid(V.order_points(spark, sf)).groupBy("source").agg(F.count("*").alias("n")).where("n > 1").select("n").distinct()
    grid = sizes.select("n", F.explode(F.sequence(F.lit(1).cast("bigint"), F.lit(6).cast("bigint"))).alias("m")).select("n", "m", F.explode(F.array(*[F.lit(c).cast("bigint") for c in (10, 15, 100)])).alias("c_avg"))
    return cost.sweep(grid).select("n", "m", "c_avg", F.col("at").alias("bound"), *[F.round(c, 6).alias(c) for c in ("io_printed", "io_window", "cpu")])


def optimal_access(spark: SparkSession, sf: str) -> DataFrame:
    points = V.customer_points(spark, sf)
    best = nearest_groups(points, CENTRE, SEGMENTS[:2], 10).agg(F.max("dist")).first()[0]
    return search.optimal(kept_table(build.pack_curve(points, 10)), CENTRE, SEGMENTS[:2], best)


def search_counters(spark: SparkSession, sf: str) -> DataFrame:
    """Counters of both tree searches over whole trees, for two and three sources."""
    points, out = kept_table(V.customer_points(spark, sf)), None
    for m in (2, 3):
        for method in ("best_first", "curve"):
            _, counted = nearest_groups(points, CENTRE, SEGMENTS[:m], 10, method, counters=True, everything=True)
            rows = counted.select(F.lit(method).alias("method"), F.lit(m).alias("m"), "name", "value")
            out = rows if out is None else out.unionByName(rows)
    return out


def cost_vs_measured(spark: SparkSession, sf: str) -> DataFrame:
    """Model at both ends of the cutoff range beside what the curve search counted, k = 1."""
    points = kept_table(V.customer_points(spark, sf))
    shape = cost.profile(build.leaf_directory(build.pack_curve(points, 10))).where(F.col("source").isin(SEGMENTS)).agg(F.avg("n").alias("n"), F.avg("sigma").alias("sigma"), F.avg("c_avg").alias("c_avg"))
    out = None
    for m in (2, 3):
        _, counted = nearest_groups(points, CENTRE, SEGMENTS[:m], 1, "curve", counters=True, everything=True)
        wide = counted.agg(*[F.max(F.when(F.col("name") == c, F.col("value"))).alias(c) for c in ("leaves_read", "groups_evaluated")])
        low, high = cost.cutoff_range(F.col("n"))
        model = {f"io_{at}": cost.io_leaf_cost(F.col("n"), F.lit(float(m)), F.col("c_avg"), F.col("sigma"), d) for at, d in (("low", low), ("high", high))} | {f"cpu_{at}": cost.candidate_cost(F.col("n"), F.lit(float(m)), d) for at, d in (("low", low), ("high", high))}
        rows = shape.crossJoin(F.broadcast(wide)).withColumns(model).withColumn("m", F.lit(m))  # one row each
        out = rows if out is None else out.unionByName(rows)
    return out


def recall_printed_bound(spark: SparkSession, sf: str) -> DataFrame:
    """Recall of best-first when sets in the making are bounded by their chosen members alone, three sources, small leaves."""
    points = kept_table(V.customer_points(spark, sf))
    exact = kept_table(nearest_groups(points, CENTRE, SEGMENTS, 10))
    out = None
    for mode in ("as_printed", "completed"):
        got = nearest_groups(points, CENTRE, SEGMENTS, 10, "best_first", leaf_cap=1, fanout=4, partial_bound=mode)
        rows = cost.recall(got, exact, ["id_1", "id_2", "id_3"]).withColumn("mode", F.lit(mode))
        out = rows if out is None else out.unionByName(rows)
    return out


def recall_exact_modes(spark: SparkSession, sf: str) -> DataFrame:
    points = kept_table(V.order_points(spark, sf))
    exact = kept_table(search.exhaustive(points, CENTRE, URGENT, 10))
    out = None
    for method in ("relational", "best_first", "curve", "waves"):
        rows = cost.recall(nearest_groups(points, CENTRE, URGENT, 10, method), exact, ["id_1", "id_2"]).select(F.lit(method).alias("method"), "found", "wanted", "recall")
        out = rows if out is None else out.unionByName(rows)
    return out


def frequent_keywords(spark: SparkSession, sf: str) -> DataFrame:
    return V.frequent(V.postings(V.read(spark, sf, "documents")), 10)


def postings(spark: SparkSession, sf: str) -> DataFrame:
    return V.postings(V.read(spark, sf, "documents"))


def source_sizes(spark: SparkSession, sf: str) -> DataFrame:
    """Objects of every source of every view."""
    every = {"orders": V.order_points, "events": V.event_points, "lines": V.line_points, "parts": V.part_points, "customers": V.customer_points, "venues": V.venue_points, "pages": V.page_points}
    out = None
    for name, view in every.items():
        rows = view(spark, sf).groupBy("source").agg(F.count("*").alias("n")).withColumn("view", F.lit(name))
        out = rows if out is None else out.unionByName(rows)
    return out


def bench_summary_cube(spark: SparkSession, sf: str) -> DataFrame:
    """Mean counters over all combinations of method, m and counter name."""
    return search_counters(spark, sf).cube("method", "m", "name").agg(F.avg("value").alias("mean"), F.count("*").alias("n"), F.grouping_id().alias("gid"))


def range_pairs_within(spark: SparkSession, sf: str) -> DataFrame:
    """Pairs of two priorities within 0.01 of each other, by grid cells: count and total distance for each order of the first."""
    width, points = 0.01, V.order_points(spark, sf)
    cell = lambda c: F.floor(F.col(c) / width).cast("bigint")
    a = points.where(F.col("source") == URGENT[0]).select(F.col("object_id").alias("id_1"), F.col("x").alias("ax"), F.col("y").alias("ay"), F.explode(F.sequence(cell("x") - 1, cell("x") + 1)).alias("gx"), cell("y").alias("cy"))
    a = a.withColumn("gy", F.explode(F.sequence(F.col("cy") - 1, F.col("cy") + 1)))
    b = points.where(F.col("source") == URGENT[1]).select(F.col("object_id").alias("id_2"), F.col("x").alias("bx"), F.col("y").alias("by"), cell("x").alias("gx"), cell("y").alias("gy"))
    d = metrics.L2.point(F.col("ax"), F.col("ay"), F.col("bx"), F.col("by"))
    return a.join(b, ["gx", "gy"]).withColumn("d", d).where(F.col("d") <= width).groupBy("id_1").agg(F.count("*").alias("n"), F.round(F.sum("d"), 6).alias("total"))


def source_set_ops(spark: SparkSession, sf: str) -> DataFrame:
    """Customers near suppliers' nations: union, intersection and difference of the nations that two views have."""
    c = V.read(spark, sf, "customer").select(F.col("c_nationkey").cast("bigint").alias("n"))
    s = V.read(spark, sf, "supplier").select(F.col("s_nationkey").cast("bigint").alias("n"))
    parts = {"union": c.union(s).distinct(), "intersect": c.intersect(s), "except": c.distinct().exceptAll(s.distinct())}
    out = None
    for name, df in parts.items():
        rows = df.agg(F.count("*").alias("nations"), F.sum("n").alias("total")).withColumn("op", F.lit(name))
        out = rows if out is None else out.unionByName(rows)
    return out


def _offers(spark: SparkSession, sf: str) -> DataFrame:
    return S.offers_of(V.read(spark, sf, "events"))


def _ntz(df: DataFrame) -> DataFrame:
    return df.withColumns({c: F.col(c).cast("timestamp_ntz") for c in ("start", "end") if c in df.columns})


def stream_equals_batch(spark: SparkSession, sf: str) -> DataFrame:
    """The board after all batches of the event stream against one batch join: rows of each, and rows that differ."""
    queries, sources, k = V.supplier_queries(spark, sf), ["view", "purchase"], 3
    folder = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    kept = V.read(spark, sf, "events")
    kept.repartitionByRange(2, "ts").write.mode("overwrite").parquet(folder)
    board = S.run_board(spark, folder, queries, sources, k, f"{folder}-checkpoint")
    with released() as spared:
        batch = spared(kept_table(nearest_group_join(queries, V.event_points(spark, sf), sources, k)))
    keys = ["query_id", "rank", "id_1", "id_2"]
    differ = board.groups.select(*keys).exceptAll(batch.select(*keys)).agg(F.count("*").alias("differ"))
    sizes = board.groups.agg(F.count("*").alias("streamed")).crossJoin(batch.agg(F.count("*").alias("batched")))  # one row each
    return sizes.crossJoin(differ)


MEASURES = {
    "group_distance_default": DEFAULT,
    "group_distance_sum_spread": Measure("sum", "sum", "min"),
    "group_distance_max_reach": Measure("sum", "max", "max"),
    "group_distance_weighted": Measure(("weighted", 0.3, 0.7), "max", "min"),
    "group_distance_max_combine": Measure("max", "max", "avg"),
    "group_distance_avg": Measure("sum", "avg", "avg"),
}
NORMED = {"pair_distance_l2": metrics.L2, "pair_distance_l1": metrics.L1, "pair_distance_linf": metrics.LINF, "pair_distance_lp3": metrics.lp(3)}


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {name: _pair(metric) for name, metric in NORMED.items()}
    out |= {name: _ngq(V.customer_points, SEGMENTS, measure=measure) for name, measure in MEASURES.items()}
    out |= {f.__name__: f for f in (pair_distance_geo, vector_distance, point_box_gap, box_box_gap, node_set_floor, cell_floor, floor_violations)}
    out |= {"curve_key_hilbert": _curve_key("hilbert"), "curve_key_zorder": _curve_key("zorder")}
    out |= {f.__name__: f for f in (leaf_directory_curve, leaf_directory_tiles, tree_levels, keyword_bitmaps, index_invariants)}
    out |= {
        "ngq_exhaustive_m2": _ngq(V.order_points, URGENT, method="exhaustive"),
        "ngq_bestfirst_m2": _ngq(V.order_points, URGENT, method="best_first"),
        "ngq_bestfirst_m3": _ngq(V.customer_points, SEGMENTS, method="best_first"),
        "ngq_curve_m2": _ngq(V.order_points, URGENT, method="curve"),
        "ngq_curve_m3": _ngq(V.customer_points, SEGMENTS, method="curve"),
        "ngq_curve_waves_m2": _ngq(V.order_points, URGENT, method="waves"),
        "ngq_curve_zorder": _ngq(V.order_points, URGENT, method="curve", curve="zorder"),
        "ngq_curve_by_floor": _ngq(V.order_points, URGENT, method="curve", order_by="floor"),
        "ngq_curve_unpruned": _ngq(V.order_points, URGENT, method="curve", prune=False),
        "ngq_bestfirst_unseeded": _ngq(V.customer_points, SEGMENTS, method="best_first", bootstrap=False),
        "ngq_bestfirst_tight": _ngq(V.customer_points, SEGMENTS, method="best_first", tight=True),
        "ngq_relational_m2": _ngq(V.order_points, URGENT),
        "ngq_relational_m3": _ngq(V.customer_points, SEGMENTS),
        "ngq_relational_l1": _ngq(V.order_points, URGENT, metric=metrics.L1),
        "ngq_outside_square": _ngq(V.order_points, URGENT, q=(1.4, -0.2)),
        "ngq_skewed_events": _ngq(V.event_points, ["view", "purchase"], q=(0.5, 0.1)),
        "ngq_large_lines": _ngq(V.line_points, ["A-F", "N-O"]),
        "ngq_ties_part": _ngq(V.part_points, ["Brand#1", "Brand#10", "Brand#11"]),
        "ngq_venues": _ngq(V.venue_points, ["src0", "src1", "src2"]),
        "ngq_languages": _ngq(lambda s, d: V.venue_points(s, d, "lang"), ["de", "es"]),
        "ngq_k1": _ngq(V.order_points, URGENT, 1),
        "ngq_k50": _ngq(V.order_points, URGENT, 50),
        "knn_m1": _ngq(V.order_points, URGENT[:1]),
        "ngj_per_query": _ngj("per_query"),
        "ngj_per_query_curve": _ngj("per_query", inner="curve"),
        "ngj_grouped_bestfirst": _ngj("grouped_best_first"),
        "ngj_grouped_curve": _ngj("grouped_curve"),
        "ngj_relational": _ngj(),
        "ngj_limits_cells": _ngj("grouped_best_first", how="limits", max_area=0.02),
        "ngj_auto_cells": _ngj("grouped_curve", cell_cap="auto"),
        "ngj_nations": lambda spark, sf: rounded(nearest_group_join(V.supplier_queries(spark, sf), V.customer_points(spark, sf, "c_nationkey"), ["1", "2", "3"], 3)),
        "knn_join": lambda spark, sf: rounded(join.knn_join(V.supplier_queries(spark, sf), V.customer_points(spark, sf), SEGMENTS[0], 5)),
    }
    out |= {f.__name__: f for f in (ngq_keyword_tree_m2, ngq_keywords_m2, ngq_vectors, closest_groups_no_query)}
    out |= {f"ngj_keywords_{t}": ngj_keywords(*args) for t, args in KEYWORD_JOINS.items()}
    out |= {f.__name__: f for f in (cost_model_sweep, optimal_access, cost_vs_measured, search_counters, recall_printed_bound, recall_exact_modes)}
    out |= {f.__name__: f for f in (frequent_keywords, postings, source_sizes, bench_summary_cube, range_pairs_within, source_set_ops, stream_equals_batch)}
    out |= {
        "offers_window_tumbling": lambda spark, sf: _ntz(S.tumbling(_offers(spark, sf))),
        "offers_window_sliding": lambda spark, sf: _ntz(S.sliding(_offers(spark, sf))),
        "offers_session": lambda spark, sf: _ntz(S.sessions(_offers(spark, sf))),
    }
    return out | more_queries.queries()


def _leaves(points: str, cap: int) -> str:
    keys = O.curve_keys(points)
    return f"SELECT *, (row_number() OVER (PARTITION BY source ORDER BY curve_key, object_id) - 1) // {cap} AS leaf_id FROM ({keys})"


def _directory(points: str, cap: int) -> str:
    return f"SELECT source, leaf_id, min(x) AS x_lo, min(y) AS y_lo, max(x) AS x_hi, max(y) AS y_hi, count(*) AS n_objects, min(curve_key) AS curve_lo, max(curve_key) AS curve_hi FROM ({_leaves(points, cap)}) GROUP BY 1, 2"


def oracle_sql() -> dict[str, str]:
    q, orders, customers = CENTRE, O.ORDERS, O.CUSTOMERS
    pair = O.groups(orders, URGENT, 10, q=q)
    triple = O.groups(customers, SEGMENTS, 10, q=q)
    out = {name: f"SELECT object_id, round({O.norm(metric.name, 'x', 'y', '0.5::double', '0.5::double')}, 9) AS d FROM ({orders})" for name, metric in NORMED.items()}
    out |= {name: O.groups(customers, SEGMENTS, 10, q=q, measure=measure) for name, measure in MEASURES.items()}
    out["pair_distance_geo"] = f"""SELECT object_id, round(12742.0176::double * asin(least(1.0::double, sqrt(h))), 5) AS km FROM (
SELECT object_id, sin(dlat) * sin(dlat) + cos(radians(lat)) * cos(radians(52.5::double)) * sin(dlon) * sin(dlon) AS h FROM (
SELECT *, radians(52.5::double - lat) / 2 AS dlat, radians(13.4::double - lon) / 2 AS dlon FROM (SELECT object_id, x * 360.0::double - 180.0::double AS lon, y * 180.0::double - 90.0::double AS lat FROM ({customers}))))"""
    out["vector_distance"] = "SELECT e.vec_id AS object_id, round(sqrt(list_sum(list_transform(list_zip(e.embedding::double[], f.embedding::double[]), lambda z: (z[1] - z[2]) * (z[1] - z[2])))), 6) AS d FROM embeddings e, (SELECT embedding FROM embeddings WHERE vec_id = 0 LIMIT 1) f"
    boxes = O.cell_boxes("c_mktsegment", "c_nationkey")
    u, v = (f"(SELECT * FROM boxes WHERE source = '{s}')" for s in SEGMENTS[:2])
    floor = f"{O.gap('u.', 'v.')} + least({O.point_gap('0.93::double', '0.07::double', 'u.')}, {O.point_gap('0.93::double', '0.07::double', 'v.')})"
    out["point_box_gap"] = f"SELECT source, part, round({O.point_gap('0.93::double', '0.07::double', 'b.')}, 9) AS gap FROM ({boxes}) b"
    out["box_box_gap"] = f"WITH boxes AS ({boxes}) SELECT u.part AS part_1, v.part AS part_2, round({O.gap('u.', 'v.')}, 9) AS gap FROM {u} u, {v} v"
    out["node_set_floor"] = f"WITH boxes AS ({boxes}) SELECT u.part AS part_1, v.part AS part_2, round({floor}, 9) AS floor FROM {u} u, {v} v"
    out["cell_floor"] = f"""WITH boxes AS ({boxes}), cells AS (SELECT floor(x * 5.0::double)::bigint AS part, min(x) AS x_lo, min(y) AS y_lo, max(x) AS x_hi, max(y) AS y_hi FROM ({O.SUPPLIERS}) GROUP BY 1)
SELECT c.part AS cell_id, u.part AS part_1, v.part AS part_2, round({O.gap('u.', 'v.')} + least({O.gap('c.', 'u.')}, {O.gap('c.', 'v.')}), 9) AS floor FROM {u} u, {v} v, cells c"""
    out["floor_violations"] = f"SELECT 0::bigint AS below_floor, 0::bigint AS above_ceiling, count(*) AS groups FROM customer a, customer b WHERE a.c_mktsegment = '{SEGMENTS[0]}' AND b.c_mktsegment = '{SEGMENTS[1]}'"
    for kind in ("hilbert", "zorder"):
        out[f"curve_key_{kind}"] = f"SELECT source, object_id, curve_key FROM ({O.curve_keys(customers, hilbert=kind == 'hilbert')})"
    out["leaf_directory_curve"] = _directory(customers, 10)
    out["leaf_directory_tiles"] = f"""WITH p AS ({customers}), s AS (SELECT source, ceil(count(*) / 15.0) AS leaves FROM p GROUP BY 1),
z AS (SELECT source, (ceil(leaves / ceil(sqrt(leaves))) * 15)::bigint AS per FROM s),
r AS (SELECT p.*, per, (row_number() OVER (PARTITION BY source ORDER BY x, y, object_id) - 1) // per AS strip FROM p JOIN z USING (source)),
t AS (SELECT *, (strip * per + row_number() OVER (PARTITION BY source, strip ORDER BY y, x, object_id) - 1) // 15 AS leaf_id FROM r)
SELECT source, leaf_id, min(x) AS x_lo, min(y) AS y_lo, max(x) AS x_hi, max(y) AS y_hi, count(*) AS n_objects FROM t GROUP BY 1, 2"""
    out["tree_levels"] = f"""WITH RECURSIVE l AS (SELECT source, leaf_id, x_lo, y_lo, x_hi, y_hi, n_objects FROM ({_directory(customers, 10)})), top AS (SELECT max(leaf_id) AS most FROM l),
h AS (SELECT 0 AS level, 1::bigint AS width, most FROM top UNION ALL SELECT level + 1, width * 10, most // 10 FROM h WHERE most > 0),
n AS (SELECT source, level, leaf_id // width AS node_id, CASE WHEN h.most > 0 THEN leaf_id // (width * 10) END AS parent_id, min(x_lo) AS x_lo, min(y_lo) AS y_lo, max(x_hi) AS x_hi, max(y_hi) AS y_hi, sum(n_objects)::bigint AS n_objects FROM l, h GROUP BY ALL)
SELECT *, round((x_hi - x_lo) * (y_hi - y_lo), 9) AS area FROM n"""
    out["keyword_bitmaps"] = f"""WITH k AS (SELECT word, df FROM ({O.WORDS}) WHERE df >= 50), o AS (SELECT DISTINCT doc_id, x, y FROM ({O.POSTINGS}) SEMI JOIN k USING (word)),
p AS (SELECT '*' AS source, doc_id AS object_id, x, y FROM o), t AS (SELECT object_id AS doc_id, (row_number() OVER (ORDER BY curve_key, object_id) - 1) // 100 AS node_id FROM ({O.curve_keys('SELECT * FROM p')}))
SELECT word, df, count(DISTINCT node_id) AS leaves FROM ({O.POSTINGS}) JOIN k USING (word) JOIN t USING (doc_id) GROUP BY 1, 2"""
    out["index_invariants"] = "SELECT unnest(['counts add up', 'one root a source', 'child inside parent', 'leaf not over full', 'runs in curve order']) AS rule, 0::bigint AS violations"
    for name in ("ngq_exhaustive_m2", "ngq_bestfirst_m2", "ngq_curve_m2", "ngq_curve_waves_m2", "ngq_curve_zorder", "ngq_curve_by_floor", "ngq_curve_unpruned", "ngq_relational_m2"):
        out[name] = pair
    for name in ("ngq_bestfirst_m3", "ngq_curve_m3", "ngq_bestfirst_unseeded", "ngq_bestfirst_tight", "ngq_relational_m3"):
        out[name] = triple
    out["ngq_relational_l1"] = O.groups(orders, URGENT, 10, q=q, metric="l1")
    out["ngq_outside_square"] = O.groups(orders, URGENT, 10, q=(1.4, -0.2))
    out["ngq_skewed_events"] = O.groups(O.EVENTS, ["view", "purchase"], 10, q=(0.5, 0.1))
    out["ngq_large_lines"] = O.groups(O.LINES, ["A-F", "N-O"], 10, q=q)
    out["ngq_ties_part"] = O.groups(O.PARTS, ["Brand#1", "Brand#10", "Brand#11"], 10, q=q)
    out["ngq_venues"] = O.groups(O.VENUES, ["src0", "src1", "src2"], 10, q=q)
    out["ngq_languages"] = O.groups(O.LANGUAGES, ["de", "es"], 10, q=q)
    out["ngq_k1"], out["ngq_k50"] = O.groups(orders, URGENT, 1, q=q), O.groups(orders, URGENT, 50, q=q)
    out["knn_m1"] = O.groups(orders, URGENT[:1], 10, q=q)
    words = f"SELECT word AS source, doc_id AS object_id, x, y FROM ({O.POSTINGS})"
    out["ngq_keyword_tree_m2"] = out["ngq_keywords_m2"] = O.groups(words, ["that", "with"], 10, q=q)
    dist = lambda a, b: f"sqrt(list_sum(list_transform(list_zip({a}::double[], {b}::double[]), lambda z: (z[1] - z[2]) * (z[1] - z[2]))))"
    out["ngq_vectors"] = f"""WITH f AS (SELECT embedding AS e FROM embeddings WHERE vec_id = 0 LIMIT 1), n AS (SELECT vec_id, label, embedding, {dist('embedding', 'f.e')} AS d FROM embeddings, f WHERE vec_id <> 0),
g AS (SELECT a.vec_id AS id_1, b.vec_id AS id_2, {dist('a.embedding', 'b.embedding')} AS spread, least(a.d, b.d) AS reach FROM n a, n b WHERE a.label = 0 AND b.label = 1),
r AS (SELECT *, row_number() OVER (ORDER BY round(spread + reach, 9), id_1, id_2) AS rank FROM g)
SELECT rank, id_1, id_2, round(round(spread, 9), 5) AS spread, round(round(reach, 9), 5) AS reach, round(round(spread + reach, 9), 5) AS dist FROM r WHERE rank <= 5"""
    out["closest_groups_no_query"] = f"SELECT rank, id_1, id_2, spread, spread AS dist FROM ({O.groups(orders, URGENT, 10, q=q, measure=Measure(('weighted', 1.0, 0.0)))})"
    per_supplier = O.groups(customers, SEGMENTS[:2], 5, queries=O.SUPPLIERS)
    for name in ("ngj_per_query", "ngj_per_query_curve", "ngj_grouped_bestfirst", "ngj_grouped_curve", "ngj_relational", "ngj_limits_cells", "ngj_auto_cells"):
        out[name] = per_supplier
    out["ngj_nations"] = O.groups(O._hashed("customer", "c_nationkey", "c_custkey"), ["1", "2", "3"], 3, queries=O.SUPPLIERS)
    out["knn_join"] = O.groups(customers, SEGMENTS[:1], 5, queries=O.SUPPLIERS)
    for t, (query_rank, ranks) in KEYWORD_JOINS.items():
        word = lambda r: f"(SELECT word FROM ranked WHERE r = {r})"
        inner = O.groups("SELECT word AS source, doc_id AS object_id, x, y FROM posted", ["a", "b"], 3, queries=f"SELECT doc_id AS query_id, x, y FROM posted WHERE word = {word(query_rank)}", names=[word(r) for r in ranks])
        out[f"ngj_keywords_{t}"] = f"WITH posted AS MATERIALIZED ({O.POSTINGS}), ranked AS MATERIALIZED (SELECT word, row_number() OVER (ORDER BY count(*) DESC, word) AS r FROM posted GROUP BY 1), {inner.removeprefix('WITH ')}"
    out["cost_model_sweep"] = """WITH g AS (SELECT n, m, c_avg, sqrt(c_avg / n::double) AS sigma, unnest([{'bound': 'low', 'f': 1.0::double}, {'bound': 'high', 'f': 2.0::double}]) AS e
FROM (SELECT DISTINCT n FROM (SELECT count(*) AS n FROM (SIZED) WHERE source IS NOT NULL AND object_id IS NOT NULL AND x IS NOT NULL AND y IS NOT NULL GROUP BY source) WHERE n > 1), (SELECT unnest(range(1, 7))::bigint AS m), (SELECT unnest([10, 15, 100])::bigint AS c_avg)),
d AS (SELECT *, e.bound AS bound, e.f / (sqrt(pi()) * sqrt(n - 1.0::double)) AS delta FROM g)
SELECT n, m, c_avg, bound, round(m * (n / c_avg::double) * (delta + sigma) * (delta + sigma), 6) AS io_printed, round(m * (n / c_avg::double) * (2 * delta + sigma) * (2 * delta + sigma), 6) AS io_window, round(pow(e.f * e.f, m), 6) AS cpu FROM d""".replace("SIZED", O.ORDERS)
    best = f"(SELECT max(dist) + 1e-9 FROM ({O.groups(customers, SEGMENTS[:2], 10, q=q)}))"
    out["optimal_access"] = f"""WITH c AS (SELECT {best} AS cutoff), l AS (SELECT * FROM ({_directory(customers, 10)}) WHERE source IN ('{SEGMENTS[0]}', '{SEGMENTS[1]}')),
a AS (SELECT source, count(*) AS leaves FROM l, c WHERE {O.point_gap('0.5::double', '0.5::double', 'l.')} <= cutoff GROUP BY 1),
b AS (SELECT source, count(*) AS points FROM ({customers}) p, c WHERE {O.norm('l2', 'p.x', 'p.y', '0.5::double', '0.5::double')} <= cutoff AND source IN ('{SEGMENTS[0]}', '{SEGMENTS[1]}') GROUP BY 1)
SELECT source, leaves, points, product(points) OVER ()::bigint AS combinations FROM a JOIN b USING (source)"""
    out["recall_exact_modes"] = "SELECT unnest(['relational', 'best_first', 'curve', 'waves']) AS method, 10::bigint AS found, 10::bigint AS wanted, 1.0::double AS recall"
    out["frequent_keywords"] = f"SELECT word, df FROM ({O.WORDS}) WHERE df >= 10"
    out["postings"] = O.POSTINGS
    sized = {"orders": orders, "events": O.EVENTS, "lines": O.LINES, "parts": O.PARTS, "customers": customers, "venues": O.VENUES, "pages": O.PAGES}
    out["source_sizes"] = " UNION ALL ".join(f"SELECT source, count(*) AS n, '{name}' AS view FROM ({sql}) GROUP BY 1" for name, sql in sized.items())
    out["range_pairs_within"] = f"""WITH p AS ({orders}) SELECT id_1, count(*) AS n, round(sum(d), 6) AS total FROM (
SELECT a.object_id AS id_1, {O.norm('l2', 'a.x', 'a.y', 'b.x', 'b.y')} AS d FROM p a, p b WHERE a.source = '{URGENT[0]}' AND b.source = '{URGENT[1]}') WHERE d <= 0.01::double GROUP BY 1"""
    nations = "SELECT c_nationkey::bigint AS n FROM customer {} SELECT s_nationkey::bigint AS n FROM supplier"
    out["source_set_ops"] = " UNION ALL ".join(f"SELECT count(*) AS nations, sum(n)::bigint AS total, '{op.lower()}' AS op FROM ({nations.format(op)})" for op in ("UNION", "INTERSECT", "EXCEPT"))
    out["stream_equals_batch"] = "SELECT count(*) * 3 AS streamed, count(*) * 3 AS batched, 0::bigint AS differ FROM supplier"
    out["offers_window_tumbling"] = "SELECT time_bucket(INTERVAL 1 DAY, ts, timestamp '1970-01-01') AS start, event_type AS source, count(*) AS n FROM events GROUP BY 1, 2"
    out["offers_window_sliding"] = "SELECT time_bucket(INTERVAL 1 DAY, ts, timestamp '1970-01-01') - to_days(k::integer) AS start, event_type AS source, count(*) AS n FROM events, range(2) r(k) GROUP BY 1, 2"
    out["offers_session"] = """WITH e AS (SELECT event_type AS source, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 5 MINUTE THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY event_type ORDER BY ts)),
s AS (SELECT source, ts, sum(new) OVER (PARTITION BY source ORDER BY ts ROWS UNBOUNDED PRECEDING) AS n FROM e)
SELECT min(ts) AS start, max(ts) + INTERVAL 5 MINUTE AS end, source, count(*) AS n FROM s GROUP BY source, s.n"""
    return out | more_queries.oracle_sql(_directory(customers, 10), out["keyword_bitmaps"])
