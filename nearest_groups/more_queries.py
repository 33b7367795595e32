"""Registered queries of stored indexes, bounds and cost measures, guards, relational operators, sources and streams, with their SQL."""

from __future__ import annotations

import math
import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearest_groups import oracles as O
from nearest_groups import sql as surface
from nearest_groups.api import nearest_group_join, nearest_groups
from nearest_groups.functions import bounds, curves, measures, metrics
from nearest_groups.functions.measures import Measure
from nearest_groups.index import build, keyword_tree, store
from nearest_groups.operators import join, relations, search
from nearest_groups.plans import cost, kernels
from nearest_groups.session import kept_table, shared_folder
from nearest_groups.sources import files
from nearest_groups.sources import views as V
from nearest_groups.streaming import offers as S

CENTRE = (0.5, 0.5)
SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE"]
MEASURES = [Measure(), Measure("sum", "sum", "max"), Measure("max", "avg", "min"), Measure(("weighted", 0.5, 2.0), "max", "avg"), Measure("sum", "min", "avg")]


def _rounded(df: DataFrame) -> DataFrame:
    return df.withColumns({c: F.round(c, 9) for c in ("spread", "reach", "dist") if c in df.columns} | {"rank": F.col("rank").cast("bigint")})


def _stored_index(spark: SparkSession, points: DataFrame) -> str:
    path = f"{shared_folder(spark)}/index-{uuid.uuid4().hex}"
    store.build(points, path)
    return path


def stored_search(method: str, m: int = 2):
    def run(spark: SparkSession, sf: str) -> DataFrame:
        path = _stored_index(spark, V.customer_points(spark, sf))
        rows, _ = search.stored(spark, path, CENTRE, SEGMENTS[:m], 10, method)
        return _rounded(rows)

    return run


def whole_tree_search(method: str, m: int = 3):
    """The kernel over all points with its own bootstrap, no point cut away before."""
    return lambda spark, sf: _rounded(nearest_groups(V.customer_points(spark, sf), CENTRE, SEGMENTS[:m], 10, method, everything=True))


def stored_leaves(spark: SparkSession, sf: str) -> DataFrame:
    """The leaf directory as it is stored."""
    path = _stored_index(spark, V.customer_points(spark, sf))
    return store.load_leaves(spark, path).select("source", "leaf_id", *build.BOX, "n_objects", "curve_lo", "curve_hi")


def index_build_cost(spark: SparkSession, sf: str) -> DataFrame:
    """Objects and leaves of each stored source, and whether it has taken files and bytes."""
    path = _stored_index(spark, V.customer_points(spark, sf))
    return store.build_cost(spark, path).select("source", "objects", "leaves", (F.col("files") > 0).alias("has_files"), (F.col("bytes") > F.col("objects") * 8).alias("has_bytes"))


def pair_distance_angular(spark: SparkSession, sf: str) -> DataFrame:
    rows = V.vector_points(spark, sf)
    first = rows.where("object_id = 0").select(F.col("coords").alias("q")).limit(1)
    return rows.crossJoin(F.broadcast(first)).select("object_id", F.round(metrics.angular(F.col("coords"), F.col("q")), 4).alias("angle"))  # one row


def radius_violations(spark: SparkSession, sf: str) -> DataFrame:
    """Members farther from the query than the radius factor times the distance of their group; ever 0. All pairs of two nations' customers."""
    points = V.customer_points(spark, sf, "c_nationkey")
    a, b = (points.where(F.col("source") == s).select(F.col("x").alias(f"x{i}"), F.col("y").alias(f"y{i}")) for i, s in ((1, "1"), (2, "2")))
    q, out = (F.lit(0.5), F.lit(0.5)), []
    far = F.greatest(*[metrics.L2.point(*q, F.col(f"x{i}"), F.col(f"y{i}")) for i in (1, 2)])
    for n, measure in enumerate(MEASURES):
        d = measures.distance(q, [(F.col("x1"), F.col("y1")), (F.col("x2"), F.col("y2"))], measure)
        out.append(F.struct(F.lit(n).cast("bigint").alias("measure"), F.count_if(far > d * measure.radius_factor(2) + 1e-9).alias("violations"), F.count("*").alias("groups")))
    return a.crossJoin(b).agg(F.array(*out).alias("r")).select(F.inline("r"))  # a nation by a nation


def cell_cutoffs(spark: SparkSession, sf: str) -> DataFrame:
    """Cutoff of each cell of queries: the largest fifth distance of its suppliers."""
    queries = V.supplier_queries(spark, sf)
    found = nearest_group_join(queries, V.customer_points(spark, sf), SEGMENTS[:2], 5).where("rank = 5").select("query_id", "dist")
    cells = queries.select("query_id", F.floor(F.col("x") * 5.0).cast("bigint").alias("cell_id")).join(found, "query_id", "left")
    return cells.groupBy("cell_id").agg(F.round(bounds.cell_cutoff(F.col("dist")), 9).alias("cutoff"))


def cell_floor_violations(spark: SparkSession, sf: str) -> DataFrame:
    """Groups that are nearer to a query than the floor of its cell and of their boxes says, over all queries, cells and boxes; ever 0.

    Every group counts, but those of a member, a cell and a box are ruled out together where the member's own distances
    to cell and box show that none of them is below the floor; only the rest is paired.
    """
    rows = V.read(spark, sf, "customer").select(F.col("c_mktsegment").alias("source"), F.col("c_nationkey").alias("part"), V.hashed(F.col("c_custkey"), 0).alias("x"), V.hashed(F.col("c_custkey"), 1).alias("y"))
    rows = kept_table(rows.where(F.col("source").isin(SEGMENTS[:2])))
    boxes = rows.groupBy("source", "part").agg(F.min("x").alias("x_lo"), F.min("y").alias("y_lo"), F.max("x").alias("x_hi"), F.max("y").alias("y_hi"), F.count("*").alias("n"))
    queries = kept_table(V.supplier_queries(spark, sf).withColumn("cell", F.floor(F.col("x") * 5.0).cast("bigint")))
    cells = queries.groupBy("cell").agg(*[f(c).alias(f"{n}_0") for n, f, c in zip(build.BOX, (F.min, F.min, F.max, F.max), "xyxy", strict=True)], F.count("*").alias("n_0"))
    sides = [boxes.where(F.col("source") == s).select(F.col("part").alias(f"part_{i}"), F.col("n").alias(f"n_{i}"), *[F.col(c).alias(f"{c}_{i}") for c in build.BOX]) for i, s in ((1, SEGMENTS[0]), (2, SEGMENTS[1]))]
    box = lambda n: tuple(F.col(f"{c}_{n}") for c in build.BOX)
    sets = kept_table(sides[0].crossJoin(sides[1]).crossJoin(F.broadcast(cells)).withColumn("floor", bounds.floor_cell(box(0), [box(1), box(2)])))  # nations squared by cells
    own = [rows.where(F.col("source") == s).select(F.col("part").alias(f"own_{i}"), F.col("x").alias(f"x{i}"), F.col("y").alias(f"y{i}")) for i, s in ((1, SEGMENTS[0]), (2, SEGMENTS[1]))]
    first = (F.col("x1"), F.col("y1"))
    low = bounds.nearest_in(*first, box(2)) + F.least(bounds.nearest_in(*first, box(0)), bounds.box_gap(box(0), box(2)))
    doubted = own[0].join(F.broadcast(sets), F.col("own_1").eqNullSafe(F.col("part_1"))).where(low < F.col("floor") - bounds.DOUBT).select("cell", "part_2", "floor", "x1", "y1")
    d = measures.distance((F.col("qx"), F.col("qy")), [(F.col("x1"), F.col("y1")), (F.col("x2"), F.col("y2"))])
    asked = queries.select(F.col("cell").alias("own_0"), F.col("x").alias("qx"), F.col("y").alias("qy"))
    pairs = doubted.join(asked, F.col("cell").eqNullSafe(F.col("own_0"))).join(own[1], F.col("part_2").eqNullSafe(F.col("own_2")))
    groups = sets.agg(F.coalesce(F.sum(F.col("n_0") * F.col("n_1") * F.col("n_2")), F.lit(0).cast("bigint")).alias("groups"))
    return pairs.agg(F.count_if(d < F.col("floor") - 1e-12).alias("below_floor")).crossJoin(groups)  # one row each


def curve_order_choice(spark: SparkSession, sf: str) -> DataFrame:
    """The least curve order that tells all positions apart, of the orders 2, 4, 6, ... as the operator tries them."""
    points = V.part_points(spark, sf)
    return spark.range(1).select(F.lit(curves.pick_order(points, 2, 2)).cast("bigint").alias("curve_order"))


def keyword_terms(spark: SparkSession, sf: str) -> DataFrame:
    """How many leaves of the keyword tree list each frequent word, by term lists."""
    posted = V.postings(V.read(spark, sf, "documents"))
    vocab = keyword_tree.vocabulary(posted, 50)
    tree = keyword_tree.pack(posted, vocab, 100, annotate="terms")
    return tree.select(F.explode("terms").alias("word")).groupBy("word").agg(F.count("*").alias("leaves")).join(vocab.select("word", "df"), "word")


def index_profile(spark: SparkSession, sf: str) -> DataFrame:
    found = cost.profile(build.leaf_directory(build.pack_curve(V.customer_points(spark, sf), 10)))
    return found.withColumns({c: F.round(c, 9) for c in ("sigma", "c_avg")})


def replication_estimate(spark: SparkSession, sf: str) -> DataFrame:
    """Points that a join sends to five cells of queries at a cutoff of 0.05, as the model estimates."""
    rows = V.supplier_queries(spark, sf).withColumn("cell_id", F.floor(F.col("x") * 5.0).cast("bigint"))
    cells = rows.groupBy("cell_id").agg(F.min("x").alias("x_lo"), F.min("y").alias("y_lo"), F.max("x").alias("x_hi"), F.max("y").alias("y_hi"), F.count("*").alias("n_queries")).withColumn("cutoff", F.lit(0.05))
    sizes = V.customer_points(spark, sf).groupBy("source").agg(F.count("*").alias("n")).withColumnRenamed("source", "pos")
    return cost.replication(cells, sizes).select(F.round("points_sent", 6).alias("points_sent"))


def model_growth(spark: SparkSession, sf: str) -> DataFrame:
    """Growth in the number of sources of the model's reads and groups, m = 1 to 6, for each size of the orders' priorities, as the measure of growth tells it."""
    sizes = V.valid(V.order_points(spark, sf)).groupBy("source").agg(F.count("*").alias("n")).where("n > 1").select("n").distinct()
    grid = sizes.select("n", F.explode(F.sequence(F.lit(1), F.lit(6))).alias("m"), F.lit(10).alias("c_avg"))
    named = F.concat(F.lit("n="), F.col("n").cast("bigint").cast("string")).alias("method")
    rows = cost.sweep(grid).where(F.col("at") == "high").select(named, "m", F.col("io_printed").alias("leaves_read"), F.col("cpu").alias("groups_evaluated"))
    found = cost.growth(rows)
    return found.select("method", *[F.round(c, 6).alias(c) for c in found.columns if c != "method"])


def counter_bounds(spark: SparkSession, sf: str) -> DataFrame:
    """What the counters of whole-tree searches must keep to, whatever they are: violations by method and number of sources."""
    points = kept_table(V.customer_points(spark, sf))
    shape = points.where(F.col("source").isin(SEGMENTS)).groupBy("source").agg(F.count("*").alias("n"))
    sizes = {r["source"]: r["n"] for r in shape.collect()}  # three rows
    out = []
    for m in (2, 3):
        for method in ("best_first", "curve"):
            count = {r["name"]: r["value"] for r in nearest_groups(points, CENTRE, SEGMENTS[:m], 10, method, counters=True, everything=True)[1].collect()}
            leaves = sum(-(-sizes[s] // (15 if method == "best_first" else 10)) for s in SEGMENTS[:m])
            evaluated = count["groups_evaluated"]
            rules = {
                "no leaf twice": count["leaves_read"] > leaves,
                "no group twice": evaluated > math.prod(sizes[s] for s in SEGMENTS[:m]),
                "at least k groups": evaluated < 10,
                "sets looked at were made": count["leaf_sets"] > count.get("sets_pushed", 0) + (method == "curve"),
                "pruning ratio within 0 and 1": not 0 <= cost.pruning_ratio(evaluated, [sizes[s] for s in SEGMENTS[:m]]) <= 1,
            }
            out += [(method, m, rule, int(broken)) for rule, broken in rules.items()]
    return spark.createDataFrame(out, "method string, m bigint, rule string, violations bigint")


def partial_bound_trap(spark: SparkSession, sf: str) -> DataFrame:
    """Two groups around each supplier, where bounding sets in the making by their chosen members alone loses the nearer one."""

    def search_around(frames):
        for pdf in frames:
            out = []
            for key, x, y in zip(pdf["query_id"], pdf["x"], pdf["y"], strict=True):
                sources = [[(0, x, y)], [(0, x + 5.0, y), (1, x + 12.0, y)], [(0, x - 5.0, y)]]
                trees = [kernels.tile_tree([p[0] for p in s], [p[1] for p in s], [p[2] for p in s], 1, 4) for s in sources]
                for mode in ("as_printed", "completed"):
                    found, _ = kernels.best_first(trees, [(x, y)], 1, partial_bound=mode, bootstrap=False, seed_cutoff=11.0)
                    out.append((key, mode, len(found[0]), found[0][0][-1] if found[0] else None))
            yield pd.DataFrame(out, columns=["query_id", "mode", "found", "dist"])

    asked = join.checked_queries(V.supplier_queries(spark, sf)).repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "query_id")
    return asked.mapInPandas(search_around, "query_id bigint, mode string, found bigint, dist double").withColumn("dist", F.round(F.nanvl("dist", F.lit(None)), 9))


def budget_guards(spark: SparkSession, sf: str) -> DataFrame:
    """Searches with a limit of node sets that is too small: one raises, one tells what it has and that it isn't sure."""
    rows = V.customer_points(spark, sf).where(F.col("source").isin(SEGMENTS[:2])).toPandas()  # two segments of a small table
    trees = [kernels.tile_tree(*(rows.loc[rows["source"] == s, c] for c in ("object_id", "x", "y")), 4, 4) for s in SEGMENTS[:2]]
    out = []
    for name, limit in (("max_sets", {"max_sets": 2}), ("max_candidates", {"max_candidates": 1})):
        try:
            kernels.best_first(trees, [CENTRE], 10, **limit)
            out.append((name, "raise", "no"))
        except kernels.BudgetExceeded:
            out.append((name, "raise", "raised"))
        _, count = kernels.best_first(trees, [CENTRE], 10, on_budget="best_effort", **limit)
        out.append((name, "best_effort", "told" if count["budget_hit"] else "silent"))
    return spark.createDataFrame(out, "guard string, mode string, outcome string")


def sql_functions(spark: SparkSession, sf: str) -> DataFrame:
    """The SQL surface: scalar functions over orders."""
    surface.register(spark)
    V.order_points(spark, sf).createOrReplaceTempView("ng_order_points")
    return spark.sql("SELECT object_id, round(l2_distance(x, y, 0.5D, 0.5D), 9) AS d, round(axis_gap(x, 0.25D, 0.5D), 9) AS gap, round(group_distance_2(0.5D, 0.5D, x, y, 0.25D, 0.75D), 9) AS g FROM ng_order_points")


def nearest_groups_tvf(spark: SparkSession, sf: str) -> DataFrame:
    """The table function on two nations' customers."""
    surface.register(spark)
    V.customer_points(spark, sf, "c_nationkey").where("source IN ('1', '2')").createOrReplaceTempView("ng_nation_points")
    found = spark.sql("SELECT * FROM nearest_groups_tvf(TABLE(SELECT source, object_id, x, y FROM ng_nation_points) WITH SINGLE PARTITION, 0.5D, 0.5D, 5, '1,2')")
    return found.select(F.col("rank").cast("bigint").alias("rank"), "id_1", "id_2", F.round("dist", 9).alias("dist"))


def group_distance_of_arrays(spark: SparkSession, sf: str) -> DataFrame:
    """Group distance of members that come as an array: the customers of each nation of one segment, all of them one group."""
    rows = V.read(spark, sf, "customer").where(F.col("c_mktsegment") == SEGMENTS[0]).select("c_nationkey", F.struct(V.hashed(F.col("c_custkey"), 0).alias("x"), V.hashed(F.col("c_custkey"), 1).alias("y")).alias("p"))
    members = rows.groupBy(F.col("c_nationkey").cast("bigint").alias("nation")).agg(F.collect_list("p").alias("members"))  # a segment's customers of a nation
    return members.select("nation", F.round(measures.group_distance(F.col("members"), F.lit(0.5), F.lit(0.5)), 9).alias("dist"))


def asof_offers(spark: SparkSession, sf: str) -> DataFrame:
    """Every purchase with the latest view of the same user at or before it."""
    events = V.read(spark, sf, "events")
    return relations.asof(events.where("event_type = 'purchase'").select("event_id", "user_id", "ts"), events.where("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("view_id")), ["user_id"], "ts", ["view_id"]).select("event_id", "user_id", F.col("last_view_id").alias("view_id"))


def lateral_neighbours(spark: SparkSession, sf: str) -> DataFrame:
    """The three nearest customers of each supplier in its own nation."""
    near = V.read(spark, sf, "supplier").select(F.col("s_suppkey").cast("bigint").alias("query_id"), V.hashed(F.col("s_suppkey"), 0).alias("x"), V.hashed(F.col("s_suppkey"), 1).alias("y"), F.col("s_nationkey").cast("string").alias("source"))
    found = relations.lateral_nearest(near, V.customer_points(spark, sf, "c_nationkey"), "source", 3)
    return found.select("query_id", F.col("rank").cast("bigint").alias("rank"), "object_id", F.round("d", 9).alias("d"))


def window_groups(spark: SparkSession, sf: str) -> DataFrame:
    """The three nearest groups of a view and a purchase of each day."""
    found = relations.window_groups(S.offers_of(V.read(spark, sf, "events")), (0.5, 0.1), ["view", "purchase"], 3)
    return _rounded(found).withColumn("start", F.col("start").cast("timestamp_ntz"))


def k_smallest(spark: SparkSession, sf: str) -> DataFrame:
    """The three cheapest orders of each priority, by price and key."""
    return relations.k_smallest(V.read(spark, sf, "orders"), ["o_orderpriority"], ["o_totalprice", "o_orderkey"], "o_orderkey", 3)


def grouping_sets(spark: SparkSession, sf: str) -> DataFrame:
    """Offers by source and hour, by source, and in all."""
    offers = V.read(spark, sf, "events").select("event_type", F.hour("ts").cast("bigint").alias("hour"))
    return offers.groupingSets([["event_type", "hour"], ["event_type"], []], "event_type", "hour").agg(F.count("*").alias("n"), F.grouping_id().cast("bigint").alias("gid"))


def rollup_sources(spark: SparkSession, sf: str) -> DataFrame:
    """Sizes of sources by segment and nation, rolled up."""
    rows = V.read(spark, sf, "customer").select("c_mktsegment", F.col("c_nationkey").cast("bigint").alias("nation"))
    return rows.rollup("c_mktsegment", "nation").agg(F.count("*").alias("n"))


def json_sources(spark: SparkSession, sf: str) -> DataFrame:
    """Sources named by a field of a JSON column: offers of each k."""
    props = F.from_json("props", "k int")["k"].cast("bigint")
    return V.read(spark, sf, "events").select(props.alias("k")).groupBy("k").agg(F.count("*").alias("n"))


def source_formats(spark: SparkSession, sf: str) -> DataFrame:
    """Points written and read again in each format, and through the Python data source of a stored index."""
    points, folder = V.customer_points(spark, sf), f"{shared_folder(spark)}/formats-{uuid.uuid4().hex}"
    out = None
    for kind in ("parquet", "csv", "json", "orc"):
        points.write.format(kind).options(**{"header": "true"} if kind == "csv" else {}).save(f"{folder}/{kind}")
        rows = files.read_points(spark, f"{folder}/{kind}", kind)
        out = rows.withColumn("format", F.lit(kind)) if out is None else out.unionByName(rows.withColumn("format", F.lit(kind)))
    return out.groupBy("format", "source").agg(F.count("*").alias("n"), F.round(F.sum("x"), 6).alias("x"), F.round(F.sum("y"), 6).alias("y"))


def stream_expiry(spark: SparkSession, sf: str) -> DataFrame:
    """The board after all batches where offers expire after five days: groups of the offers that are still valid."""
    folder = f"{shared_folder(spark)}/expiry-{uuid.uuid4().hex}"
    V.read(spark, sf, "events").repartitionByRange(2, "ts").write.parquet(folder)
    board = S.run_board(spark, folder, V.supplier_queries(spark, sf), ["view", "purchase"], 2, f"{folder}-checkpoint", "5 days")
    return _rounded(board.groups)


def queries() -> dict:
    named = (
        stored_leaves, index_build_cost, pair_distance_angular, radius_violations, cell_cutoffs, cell_floor_violations, curve_order_choice, keyword_terms, index_profile, replication_estimate, model_growth,
        counter_bounds, partial_bound_trap, budget_guards, sql_functions, nearest_groups_tvf, group_distance_of_arrays, asof_offers, lateral_neighbours, window_groups, k_smallest, grouping_sets, rollup_sources, json_sources,
        source_formats, stream_expiry,
    )
    stored = {f"ngq_stored_{method}": stored_search(method) for method in ("relational", "best_first", "curve")}
    whole = {f"ngq_whole_{method}": whole_tree_search(method) for method in ("best_first", "curve")}
    return {f.__name__: f for f in named} | stored | whole


def oracle_sql(directory: str, bitmaps: str) -> dict[str, str]:
    """directory: SQL of the leaf directory of customers along the curve; bitmaps: SQL of leaves by keyword."""
    customers, suppliers, orders = O.CUSTOMERS, O.SUPPLIERS, O.ORDERS
    nations = O._hashed("customer", "c_nationkey", "c_custkey")
    out = {f"ngq_stored_{method}": O.groups(customers, SEGMENTS[:2], 10, q=CENTRE) for method in ("relational", "best_first", "curve")}
    out |= {f"ngq_whole_{method}": O.groups(customers, SEGMENTS, 10, q=CENTRE) for method in ("best_first", "curve")}
    out["stored_leaves"] = directory
    out["index_build_cost"] = f"SELECT source, sum(n_objects)::bigint AS objects, count(*) AS leaves, true AS has_files, true AS has_bytes FROM ({directory}) GROUP BY 1"
    dot = lambda a, b: f"list_sum(list_transform(list_zip({a}::double[], {b}::double[]), lambda z: z[1] * z[2]))"
    out["pair_distance_angular"] = f"SELECT e.vec_id AS object_id, round(acos(greatest(-1.0::double, least(1.0::double, {dot('e.embedding', 'f.embedding')} / sqrt({dot('e.embedding', 'e.embedding')} * {dot('f.embedding', 'f.embedding')})))), 4) AS angle FROM embeddings e, (SELECT embedding FROM embeddings WHERE vec_id = 0 LIMIT 1) f"
    out["radius_violations"] = f"SELECT unnest(range({len(MEASURES)}))::bigint AS measure, 0::bigint AS violations, (SELECT count(*) FROM customer WHERE c_nationkey = 1) * (SELECT count(*) FROM customer WHERE c_nationkey = 2) AS groups"
    fifth = O.groups(customers, SEGMENTS[:2], 5, queries=suppliers)
    out["cell_cutoffs"] = f"SELECT floor(q.x * 5.0::double)::bigint AS cell_id, round(max(coalesce(dist, 'inf'::double)), 9) AS cutoff FROM ({suppliers}) q LEFT JOIN (SELECT * FROM ({fifth}) WHERE rank = 5) USING (query_id) GROUP BY 1"
    out["cell_floor_violations"] = f"SELECT 0::bigint AS below_floor, (SELECT count(*) FROM customer WHERE c_mktsegment = '{SEGMENTS[0]}') * (SELECT count(*) FROM customer WHERE c_mktsegment = '{SEGMENTS[1]}') * (SELECT count(*) FROM supplier) AS groups"
    told = " UNION ALL ".join(f"SELECT {o} AS o, count(*) AS n FROM (SELECT DISTINCT source, least({2**o - 1}, floor(x * {2.0**o}::double)) AS a, least({2**o - 1}, floor(y * {2.0**o}::double)) AS b FROM p)" for o in (*range(2, curves.MAX_ORDER, 2), curves.MAX_ORDER))
    out["curve_order_choice"] = f"WITH p AS (SELECT source, x, y FROM ({O.PARTS})), t AS ({told}), f AS (SELECT count(*) AS n FROM (SELECT DISTINCT source, greatest(x, 0) AS x, greatest(y, 0) AS y FROM p)) SELECT coalesce(min(t.o), {curves.MAX_ORDER})::bigint AS curve_order FROM t, f WHERE t.n = f.n"
    out["keyword_terms"] = bitmaps
    out["index_profile"] = f"SELECT source, sum(n_objects)::bigint AS n, count(*) AS leaves, round(avg((x_hi - x_lo + y_hi - y_lo) / 2.0::double), 9) AS sigma, round(avg(n_objects), 9) AS c_avg FROM ({directory}) GROUP BY 1"
    out["replication_estimate"] = f"""WITH c AS (SELECT floor(x * 5.0::double) AS cell_id, max(x) - min(x) AS w, max(y) - min(y) AS h, count(*) AS n FROM ({suppliers}) GROUP BY 1), s AS (SELECT source, count(*) AS size FROM ({customers}) GROUP BY 1)
SELECT round(sum(size * least(1.0::double, (w + 0.1::double) * (h + 0.1::double), n * pi() * 0.0025::double)), 6) AS points_sent FROM c, s"""
    out["model_growth"] = f"""WITH s AS (SELECT DISTINCT n FROM (SELECT count(*) AS n FROM ({orders}) WHERE source IS NOT NULL AND object_id IS NOT NULL AND x IS NOT NULL AND y IS NOT NULL GROUP BY source) WHERE n > 1),
g AS (SELECT n, m::double AS m, 2.0::double / (sqrt(pi()) * sqrt(n - 1.0::double)) AS delta, sqrt(10.0::double / n::double) AS sigma FROM s, range(1, 7) r(m)),
v AS (SELECT n, m, m * (n / 10.0::double) * (delta + sigma) * (delta + sigma) AS io, pow(pi() * delta * delta * (n - 1.0::double), m) AS cpu FROM g)
SELECT 'n=' || n AS method, round(regr_slope(io, m), 6) AS io_slope, round(regr_slope(ln(cpu), m), 6) AS log_cpu_slope FROM v GROUP BY n"""
    rules = ["no leaf twice", "no group twice", "at least k groups", "sets looked at were made", "pruning ratio within 0 and 1"]
    out["counter_bounds"] = f"SELECT method, m::bigint AS m, rule, 0::bigint AS violations FROM (SELECT unnest(['best_first', 'curve']) AS method), (SELECT unnest([2, 3]) AS m), (SELECT unnest({rules!r}) AS rule)"
    out["partial_bound_trap"] = "SELECT s_suppkey AS query_id, mode, found, dist FROM supplier, (VALUES ('completed', 1::bigint, 10.0::double), ('as_printed', 0::bigint, NULL)) v(mode, found, dist) WHERE s_suppkey IS NOT NULL"
    out["budget_guards"] = "SELECT guard, mode, CASE mode WHEN 'raise' THEN 'raised' ELSE 'told' END AS outcome FROM (SELECT unnest(['max_sets', 'max_candidates']) AS guard), (SELECT unnest(['raise', 'best_effort']) AS mode)"
    half = "0.5::double"
    out["sql_functions"] = f"SELECT object_id, round({O.norm('l2', 'x', 'y', half, half)}, 9) AS d, round(greatest(0.0::double, 0.25::double - x, x - {half}), 9) AS gap, round({O.norm('l2', 'x', 'y', '0.25::double', '0.75::double')} + least({O.norm('l2', half, half, 'x', 'y')}, {O.norm('l2', half, half, '0.25::double', '0.75::double')}), 9) AS g FROM ({orders})"
    out["nearest_groups_tvf"] = f"SELECT rank, id_1, id_2, dist FROM ({O.groups(nations, ['1', '2'], 5, q=CENTRE)})"
    out["group_distance_of_arrays"] = f"""WITH p AS (SELECT c_nationkey::bigint AS nation, {O._hash('c_custkey', 0)} AS x, {O._hash('c_custkey', 1)} AS y FROM customer WHERE c_mktsegment = '{SEGMENTS[0]}'),
s AS (SELECT a.nation, max({O.norm('l2', 'a.x', 'a.y', 'b.x', 'b.y')}) AS spread FROM p a JOIN p b USING (nation) GROUP BY 1), r AS (SELECT nation, min({O.norm('l2', 'x', 'y', half, half)}) AS reach FROM p GROUP BY 1)
SELECT nation, round(spread + reach, 9) AS dist FROM s JOIN r USING (nation)"""
    out["asof_offers"] = """WITH v AS (SELECT user_id, ts, max(event_id) AS view_id FROM events WHERE event_type = 'view' GROUP BY 1, 2)
SELECT e.event_id, e.user_id, v.view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') e ASOF LEFT JOIN v ON e.user_id = v.user_id AND e.ts >= v.ts"""
    out["lateral_neighbours"] = f"""WITH s AS (SELECT s_suppkey AS query_id, s_nationkey::varchar AS own, {O._hash('s_suppkey', 0)} AS qx, {O._hash('s_suppkey', 1)} AS qy FROM supplier),
d AS (SELECT query_id, object_id, {O.norm('l2', 'qx', 'qy', 'x', 'y')} AS d FROM s JOIN ({nations}) ON source = own), r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY d, object_id) AS rank FROM d)
SELECT query_id, rank, object_id, round(d, 9) AS d FROM r WHERE rank <= 3"""
    day = "time_bucket(INTERVAL 1 DAY, ts, timestamp '1970-01-01')"
    spots = f"SELECT {day} AS start, event_type AS source, event_id AS id, date_diff('microsecond', timestamp '2024-01-01', ts) / 2592000000000.0::double AS x, value / 600.0::double AS y FROM events"
    reach = [O.norm("l2", half, "0.1::double", f"{a}.x", f"{a}.y") for a in "ab"]
    out["window_groups"] = f"""WITH p AS ({spots}), g AS (SELECT start, a.id AS id_1, b.id AS id_2, {O.norm('l2', 'a.x', 'a.y', 'b.x', 'b.y')} AS spread, least({reach[0]}, {reach[1]}) AS reach FROM p a JOIN p b USING (start) WHERE a.source = 'view' AND b.source = 'purchase'),
r AS (SELECT *, row_number() OVER (PARTITION BY start ORDER BY round(spread + reach, 9), id_1, id_2) AS rank FROM g) SELECT start, rank, id_1, id_2, round(spread, 9) AS spread, round(reach, 9) AS reach, round(spread + reach, 9) AS dist FROM r WHERE rank <= 3"""
    out["k_smallest"] = "WITH r AS (SELECT o_orderpriority, o_orderkey, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey) AS n FROM orders) SELECT o_orderpriority, list(o_orderkey ORDER BY n) AS smallest FROM r WHERE n <= 3 GROUP BY 1"
    out["grouping_sets"] = "WITH e AS (SELECT event_type, hour(ts) AS hour FROM events) SELECT event_type, hour, count(*) AS n, grouping_id(event_type, hour)::bigint AS gid FROM e GROUP BY GROUPING SETS ((event_type, hour), (event_type), ())"
    out["rollup_sources"] = "SELECT c_mktsegment, c_nationkey::bigint AS nation, count(*) AS n FROM customer GROUP BY ROLLUP (c_mktsegment, 2)".replace(", 2)", ", c_nationkey::bigint)")
    out["json_sources"] = "SELECT (props::json->>'k')::bigint AS k, count(*) AS n FROM events GROUP BY 1"
    out["source_formats"] = f"SELECT format, source, count(*) AS n, round(sum(x), 6) AS x, round(sum(y), 6) AS y FROM ({customers}), (SELECT unnest(['parquet', 'csv', 'json', 'orc']) AS format) GROUP BY 1, 2"
    live = O.EVENTS + " WHERE ts + INTERVAL 5 DAY > (SELECT max(ts) FROM events WHERE event_type IN ('view', 'purchase'))"
    out["stream_expiry"] = O.groups(live, ["view", "purchase"], 2, queries=suppliers)
    return out
