"""The results of the experiments as queries: what every method and parameter must return alike, with the SQL that says what.

A sweep is a table of configurations; each configuration and query is one task that packs trees over the points within the
query's cutoff and searches them, so neither the driver nor a task holds whole sources. Rows: params, method, query_id, rank, ids (comma-joined), dist to 9 digits.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from itertools import chain

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearest_groups import oracles as O
from nearest_groups.api import nearest_group_join, nearest_groups
from nearest_groups.index import build
from nearest_groups.operators import join, search
from nearest_groups.operators.common import checked, positions
from nearest_groups.plans import cost, kernels
from nearest_groups.session import kept_table
from nearest_groups.sources import views as V
from workloads import experiments

ROWS = "params string, method string, query_id bigint, rank bigint, ids string, dist double"
URGENT = ["1-URGENT", "2-HIGH"]
SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD"]
CAPACITIES = (5, 15, 25, 35, 45, 55, 65)


def reachable(points: DataFrame, queries: DataFrame, sources: list[str], k: int) -> DataFrame:
    """query_id, source, object_id, x, y of the points that can be in one of a query's k groups: those within a proven cutoff."""
    m = checked(sources, k)
    rows = kept_table(positions(points, sources))
    size = 4 * math.ceil(k ** (1 / m))
    depth = join.sample_depth(rows, m, size)
    pyramid = kept_table(join._sample_pyramid(rows, size, depth))
    bounded = kept_table(join.cutoffs(join.checked_queries(queries), rows, m, k, depth=depth, pyramid=pyramid))
    near = kept_table(join.candidates(bounded, rows, m))
    near = kept_table(join.closer(bounded, near, rows, m, k, depth=depth, pyramid=pyramid))
    near = join.tightened(near, m, k)
    return kept_table(near.select("query_id", F.get(F.array(*map(F.lit, sources)), F.col("pos") - 1).alias("source"), "object_id", "x", "y"))


def sweep(points: DataFrame, queries: DataFrame, configs: list[dict]) -> DataFrame:
    """configs: params, method, sources (each once), k, and leaf, inner (capacities). One task a configuration and query.

    A task holds the points within the query's cutoff for the largest k, as the kernel methods of api.nearest_groups do.
    """
    spark, out = points.sparkSession, []
    for sources in dict.fromkeys(tuple(c["sources"]) for c in configs):
        own = [c for c in configs if tuple(c["sources"]) == sources]
        near = reachable(points, queries, list(sources), max(c["k"] for c in own))
        table = spark.createDataFrame([(c["params"], c["method"], list(sources), c["k"], c.get("leaf", 10), c.get("inner", 10)) for c in own], "params string, method string, sources array<string>, k int, leaf int, inner int")
        rows = near.crossJoin(F.broadcast(table))  # a row a configuration
        named = spark.createDataFrame([(c["params"], c["method"]) for c in own], "params string, method string")
        asked = queries.crossJoin(F.broadcast(named))
        out.append(rows.groupBy("params", "method", "query_id").cogroup(asked.groupBy("params", "method", "query_id")).applyInPandas(_searched, ROWS))
    return _all(out)


def _searched(ps: pd.DataFrame, qs: pd.DataFrame) -> pd.DataFrame:
    out = []
    if len(ps) > search.MAX_KERNEL_POINTS:
        raise ValueError(f"{len(ps)} points for one configuration")
    if len(ps) and len(qs):
        c = ps.iloc[0]
        parts = [ps[ps["source"] == s] for s in c["sources"]]
        make = kernels.tile_tree if c["method"] == "best_first" else kernels.curve_tree
        trees = [make(p["object_id"], p["x"], p["y"], int(c["leaf"]), int(c["inner"])) for p in parts]
        find = kernels.best_first if c["method"] == "best_first" else kernels.curve_expand
        for q in qs.itertuples():
            found, _ = find(trees, [(q.x, q.y)], int(c["k"]))
            out += [(c["params"], c["method"], q.query_id, n + 1, ",".join(map(str, r[1])), r[0]) for n, r in enumerate(found[0])]
    return pd.DataFrame(out, columns=["params", "method", "query_id", "rank", "ids", "dist"])


def _both(params: str, sources: list[str], k: int) -> list[dict]:
    return [{"params": params, "method": method, "sources": sources, "k": k, "leaf": cap, "inner": cap} for method, cap in (("best_first", 15), ("curve", 10))]


def _tidy(df: DataFrame, params: str, method: str, m: int) -> DataFrame:
    asked = F.col("query_id") if "query_id" in df.columns else F.lit(0).cast("bigint")
    ids = F.concat_ws(",", *[F.col(f"id_{i}").cast("string") for i in range(1, m + 1)])
    return df.select(F.lit(params).alias("params"), F.lit(method).alias("method"), asked.alias("query_id"), F.col("rank").cast("bigint").alias("rank"), ids.alias("ids"), F.round("dist", 9).alias("dist"))


def _all(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _joined(queries: DataFrame, points: DataFrame, sources: list[str], k: int, runs: dict[tuple[str, str], dict]) -> DataFrame:
    points, queries = kept_table(points), kept_table(queries)
    return _all([_tidy(nearest_group_join(queries, points, sources, k, **options), params, method, len(sources)) for (params, method), options in runs.items()])


def w01_results(spark: SparkSession, sf: str) -> DataFrame:
    """Seven by seven node capacities of best-first, five of the curve search."""
    grid = [{"params": f"leaf={a},inner={b}", "method": "best_first", "sources": URGENT, "k": 10, "leaf": a, "inner": b} for a in CAPACITIES for b in CAPACITIES]
    grid += [{"params": f"leaf={a}", "method": "curve", "sources": URGENT, "k": 10, "leaf": a, "inner": a} for a in (5, 10, 15, 25, 45)]
    return sweep(V.order_points(spark, sf), V.md5_queries(spark, 2), grid)


def w02_results(spark: SparkSession, sf: str) -> DataFrame:
    return sweep(V.customer_points(spark, sf), V.md5_queries(spark, 2), list(chain(*[_both(f"m={m}", SEGMENTS[:m], 10) for m in (2, 3)])))


def w03_results(spark: SparkSession, sf: str) -> DataFrame:
    """Two frequent words: both tree searches over the words' postings, and the annotated tree over all of them."""
    posted = kept_table(V.postings(V.read(spark, sf, "documents")).where(F.col("word").isin("that", "with")))
    trees = sweep(V.keyword_points(posted, ["that", "with"]), V.md5_queries(spark, 2), _both("m=2", ["that", "with"], 10))
    asked = V.md5_queries(spark, 2).collect()  # two rows
    shared = [_tidy(nearest_groups(posted, (r["x"], r["y"]), ["that", "with"], 10, "keyword_tree").withColumn("query_id", F.lit(r["query_id"])), "m=2", "keyword_tree", 2) for r in asked]
    return _all([trees, *shared])


def w04_results(spark: SparkSession, sf: str) -> DataFrame:
    languages = sweep(V.venue_points(spark, sf, "lang"), V.md5_queries(spark, 2), list(chain(*[_both(f"languages,m={m}", ["es", "de", "fr"][:m], 10) for m in (2, 3)])))
    return languages.unionByName(sweep(V.event_points(spark, sf), V.md5_queries(spark, 1), _both("events", ["view", "purchase"], 10)))


def w05_results(spark: SparkSession, sf: str) -> DataFrame:
    return sweep(V.part_points(spark, sf), V.md5_queries(spark, 2), list(chain(*[_both(f"m={m}", [f"Brand#{i}" for i in (1, 10, 11)][:m], 10) for m in (2, 3)])))


def w06_results(spark: SparkSession, sf: str) -> DataFrame:
    """Growing shares of the line items."""
    return _all([sweep(V.line_points(spark, sf, share), V.md5_queries(spark, 1), _both(f"share={share}", ["A-F", "N-O"], 10)) for share in (4, 8, 12, 16, 20)])


def w07_results(spark: SparkSession, sf: str) -> DataFrame:
    return sweep(V.order_points(spark, sf), V.md5_queries(spark, 1), list(chain(*[_both(f"k={k}", URGENT, k) for k in (1, 5, 10, 50, 100)])))


def w08_results(spark: SparkSession, sf: str) -> DataFrame:
    """Capacities of query cells."""
    runs = {(f"cap={c}", f"grouped_{m}"): {"method": f"grouped_{m}", "cell_cap": c} for m in ("best_first", "curve") for c in (4, 20)}
    return _joined(V.supplier_queries(spark, sf), V.customer_points(spark, sf), SEGMENTS[:2], 5, runs)


def w09_results(spark: SparkSession, sf: str) -> DataFrame:
    """The same among denser sources."""
    runs = {(f"cap={c}", f"grouped_{m}"): {"method": f"grouped_{m}", "cell_cap": c} for m in ("best_first", "curve") for c in (1, 8)}
    return _joined(V.md5_queries(spark, 3), V.order_points(spark, sf), URGENT, 3, runs)


def w10_results(spark: SparkSession, sf: str) -> DataFrame:
    """Growing query sets."""
    points = kept_table(V.customer_points(spark, sf))
    return _all([_joined(V.md5_queries(spark, n), points, SEGMENTS[:2], 5, {(f"n={n}", "relational"): {}}) for n in (20, 40, 60, 80, 100)])


def w11_results(spark: SparkSession, sf: str) -> DataFrame:
    """Joins by k and number of sources."""
    points, out = kept_table(V.customer_points(spark, sf)), []
    for m in (2, 3):
        for k in (1, 5, 10):
            out.append(_joined(V.md5_queries(spark, 2), points, SEGMENTS[:m], k, {(f"m={m},k={k}", "relational"): {}}))
    return _all(out)


def w13_results(spark: SparkSession, sf: str) -> DataFrame:
    """The worked example around each supplier."""
    return _told(spark, experiments.w13_expansion_trace, sf)


def w14_results(spark: SparkSession, sf: str) -> DataFrame:
    """Shares of cutoffs within the model's ranges, and the model's leaves and groups, beside the exact nearest groups of 20 points."""
    points = kept_table(V.customer_points(spark, sf))
    shape = cost.profile(build.leaf_directory(build.pack_curve(points, 10)))
    out = []
    for m in (2,):
        one = shape.where(F.col("source").isin(SEGMENTS[:m])).agg(F.avg("n").alias("n"), (F.sum(F.col("sigma") * F.col("leaves")) / F.sum("leaves")).alias("sigma"))
        best = nearest_group_join(V.md5_queries(spark, 20), points, SEGMENTS[:m], 1).select("dist")
        for form in ("printed", "triangle"):
            low, high = cost.cutoff_range(F.col("n"), form)
            share = best.crossJoin(F.broadcast(one)).agg(F.avg(F.col("dist").between(low, high).cast("int")).alias("v"))  # one row
            out.append(share.select(F.lit(f"m={m},{form}").alias("params"), F.lit("cutoffs_within").alias("measure"), F.round("v", 6).alias("value")))
        for at, delta in zip(("low", "high"), cost.cutoff_range(F.col("n")), strict=True):
            model = {"leaves": cost.io_leaf_cost(F.col("n"), F.lit(float(m)), F.lit(10.0), F.col("sigma"), delta), "groups": cost.candidate_cost(F.col("n"), F.lit(float(m)), delta)}
            out += [one.select(F.lit(f"m={m},{at}").alias("params"), F.lit(name).alias("measure"), F.round(v, 6).alias("value")) for name, v in model.items()]
    return _all(out)


def w15_results(spark: SparkSession, sf: str) -> DataFrame:
    """The nearest pair of two segments' customers, beside the nearest of each alone."""
    points, q, trades = V.customer_points(spark, sf), (0.5, 0.5), SEGMENTS[:2]
    best = nearest_groups(points, q, trades, 1).select(F.inline(F.array(*[F.struct(F.lit(n).alias("measure"), F.col(c).cast("double").alias("value")) for n, c in ((trades[0], "id_1"), (trades[1], "id_2"), ("dist", "dist"))])))
    out = [best.select(F.lit("relational").alias("method"), F.lit("pair").alias("params"), "measure", F.round("value", 9).alias("value"))]
    for s in trades:
        out.append(search.knn(points, q, s, 1).select(F.lit("knn").alias("method"), F.lit(s).alias("params"), F.lit("nearest").alias("measure"), F.col("id_1").cast("double").alias("value")))
    return _all(out)


def w16_results(spark: SparkSession, sf: str) -> DataFrame:
    """The worked example around each supplier."""
    return _told(spark, experiments.w16_shared_tree, sf)


def w17_results(spark: SparkSession, sf: str) -> DataFrame:
    """The bounds of the worked examples around each supplier; how many sets the search with two pivots looks at depends on its cutoffs and is no result."""
    return _told(spark, experiments.w17_bounds, sf).where("measure <> 'leaf_sets'")


def _told(spark: SparkSession, workload: Callable, sf: str) -> DataFrame:
    """A worked example's rows for each supplier, whose place shifts the example by less than a 64th."""

    def around(frames):
        for pdf in frames:
            rows = [(q, *r[1:]) for q, x, y in zip(pdf["query_id"], pdf["x"], pdf["y"], strict=True) for r in workload(None, "", shift=(x / 64, y / 64))]
            yield pd.DataFrame(rows, columns=["query_id", "method", "params", "measure", "value"])

    asked = join.checked_queries(V.supplier_queries(spark, sf)).repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "query_id")
    return asked.mapInPandas(around, "query_id bigint, method string, params string, measure string, value double").withColumn("value", F.round("value", 9))


def w18_results(spark: SparkSession, sf: str) -> DataFrame:
    """Three errands, a trip among parts, a keyword cover, and a join of suppliers to two segments."""
    posted = V.postings(V.read(spark, sf, "documents"))
    return _all([
        _tidy(nearest_groups(V.customer_points(spark, sf), (0.3, 0.6), ["AUTOMOBILE", "BUILDING", "MACHINERY"], 5), "errands", "relational", 3),
        _tidy(nearest_groups(V.part_points(spark, sf), (0.5, 0.5), ["Brand#1", "Brand#10", "Brand#11"], 5), "trip", "relational", 3),
        _tidy(nearest_groups(V.keyword_points(posted, ["that", "with"]), (0.5, 0.5), ["that", "with"], 5), "cover", "relational", 2),
        _tidy(nearest_group_join(V.supplier_queries(spark, sf), V.customer_points(spark, sf), ["HOUSEHOLD", "MACHINERY"], 1), "school", "relational", 2),
    ])


def reads_by_sources(spark: SparkSession, sf: str) -> DataFrame:
    """Shapes of the growth in m of the curve search against best-first, over 5 points: whether each holds."""
    rows = {(r["method"], r["params"], r["measure"]): r["value"] for r in spark.createDataFrame(list(experiments.w02_uniform_m(spark, sf, 5, (2, 3, 4))), experiments.SCHEMA).collect()}
    leaves = [rows["curve", f"m={m}", "leaves_read"] for m in (2, 3, 4)]
    groups = [rows["curve", f"m={m}", "groups_evaluated"] for m in (2, 3, 4)]
    made = [(rows["curve", f"m={m}", "sets_pushed"], rows["best_first", f"m={m}", "sets_pushed"] + rows["best_first", f"m={m}", "internal_sets"]) for m in (2, 3, 4)]
    told = {
        "leaves grow about linearly": leaves[2] - leaves[1] < 3 * max(leaves[1] - leaves[0], 1),
        "groups grow by factors": groups[1] > 2 * groups[0] and groups[2] > 2 * groups[1],
        "groups grow faster than leaves": groups[2] / groups[0] > 2 * leaves[2] / leaves[0],
        "counters are over 0": all(a > 0 and b > 0 for a, b in made),
    }
    return spark.createDataFrame(list(told.items()), "shape string, holds boolean")


def queries() -> dict:
    named = (w01_results, w02_results, w03_results, w04_results, w05_results, w06_results, w07_results, w08_results, w09_results, w10_results, w11_results, w13_results, w14_results, w15_results, w16_results, w17_results, w18_results, reads_by_sources)
    return {f.__name__: f for f in named}


def _asked(n: int) -> str:
    return f"SELECT i AS query_id, {O._hash(chr(39) + 'q' + chr(39) + ' || i', 0)} AS x, {O._hash(chr(39) + 'q' + chr(39) + ' || i', 1)} AS y FROM range({n}) r(i)"


def _rows(points: str, sources: list[str], k: int, variants: list[tuple[str, str]], n: int | None = None, queries: str | None = None, q: tuple[float, float] | None = None) -> str:
    """SQL of a sweep: the same exact rows for each (params, method)."""
    found = O.groups(points, sources, k, queries=queries or (_asked(n) if n else None), q=q)
    ids = " || ',' || ".join(f"id_{i}" for i in range(1, len(sources) + 1))
    pairs = ", ".join(f"('{p}', '{m}')" for p, m in variants)
    asked = "query_id" if q is None else "0::bigint AS query_id"
    return f"SELECT params, method, {asked}, rank, {ids} AS ids, dist FROM ({found}), (VALUES {pairs}) v(params, method)"


def oracle_sql(directory: str) -> dict[str, str]:
    """directory: SQL of the leaf directory of customers along the curve."""
    both = lambda params: [(params, "best_first"), (params, "curve")]
    union = " UNION ALL ".join
    words = f"SELECT word AS source, doc_id AS object_id, x, y FROM ({O.POSTINGS})"
    brands = [f"Brand#{i}" for i in (1, 10, 11)]
    share = lambda n: f"SELECT * FROM ({O.LINES}) WHERE ('0x' || substr(md5(object_id::varchar), 1, 8))::bigint % 100 < {n}"
    out = {"w01_results": _rows(O.ORDERS, URGENT, 10, [(f"leaf={a},inner={b}", "best_first") for a in CAPACITIES for b in CAPACITIES] + [(f"leaf={a}", "curve") for a in (5, 10, 15, 25, 45)], 2)}
    out["w02_results"] = union(_rows(O.CUSTOMERS, SEGMENTS[:m], 10, both(f"m={m}"), 2) for m in (2, 3))
    out["w03_results"] = _rows(words, ["that", "with"], 10, [*both("m=2"), ("m=2", "keyword_tree")], 2)
    out["w04_results"] = union([*[_rows(O.LANGUAGES, ["es", "de", "fr"][:m], 10, both(f"languages,m={m}"), 2) for m in (2, 3)], _rows(O.EVENTS, ["view", "purchase"], 10, both("events"), 1)])
    out["w05_results"] = union(_rows(O.PARTS, brands[:m], 10, both(f"m={m}"), 2) for m in (2, 3))
    out["w06_results"] = union(_rows(share(n), ["A-F", "N-O"], 10, both(f"share={n}"), 1) for n in (4, 8, 12, 16, 20))
    upto = lambda points, sources, n, ks, params: _rows(points, sources, max(ks), [(f"{params}k={k}", x) for k in ks for x in (("best_first", "curve") if not params else ("relational",))], n) + " WHERE rank <= split_part(params, 'k=', 2)::int"
    out["w07_results"] = upto(O.ORDERS, URGENT, 1, (1, 5, 10, 50, 100), "")
    out["w08_results"] = _rows(O.CUSTOMERS, SEGMENTS[:2], 5, [(f"cap={c}", f"grouped_{m}") for m in ("best_first", "curve") for c in (4, 20)], queries=O.SUPPLIERS)
    out["w09_results"] = _rows(O.ORDERS, URGENT, 3, [(f"cap={c}", f"grouped_{m}") for m in ("best_first", "curve") for c in (1, 8)], 3)
    out["w10_results"] = _rows(O.CUSTOMERS, SEGMENTS[:2], 5, [(f"n={n}", "relational") for n in (20, 40, 60, 80, 100)], 100) + " WHERE query_id < split_part(params, '=', 2)::int"
    out["w11_results"] = union(upto(O.CUSTOMERS, SEGMENTS[:m], 2, (1, 5, 10), f"m={m},") for m in (2, 3))
    told = lambda rows: "SELECT * FROM (VALUES " + ", ".join(f"('{a}', '{b}', '{c}', {v}::double)" for a, b, c, v in rows) + ") v(method, params, measure, value)"
    each = lambda rows: f"SELECT s_suppkey AS query_id, e.* FROM supplier, ({rows}) e WHERE s_suppkey IS NOT NULL"
    first, second = [(1, 6), (0, 12), (6, 11), (11, 8), (10, 12), (15, 12), (11, 4), (8, 2)], [(1, 0), (3, 10), (4, 15), (11, 8), (14, 13), (13, 3)]
    demo = union(f"SELECT '{s}' AS source, {i}::bigint AS object_id, {x}::double / 16 AS x, {y}::double / 16 AS y" for s, points in (("r", first), ("s", second)) for i, (x, y) in enumerate(points))
    best = f"SELECT 'curve' AS method, 'best' AS params, 'dist' AS measure, round(dist, 9) AS value FROM ({O.groups(demo, ['r', 's'], 1, q=(6 / 16, 11 / 16))})"
    out["w13_results"] = each(union([told([("curve", f"interval={i}", "sets", n) for i, n in ((0, 1), (1, 2), (2, 1))]), best]))
    size = f"(SELECT avg(n) AS n FROM (SELECT count(*) AS n FROM ({O.CUSTOMERS}) WHERE source IN ('{SEGMENTS[0]}', '{SEGMENTS[1]}') GROUP BY source))"
    side = f"(SELECT avg((x_hi - x_lo + y_hi - y_lo) / 2.0::double) AS sigma FROM ({directory}) WHERE source IN ('{SEGMENTS[0]}', '{SEGMENTS[1]}'))"
    near = "(1.0::double / (sqrt(pi()) * sqrt(n - 1.0::double)))"
    cutoffs = [f"SELECT 'm=2,{form}' AS params, 'cutoffs_within' AS measure, round(avg((dist BETWEEN {near} AND {near} * {f}.0::double)::int), 6) AS value FROM ({O.groups(O.CUSTOMERS, SEGMENTS[:2], 1, queries=_asked(20))}), {size}" for form, f in (("printed", 2), ("triangle", 3))]
    model = [f"SELECT 'm=2,{at}', '{what}', round({formula.replace('DELTA', f'({near} * {f}.0::double)')}, 6) FROM {size}, {side}" for at, f in (("low", 1), ("high", 2)) for what, formula in (("leaves", "2 * n / 10.0::double * (DELTA + sigma) * (DELTA + sigma)"), ("groups", "pow(pi() * DELTA * DELTA * (n - 1.0::double), 2)"))]
    out["w14_results"] = union([*cutoffs, *model])
    trades = SEGMENTS[:2]
    pair = O.groups(O.CUSTOMERS, trades, 1, q=(0.5, 0.5))
    single = [f"SELECT 'knn' AS method, '{s}' AS params, 'nearest' AS measure, id_1::double AS value FROM ({O.groups(O.CUSTOMERS, [s], 1, q=(0.5, 0.5))})" for s in trades]
    out["w15_results"] = union([*[f"SELECT 'relational' AS method, 'pair' AS params, '{name}' AS measure, {c}::double AS value FROM ({pair})" for name, c in ((trades[0], "id_1"), (trades[1], "id_2"), ("dist", "dist"))], *single])
    out["w16_results"] = each(told([("keyword_tree", "words=1,2", "leaves_read", 4), ("curve", "words=1,2", "leaves_read", 2)]))
    box = {n: f"struct_pack(x_lo := {a}::double, y_lo := {b}::double, x_hi := {c}::double, y_hi := {d}::double)" for n, a, b, c, d in (("q", 0, 0, 0, 0), ("t", 1, 0, 2, 1), ("r", 4, 0, 6, 1), ("s", 2, 2, 3, 3), ("cell", 0, 0, 1, 1), ("R1", 6, 0, 7, 1), ("R2", 1.5, 0, 2, 1), ("S1", 1.5, 1, 2, 2), ("S2", 0, 7, 1, 8))}
    packed = ", ".join(f"{v} AS {n}" for n, v in box.items())
    gap = lambda a, b: O.gap(f"{a}.", f"{b}.")
    floor = f"greatest({gap('t', 'r')}, {gap('t', 's')}, {gap('r', 's')}) + least({gap('q', 't')}, {gap('q', 'r')}, {gap('q', 's')})"
    gaps = [f"SELECT 'cell' AS method, '{n}' AS params, 'gap' AS measure, round({gap('cell', n)}, 9) AS value FROM (SELECT {packed})" for n in ("R1", "R2", "S1", "S2")]
    out["w17_results"] = each(union([f"SELECT 'floor' AS method, 'three boxes' AS params, 'floor' AS measure, round({floor}, 9) AS value FROM (SELECT {packed})", *gaps, told([("two_pivots", "sets first", "sets", 2)])]))
    out["w18_results"] = union([
        _rows(O.CUSTOMERS, ["AUTOMOBILE", "BUILDING", "MACHINERY"], 5, [("errands", "relational")], q=(0.3, 0.6)),
        _rows(O.PARTS, brands, 5, [("trip", "relational")], q=(0.5, 0.5)),
        _rows(words, ["that", "with"], 5, [("cover", "relational")], q=(0.5, 0.5)),
        _rows(O.CUSTOMERS, ["HOUSEHOLD", "MACHINERY"], 1, [("school", "relational")], queries=O.SUPPLIERS),
    ])
    out["reads_by_sources"] = "SELECT unnest(['leaves grow about linearly', 'groups grow by factors', 'groups grow faster than leaves', 'counters are over 0']) AS shape, true AS holds"
    return out

