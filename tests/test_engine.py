"""Spark operators against each other, hand fixtures and DuckDB."""

import math

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from nearest_groups import registry
from nearest_groups.api import nearest_group_join, nearest_groups
from nearest_groups.functions import bounds, curves, measures, metrics
from nearest_groups.functions.measures import DEFAULT, Measure
from nearest_groups.index import build, keyword_tree, store
from nearest_groups.operators import join, search
from nearest_groups.plans import cost, kernels
from nearest_groups.sources import files
from nearest_groups.sources import views as V

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"
SKIP = {"ngq_large_lines", "stream_equals_batch", "stream_expiry"}  # slow; the driver compares them


def table(spark, rows):
    return spark.createDataFrame([(s, i, float(x), float(y)) for s, i, x, y in rows], V.POINTS)


def tidy(df, *keys):
    ids = sorted(c for c in df.columns if c.startswith("id_"))
    return sorted(tuple(r[c] for c in (*keys, "rank", *ids)) + (round(r["dist"], 9),) for r in df.collect())


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES.split():
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(set(registry.oracle_sql()) - SKIP))
def test_registry_against_sql(spark, duck, name):
    got = registry.queries()[name](spark, SF)
    cols = sorted(got.columns)
    result = duck.execute(registry.oracle_sql()[name])
    names = [c[0] for c in result.description]
    assert sorted(names) == cols
    clean = lambda v: None if v is None or (isinstance(v, float) and math.isnan(v)) else round(v, 8) if isinstance(v, float) else v
    want = sorted(repr([clean(r[names.index(c)]) for c in cols]) for r in result.fetchall())
    assert sorted(repr([clean(r[c]) for c in cols]) for r in got.collect()) == want


@pytest.mark.parametrize("name", sorted(set(registry.queries()) - set(registry.oracle_sql())))
def test_registry_rows(spark, name):
    assert registry.queries()[name](spark, SF).count() > 0


def test_every_oracle_has_a_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())


def test_two_trades(spark):
    df = table(spark, [("shop", 0, 1, 0), ("shop", 1, 0, 2), ("diner", 0, -1.5, 0), ("diner", 1, 0, 2.2)])
    for method in ("relational", "exhaustive", "best_first", "curve", "waves"):
        rows = tidy(nearest_groups(df, (0.0, 0.0), ["shop", "diner"], 4, method))
        assert [r[1:3] for r in rows] == [(1, 1), (0, 1), (0, 0), (1, 0)]
        assert np.allclose([r[3] for r in rows], [2.2, math.sqrt(5.84) + 1, 3.5, 4.0])
    assert nearest_groups(df, (0.0, 0.0), ["shop"], 1).first()["id_1"] == nearest_groups(df, (0.0, 0.0), ["diner"], 1).first()["id_1"] == 0


@pytest.mark.parametrize("method", ["relational", "exhaustive", "best_first", "curve", "waves"])
def test_edges_of_queries(spark, method):
    df = table(spark, [("a", 1, 0.1, 0.1), ("a", 2, 0.1, 0.1), ("b", 1, 0.2, 0.2), ("b", 5, 0.9, 0.9)])
    odd = df.unionByName(spark.createDataFrame([("a", 9, None, 0.1), ("b", 9, float("nan"), 0.1), (None, 3, 0.1, 0.1)], V.POINTS)).withColumn("d", F.lit("clash"))
    assert len(tidy(nearest_groups(odd, (0.0, 0.0), ["a", "b"], 10, method))) == 4
    assert [r[1:3] for r in tidy(nearest_groups(odd, (0.0, 0.0), ["a", "b"], 3, method))] == [(1, 1), (2, 1), (1, 5)]
    assert tidy(nearest_groups(df, (0.0, 0.0), ["a", "none"], 3, method)) == []
    with pytest.raises(ValueError):
        nearest_groups(df, (0.0, 0.0), ["a", "b"], 0, method).count()
    if method in ("relational", "exhaustive"):
        assert len(tidy(nearest_groups(df, (0.0, 0.0), ["a", "a"], 9, method))) == 4
        assert [r[1:3] for r in tidy(nearest_groups(df, (0.0, 0.0), ["a", "a"], 9, method, distinct_members=True))] == [(1, 2), (2, 1)]


def test_waves_on_more_sources(spark):
    points = V.customer_points(spark, SF)
    names = ["AUTOMOBILE", "BUILDING", "FURNITURE"]
    want = tidy(nearest_groups(points, (0.2, 0.7), names, 6, "exhaustive"))
    assert tidy(nearest_groups(points, (0.2, 0.7), names, 6, "waves", leaf_cap=4)) == want
    assert tidy(nearest_groups(points, (0.2, 0.7), names, 6, "waves", leaf_cap=4, curve="zorder")) == want


@pytest.mark.parametrize("measure", [Measure("max", "sum", "avg"), Measure("sum", "min", "min"), Measure(("weighted", 2.0, 0.5), "avg", "max")], ids=str)
def test_measures_in_joins(spark, measure):
    points, queries = V.customer_points(spark, SF), V.md5_queries(spark, 6)
    names = ["AUTOMOBILE", "BUILDING", "FURNITURE"]
    got = tidy(nearest_group_join(queries, points, names, 4, measure=measure), "query_id")
    want = []
    for r in queries.collect():
        want += [(r["query_id"], *t) for t in tidy(nearest_groups(points, (r["x"], r["y"]), names, 4, "exhaustive", measure))]
    assert got == sorted(want)


@pytest.mark.parametrize("metric", [metrics.L1, metrics.LINF, metrics.lp(3)], ids=lambda m: m.name)
def test_metrics_in_joins(spark, metric):
    points, queries = V.customer_points(spark, SF), V.md5_queries(spark, 5)
    a = tidy(nearest_group_join(queries, points, ["AUTOMOBILE", "BUILDING"], 3, metric=metric), "query_id")
    b = tidy(nearest_group_join(queries, points, ["AUTOMOBILE", "BUILDING"], 3, "grouped_curve", metric=metric), "query_id")
    assert a == b and len(a) == 15


def test_join_edges(spark):
    points = table(spark, [("a", 1, 0.1, 0.1), ("b", 1, 0.2, 0.2), ("b", 2, 5.0, -3.0)])
    queries = spark.createDataFrame([(1, 0.0, 0.0), (2, 9.0, 9.0), (3, None, 1.0), (4, float("nan"), 1.0)], "query_id bigint, x double, y double")
    for method in ("relational", "per_query", "grouped_best_first", "grouped_curve"):
        rows = tidy(nearest_group_join(queries, points, ["a", "b"], 5, method), "query_id")
        assert [r[:4] for r in rows] == [(1, 1, 1, 1), (1, 2, 1, 2), (2, 1, 1, 1), (2, 2, 1, 2)]
    assert nearest_group_join(queries.limit(0), points, ["a", "b"], 5).count() == 0
    same = nearest_group_join(queries.where("query_id < 3"), table(spark, [("a", i, 0.5, 0.5) for i in range(4)]), ["a", "a"], 3, distinct_members=True)
    assert [r[2:4] for r in tidy(same, "query_id")] == [(0, 1), (0, 2), (0, 3)] * 2


def test_cells(spark):
    queries = V.md5_queries(spark, 50)
    for rows, most in ((join.cells(queries, 7), 7), (join.cells_by_limits(queries, 0.02, 5), 5)):
        pdf = rows.toPandas()
        assert len(pdf) == 50 and pdf.groupby("cell_id").size().max() <= most
    area = pdf.groupby("cell_id").agg(a=("x", "min"), b=("x", "max"), c=("y", "min"), d=("y", "max"))
    assert ((area.b - area.a) * (area.d - area.c) <= 0.02 + 1e-12).all()


def test_column_bounds_equal_kernels(spark):
    rng = np.random.default_rng(1)
    rows = [(*rng.random(2).tolist(), *np.r_[a := rng.random(2), a + rng.random(2)].tolist(), *np.r_[b := rng.random(2), b + rng.random(2)].tolist()) for _ in range(40)]
    df = spark.createDataFrame(rows, "x double, y double, a double, b double, c double, d double, e double, f double, g double, h double")
    one, two = tuple(F.col(c) for c in "abcd"), tuple(F.col(c) for c in "efgh")
    q = (F.col("x"), F.col("y"))
    got = df.select(bounds.floor_point(q, [one, two]), bounds.floor_point(q, [one, two], mode="tight"), bounds.floor_cell(one, [one, two]), bounds.ceiling_point(q, [one, two]), bounds.partial(q, [two], [one])).collect()
    for r, g in zip(rows, got, strict=True):
        boxes, at = [np.array(r[2:6]), np.array(r[6:])], np.array([*r[:2], *r[:2]])
        assert np.allclose(g[:3], [kernels.floor_of(at, boxes), kernels.floor_of(at, boxes, tight=True), kernels.floor_of(boxes[0], boxes)])
        assert g[3] >= g[1] and math.isclose(g[4], g[0])


def test_curve_columns_equal_numpy(spark):
    pdf = V.customer_points(spark, SF).select("x", "y", *[curves.hilbert(F.col("x"), F.col("y"), o).alias(f"h{o}") for o in (1, 5, 16, 31)], curves.zorder(F.col("x"), F.col("y"), 16).alias("z")).toPandas()
    for o in (1, 5, 16, 31):
        assert (pdf[f"h{o}"].to_numpy() == curves.hilbert_number(pdf.x.to_numpy(), pdf.y.to_numpy(), o)).all()
    assert (pdf.z.to_numpy() == curves.zorder_number(pdf.x.to_numpy(), pdf.y.to_numpy(), 16)).all()
    assert curves.pick_order(V.customer_points(spark, SF)) in (8, 12, 16)


@pytest.mark.parametrize(("pack", "cap", "curve"), [(build.pack_curve, 10, True), (build.pack_tiles, 15, False), (build.pack_curve, 3, True)])
def test_index_invariants(spark, pack, cap, curve):
    indexed = search.kept_table(pack(V.order_points(spark, SF), cap))
    directory = build.leaf_directory(indexed)
    assert {r["violations"] for r in build.check(indexed, build.levels(directory, 4), cap, curve).collect()} == {0}
    assert indexed.count() == V.order_points(spark, SF).count()


def test_index_store_append_and_source(spark, tmp_path):
    points = V.order_points(spark, SF)
    indexed = search.kept_table(build.pack_curve(points.where("object_id % 3 <> 0"), 10))
    grown = build.append(indexed, points.where("object_id % 3 = 0"), 10)
    keys = ["source", "object_id", "leaf_id"]
    whole = build.pack_curve(points, 10)
    assert sorted(map(tuple, grown.select(*keys).collect())) == sorted(map(tuple, whole.select(*keys).collect()))
    path = str(tmp_path / "index")
    store.save(whole, path)
    assert store.load(spark, path, ["2-HIGH"]).count() == points.where("source = '2-HIGH'").count()
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(files.IndexSource)
    read = spark.read.format("nearest_groups_index").load(path)
    assert read.where("source = '2-HIGH'").count() == points.where("source = '2-HIGH'").count()
    assert spark.read.format("nearest_groups_index").load(path).count() == points.count()
    store.save(whole, str(tmp_path / "hashed"), buckets=3)
    assert store.load(spark, str(tmp_path / "hashed")).count() == points.count()


def test_read_points(spark, tmp_path):
    path = str(tmp_path / "places.csv")
    spark.createDataFrame([("cafe", 1, 13.4, 52.5), ("cafe", 2, 13.5, 52.4), ("inn", 3, None, 52.0)], "kind string, n bigint, lon double, lat double").write.option("header", "true").csv(path)
    got = files.read_points(spark, path, "csv", "kind", "n", "lon", "lat")
    assert got.count() == 2 and got.columns == ["source", "object_id", "x", "y"]
    assert {r["rule"]: r["violations"] for r in V.validate_points(spark.createDataFrame([("a", 1, None, 1.0), (None, 1, 1.0, float("nan"))], V.POINTS)).collect()} == {"null source or id": 1, "null coordinate": 1, "not a number": 1}
    with pytest.raises(TypeError):
        V.validate_points(spark.range(1))
    scaled = V.normalised(got.select("x", "y"), "x", "y").agg(F.min("x"), F.max("x")).first()
    assert scaled[0] == 0 and 0.99 < scaled[1] < 1


def test_keyword_trees_agree(spark):
    posted = V.postings(V.read(spark, SF, "documents"))
    words = ["that", "with", "this"]
    a = tidy(nearest_groups(posted, (0.3, 0.3), words, 5, "keyword_tree", node_cap=20))
    b = tidy(nearest_groups(V.keyword_points(posted, words), (0.3, 0.3), words, 5))
    assert a == b
    vocab = keyword_tree.vocabulary(posted, 30)
    terms = keyword_tree.pack(posted, vocab, 50, annotate="terms").select(F.explode("terms").alias("w")).groupBy("w").count()
    assert terms.count() == vocab.count()



def test_cost_model_at_both_ends(spark):
    """Whatever the size, the candidate estimate runs from 1 to 4^m between the printed ends."""
    got = registry.queries()["cost_model_sweep"](spark, SF).collect()
    assert all(math.isclose(r["cpu"], 1.0 if r["bound"] == "low" else 4.0 ** r["m"], rel_tol=1e-9) for r in got)
    ends = spark.range(1).select(*cost.cutoff_range(F.lit(101.0), "triangle")).first()
    assert math.isclose(ends[1], 3 * ends[0])
    assert cost.pruning_ratio(10, [10, 10]) == 0.9
    cells = spark.createDataFrame([(1, 0.0, 0.0, 0.1, 0.1, 4, 0.05)], "cell_id int, x_lo double, y_lo double, x_hi double, y_hi double, n_queries int, cutoff double")
    sent = cost.replication(cells, spark.createDataFrame([(1, 1000), (2, 500)], "pos int, n int")).first()[0]
    assert math.isclose(sent, 1500 * min(0.04, 4 * math.pi * 0.0025))


def test_counters_and_recall(spark):
    points = V.customer_points(spark, SF)
    names = ["AUTOMOBILE", "BUILDING", "FURNITURE"]
    rows, counted = nearest_groups(points, (0.5, 0.5), names, 5, "best_first", counters=True, everything=True, leaf_cap=2, fanout=3)
    count = {r["name"]: r["value"] for r in counted.collect()}
    assert count["internal_sets"] > 0 and count["leaf_sets"] > 0
    exact = nearest_groups(points, (0.5, 0.5), names, 5, "exhaustive")
    assert cost.recall(rows, exact, ["id_1", "id_2", "id_3"]).first()["recall"] == 1.0
    assert math.isclose(cost.distance_ratio(rows, exact).first()[0], 1.0)
    with pytest.raises(ValueError):
        nearest_groups(points, (0.5, 0.5), names, 5, counters=True)


def test_plans(spark):
    """The relational search has no nested loops, prunes sources at the scan and limits before it shuffles."""
    points = V.order_points(spark, SF)
    text = nearest_groups(points, (0.5, 0.5), ["1-URGENT", "2-HIGH"], 10)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text
    assert "PushedFilters" in text and "o_orderpriority" in text and "o_comment" not in text
    joined = nearest_group_join(V.supplier_queries(spark, SF), V.customer_points(spark, SF), ["AUTOMOBILE", "BUILDING"], 3)
    plan = joined._jdf.queryExecution().toString()
    assert "WindowGroupLimit" in plan and "CartesianProduct" not in plan and "Python" not in plan


def test_great_circle_and_chord(spark):
    one = spark.range(1)
    d = one.select(metrics.great_circle(F.lit(0.0), F.lit(0.0), F.lit(90.0), F.lit(0.0))).first()[0]
    assert math.isclose(d, metrics.EARTH_RADIUS_KM * math.pi / 2, rel_tol=1e-9)
    x, y, z = one.select(*metrics.chord(F.lit(30.0), F.lit(60.0))).first()
    assert math.isclose(x * x + y * y + z * z, 1.0)
    a = one.select(metrics.angular(F.array(F.lit(1.0), F.lit(0.0)), F.array(F.lit(0.0), F.lit(2.0)))).first()[0]
    assert math.isclose(a, math.pi / 2)
    members = F.array(*[F.struct(F.lit(float(x)).alias("x"), F.lit(float(y)).alias("y")) for x, y in ((1, 0), (0, 2), (3, 3))])
    got = one.select(measures.group_distance(members, F.lit(0.0), F.lit(0.0))).first()[0]
    assert math.isclose(got, math.sqrt(13) + 1)


def test_sql_surface(spark):
    from nearest_groups import sql

    sql.register(spark)
    V.customer_points(spark, SF).createOrReplaceTempView("points")
    names = ["AUTOMOBILE", "BUILDING"]
    got = spark.sql(f"SELECT * FROM nearest_groups_tvf(TABLE(points) WITH SINGLE PARTITION, 0.5D, 0.5D, 4, '{','.join(names)}')")
    assert tidy(got) == tidy(nearest_groups(V.customer_points(spark, SF), (0.5, 0.5), names, 4))
    assert spark.sql("SELECT group_distance_2(0D, 0D, 1D, 0D, 0D, 2D)").first()[0] == math.sqrt(5) + 1


@pytest.mark.parametrize(("m", "distinct"), [(2, False), (2, True), (3, False)])
def test_led_groups_equal_exhaustive(spark, m, distinct):
    """Queries far outside and inside, tied positions, an outlier near the far query."""
    from nearest_groups.operators.common import compose, ranked_groups

    r = np.random.default_rng(m)
    rows = [(s, i, round(float(x), 1), round(float(y), 1)) for s in "abc"[:m] for i, (x, y) in enumerate(r.random((25, 2)))] + [("a", 99, 4.0, 4.0)]
    points = table(spark, rows)
    names = ["a", "a", "b"][:m] if distinct else list("abc"[:m])
    for q in ((0.5, 0.5), (5.0, 5.0)):
        got = tidy(join.relational(spark.createDataFrame([(1, *q)], "query_id bigint, x double, y double"), points, names, 7, distinct_members=distinct))
        assert got == tidy(nearest_groups(points, q, names, 7, "exhaustive", distinct_members=distinct))


def test_stored_index_reads_by_ranges(spark, tmp_path):
    """The search over a stored index pushes ranges of x and y and the source into the scan."""
    from nearest_groups.operators.common import positions

    points = V.customer_points(spark, SF)
    store.build(points, str(tmp_path / "i"), 4)
    near = search.within(positions(store.load(spark, str(tmp_path / "i/points"), ["BUILDING"]), ["BUILDING"]), (0.5, 0.5), 0.1, metrics.L2)
    plan = near._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(x," in plan and "LessThanOrEqual(y," in plan and "PartitionFilters: [" in plan and "BUILDING" in plan
    for method in ("relational", "best_first", "curve"):
        rows, counted = search.stored(spark, str(tmp_path / "i"), (0.3, 0.6), ["BUILDING", "AUTOMOBILE"], 4, method, leaf_cap=4)
        assert tidy(rows) == tidy(nearest_groups(points, (0.3, 0.6), ["BUILDING", "AUTOMOBILE"], 4, "exhaustive"))
        assert counted.where("name = 'leaves_active'").first()["value"] > 0
    assert tidy(search.stored(spark, str(tmp_path / "i"), (0.3, 0.6), ["BUILDING", "none"], 4, "curve")[0]) == []
