"""Queries over products of tables on inputs whose products no plan can walk through, and against brute force on small ones."""

import math

import pytest
from pyspark.sql import functions as F

from nearest_groups import more_queries, registry
from nearest_groups.functions import bounds
from nearest_groups.functions.metrics import L1, L2
from nearest_groups.operators import relations

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def wide(spark, tmp_path_factory):
    """40 000 customers of two segments and 25 nations, 2 000 suppliers."""
    folder = str(tmp_path_factory.mktemp("wide"))
    rows = spark.range(40_000)
    rows.select(F.col("id").alias("c_custkey"), F.when(F.col("id") % 2 == 0, "AUTOMOBILE").otherwise("BUILDING").alias("c_mktsegment"), (F.floor(F.col("id") / 2) % 25).cast("int").alias("c_nationkey")).write.parquet(f"{folder}/customer.parquet")
    spark.range(2_000).select(F.col("id").alias("s_suppkey"), (F.col("id") % 25).cast("int").alias("s_nationkey")).write.parquet(f"{folder}/supplier.parquet")
    return folder


def _places(spark, segment):
    from nearest_groups.sources import views as V

    rows = V.read(spark, SF, "customer").where(F.col("c_mktsegment") == segment)
    return [(r[0], r[1], r[2]) for r in rows.select("c_nationkey", V.hashed(F.col("c_custkey"), 0), V.hashed(F.col("c_custkey"), 1)).collect()]


def _boxes(places):
    return {p: (min(xs), min(ys), max(xs), max(ys)) for p in {a[0] for a in places} for xs, ys in [([a[1] for a in places if a[0] == p], [a[2] for a in places if a[0] == p])]}


def _gap(a, b):
    return math.hypot(max(0.0, a[0] - b[2], b[0] - a[2]), max(0.0, a[1] - b[3], b[1] - a[3]))


def _broken(asked, cell_of, one, two, raised):
    """Groups below a floor that is `raised` too high, one by one."""
    cells, first, second = _boxes([(cell_of(q), *q) for q in asked]), _boxes(one), _boxes(two)
    return sum(
        math.dist(a[1:], b[1:]) + min(math.dist(q, a[1:]), math.dist(q, b[1:])) < _gap(first[a[0]], second[b[0]]) + min(_gap(cells[cell_of(q)], first[a[0]]), _gap(cells[cell_of(q)], second[b[0]])) + raised - 1e-12
        for q in asked for a in one for b in two
    )


def test_cell_floor_counts_all_groups(spark, wide):
    got = more_queries.cell_floor_violations(spark, wide).first()
    assert (got["below_floor"], got["groups"]) == (0, 20_000 * 20_000 * 2_000)


def test_cell_floor_tells_a_wrong_floor(spark, monkeypatch):
    from nearest_groups.sources import views as V

    right = bounds.floor_cell
    monkeypatch.setattr(bounds, "floor_cell", lambda *a: right(*a) + 0.2)
    asked = [(r["x"], r["y"]) for r in V.supplier_queries(spark, SF).collect()]
    want = _broken(asked, lambda q: math.floor(q[0] * 5), _places(spark, "AUTOMOBILE"), _places(spark, "BUILDING"), 0.2)
    assert want > 0 and more_queries.cell_floor_violations(spark, SF).first()["below_floor"] == want


def test_floor_counts_all_groups(spark, wide):
    assert tuple(registry.floor_violations(spark, wide).first()) == (0, 0, 20_000 * 20_000)


def test_floor_and_ceiling_tell_wrong_bounds(spark, monkeypatch):
    low, high = bounds.floor_point, bounds.ceiling_point
    monkeypatch.setattr(bounds, "floor_point", lambda *a: low(*a) + 0.2)
    monkeypatch.setattr(bounds, "ceiling_point", lambda *a: high(*a) - 0.2)
    got, one, two = registry.floor_violations(spark, SF).first(), _places(spark, "AUTOMOBILE"), _places(spark, "BUILDING")
    assert got["below_floor"] == _broken([(0.93, 0.07)], lambda q: 0, one, two, 0.2) > 0
    far = lambda a, b: math.hypot(max(abs(a[2] - b[0]), abs(b[2] - a[0])), max(abs(a[3] - b[1]), abs(b[3] - a[1])))
    first, second, q = _boxes(one), _boxes(two), (0.93, 0.07)
    want = sum(
        math.dist(a[1:], b[1:]) + min(math.dist(q, a[1:]), math.dist(q, b[1:])) > far(first[a[0]], second[b[0]]) + min(far((*q, *q), first[a[0]]), far((*q, *q), second[b[0]])) - 0.2 + 1e-12
        for a in one for b in two
    )
    assert got["above_ceiling"] == want > 0


def _nearest(asked, points, k, norm):
    out = []
    for q, x, y, own in asked:
        best = sorted((norm(x - p[2], y - p[3]), p[1]) for p in points if p[0] == own)[:k]
        out += [(q, n + 1, i, round(d, 9)) for n, (d, i) in enumerate(best)]
    return sorted(out)


@pytest.mark.parametrize(("metric", "norm"), [(L2, math.hypot), (L1, lambda a, b: abs(a) + abs(b))])
def test_lateral_nearest_in_odd_places(spark, metric, norm):
    """A tight crowd, copies of one place, few points of a kind, no points of a kind, queries far outside."""
    import random

    pick = random.Random(3)
    points = [("a", i, 0.5 + pick.random() / 1e4, 0.5 + pick.random() / 1e4) for i in range(2_000)] + [("a", 5_000 + i, pick.random(), pick.random()) for i in range(50)]
    points += [("b", i, 0.25, 0.75) for i in range(500)] + [("c", 1, 0.1, 0.1), ("c", 2, 3.0, -2.0)]
    asked = [(i, pick.random(), pick.random(), "abcd"[i % 4]) for i in range(60)] + [(100 + i, 0.5 + pick.random() / 1e4, 0.5, "a") for i in range(20)] + [(200, 50.0, -9.0, "a"), (201, -7.0, 0.5, "b"), (202, 0.25, 0.75, "b")]
    found = relations.lateral_nearest(spark.createDataFrame(asked, "query_id bigint, x double, y double, source string"), spark.createDataFrame(points, "source string, object_id bigint, x double, y double"), "source", 3, metric)
    assert sorted((r["query_id"], r["rank"], r["object_id"], round(r["d"], 9)) for r in found.collect()) == _nearest(asked, points, 3, norm)


def test_lateral_nearest_makes_no_product(spark):
    """200 000 queries and points of one kind, whose product is 4e10."""
    rows = spark.range(200_000).select(F.col("id").alias("query_id"), F.col("id").alias("object_id"), (F.col("id") % 447 / 447.0).alias("x"), (F.floor(F.col("id") / 447) / 447.0).alias("y"), F.lit("a").alias("source"))
    got = relations.lateral_nearest(rows.select("query_id", "x", "y", "source"), rows.select("source", "object_id", "x", "y"), "source", 2)
    assert got.where("rank = 1 and d = 0.0 and object_id = query_id").count() == 200_000
