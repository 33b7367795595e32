"""Pairs from each point's nearest partners, against brute force; and boards that ask only whether an offer is near."""

import math
import random

import pytest
from pyspark.sql import functions as F

from nearest_groups.operators import join
from nearest_groups.streaming import offers as S


def _brute(queries, points, k):
    out = []
    one, two = ([p for p in points if p[0] == s] for s in "ab")
    for q, x, y in queries:
        groups = []
        for _, i, ax, ay in one:
            for _, j, bx, by in two:
                spread, reach = math.sqrt((ax - bx) ** 2 + (ay - by) ** 2), min(math.sqrt((x - ax) ** 2 + (y - ay) ** 2), math.sqrt((x - bx) ** 2 + (y - by) ** 2))
                groups.append((round(spread + reach, 9), i, j))
        out += [(q, n + 1, i, j, d) for n, (d, i, j) in enumerate(sorted(groups)[:k])]
    return out


@pytest.mark.parametrize("k", [1, 3])
def test_pairs_in_odd_places(spark, k):
    """A crowd, copies of a place, ids that stand in several places, rounding apart, queries far outside."""
    pick = random.Random(5)
    points = [(s, i, 0.5 + pick.random() / 50, 0.5 + pick.random() / 50) for s in "ab" for i in range(40)] + [(s, 100 + i, pick.random(), pick.random()) for s in "ab" for i in range(30)]
    points += [(s, 200 + i, 0.25, 0.75) for s in "ab" for i in range(9, 0, -1)] + [("a", 1, 0.9, 0.1), ("b", 1, 0.9, 0.1), ("b", 300, 0.9 + 4e-10, 0.1), ("b", 0, 0.9 + 9e-10, 0.1)]
    queries = [(i, pick.random(), pick.random()) for i in range(25)] + [(50, 0.25, 0.75), (51, 9.0, -4.0), (52, 0.5, 0.5), (53, 0.9, 0.1)]
    got = join.relational(spark.createDataFrame(queries, "query_id bigint, x double, y double"), spark.createDataFrame(points, "source string, object_id bigint, x double, y double"), ["a", "b"], k)
    assert sorted((r["query_id"], r["rank"], r["id_1"], r["id_2"], round(r["dist"], 9)) for r in got.collect()) == sorted(_brute(queries, points, k))


def test_fewer_pairs_than_asked_for(spark):
    queries = spark.createDataFrame([(1, 0.1, 0.1), (2, 5.0, 5.0)], "query_id bigint, x double, y double")
    points = [("a", 1, 0.2, 0.2), ("b", 2, 0.3, 0.3), ("b", 3, 0.4, 0.4)]
    frame = lambda rows: spark.createDataFrame(rows, "source string, object_id bigint, x double, y double")
    got = join.relational(queries, frame(points), ["a", "b"], 5).collect()
    assert sorted((r["query_id"], r["id_1"], r["id_2"]) for r in got) == [(1, 1, 2), (1, 1, 3), (2, 1, 2), (2, 1, 3)]
    assert join.relational(queries, frame(points[:1]), ["a", "b"], 5).count() == 0


def test_many_points_behind_an_outlier_make_few_rows(spark, monkeypatch):
    """500 queries far from a crowd of 40 000: all of it stood in their candidates once the crowd's pairs were wider than its edge."""
    crowd = spark.range(40_000).select(F.when(F.col("id") % 2 == 0, "a").otherwise("b").alias("source"), F.col("id").alias("object_id"), (F.rand(3) / 100 + 0.9).alias("x"), (F.rand(4) / 100).alias("y"))
    queries = spark.range(500).select(F.col("id").alias("query_id"), (F.rand(5) / 10).alias("x"), F.rand(6).alias("y"))
    sizes, keep = [], join.kept_table
    monkeypatch.setattr(join, "kept_table", lambda df: sizes.append((out := keep(df)).count()) or out)
    assert join.relational(queries, crowd, ["a", "b"], 2).count() == 1_000
    assert max(sizes) <= 100_000


def test_board_tells_whether_an_offer_is_near(spark, monkeypatch):
    """Subscribers within whose cutoff thousands of offers lie are found without a row for each offer."""
    queries = join.kept_table(spark.range(300).select(F.col("id").alias("query_id"), F.rand(1000).alias("x"), F.rand(2000).alias("y"), F.when(F.col("id") % 3 == 0, 1e-7).otherwise(0.9).alias("cutoff")))
    rows = join.kept_table(spark.range(20_000).select(F.lit(1).alias("pos"), F.col("id").alias("object_id"), F.rand(7).alias("x"), F.rand(8).alias("y")))
    board, met, find = S.Board(queries.select("query_id", "x", "y"), ["a", "b"], 2), [], join.candidates
    monkeypatch.setattr(join, "candidates", lambda *a, **k: met.append((out := find(*a, **k)).count()) or out)
    got = {r["query_id"] for r in board._reached(queries, rows).collect()}
    assert got == {i for i in range(300) if i % 3} and sum(met) < 1_000
