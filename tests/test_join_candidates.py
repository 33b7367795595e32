"""Joins of queries far from a crowd: what they keep, and what stays on disk."""

import math
import os

from pyspark.sql import functions as F

from nearest_groups.api import nearest_group_join
from nearest_groups.operators import join
from nearest_groups.operators.common import positions
from nearest_groups.session import kept_table, released
from nearest_groups.sources import views as V

SF = "/root/testdata/sf0.01"
SOURCES = ["view", "purchase"]


def brute(points, queries, k):
    """query_id -> k-th distance, by all pairs."""
    own = [[(r["x"], r["y"]) for r in points if r["pos"] == i] for i in (1, 2)]
    spreads = [(math.dist(a, b), a, b) for a in own[0] for b in own[1]]
    return {q["query_id"]: sorted(s + min(math.dist(a, (q["x"], q["y"])), math.dist(b, (q["x"], q["y"]))) for s, a, b in spreads)[k - 1] for q in queries}


def test_boxes_prove_cutoffs_near_the_kth_distance(spark):
    """Far queries used to take the whole crowd for candidates; cutoffs stay upper bounds."""
    rows = positions(V.event_points(spark, SF), SOURCES).where("object_id % 10 = 0").cache()
    queries = V.supplier_queries(spark, SF).limit(20).cache()
    bounded = join.cutoffs(queries, rows, 2, 3)
    samples, best = ({r["query_id"]: r["cutoff"] for r in df.collect()} for df in (bounded, join.narrowed(bounded, rows, 2, 3)))
    want = brute(rows.collect(), queries.collect(), 3)
    assert len(best) == 20 and all(want[q] - 1e-9 <= best[q] <= samples[q] for q in want)
    assert sum(best.values()) < sum(samples.values())


def test_far_queries_keep_few_candidates(spark):
    rows = positions(V.event_points(spark, SF), SOURCES)
    bounded = join.cutoffs(join.checked_queries(V.supplier_queries(spark, SF)), rows, 2, 3)
    assert join.candidates(join.narrowed(bounded, rows, 2, 3), rows, 2).count() < 15_000  # 61 492 by the samples alone


def test_queries_of_fewer_groups_than_k_stay_without_cutoff(spark):
    rows = spark.createDataFrame([(1, 1, 0.1, 0.1), (1, 2, 0.9, 0.9), (2, 1, 0.2, 0.1)], "pos int, object_id bigint, x double, y double")
    queries = V.supplier_queries(spark, SF).limit(3)
    for k, rest in ((2, 0), (3, 3)):
        assert join.narrowed(queries.withColumn("cutoff", F.lit(join.TOP)), rows, 2, k).where(F.col("cutoff") >= join.TOP).count() == rest
    same = spark.createDataFrame([(p, 1, 0.1, 0.1) for p in (1, 2)], rows.schema)
    assert join.narrowed(queries.withColumn("cutoff", F.lit(join.TOP)), same, 2, 1, distinct=True).where(F.col("cutoff") < join.TOP).count() == 0


def test_released_tables_go_and_spared_ones_stay(spark):
    path = lambda t: t.kept_path.removeprefix("file://")
    with released() as spared:
        lost, kept = kept_table(spark.range(3)), spared(kept_table(spark.range(4)))
        joined = spared(kept_table(nearest_group_join(V.supplier_queries(spark, SF).limit(2), V.event_points(spark, SF), SOURCES, 2)))
    assert not os.path.exists(path(lost)) and kept.count() == 4 and joined.count() == 4
