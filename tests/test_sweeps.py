"""Sweeps of the experiments over sources that no single task may hold."""

from pyspark.sql import functions as F

from nearest_groups.operators import search
from nearest_groups.sources import views as V
from workloads import results


def test_sweep_of_sources_over_the_kernels_limit(spark):
    """2.5 million points on a lattice: all configurations give the groups of the two places around the query."""
    n = 1_250
    rows = spark.range(2 * n * n).select(F.when(F.col("id") % 2 == 0, "a").otherwise("b").alias("source"), F.floor(F.col("id") / 2).alias("object_id"))
    points = rows.select("source", "object_id", (F.col("object_id") % n / float(n)).alias("x"), (F.floor(F.col("object_id") / n) / float(n)).alias("y"))
    assert 2 * n * n > search.MAX_KERNEL_POINTS
    configs = [{"params": f"leaf={c},k={k}", "method": m, "sources": ["a", "b"], "k": k, "leaf": c, "inner": c} for m in ("best_first", "curve") for c in (5, 25) for k in (1, 3)]
    queries = spark.createDataFrame([(0, 600.1 / n, 700.2 / n), (1, 3.0, -1.0)], "query_id bigint, x double, y double")
    got = results.sweep(points, queries, configs).collect()
    assert len(got) == 2 * (1 + 3) * 4
    best = {(r["query_id"], r["ids"]) for r in got if r["rank"] == 1}
    assert best == {(0, f"{700 * n + 600},{700 * n + 600}"), (1, f"{n - 1},{n - 1}")}
    assert {tuple(r)[2:] for r in got if "k=3" in r["params"] and r["rank"] > 1} >= {tuple(r)[2:] for r in got if r["params"] == "leaf=5,k=3" and r["method"] == "curve" and r["rank"] > 1}


def test_sweep_reads_reachable_points_only(spark):
    sf = "/root/testdata/sf0.01"
    near = results.reachable(V.order_points(spark, sf), V.md5_queries(spark, 2), ["1-URGENT", "2-HIGH"], 10)
    assert near.groupBy("query_id").count().agg(F.max("count")).first()[0] < 1_000


def test_sweep_without_groups(spark):
    """A source without points, and fewer groups than k."""
    points = spark.createDataFrame([("a", 1, 0.1, 0.1), ("a", 2, 0.9, 0.9), ("b", 1, 0.2, 0.1)], V.POINTS)
    config = lambda *sources: {"params": ",".join(sources), "method": "curve", "sources": list(sources), "k": 5}
    got = results.sweep(points, V.md5_queries(spark, 1), [config("a", "b"), config("a", "c")]).collect()
    assert [(r["params"], r["rank"]) for r in sorted(got, key=lambda r: r["rank"])] == [("a,b", 1), ("a,b", 2)]
