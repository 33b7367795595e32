"""The ground truth by blocks against the plain product, and where the product is too large to walk through."""

import pytest

from nearest_groups.functions.measures import DEFAULT, Measure
from nearest_groups.functions.metrics import L2
from nearest_groups.operators import search
from nearest_groups.sources import views as V

SF = "/root/testdata/sf0.01"


def _rows(df):
    return [tuple(round(v, 9) if isinstance(v, float) else v for v in r) for r in df.collect()]


@pytest.mark.parametrize(("sources", "measure", "distinct"), [(["1-URGENT", "2-HIGH"], DEFAULT, False), (["1-URGENT", "1-URGENT"], DEFAULT, True), (["1-URGENT", "2-HIGH"], Measure("max", "avg", "max"), False)])
def test_blocks_equal_the_product(spark, monkeypatch, sources, measure, distinct):
    points = V.order_points(spark, "/root/testdata/sf0.001")
    want = _rows(search.exhaustive(points, (0.3, 0.2), sources, 7, measure, L2, distinct))
    monkeypatch.setattr(search, "MAX_PRODUCT", 200)
    monkeypatch.setattr(search, "MAX_BLOCKS", 400)
    assert len(want) == 7 and _rows(search.exhaustive(points, (0.3, 0.2), sources, 7, measure, L2, distinct)) == want


def test_most_combinations_are_ruled_out_by_blocks(spark, monkeypatch):
    from nearest_groups.operators.common import positions

    monkeypatch.setattr(search, "MAX_PRODUCT", 100_000)
    rows = search._in_blocks(positions(V.order_points(spark, SF), ["1-URGENT", "2-HIGH"]), (0.5, 0.5), 2, 10, DEFAULT, L2, False)
    sizes = [r["count"] for r in rows.groupBy("pos").count().collect()]
    assert len(sizes) == 2 and sizes[0] * sizes[1] <= 100_000


def test_a_long_block_around_the_query_keeps_few_others(spark, monkeypatch):
    """Blocks that run along the curve past points that went before can reach far; 1 158 rows were left where only the nearer block counted."""
    from nearest_groups.operators.common import positions

    monkeypatch.setattr(search, "MAX_PRODUCT", 200_000)
    rows = search._in_blocks(positions(V.order_points(spark, "/root/testdata/sf0.1"), ["1-URGENT", "2-HIGH"]), (0.5, 0.5), 2, 10, DEFAULT, L2, False)
    sizes = [r["count"] for r in rows.groupBy("pos").count().collect()]
    assert len(sizes) == 2 and sum(sizes) < 500


@pytest.mark.parametrize("order", [*range(1, 18), 23, 31])
def test_curve_keys_by_tables(spark, order):
    """The keys equal their numpy twins at every order, and no lambda is left that Spark would interpret row by row."""
    import numpy as np
    from pyspark.sql import functions as F

    from nearest_groups.functions import curves
    from nearest_groups.operators.common import positions

    r = np.random.default_rng(order)
    places = [*r.random((500, 2)).tolist(), [0.0, 1.0], [1.0, 0.0], [-3.0, 7.0], [0.999999999, 1e-12]]
    points = spark.createDataFrame([("a", i, x, y) for i, (x, y) in enumerate(places)], "source string, object_id bigint, x double, y double").coalesce(1)
    keyed = positions(points, ["a", "b", "a"]).select("pos", "object_id", "x", "y", *[f(F.col("x"), F.col("y"), order).alias(n) for n, f in (("h", curves.hilbert), ("z", curves.zorder))])
    assert "lambda" not in keyed._jdf.queryExecution().optimizedPlan().toString()
    got = sorted(keyed.collect())
    assert [x["pos"] for x in got] == [1] * 504 + [3] * 504
    for name, twin in (("h", curves.hilbert_number), ("z", curves.zorder_number)):
        want = twin(np.array([p[0] for p in places]), np.array([p[1] for p in places]), order).tolist()
        assert [x[name] for x in got] == want * 2
