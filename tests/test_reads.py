"""Queries that work on a given table: which file they read, and that their rows follow it."""

import pytest

from nearest_groups import registry
from workloads import results

SF = "/root/testdata/sf0.001"
TABLES = {"cost_model_sweep": "orders", "model_growth": "orders", "partial_bound_trap": "supplier", "w13_results": "supplier", "w15_results": "customer", "w16_results": "supplier", "w17_results": "supplier"}


@pytest.mark.parametrize("name", TABLES)
def test_reads_its_table(spark, name):
    got = (registry.queries() | results.queries())[name](spark, SF)
    assert any(f"{TABLES[name]}.parquet" in f for f in got.inputFiles())


@pytest.mark.parametrize("name", ["partial_bound_trap", "w13_results", "w16_results", "w17_results"])
def test_example_around_every_supplier(spark, name):
    got, n = (registry.queries() | results.queries())[name](spark, SF), spark.read.parquet(f"{SF}/supplier.parquet").count()
    assert got.select("query_id").distinct().count() == n
