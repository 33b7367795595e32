import pytest

from workloads import WORKLOADS, run

SF = "/root/testdata/sf0.001"
SMALL = {"w01_capacity": {"n": 1, "caps": (5, 15)}, "w03_keywords_m": {"n": 1, "ms": (2,)}, "w08_cell_capacity": {"caps": (1, 8)}, "w10_query_count": {"counts": (10,)}, "w11_join_k_m": {"ks": (3,), "ms": (2,)}, "w09_cell_capacity_dense": {"caps": (8,)}, "w12_keyword_joins": {"which": ("t3",)}, "w14_model": {"ms": (2, 3), "n": 5}}


@pytest.mark.parametrize("name", sorted(WORKLOADS))
def test_workload_runs(spark, name):
    rows = run(name, spark, SF, **SMALL.get(name, {})).collect()
    assert rows and all(r["value"] >= 0 for r in rows)


def test_shared_tree_costs_more(spark):
    rows = run("w03_keywords_m", spark, SF, n=2, ms=(2,)).collect()
    groups = {r["method"]: r["value"] for r in rows if r["measure"] == "groups_evaluated"}
    assert groups["keyword_tree"] > 5 * groups["curve"]


def test_two_trades_workload(spark):
    got = {(r["method"], r["params"], r["measure"]): r["value"] for r in run("w15_two_trades", spark, SF).collect()}
    assert got["relational", "pair", "shop"] == got["relational", "pair", "diner"] == 1 and got["knn", "shop", "nearest"] == 0


@pytest.mark.parametrize("name", ["w02_results", "w03_results", "w05_results", "w07_results", "w13_results", "w14_results", "w15_results", "w16_results", "w17_results", "w18_results"])
def test_results_against_sql(spark, name):
    import duckdb

    from nearest_groups import registry
    from workloads import results

    con = duckdb.connect()
    for t in ("customer", "supplier", "part", "orders", "lineitem", "events", "documents"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    got = results.queries()[name](spark, SF)
    cols = sorted(got.columns)
    clean = lambda v: round(v, 8) if isinstance(v, float) else v
    want = con.execute(results.oracle_sql(registry.oracle_sql()["leaf_directory_curve"])[name])
    at = [[c[0] for c in want.description].index(c) for c in cols]
    assert sorted(repr([clean(r[c]) for c in cols]) for r in got.collect()) == sorted(repr([clean(r[i]) for i in at]) for r in want.fetchall())
