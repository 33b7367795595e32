"""Searches, bounds and worked examples without Spark."""

import itertools
import math
from collections import Counter

import numpy as np
import pytest

from nearest_groups.functions.curves import hilbert_number, zorder_number
from nearest_groups.functions.measures import DEFAULT, Measure
from nearest_groups.functions.metrics import L1, L2, LINF, lp
from nearest_groups.plans import kernels
from workloads.experiments import demo_trees, w13_expansion_trace, w16_shared_tree, w17_bounds

EVERY_MEASURE = [Measure(c, s, r) for c in ("sum", "max", ("weighted", 0.4, 1.7)) for s in ("max", "sum", "avg", "min") for r in ("min", "max", "sum", "avg")]


def points(seed: int, m: int, n: int, ties: bool = False) -> list[np.ndarray]:
    rng = np.random.default_rng(seed)
    return [np.round(rng.random((n, 2)), 1) if ties else rng.random((n, 2)) for _ in range(m)]


def exact(parts, q, k, measure=DEFAULT, metric=L2):
    best = kernels.Best(q, k, measure, metric)
    best.look([(np.arange(len(p)), p) for p in parts])
    return [r[:2] for r in best.rows]


def value(q, members, measure, metric=L2):
    d = lambda a, b: float(metric.number(np.abs(a[0] - b[0]), np.abs(a[1] - b[1])))
    pairs = [d(a, b) for a, b in itertools.combinations(members, 2)]
    near = [d(q, a) for a in members]
    return float(measure.of(kernels.fold_number(measure.spread, pairs) if pairs else 0.0, kernels.fold_number(measure.reach, near)))


def tiles(parts, cap=4):
    return [kernels.tile_tree(range(len(p)), p[:, 0], p[:, 1], cap, 4) for p in parts]


def along(parts, cap=4, **options):
    return [kernels.curve_tree(range(len(p)), p[:, 0], p[:, 1], cap, 4, **options) for p in parts]


@pytest.mark.parametrize(("m", "n", "cap", "k"), [(1, 50, 4, 3), (2, 120, 4, 10), (2, 60, 2, 1), (3, 40, 4, 5), (3, 30, 1, 5), (4, 14, 2, 5), (2, 3, 4, 20)])
@pytest.mark.parametrize("ties", [False, True])
def test_searches_equal_exhaustive(m, n, cap, k, ties):
    parts = points(m * 7 + n, m, n, ties)
    queries = np.random.default_rng(3).random((3, 2)) * 1.4 - 0.2
    for q in queries:
        want = exact(parts, q, k)
        for options in ({}, {"bootstrap": False}, {"tight": True}):
            assert [r[:2] for r in kernels.best_first(tiles(parts, cap), [q], k, **options)[0][0]] == want
        for options in ({}, {"prune": False}, {"order_by": "floor"}):
            assert [r[:2] for r in kernels.curve_expand(along(parts, cap), [q], k, **options)[0][0]] == want
        assert [r[:2] for r in kernels.curve_expand(along(parts, cap, curve="zorder"), [q], k, curve="zorder")[0][0]] == want
    for rows in (kernels.best_first(tiles(parts, cap), queries, k)[0], kernels.curve_expand(along(parts, cap), queries, k)[0]):
        assert [[r[:2] for r in one] for one in rows] == [exact(parts, q, k) for q in queries]


@pytest.mark.parametrize("measure", EVERY_MEASURE, ids=str)
def test_measures_in_searches(measure):
    parts = points(5, 3, 15)
    for q in ((0.4, 0.6), (1.2, -0.1)):
        want = exact(parts, q, 4, measure)
        assert [r[:2] for r in kernels.best_first(tiles(parts), [q], 4, measure)[0][0]] == want
        assert [r[:2] for r in kernels.curve_expand(along(parts), [q], 4, measure)[0][0]] == want


@pytest.mark.parametrize("metric", [L1, LINF, lp(3)], ids=lambda m: m.name)
def test_metrics_in_searches(metric):
    parts = points(6, 2, 60)
    want = exact(parts, (0.3, 0.3), 6, DEFAULT, metric)
    assert [r[:2] for r in kernels.best_first(tiles(parts), [(0.3, 0.3)], 6, DEFAULT, metric)[0][0]] == want
    assert [r[:2] for r in kernels.curve_expand(along(parts), [(0.3, 0.3)], 6, DEFAULT, metric)[0][0]] == want


@pytest.mark.parametrize("measure", EVERY_MEASURE, ids=str)
def test_floors_and_radius_hold(measure):
    rng = np.random.default_rng(8)
    for m in (1, 2, 3, 4):
        factor = measure.radius_factor(m)
        for _ in range(150):
            low = rng.random((m, 2)) * 2
            boxes = [np.r_[p, p + rng.random(2)] for p in low]
            members = [b[:2] + rng.random(2) * (b[2:] - b[:2]) for b in boxes]
            q = rng.random(2) * 2
            d = value(q, members, measure)
            assert kernels.floor_of(np.r_[q, q], boxes, measure) <= d + 1e-12
            assert kernels.floor_of(np.r_[q, q], boxes, measure, tight=True) <= d + 1e-12
            cell = np.r_[q - rng.random(2), q + rng.random(2)]
            assert kernels.floor_of(cell, boxes, measure) <= d + 1e-12
            assert all(np.hypot(*(q - p)) <= factor * d + 1e-12 for p in members)


def test_partial_bound_trap():
    """A member added later can bring a group nearer; bounding the chosen alone loses it."""
    a, b, c = np.array([[0.0, 0.0]]), np.array([[5.0, 0.0], [12.0, 0.0]]), np.array([[-5.0, 0.0]])
    trees = tiles([a, b, c], 1)
    lost, _ = kernels.best_first(trees, [(0.0, 0.0)], 1, partial_bound="as_printed", seed_cutoff=11.0, bootstrap=False)
    kept, _ = kernels.best_first(trees, [(0.0, 0.0)], 1, partial_bound="completed", seed_cutoff=11.0, bootstrap=False)
    assert lost == [[]] and kept[0][0][:2] == (10.0, (0, 0, 0))


def test_partial_bounds_agree_for_two_sources():
    parts = points(11, 2, 50)
    for q in ((0.1, 0.2), (0.9, 0.4)):
        assert kernels.best_first(tiles(parts, 1), [q], 5, partial_bound="as_printed")[0] == kernels.best_first(tiles(parts, 1), [q], 5)[0]


def test_rank_sums_give_every_set_once():
    lists = [[(0, 10), (1, 11), (1, 12), (3, 13)], [(0, 20), (2, 21)], [(0, 30), (1, 31), (2, 32), (2, 33)]]
    found = [s for total in range(8) for s in kernels.sets_with_rank_sum(lists, total)]
    assert Counter(found) == Counter(itertools.product(*[[leaf for _, leaf in one] for one in lists]))
    rank = {leaf: r for one in lists for r, leaf in one}
    for total in range(8):
        assert all(sum(rank[x] for x in s) == total for s in kernels.sets_with_rank_sum(lists, total))


def test_renumbered_ranks_lose_answers():
    """If pruned lists were renumbered, sets that have not been seen would be taken for seen ones."""
    wrong = 0
    for seed in range(60):
        parts, q = points(seed, 2, 60), (0.5, 0.5)
        trees = along(parts, 2)
        best = kernels.Best(q, 3)
        at = np.r_[q, q]
        key = int(hilbert_number(np.array([q[0]]), np.array([q[1]]))[0])
        look = lambda s: best.look([(t.ids[t.leaf(i)], t.xy[t.leaf(i)]) for t, i in zip(trees, s, strict=True)])  # noqa: B023, E731
        pivot = tuple(kernels.curve_lists(t, key, at, 0.0)[0][1] for t in trees)
        look(pivot)
        radius = best.cutoff
        sides = []
        for t, p in zip(trees, pivot, strict=True):
            near = [leaf for _, leaf in kernels.curve_lists(t, key, at, radius)[1:]]
            sides.append([[x for x in near if x < p], [x for x in near if x > p]])
        step = 1
        while step <= sum(max(map(len, s)) for s in sides):
            lists = [[(0, p), *[(n + 1, x) for side in s for n, x in enumerate(side)]] for p, s in zip(pivot, sides, strict=True)]
            for s in list(kernels.sets_with_rank_sum(lists, step)):
                look(s)
            for i, t in enumerate(trees):
                far = kernels.gaps(at, t.boxes[0]) > best.cutoff
                sides[i] = [[x for n, x in enumerate(side) if n + 1 < step or not far[x]] for side in sides[i]]
            step += 1
        wrong += [r[:2] for r in best.rows] != exact(parts, q, 3)
    assert wrong > 0


def test_expansion_example():
    trees, q = demo_trees()
    assert trees[0].keys.tolist() == [4, 8, 10, 14] and trees[1].keys.tolist() == [3, 7, 11]
    trace: list = []
    rows, count = kernels.curve_expand(trees, [q], 1, order=2, trace=trace)
    assert [(step, sorted(sets)) for step, sets in trace] == [(0, [(1, 1)]), (1, [(1, 0), (2, 1)]), (2, [(2, 0)])]
    assert math.isclose(rows[0][0][-1], 0.1976423538, abs_tol=1e-9) and count["intervals"] == 2
    first = kernels.Best(q, 1)
    first.look([(t.ids[t.leaf(1)], t.xy[t.leaf(1)]) for t in trees])
    assert math.isclose(first.cutoff, 0.2795084972, abs_tol=1e-9)
    assert [r[-1] for r in w13_expansion_trace(None, "")][:3] == [1.0, 2.0, 1.0]


def test_shared_tree_reads_every_leaf():
    assert {r[1]: r[-1] for r in w16_shared_tree(None, "")} == {"keyword_tree": 4.0, "curve": 2.0}


def test_bound_examples():
    got = {r[2]: r[-1] for r in w17_bounds(None, "") if r[1] in ("floor", "cell")}
    assert got == {"three boxes": 3.0, "R1": 5.0, "R2": 0.5, "S1": 0.5, "S2": 6.0}
    assert {r[2]: r[-1] for r in w17_bounds(None, "")}["sets first"] == 2.0


@pytest.mark.parametrize("order", range(1, 7))
def test_hilbert_is_a_path_through_all_cells(order):
    n = 1 << order
    x, y = (a.ravel() for a in np.meshgrid(np.arange(n), np.arange(n)))
    key = hilbert_number((x + 0.5) / n, (y + 0.5) / n, order)
    assert sorted(key.tolist()) == list(range(n * n))
    at = np.argsort(key)
    assert (np.abs(np.diff(x[at])) + np.abs(np.diff(y[at])) == 1).all()
    assert sorted(zorder_number((x + 0.5) / n, (y + 0.5) / n, order).tolist()) == list(range(n * n))


def test_keyword_search_equals_exhaustive():
    rng = np.random.default_rng(2)
    xy = rng.random((150, 2))
    words = [set(rng.choice(5, 2, replace=False).tolist()) for _ in range(150)]
    kt = kernels.keyword_tree(list(range(150)), xy[:, 0], xy[:, 1], words, 10)
    for wanted in ([0], [1, 2], [0, 3, 4]):
        best = kernels.Best((0.4, 0.4), 5)
        best.look([(np.flatnonzero([w in ws for ws in words]), xy[[w in ws for ws in words]]) for w in wanted])
        assert [r[:2] for r in kernels.keyword_search(kt, (0.4, 0.4), wanted, 5)[0]] == [r[:2] for r in best.rows]
    assert kernels.keyword_search(kt, (0.4, 0.4), [9], 5)[0] == []


def test_edges():
    parts = points(1, 2, 20)
    none = [kernels.tile_tree([], [], []), tiles(parts)[0]]
    assert kernels.best_first(none, [(0.5, 0.5)], 3)[0] == [[]]
    assert kernels.curve_expand([kernels.curve_tree([], [], []), along(parts)[0]], [(0.5, 0.5)], 3)[0] == [[]]
    with pytest.raises(ValueError):
        kernels.Best((0, 0), 0)
    same = [np.zeros((9, 2)), np.zeros((9, 2))]
    assert [r[:2] for r in kernels.best_first(tiles(same, 2), [(0.0, 0.0)], 4)[0][0]] == exact(same, (0.0, 0.0), 4)
    with pytest.raises(ValueError):
        Measure("sum", "median", "min")
    _, count = kernels.best_first(tiles(points(1, 3, 60), 1), [(0.5, 0.5)], 3, max_sets=5, on_budget="best_effort")
    assert count["budget_hit"] == 1
    for limits in ({"max_sets": 5}, {"max_candidates": 1}):
        with pytest.raises(kernels.BudgetExceeded):
            kernels.best_first(tiles(points(1, 3, 60), 1), [(0.5, 0.5)], 3, **limits)


def test_growth_in_sources():
    """Candidates grow by factors with each source, leaves by about as many."""
    groups, leaves = [], []
    for m in (1, 2, 3):
        total = [kernels.curve_expand(along(points(40 + i, m, 300), 10), [(0.5, 0.5)], 10)[1] for i in range(5)]
        groups.append(sum(c["groups_evaluated"] for c in total))
        leaves.append(sum(c["leaves_read"] for c in total))
    assert groups[1] / groups[0] > leaves[1] / leaves[0] and groups[2] / groups[1] > 2 * leaves[2] / leaves[1]
