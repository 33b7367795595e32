"""Sequential searches over packed trees in memory, with counters. No Spark in here.

A tree is its points in packed order; a leaf is a run of `leaf_cap` points, an inner node a run of `fanout` nodes
of the level below. Node sets hold one node a source. Floors are bounds from boxes; the cutoff is the k-th best
distance so far, and only sets whose floor exceeds it (by more than rounding) are dropped, so ties survive and
the order (distance to 9 digits, then ids in source order) decides them.
"""

from __future__ import annotations

import heapq
import itertools
import math
from collections import Counter
from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np

from nearest_groups.functions.curves import hilbert_number, zorder_number
from nearest_groups.functions.measures import DEFAULT, Measure, fold_number
from nearest_groups.functions.metrics import L2, Metric

SLACK = 1e-9
DIGITS = 9


class BudgetExceeded(RuntimeError):
    """A search met its limit of node sets or candidates before its answer was sure."""


@dataclass
class Tree:
    """Packed tree of one source: points, and for each level boxes [n, 4]; level 0 are leaves."""

    ids: np.ndarray
    xy: np.ndarray
    leaf_cap: int
    fanout: int
    boxes: list[np.ndarray] = field(default_factory=list)
    keys: np.ndarray | None = None  # curve keys of the leaf boxes' centres

    def __post_init__(self):
        starts = np.arange(0, len(self.ids), self.leaf_cap)
        if len(starts):
            level = np.c_[np.minimum.reduceat(self.xy, starts), np.maximum.reduceat(self.xy, starts)]
            self.boxes = [level]
            while len(level) > 1:
                starts = np.arange(0, len(level), self.fanout)
                level = np.c_[np.minimum.reduceat(level[:, :2], starts), np.maximum.reduceat(level[:, 2:], starts)]
                self.boxes.append(level)

    @property
    def height(self) -> int:
        return len(self.boxes)

    def children(self, level: int, i: int) -> range:
        return range(i * self.fanout, min((i + 1) * self.fanout, len(self.boxes[level - 1])))

    def leaf(self, i: int) -> slice:
        return slice(i * self.leaf_cap, min((i + 1) * self.leaf_cap, len(self.ids)))


def tile_tree(ids: Sequence[int], x: Sequence[float], y: Sequence[float], leaf_cap: int = 15, fanout: int = 15) -> Tree:
    """Strips by x, each cut by y."""
    ids, xy = np.asarray(ids, np.int64), np.c_[np.asarray(x, float), np.asarray(y, float)].reshape(-1, 2)
    if len(ids):
        leaves = math.ceil(len(ids) / leaf_cap)
        strips = math.ceil(math.sqrt(leaves))
        per = math.ceil(leaves / strips) * leaf_cap
        by_x = np.lexsort((ids, xy[:, 1], xy[:, 0]))
        order = np.concatenate([part[np.lexsort((ids[part], xy[part, 0], xy[part, 1]))] for part in (by_x[a : a + per] for a in range(0, len(ids), per))])
        ids, xy = ids[order], xy[order]
    return Tree(ids, xy, leaf_cap, fanout)


def curve_tree(ids: Sequence[int], x: Sequence[float], y: Sequence[float], leaf_cap: int = 10, fanout: int = 10, order: int = 16, curve: str = "hilbert") -> Tree:
    """Points in curve order, equal keys by id; keys of the leaves are those of their boxes' centres."""
    number = hilbert_number if curve == "hilbert" else zorder_number
    ids, xy = np.asarray(ids, np.int64), np.c_[np.asarray(x, float), np.asarray(y, float)].reshape(-1, 2)
    place = np.lexsort((ids, number(xy[:, 0], xy[:, 1], order)))
    tree = Tree(ids[place], xy[place], leaf_cap, fanout)
    if tree.height:
        b = tree.boxes[0]
        tree.keys = number((b[:, 0] + b[:, 2]) / 2, (b[:, 1] + b[:, 3]) / 2, order)
    return tree


def gaps(a: np.ndarray, b: np.ndarray, metric: Metric = L2) -> np.ndarray:
    """Least distances between boxes a [..., 4] and b [..., 4]; points are boxes without extent."""
    dx = np.maximum(0, np.maximum(a[..., 0] - b[..., 2], b[..., 0] - a[..., 2]))
    dy = np.maximum(0, np.maximum(a[..., 1] - b[..., 3], b[..., 1] - a[..., 3]))
    return metric.number(dx, dy)


def floor_of(q: np.ndarray, boxes: Sequence[np.ndarray], measure: Measure = DEFAULT, metric: Metric = L2, tight: bool = False) -> float:
    """Bound of a node set for a query box (a point or a cell)."""
    near = [float(gaps(q, b, metric)) for b in boxes]
    pairs = [float(gaps(a, b, metric)) for a, b in itertools.combinations(boxes, 2)]
    low = float(measure.of(fold_number(measure.spread, pairs) if pairs else 0.0, fold_number(measure.reach, near)))
    factor = measure.radius_factor(len(boxes))
    return max(low, max(near) / factor) if tight and factor < math.inf else low


def area_of(boxes: Sequence[np.ndarray]) -> float:
    return float(sum((b[2] - b[0]) * (b[3] - b[1]) for b in boxes))


class Best:
    """The k best groups of one query, in the deterministic order."""

    def __init__(self, q: Sequence[float], k: int, measure: Measure = DEFAULT, metric: Metric = L2):
        if k < 1:
            raise ValueError("k must be at least 1")
        self.q, self.k, self.measure, self.metric = np.asarray(q, float), k, measure, metric
        self.rows: list[tuple] = []

    @property
    def cutoff(self) -> float:
        return self.rows[-1][-1] if len(self.rows) == self.k else math.inf

    def look(self, points: Sequence[tuple[np.ndarray, np.ndarray]]) -> int:
        """Every combination of the given (ids, xy), one member of each; returns how many."""
        m = len(points)
        axis = [tuple(-1 if i == j else 1 for j in range(m)) for i in range(m)]
        near = [self.metric.number(np.abs(xy[:, 0] - self.q[0]), np.abs(xy[:, 1] - self.q[1])).reshape(axis[i]) for i, (_, xy) in enumerate(points)]
        pairs = []
        for (i, (_, a)), (j, (_, b)) in itertools.combinations(enumerate(points), 2):
            d = self.metric.number(np.abs(a[:, None, 0] - b[None, :, 0]), np.abs(a[:, None, 1] - b[None, :, 1]))
            pairs.append(d.reshape(tuple(len(points[n][0]) if n in (i, j) else 1 for n in range(m))))
        shape = tuple(len(ids) for ids, _ in points)
        reach = np.broadcast_to(fold_number(self.measure.reach, near), shape)
        spread = np.broadcast_to(fold_number(self.measure.spread, pairs) if pairs else np.zeros(()), shape)
        total = np.asarray(self.measure.of(spread, reach), float)
        count = total.size
        if not count:
            return 0
        good = np.flatnonzero(total.ravel() <= self.cutoff + SLACK)
        if len(good) > self.k:
            kth = np.partition(total.ravel()[good], self.k - 1)[self.k - 1]
            good = good[total.ravel()[good] <= kth + SLACK]
        if len(good):
            at = np.unravel_index(good, shape)
            rows = [(round(float(total[p]), DIGITS), tuple(int(points[i][0][p[i]]) for i in range(m)), float(spread[p]), float(reach[p]), float(total[p])) for p in zip(*at, strict=True)]
            self.rows = sorted(set(self.rows) | set(rows), key=lambda r: r[:2])[: self.k]
        return count


def child_sets(trees: Sequence[Tree], nodes: tuple, bound, cutoff: float, partial_bound: str = "completed", count: Counter | None = None) -> list[tuple]:
    """Node sets whose inner nodes are replaced by one child each, from the last source to the first.

    A set in the making is dropped when its bound exceeds the cutoff. 'completed' bounds the chosen children together
    with the parents that still stand for the other sources; 'as_printed' looks at the chosen children alone.
    bound: function of a list of boxes.
    """
    m, out = len(trees), []
    parents = [trees[i].boxes[nodes[i][0]][nodes[i][1]] for i in range(m)]

    def choose(i: int, chosen: tuple) -> None:
        if i < 0:
            out.append(chosen)
            return
        level, at = nodes[i]
        options = [(level, at)] if level == 0 else [(level - 1, c) for c in trees[i].children(level, at)]
        for option in options:
            new = (option, *chosen)
            own = [trees[i + j].boxes[n[0]][n[1]] for j, n in enumerate(new)]
            if bound([*parents[:i], *own] if partial_bound == "completed" else own) > cutoff + SLACK:
                if count is not None:
                    count["sets_pruned"] += 1
                continue
            choose(i - 1, new)

    choose(m - 1, ())
    return out


def _leaf_points(trees: Sequence[Tree], leaves: Sequence[int]) -> list[tuple[np.ndarray, np.ndarray]]:
    return [(t.ids[t.leaf(i)], t.xy[t.leaf(i)]) for t, i in zip(trees, leaves, strict=True)]


def _widened(trees: Sequence[Tree], q: np.ndarray, k: int, metric: Metric) -> list[tuple[np.ndarray, np.ndarray]]:
    """The nearest leaf of each tree, more leaves by nearness until their counts multiply to k or all are taken."""
    order = [np.argsort(gaps(np.r_[q, q], t.boxes[0], metric), kind="stable") for t in trees]
    take = [1] * len(trees)
    size = lambda i: sum(len(trees[i].ids[trees[i].leaf(int(j))]) for j in order[i][: take[i]])
    while math.prod(size(i) for i in range(len(trees))) < k:
        more = [i for i in range(len(trees)) if take[i] < len(order[i])]
        if not more:
            break
        take[min(more, key=lambda i: take[i])] += 1
    return [(np.concatenate([t.ids[t.leaf(int(j))] for j in order[i][: take[i]]]), np.concatenate([t.xy[t.leaf(int(j))] for j in order[i][: take[i]]])) for i, t in enumerate(trees)]


def best_first(
    trees: Sequence[Tree], queries: Sequence[Sequence[float]], k: int, measure: Measure = DEFAULT, metric: Metric = L2,
    partial_bound: str = "completed", bootstrap: bool = True, tight: bool = False, seed_cutoff: float = math.inf,
    max_sets: int | None = None, max_candidates: int | None = None, on_budget: str = "raise",
) -> tuple[list[list[tuple]], Counter]:
    """Best-first descent for one query, or for all queries of a cell at once; the k best rows of each, and counters.

    A set waits in a heap by floor, then by total area. The cell's cutoff is the largest of its queries'. The problem is
    hard in the number of sources, so sets popped and groups evaluated can be limited: a search that meets a limit raises
    BudgetExceeded, or with on_budget 'best_effort' stops with what it has and counts budget_hit, for an answer not exact.
    """
    if on_budget not in ("raise", "best_effort"):
        raise ValueError(f"no such on_budget: {on_budget}")
    queries = [np.asarray(q, float) for q in queries]
    best, count = [Best(q, k, measure, metric) for q in queries], Counter()
    if not all(t.height for t in trees) or not queries:
        return [[] for _ in queries], count
    cell = np.r_[np.min(queries, 0), np.max(queries, 0)]
    bound = lambda boxes: floor_of(cell, boxes, measure, metric, tight)
    seeds = []
    for b in best:
        trial = Best(b.q, k, measure, metric)
        if bootstrap:
            count["groups_seeded"] += trial.look(_widened(trees, b.q, k, metric))
            count["nodes_read"] += sum(t.height for t in trees)
        seeds.append(trial)
    cutoff = lambda: min(seed_cutoff, max(min(b.cutoff, s.cutoff) for b, s in zip(best, seeds, strict=True)))
    roots = tuple((t.height - 1, 0) for t in trees)
    boxes_of = lambda nodes: [t.boxes[n[0]][n[1]] for t, n in zip(trees, nodes, strict=True)]
    heap = [(bound(boxes_of(roots)), area_of(boxes_of(roots)), roots)]
    count["sets_pushed"] += 1
    seen_nodes: set = set()
    while heap:
        low, _, nodes = heapq.heappop(heap)
        if low > cutoff() + SLACK:
            break
        count["sets_popped"] += 1
        if (max_sets is not None and count["sets_popped"] > max_sets) or (max_candidates is not None and count["groups_evaluated"] > max_candidates):
            if on_budget == "raise":
                raise BudgetExceeded(f"{count['sets_popped']} node sets and {count['groups_evaluated']} groups without a sure answer")
            count["budget_hit"] = 1
            break
        for i, n in enumerate(nodes):
            if (i, n) not in seen_nodes:
                seen_nodes.add((i, n))
                count["nodes_read"] += 1
                count["leaves_read"] += n[0] == 0
        if all(n[0] == 0 for n in nodes):
            count["leaf_sets"] += 1
            points = _leaf_points(trees, [n[1] for n in nodes])
            for b in best:
                count["groups_evaluated"] += b.look(points)
            continue
        count["internal_sets"] += 1
        for child in child_sets(trees, nodes, bound, cutoff(), partial_bound, count):
            own = boxes_of(child)
            if (f := bound(own)) <= cutoff() + SLACK:
                heapq.heappush(heap, (f, area_of(own), child))
                count["sets_pushed"] += 1
            else:
                count["sets_pruned"] += 1
    return [b.rows for b in best], count


def sets_with_rank_sum(lists: Sequence[Sequence[tuple[int, int]]], total: int) -> Iterator[tuple[int, ...]]:
    """Leaf tuples, one of each list of (rank, leaf), whose ranks add up to total; each combination once.

    The last list must take up the rest; earlier ones stop where the lists after them can't.
    """
    most = [max((r for r, _ in one), default=-1) for one in lists]
    by_rank: list[dict[int, list[int]]] = []
    for one in lists:
        ranks: dict[int, list[int]] = {}
        for r, leaf in one:
            ranks.setdefault(r, []).append(leaf)
        by_rank.append(ranks)

    def take(i: int, left: int) -> Iterator[tuple[int, ...]]:
        if i == len(lists) - 1:
            for leaf in by_rank[i].get(left, ()):
                yield (leaf,)
            return
        rest = sum(most[i + 1 :])
        for r, leaves in sorted(by_rank[i].items()):
            if r <= left <= r + rest:
                for tail in take(i + 1, left - r):
                    for leaf in leaves:
                        yield (leaf, *tail)

    if lists and all(lists):
        yield from take(0, total)


def curve_lists(tree: Tree, key: int, q: np.ndarray, radius: float, metric: Metric = L2) -> list[tuple[int, int]]:
    """(rank, leaf): the pivot has rank 0, the leaves within the radius on each side of it ranks 1, 2, ... by curve distance."""
    away = np.abs(tree.keys - key)
    pivot = int(np.lexsort((np.arange(len(away)), away))[0])
    near = gaps(q, tree.boxes[0], metric) <= radius + SLACK
    out = [(0, pivot)]
    for side in (np.arange(pivot - 1, -1, -1), np.arange(pivot + 1, len(away))):
        active = side[near[side]]
        active = active[np.argsort(away[active], kind="stable")]
        out += [(n + 1, int(leaf)) for n, leaf in enumerate(active)]
    return out


def curve_expand(
    trees: Sequence[Tree], queries: Sequence[Sequence[float]], k: int, measure: Measure = DEFAULT, metric: Metric = L2, order: int = 16,
    curve: str = "hilbert", order_by: str = "interval", prune: bool = True, tight: bool = False, trace: list | None = None,
) -> tuple[list[list[tuple]], Counter]:
    """Expansion along the curve from the leaves nearest to each query, for one query or all of a cell.

    All pivot sets come first; then sets by rank sum 1, 2, ..., those of one sum by floor. Every set is looked at
    once for all queries. Ranks are never renumbered: pruning drops later ranks only, so gaps do no harm.
    order_by 'floor' takes all sets of the active leaves in floor order, the ideal that the curve stands in for.
    """
    queries = [np.asarray(q, float) for q in queries]
    best, count = [Best(q, k, measure, metric) for q in queries], Counter()
    m = len(trees)
    if not all(t.height for t in trees) or not queries:
        return [[] for _ in queries], count
    number = hilbert_number if curve == "hilbert" else zorder_number
    keys = [int(number(np.array([q[0]]), np.array([q[1]]), order)[0]) for q in queries]
    cell = np.r_[np.min(queries, 0), np.max(queries, 0)]
    visited: set[tuple[int, ...]] = set()
    leaves_read: set[tuple[int, int]] = set()
    cutoff = lambda: max(b.cutoff for b in best)

    def visit(leaves: tuple[int, ...]) -> None:
        if leaves in visited:
            return
        visited.add(leaves)
        leaves_read.update(enumerate(leaves))
        count["leaf_sets"] += 1
        points = _leaf_points(trees, leaves)
        for b in best:
            count["groups_evaluated"] += b.look(points)

    def boxes(leaves: tuple[int, ...]) -> list[np.ndarray]:
        return [t.boxes[0][i] for t, i in zip(trees, leaves, strict=True)]

    pivots = [tuple(int(np.lexsort((np.arange(len(t.keys)), np.abs(t.keys - key)))[0]) for t in trees) for key in keys]
    for p in pivots:
        visit(p)
    if trace is not None:
        trace.append((0, [*dict.fromkeys(pivots)]))
    seeds = []
    for b in best:  # fewer than k groups in the pivots: widen by nearness for a first cutoff
        trial = Best(b.q, k, measure, metric)
        if b.cutoff == math.inf:
            count["groups_seeded"] += trial.look(_widened(trees, b.q, k, metric))
        seeds.append(trial)
    limit = lambda: max(min(b.cutoff, s.cutoff) for b, s in zip(best, seeds, strict=True))
    factor = measure.radius_factor(m)
    radius = lambda: limit() * factor if factor < math.inf else math.inf
    if order_by == "floor":
        active = [np.flatnonzero(gaps(cell, t.boxes[0], metric) <= radius() + SLACK).tolist() for t in trees]
        for f, leaves in sorted((floor_of(cell, boxes(s), measure, metric, tight), s) for s in itertools.product(*active)):
            if f > limit() + SLACK:
                break
            visit(leaves)
    else:
        lists = [[curve_lists(t, key, cell, radius(), metric) for t in trees] for key in keys]
        step = 1
        while any(step <= sum(max(r for r, _ in one) for one in own) for own in lists):
            found = []
            for own in lists:
                for leaves in sets_with_rank_sum(own, step):
                    count["sets_pushed"] += 1
                    found.append((floor_of(cell, boxes(leaves), measure, metric, tight), leaves))
            if trace is not None and found:
                trace.append((step, [*dict.fromkeys(s for _, s in found)]))
            for f, leaves in sorted(found):
                if f > limit() + SLACK:
                    count["sets_pruned"] += 1
                    continue
                visit(leaves)
            if prune:
                far = [gaps(cell, t.boxes[0], metric) > radius() + SLACK for t in trees]
                lists = [[[(r, leaf) for r, leaf in one if r <= step or not far[i][leaf]] for i, one in enumerate(own)] for own in lists]
            step += 1
        count["intervals"] = step - 1
    count["leaves_read"] = count["nodes_read"] = len(leaves_read)
    count["nodes_read"] += sum(t.height - 1 for t in trees) * len(set(pivots))
    count["sets_popped"] = count["leaf_sets"]
    return [b.rows for b in best], count


@dataclass
class KeywordTree:
    """One tree over all objects; bits[level][node] has a bit for each word below the node."""

    tree: Tree
    words: list[set[int]]
    bits: list[np.ndarray] = field(default_factory=list)

    def __post_init__(self):
        level = [0] * len(self.tree.boxes[0]) if self.tree.height else []
        for i in range(len(level)):
            for w in self.words[self.tree.leaf(i)]:
                for bit in w:
                    level[i] |= 1 << bit
        self.bits = [level] if level else []
        while len(level) > 1:
            grown = [0] * math.ceil(len(level) / self.tree.fanout)
            for i, b in enumerate(level):
                grown[i // self.tree.fanout] |= b
            level = grown
            self.bits.append(level)


def keyword_tree(ids: Sequence[int], x: Sequence[float], y: Sequence[float], words: Sequence[set[int]], node_cap: int = 100) -> KeywordTree:
    tree = curve_tree(ids, x, y, node_cap, node_cap)
    by_id = dict(zip(ids, words, strict=True))
    return KeywordTree(tree, [by_id[int(i)] for i in tree.ids])


def keyword_search(kt: KeywordTree, q: Sequence[float], wanted: Sequence[int], k: int, measure: Measure = DEFAULT, metric: Metric = L2) -> tuple[list[tuple], Counter]:
    """Best-first over sets of nodes of one tree, a node for each wanted word (the same node may stand twice)."""
    best, count = Best(q, k, measure, metric), Counter()
    t = kt.tree
    if not t.height:
        return [], count
    point = np.r_[np.asarray(q, float), np.asarray(q, float)]
    has = lambda level, i, w: kt.bits[level][i] >> w & 1
    root = t.height - 1
    if not all(has(root, 0, w) for w in wanted):
        return [], count
    bound = lambda nodes: floor_of(point, [t.boxes[n[0]][n[1]] for n in nodes], measure, metric)
    start = ((root, 0),) * len(wanted)
    heap, seen = [(bound(start), 0.0, start)], set()
    count["sets_pushed"] += 1
    while heap:
        low, _, nodes = heapq.heappop(heap)
        if low > best.cutoff + SLACK:
            break
        count["sets_popped"] += 1
        for n in set(nodes) - seen:
            seen.add(n)
            count["nodes_read"] += 1
            count["leaves_read"] += n[0] == 0
        if all(n[0] == 0 for n in nodes):
            count["leaf_sets"] += 1
            points = []
            for n, w in zip(nodes, wanted, strict=True):
                s = t.leaf(n[1])
                own = [i for i in range(s.start, s.stop) if w in kt.words[i]]
                points.append((t.ids[own], t.xy[own]))
            count["groups_evaluated"] += best.look(points)
            continue
        count["internal_sets"] += 1
        options = [[n] if n[0] == 0 else [(n[0] - 1, c) for c in t.children(*n) if has(n[0] - 1, c, w)] for n, w in zip(nodes, wanted, strict=True)]
        parents = list(nodes)

        def choose(i: int, chosen: tuple) -> None:
            if i < 0:
                boxes = [t.boxes[n[0]][n[1]] for n in chosen]
                heapq.heappush(heap, (floor_of(point, boxes, measure, metric), area_of(boxes), chosen))
                count["sets_pushed"] += 1
                return
            for o in options[i]:
                new = (o, *chosen)
                if bound([*parents[:i], *new]) > best.cutoff + SLACK:
                    count["sets_pruned"] += 1
                else:
                    choose(i - 1, new)

        choose(len(nodes) - 1, ())
    return best.rows, count
