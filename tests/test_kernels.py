"""Kernels against the construction with fill and against exhaustive search."""

from itertools import combinations

import numpy as np
import pytest

from elimpart.functions import baselines, kernels


def random_graph(seed, n_max=30, dense=4):
    r = np.random.default_rng(seed)
    n = int(r.integers(1, n_max))
    u, v = r.integers(0, n, n * dense), r.integers(0, n, n * dense)
    ok = u != v
    return n, np.minimum(u, v)[ok], np.maximum(u, v)[ok]


def reach_parents(n, lo, hi):
    """The parent of x is the least later vertex that a walk through vertices up to x reaches."""
    near = [set() for _ in range(n)]
    for a, b in zip(lo.tolist(), hi.tolist()):
        near[a].add(b)
        near[b].add(a)
    out = []
    for x in range(n):
        seen, todo = {x}, [x]
        while todo:
            for y in near[todo.pop()]:
                if y not in seen:
                    seen.add(y)
                    if y <= x:
                        todo.append(y)
        out.append(min((y for y in seen if y > x), default=-1))
    return np.array(out)


@pytest.mark.parametrize("seed", range(60))
def test_three_constructions_agree(seed):
    n, lo, hi = random_graph(seed, dense=1 + seed % 5)
    game, fill, _ = kernels.elimination_game(lo, hi, n)
    assert (game == reach_parents(n, lo, hi)).all()
    assert (game == kernels.eliminate(lo, hi, n)).all()
    assert (game == kernels.eliminate(*kernels.spanning_forest(lo, hi, n), n)).all()


@pytest.mark.parametrize("seed", range(20))
def test_split_and_merge_gives_the_same_tree(seed):
    n, lo, hi = random_graph(seed)
    whole = kernels.eliminate(lo, hi, n)
    side = np.random.default_rng(seed).integers(0, 3, len(lo))
    part = [kernels.eliminate(lo[side == k], hi[side == k], n) for k in range(3)]
    child = np.concatenate([np.flatnonzero(p >= 0) for p in part])
    up = np.concatenate([p[p >= 0] for p in part])
    assert (kernels.eliminate(child, up, n) == whole).all()


def test_annotations_of_the_hand_tree():
    parent = np.array([5, 5, 3, 4, 6, 6, -1])
    assert kernels.root_paths(parent).tolist() == [3, 3, 4, 3, 2, 2, 1]
    subt = kernels.subtree_sums(parent, np.ones(7, int))
    assert subt.tolist() == [1, 1, 1, 2, 3, 3, 7]
    pre = kernels.preorder(parent, subt)
    assert sorted(pre) == list(range(7)) and pre[6] == 0
    for v, p in enumerate(parent):
        assert p < 0 or pre[p] < pre[v] < pre[p] + subt[p]
    top = kernels.cut_forest(parent, np.array([1, 2, 2, 1, 1, 1, 0]), 4)
    assert top.tolist() == [6, 6, 4, 4, 4, 6, 6]


@pytest.mark.parametrize("seed", range(25))
def test_cut_is_cheapest(seed):
    """Against every set of cut edges: cost is the length of the path above, pieces at most the limit."""
    r = np.random.default_rng(seed)
    n = int(r.integers(2, 12))
    parent = np.array([int(r.integers(v + 1, n)) for v in range(n - 1)] + [-1])
    weight = r.integers(0, 4, n)
    limit = int(max(weight.max(), r.integers(1, 12)))
    cost = kernels.root_paths(parent) - 1
    best = None
    for k in range(n):
        for cuts in combinations(range(n - 1), k):
            top = list(range(n))
            for v in range(n - 1, -1, -1):
                top[v] = v if v in cuts or parent[v] < 0 else top[parent[v]]
            if np.bincount(top, weights=weight, minlength=n).max() <= limit:
                c = sum(cost[v] for v in cuts)
                best = c if best is None else min(best, c)
    top = kernels.cut_forest(parent, weight, limit)
    got = sum(cost[v] for v in range(n - 1) if top[v] == v)
    assert np.bincount(top, weights=weight, minlength=n).max() <= limit
    assert got == best


@pytest.mark.parametrize("method", ["ffd", "lpt", "tree_order"])
def test_pack_uses_every_piece_and_k_bins(method):
    w = np.array([5, 4, 3, 3, 2, 1])
    part = kernels.pack(w, 3, 6, method)
    assert len(part) == 6 and part.min() >= 0 and part.max() < 3
    if method == "ffd":
        assert np.bincount(part, weights=w, minlength=3).max() <= 6


def test_betweenness_of_a_path():
    off, near = kernels.adjacency(np.array([0, 1, 2, 3]), np.array([1, 2, 3, 4]), 5)
    assert kernels.betweenness(off, near, range(5)).tolist() == [0, 6, 8, 6, 0]


def test_knapsack_equals_search():
    parent = np.array([4, 4, 5, 5, 6, 6, -1])
    cost = np.array([3.0, 1, 2, 2, 5, 4, 0])
    total, top = kernels.tree_knapsack(parent, cost, 3)
    best = min(sum(cost[v] for v in cuts) for k in range(7) for cuts in combinations(range(6), k) if max(np.bincount(tops(parent, cuts))) <= 3)
    assert total == best and max(np.bincount(top)) <= 3


def tops(parent, cuts):
    out = list(range(len(parent)))
    for v in range(len(parent) - 1, -1, -1):
        out[v] = v if v in cuts or parent[v] < 0 else out[parent[v]]
    return out


@pytest.mark.parametrize("seed", range(5))
def test_baselines_stay_in_range_and_balance(seed):
    n, lo, hi = random_graph(seed, 40)
    lo, hi = np.unique(np.stack([lo, hi]), axis=1)
    if not len(lo):
        return
    off, near = kernels.adjacency(lo, hi, n)
    for objective in ("cut", "volume"):
        part = baselines.stream_vertices(off, near, 3, np.arange(n), objective=objective)
        assert ((part >= 0) & (part < 3)).all()
    e = baselines.stream_edges(lo, hi, n, 3)
    assert np.bincount(e, minlength=3).max() <= np.ceil(1.03 * len(lo) / 3)
    g = baselines.greedy_ingress(lo, hi, np.bincount(np.concatenate([lo, hi]), minlength=n), 3)
    assert ((g >= 0) & (g < 3)).all()
    m = baselines.multilevel(lo, hi, n, 3)
    assert len(m) == n and m.min() >= 0 and m.max() < 3


def test_multilevel_splits_two_cliques():
    u, v = zip(*[(a + o, b + o) for o in (0, 20) for a in range(20) for b in range(a + 1, 20)] + [(0, 20)])
    part = baselines.multilevel(np.array(u), np.array(v), 40, 2, b=0.1)
    assert (part[np.array(u)] != part[np.array(v)]).sum() == 1
