"""Numpy kernels that run inside one task, over ranks 0 .. n - 1 in elimination order.

A forest is a parent array of ranks, -1 at roots; a parent's rank is always the larger.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterable

import numpy as np


def local_ranks(vid: np.ndarray, measure: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct vertices in (measure, vid) order and the rank of every entry.

    Where ids lie dense and each has one measure, tables by id find the vertices, and only these are sorted.
    """
    if len(vid) and int(vid.max()) - int(vid.min()) <= 8 * len(vid) + (1 << 20):
        at = vid - vid.min()
        there, by_id = np.zeros(int(at.max()) + 1, bool), np.zeros(int(at.max()) + 1, np.int64)
        there[at] = True
        by_id[at] = measure
        if (by_id[at] == measure).all():
            ids = np.flatnonzero(there)
            ids = ids[np.argsort(by_id[ids], kind="stable")]
            m = by_id[ids]
            by_id[ids] = np.arange(len(ids))
            return ids + vid.min(), m, by_id[at]
    order = np.lexsort((vid, measure))
    v, m = vid[order], measure[order]
    new = np.ones(len(v), bool)
    new[1:] = (v[1:] != v[:-1]) | (m[1:] != m[:-1])
    rank = np.empty(len(v), np.int64)
    rank[order] = np.cumsum(new) - 1
    return v[new], m[new], rank


def spanning_forest(lo: np.ndarray, hi: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The edges of a minimum spanning forest where an edge weighs its later endpoint (then its earlier), by Boruvka rounds.

    The forest joins the same vertices below every threshold as all edges do, so its elimination tree is the same.
    """
    code = np.sort(hi << 32 | lo)  # ranks are under 2 ** 31
    hi, lo = code >> 32, code & 0xFFFFFFFF
    comp = np.arange(n)
    chosen: list[np.ndarray] = []
    left = np.flatnonzero(lo != hi)
    u, v = lo[left], hi[left]
    while len(left):
        best = np.full(n, np.iinfo(np.int64).max)
        other = np.full(n, np.iinfo(np.int64).max)
        best[u[::-1]] = left[::-1]  # edges ascend by weight: the last write is the lightest
        other[v[::-1]] = left[::-1]
        best = np.minimum(best, other)
        at = np.flatnonzero(best < np.iinfo(np.int64).max)
        edge = best[at]
        chosen.append(np.unique(edge))
        a, b = comp[lo[edge]], comp[hi[edge]]
        hook = np.arange(n)
        hook[at] = a + b - at
        mutual = hook[hook] == np.arange(n)
        hook = np.where(mutual & (hook > np.arange(n)), np.arange(n), hook)
        while True:
            up = hook[hook]
            if (up == hook).all():
                break
            hook = up
        comp = hook[comp]
        u, v = hook[u], hook[v]
        ok = u != v
        left, u, v = left[ok], u[ok], v[ok]
    pick = np.sort(np.concatenate(chosen)) if chosen else np.zeros(0, np.int64)
    return lo[pick], hi[pick]


def eliminate(lo: np.ndarray, hi: np.ndarray, n: int) -> np.ndarray:
    """Parent array of the elimination forest: vertices join in rank order, each adopting the heads of the groups it meets.

    While a third of the vertices with edges have none to an earlier one, these go all at once; a loop takes the others.
    """
    parent = np.full(n, -1, np.int64)
    while len(lo):
        late, has = np.zeros(n, bool), np.zeros(n, bool)
        late[hi] = has[hi] = has[lo] = True
        present = np.count_nonzero(has)
        if 3 * (present - np.count_nonzero(late)) < present:
            break
        go = ~late[lo]
        code = np.sort(lo[go] << 32 | hi[go])  # ranks are under 2 ** 31
        lo, hi = lo[~go], hi[~go]
        x, y = code >> 32, code & 0xFFFFFFFF
        del code, go
        same = x[1:] == x[:-1]
        first = np.concatenate([[True], ~same])
        parent[x[first]] = y[first]
        # a vertex that goes leaves a path through its later neighbours: joined under every threshold as by all their pairs
        step = same & (y[1:] > y[:-1])
        lo, hi = np.concatenate([lo, y[:-1][step]]), np.concatenate([hi, y[1:][step]])
    if not len(lo):
        return parent
    ids = np.flatnonzero(has)
    place = np.cumsum(has) - 1
    up = _eliminate(place[lo], place[hi], len(ids))
    child = np.flatnonzero(up >= 0)
    parent[ids[child]] = ids[up[child]]
    return parent


def _eliminate(lo: np.ndarray, hi: np.ndarray, n: int) -> np.ndarray:
    """eliminate, one edge after another."""
    if len(lo) > 2 * n:
        lo, hi = spanning_forest(lo, hi, n)
    order = np.argsort(hi, kind="stable")
    head, parent = list(range(n)), [-1] * n
    for x, z in zip(lo[order].tolist(), hi[order].tolist(), strict=True):
        while head[x] != x:
            head[x] = head[head[x]]
            x = head[x]
        if x != z:
            head[x] = z
            parent[x] = z
    return np.array(parent, np.int64)


def elimination_game(lo: np.ndarray, hi: np.ndarray, n: int) -> tuple[np.ndarray, list[tuple[int, int]], int]:
    """The classic construction with fill: parent array, fill edges, and the largest set of later neighbours."""
    later: list[set[int]] = [set() for _ in range(n)]
    for x, y in zip(lo.tolist(), hi.tolist(), strict=True):
        if x != y:
            later[min(x, y)].add(max(x, y))
    parent, fill, width = np.full(n, -1, np.int64), [], 0
    for x in range(n):
        s = sorted(later[x])
        width = max(width, len(s))
        if s:
            parent[x] = s[0]
        for i, y in enumerate(s):
            for z in s[i + 1 :]:
                if z not in later[y]:
                    later[y].add(z)
                    fill.append((y, z))
    return parent, fill, width


def min_degree(lo: np.ndarray, hi: np.ndarray, n: int) -> np.ndarray:
    """Elimination order (vertex at each rank) that takes a vertex of least degree in the filled graph each time; small graphs."""
    near: list[set[int]] = [set() for _ in range(n)]
    for x, y in zip(lo.tolist(), hi.tolist(), strict=True):
        if x != y:
            near[x].add(y)
            near[y].add(x)
    heap = [(len(s), v) for v, s in enumerate(near)]
    heapq.heapify(heap)
    done, out = [False] * n, []
    while heap:
        d, v = heapq.heappop(heap)
        if done[v] or d != len(near[v]):
            continue
        done[v] = True
        out.append(v)
        around = near[v]
        for u in around:
            near[u] |= around
            near[u] -= {u, v}
            heapq.heappush(heap, (len(near[u]), u))
    return np.array(out, np.int64)


def ascending(parent: np.ndarray) -> None:
    """Raises unless every parent comes after its children, so that all walks to a root end."""
    if (parent >= len(parent)).any() or ((parent >= 0) & (parent <= np.arange(len(parent)))).any():
        raise ValueError("a parent comes before its child in the order: no elimination forest")


def peel(parent: np.ndarray) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """Layers of leaves, the vertices that they leave, and these vertices' parents by place among them. A layer is what has no
    child when the layers before it are gone; there are layers as long as they take a third of what is there."""
    ascending(parent)
    left, layers = np.arange(len(parent)), []
    while len(left):
        inner = np.zeros(len(parent), bool)
        up = parent[left]
        inner[up[up >= 0]] = True
        rest = left[inner[left]]
        if 3 * len(rest) > 2 * len(left):
            break
        layers.append(left[~inner[left]])
        left = rest
    place = np.zeros(len(parent), np.int64)
    place[left] = np.arange(len(left))
    up = parent[left]
    return layers, left, np.where(up >= 0, place[up], -1)


def _from_roots(parent: np.ndarray, step: np.ndarray, peeled: tuple | None = None) -> np.ndarray:
    """Sum of step over the path from each vertex to its root, itself counted."""
    layers, left, up = peel(parent) if peeled is None else peeled
    out = step.astype(np.int64)
    own, up = out[left], up.copy()
    while True:  # doubling: a vertex holds the sum of the steps before `up`
        live = np.flatnonzero(up >= 0)
        if not len(live):
            break
        add, further = own[up[live]], up[up[live]]
        own[live] += add
        up[live] = further
    out[left] = own
    for layer in reversed(layers):
        above = parent[layer]
        out[layer] += np.where(above >= 0, out[above], 0)
    return out


def root_paths(parent: np.ndarray, peeled: tuple | None = None) -> np.ndarray:
    """Vertices on the path from each vertex to its root, itself counted."""
    return _from_roots(parent, np.ones(len(parent), np.int64), peeled)


def subtree_sums(parent: np.ndarray, value: np.ndarray, peeled: tuple | None = None) -> np.ndarray:
    """Sum of value over each vertex's subtree. Children come before their parents, so one pass in rank order does; deep trees cost no more."""
    layers, left, up = peel(parent) if peeled is None else peeled
    out = value.astype(np.int64)
    for layer in layers:
        layer = layer[parent[layer] >= 0]
        np.add.at(out, parent[layer], out[layer])
    own = out[left].tolist()
    for v, p in enumerate(up.tolist()):
        if p >= 0:
            own[p] += own[v]
    out[left] = own
    return out


def roots(parent: np.ndarray, peeled: tuple | None = None) -> np.ndarray:
    layers, left, up = peel(parent) if peeled is None else peeled
    top = np.where(up >= 0, up, np.arange(len(up)))
    while True:
        more = top[top]
        if (more == top).all():
            break
        top = more
    out = np.arange(len(parent))
    out[left] = left[top]
    for layer in reversed(layers):
        layer = layer[parent[layer] >= 0]
        out[layer] = out[parent[layer]]
    return out


def preorder(parent: np.ndarray, subt: np.ndarray, peeled: tuple | None = None) -> np.ndarray:
    """Number of each vertex in a walk that visits a vertex before its subtree, children by ascending rank."""
    peeled = peel(parent) if peeled is None else peeled
    n = len(parent)
    order = np.argsort(parent, kind="stable")
    size, up = subt[order], parent[order]
    before = np.cumsum(size) - size
    lead = np.ones(n, bool)
    lead[1:] = up[1:] != up[:-1]
    first = np.maximum.accumulate(np.where(lead, np.arange(n), 0)) if n else np.zeros(0, np.int64)
    step = np.empty(n, np.int64)
    step[order] = before - before[first] + (up >= 0)
    return _from_roots(parent, step, peeled)


def cut_forest(parent: np.ndarray, weight: np.ndarray, limit: float, bulk: bool = True) -> np.ndarray:
    """Top vertex of the piece of each vertex, after cutting so that pieces weigh `limit` at most where one vertex allows it.

    Costs fall toward the root and are equal among siblings, so a cut is put off until a vertex's residual is too heavy;
    then its heaviest children's residuals go, smaller rank first among equals, until the rest fits.
    """
    n = len(parent)
    whole = subtree_sums(parent, weight)
    heavy = np.flatnonzero(whole > limit) if bulk else np.arange(n)
    residual = whole.copy()
    cut = parent < 0
    kids: dict[int, list[int]] = {}
    if len(heavy):
        is_heavy = np.zeros(n, bool)
        is_heavy[heavy] = True
        child = np.flatnonzero(parent >= 0)
        child = child[is_heavy[parent[child]]]
        order = child[np.argsort(parent[child], kind="stable")]
        for part in np.split(order, np.flatnonzero(np.diff(parent[order])) + 1) if len(order) else []:
            kids[int(parent[part[0]])] = part
    for v in heavy.tolist():  # ranks ascend: children come before parents
        own = kids.get(v)
        if own is None:
            residual[v] = weight[v]
            continue
        r = residual[own]
        total = int(weight[v]) + int(r.sum())
        if total > limit:
            order = np.lexsort((own, -r))
            rest = total - np.cumsum(r[order])
            k = int(np.searchsorted(-rest, -limit, "left")) + 1
            gone = own[order[: min(k, len(own))]]
            cut[gone] = True
            total = int(weight[v]) + int(r.sum() - residual[gone].sum())
        residual[v] = total
    up = np.where(cut, np.arange(n), parent)
    while True:
        more = up[up]
        if (more == up).all():
            return up
        up = more


def pack(weights: np.ndarray, k: int, limit: float, method: str = "ffd") -> np.ndarray:
    """Bin of each piece. Pieces come in a fixed order (heavier first, then by place); a piece that fits no bin goes to the lightest."""
    load = [0] * k
    out = np.zeros(len(weights), np.int64)
    lightest = lambda: min(range(k), key=lambda j: (load[j], j))
    order = np.arange(len(weights)) if method == "tree_order" else np.lexsort((np.arange(len(weights)), -weights))
    if method != "tree_order":  # pieces of weight 0 come last and change no load
        none = order[weights[order] == 0]
        order = order[: len(order) - len(none)]
    at = 0
    for i, w in zip(order.tolist(), weights[order].tolist(), strict=True):
        if method == "lpt":
            b = lightest()
        elif method == "tree_order":
            if load[at] + w > limit and load[at] and at + 1 < k:
                at += 1
            b = at if load[at] + w <= limit else lightest()
        else:
            b = next((j for j in range(k) if load[j] + w <= limit), None)
            if b is None:
                b = lightest()
        load[b] += w
        out[i] = b
    if method != "tree_order" and len(none):
        out[none] = next((j for j in range(k) if load[j] <= limit), lightest()) if method == "ffd" else lightest()
    return out


def cut_and_pack(vid: np.ndarray, parent: np.ndarray, weight: np.ndarray, k: int, b: float, grain: int = 4, method: str = "ffd", finer: int = 7, then: tuple[str, ...] = ("lpt", "swap")) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
    """Top vertex of each vertex's piece, the pieces' tops by id, their parts, and the largest piece that was allowed.

    The grain is doubled, `finer` times at most, until the parts weigh (1 + b) times their share at most. If they never
    do, the same by the methods `then`: each piece going to the lightest part, then swaps out of the heaviest; the lightest
    result counts.
    """
    share = weight.sum() / k
    cap = (1 + b) * share
    best = None
    for how in (method, *then):
        for turn in range(finer if k > 1 else 1):
            limit = cap / (grain << turn if k > 1 else 1)
            top = cut_forest(parent, weight, limit)
            tops = np.flatnonzero(top == np.arange(len(parent)))
            tops = tops[np.argsort(vid[tops], kind="stable")]
            heavy = np.bincount(top, weights=weight, minlength=len(parent)).astype(np.int64)[tops]
            part = pack(heavy, k, cap, "lpt" if how == "swap" else how)
            if how == "swap":
                part = swap_out(heavy, part, k, cap)
            load = np.bincount(part, weights=heavy, minlength=k).max() if len(tops) else 0
            if best is None or load < best[0]:
                best = load, top, tops, part, limit
            if load <= cap or k == 1:
                return best[1:]
    return best[1:]


def swap_out(weights: np.ndarray, part: np.ndarray, k: int, limit: float, rounds: int = 200, most: int = 4_000_000) -> np.ndarray:
    """Pieces of the heaviest bin change places with lighter ones (or with none) of other bins that stay within the limit."""
    part = part.copy()
    load = np.bincount(part, weights=weights, minlength=k).astype(np.int64)
    for _ in range(rounds):
        p = int(load.argmax())
        mine, others = np.flatnonzero(part == p), np.flatnonzero(part != p)
        if load[p] <= limit or len(mine) * (len(others) + k) > most:
            break
        # a change takes `less` from p and gives it to the other bin
        less = weights[mine][:, None] - np.concatenate([weights[others], np.zeros(k, np.int64)])[None, :]
        bins = np.concatenate([part[others], np.arange(k)])
        ok = (less > 0) & (load[bins][None, :] + less < load[p]) & (bins != p)[None, :]
        if not ok.any():
            break
        gain = np.where(ok, np.maximum(load[p] - less, load[bins][None, :] + less), np.iinfo(np.int64).max)
        i, j = np.unravel_index(int(gain.argmin()), gain.shape)
        q = int(bins[j])
        load[p] -= less[i, j]
        load[q] += less[i, j]
        part[mine[i]] = q
        if j < len(others):
            part[others[j]] = p
    return part


def pieces_of(parent: np.ndarray, part: np.ndarray) -> np.ndarray:
    """Top vertex of the piece of each vertex: the tree falls apart where a vertex's part is not its parent's."""
    ascending(parent)
    up = np.where((parent < 0) | (part[parent] != part), np.arange(len(parent)), parent)
    while True:
        more = up[up]
        if (more == up).all():
            return up
        up = more


def adjacency(u: np.ndarray, v: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Compressed rows of an undirected graph: offsets and neighbours, ascending within a row."""
    code = np.concatenate([u, v]).astype(np.int64)
    code <<= 32
    code[: len(u)] |= v
    code[len(u) :] |= u
    code.sort()
    code &= 0xFFFFFFFF
    return np.concatenate([[0], np.cumsum(np.bincount(u, minlength=n) + np.bincount(v, minlength=n))]).astype(np.int64), code


def core_numbers(offsets: np.ndarray, near: np.ndarray) -> np.ndarray:
    """Core number of every vertex: the vertex of least remaining degree goes first, its neighbours above that degree lose one."""
    degree = np.diff(offsets).tolist()
    at, near = offsets.tolist(), near.tolist()
    waiting: list[list[int]] = [[] for _ in range(max(degree, default=0) + 1)]
    for v, d in enumerate(degree):
        waiting[d].append(v)
    gone = [False] * len(degree)
    for d, here in enumerate(waiting):
        for v in here:  # grows while it is read
            if gone[v] or degree[v] != d:
                continue
            gone[v] = True
            for w in near[at[v] : at[v + 1]]:
                if not gone[w] and degree[w] > d:
                    degree[w] -= 1
                    waiting[degree[w]].append(w)
    return np.array(degree, np.int64)


def betweenness(offsets: np.ndarray, near: np.ndarray, sources: Iterable[int]) -> np.ndarray:
    """Sum over the sources of each vertex's dependency: shortest paths that pass through it (breadth first, then back)."""
    n = len(offsets) - 1
    out = np.zeros(n)
    degree = np.diff(offsets)
    for s in sources:
        dist, paths = np.full(n, -1), np.zeros(n)
        dist[s], paths[s] = 0, 1
        front, fronts = np.array([s]), []
        while len(front):
            fronts.append(front)
            src = np.repeat(front, degree[front])
            at = np.arange(degree[front].sum()) - np.repeat(np.cumsum(degree[front]) - degree[front], degree[front]) + np.repeat(offsets[front], degree[front])
            dst = near[at]
            dist[dst[dist[dst] < 0]] = len(fronts)
            ok = dist[dst] == len(fronts)
            np.add.at(paths, dst[ok], paths[src[ok]])
            front = np.unique(dst[ok])
        dep = np.zeros(n)
        for level in range(len(fronts) - 1, 0, -1):
            w = fronts[level]
            src = np.repeat(w, degree[w])
            at = np.arange(degree[w].sum()) - np.repeat(np.cumsum(degree[w]) - degree[w], degree[w]) + np.repeat(offsets[w], degree[w])
            v = near[at]
            ok = dist[v] == level - 1
            np.add.at(dep, v[ok], paths[v[ok]] / paths[src[ok]] * (1 + dep[src[ok]]))
        dep[s] = 0
        out += dep
    return out


def tree_knapsack(parent: np.ndarray, cost: np.ndarray, limit: int, weight: np.ndarray | None = None) -> tuple[float, np.ndarray]:
    """Cheapest cut of a forest into pieces of weight `limit` at most (1 a vertex if not given) for any edge costs: exact, for small trees.

    best[v][s]: least cost below v with v's own piece of weight s. A vertex heavier than the limit counts as the limit.
    """
    n = len(parent)
    own = np.ones(n, np.int64) if weight is None else np.minimum(weight, limit).astype(np.int64)
    kids: list[list[int]] = [[] for _ in range(n)]
    for v in range(n):
        if parent[v] >= 0:
            kids[parent[v]].append(v)
    best: list[np.ndarray] = [np.zeros(0)] * n
    choice: list[list[np.ndarray]] = [[] for _ in range(n)]
    for v in range(n):
        table = np.full(limit + 1, np.inf)
        table[own[v]] = 0
        for c in kids[v]:
            closed = best[c].min() + cost[c]
            new, how = table + closed, np.full(limit + 1, -1, np.int64)
            for s in np.flatnonzero(np.isfinite(best[c])).tolist():
                joined = np.full(limit + 1, np.inf)
                joined[s:] = table[: limit + 1 - s] + best[c][s]
                better = joined < new
                new[better], how[better] = joined[better], s
            table = new
            choice[v].append(how)
        best[v] = table
    top = np.arange(n)
    total = sum(best[v].min() for v in range(n) if parent[v] < 0)
    stack = [(v, int(best[v].argmin()), v) for v in range(n) if parent[v] < 0]
    while stack:
        v, s, piece = stack.pop()
        top[v] = piece
        for c, how in zip(reversed(kids[v]), reversed(choice[v]), strict=True):
            took = int(how[s])
            if took >= 0:
                stack.append((c, took, piece))
                s -= took
            else:
                stack.append((c, int(best[c].argmin()), c))
    return float(total), top
