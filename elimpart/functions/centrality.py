"""Exact betweenness of connected parts of a graph, by their blocks.

Searches stay within a block (a largest part that no single vertex takes apart): what hangs on a block's vertices from outside
only weighs them. Vertices of a block with the same neighbours form a class, which is searched from and passed through once.
`near` is a set of neighbours a vertex.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

#: Edges that a task's searches hold at once.
HELD = 1 << 20


def blocks(near: list[set[int]], root: int) -> tuple[dict[int, int], dict[int, int], list[tuple[list[int], list[int]]]]:
    """The part of the graph that holds root: hang and square by vertex, and its blocks of three vertices or more.

    hang: vertices that the search reaches over the vertex alone, itself counted; square: the sum of squares of how many lie
    behind it in each of the blocks that it is the first of. A block: its vertices, the first last, and for each how many
    vertices are reached from it without the block, itself counted.
    """
    num, low, hang, square = {root: 0}, {root: 0}, {root: 1}, {root: 0}
    found, held, walk = [], [root], [(root, -1, iter(near[root]))]
    while walk:
        v, back, rest = walk[-1]
        for w in rest:
            if w not in num:
                num[w] = low[w] = len(num)
                hang[w], square[w] = 1, 0
                held.append(w)
                walk.append((w, v, iter(near[w])))
                break
            if w != back and num[w] < low[v]:
                low[v] = num[w]
        else:
            walk.pop()
            if back >= 0:
                low[back] = min(low[back], low[v])
                if low[v] >= num[back]:
                    members = []
                    while not members or members[-1] != v:
                        members.append(held.pop())
                    reach = [hang[x] for x in members]
                    below = sum(reach)
                    hang[back] += below
                    square[back] += below * below
                    if len(members) > 1:
                        found.append(([*members, back], [*reach, -below]))
    n = len(num)
    for _, reach in found:
        reach[-1] += n
    return hang, square, found


def _classes(near: list[set[int]], members: list[int], reach: list[int]) -> tuple[dict[int, int], list[list[int]], list[int], list[int], list[int]]:
    """Class of each vertex of a block; of each class its neighbours, number of vertices, sum of what they reach and of its squares."""
    inside, names, of = set(members), {}, {}
    count, total, squares = [], [], []
    for x, r in zip(members, reach, strict=True):
        c = names.setdefault(frozenset(near[x] & inside), len(names))
        if c == len(count):
            count.append(0)
            total.append(0)
            squares.append(0)
        of[x] = c
        count[c] += 1
        total[c] += r
        squares[c] += r * r
    return of, [sorted({of[y] for y in around}) for around in names], count, total, squares


def betweenness(near: list[set[int]], root: int, searches: Callable | None = None, many: int = 1 << 62) -> dict[int, float]:
    """Betweenness of the vertices connected with root, over ordered pairs of ends. Where blocks have more than `many` classes,
    `searches` does what `dependencies` does."""
    hang, square, found = blocks(near, root)
    n = len(hang)
    out = {x: float((n - 1) ** 2 - square[x] - (n - hang[x]) ** 2) for x in hang}
    wide, rows, count, total, start, size, lone = [], [], [], [], [], [], []
    for members, reach in found:
        of, around, c, t, s = _classes(near, members, reach)
        own = [0.0] * len(c)  # of pairs within a class
        for i, neighbours in enumerate(around):
            pairs = t[i] * t[i] - s[i]
            if pairs:
                share = pairs / sum(c[j] for j in neighbours)
                for j in neighbours:
                    own[j] += share
        if len(c) > 2:
            at = len(count)
            wide.append((of, at))
            rows += [[at + j for j in neighbours] for neighbours in around]
            count += c
            total += t
            start += [at] * len(c)
            size += [len(c)] * len(c)
            lone += own
        else:
            for x, i in of.items():
                out[x] += own[i]
    if wide:
        offsets = np.concatenate([[0], np.cumsum([len(r) for r in rows])])
        net = offsets, np.array([j for r in rows for j in r], np.int64), np.array(count, float), np.array(total, float), np.array(start), np.array(size)
        sources = np.arange(len(count))
        score = (np.array(lone) + (searches if searches is not None and len(count) > many else dependencies)(*net, sources)).tolist()
        for of, at in wide:
            for x, i in of.items():
                out[x] += score[at + i]
    return out


def dependencies(offsets: np.ndarray, near: np.ndarray, count: np.ndarray, reach: np.ndarray, start: np.ndarray, size: np.ndarray, sources: np.ndarray) -> np.ndarray:
    """Dependencies of the sources, classes of blocks, on a vertex of each class: breadth first, then back, from many sources at once.

    Blocks lie one after another: start and size are those of a class's block.
    """
    out, degree = np.zeros(len(count)), np.diff(offsets)
    cost = size[sources] + offsets[start[sources] + size[sources]] - offsets[start[sources]]
    turn = (np.cumsum(cost) - cost) // HELD
    for own in np.split(sources, np.flatnonzero(np.diff(turn)) + 1) if len(sources) else []:
        base = np.cumsum(size[own]) - size[own]
        node = np.arange(size[own].sum()) - np.repeat(base - start[own], size[own])
        weight, times = reach[node], count[node]
        front = root = own + base - start[own]
        seen, mark = np.zeros(len(node), bool), np.empty(len(node), np.int64)
        paths, through = np.zeros(len(node)), np.zeros(len(node))
        seen[root], paths[root], through[root] = True, 1, 1
        steps = []
        while len(front):
            x = node[front]
            d = degree[x]
            src = np.repeat(front, d)
            at = np.arange(len(src)) - np.repeat(np.cumsum(d) - d - offsets[x], d)
            dst = near[at] + np.repeat(front - x, d)
            fresh = ~seen[dst]
            src, dst = src[fresh], dst[fresh]
            np.add.at(paths, dst, through[src])
            every = np.arange(len(dst))
            mark[dst] = every
            front = dst[mark[dst] == every]
            seen[front] = True
            through[front] = paths[front] * times[front]
            steps.append((src, dst))
        passed = np.zeros(len(node))
        for src, dst in reversed(steps):
            np.add.at(passed, src, paths[src] / paths[dst] * (weight[dst] + times[dst] * passed[dst]))
        passed[root] = 0
        out += np.bincount(node, passed * np.repeat(reach[own], size[own]), minlength=len(out))
    return out
