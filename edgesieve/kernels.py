"""Vectorised one-task solvers on arrays of edges. Edges come with a total order."""

from __future__ import annotations

import numpy as np


def compact(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Vertex names, and the ends as places among them."""
    names, flat = np.unique(np.concatenate((src, dst)), return_inverse=True)
    return names, flat[: len(src)], flat[len(src) :]


def _first_at(vertex: np.ndarray, edge: np.ndarray, n: int) -> np.ndarray:
    """The smallest edge number at each vertex (edges ascend); of repeated assignments the last one stays."""
    out = np.full(n, np.iinfo(np.int64).max)
    out[vertex[::-1]] = edge[::-1]
    return out


def local_forest(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Numbers of the edges of the minimum forest for edges in ascending order; vertex names and their component's smallest name."""
    names, u, v = compact(src, dst)
    n, comp = len(names), np.arange(len(names))
    live, chosen = np.flatnonzero(u != v), []
    while len(live):
        cu, cv = comp[u[live]], comp[v[live]]
        apart = cu != cv
        live, cu, cv = live[apart], cu[apart], cv[apart]
        if not len(live):
            break
        best = np.minimum(_first_at(cu, live, n), _first_at(cv, live, n))
        roots = np.flatnonzero(best < np.iinfo(np.int64).max)
        pick = best[roots]
        chosen.append(np.unique(pick))
        other = np.where(comp[u[pick]] == roots, comp[v[pick]], comp[u[pick]])
        parent = np.arange(n)
        parent[roots] = other
        two = parent[parent[roots]] == roots  # both ends chose the same edge
        keep = roots[two & (roots < parent[roots])]
        parent[keep] = keep
        while True:
            up = parent[parent]
            if np.array_equal(up, parent):
                break
            parent = up
        comp = parent[comp]
    least = np.full(n, np.iinfo(np.int64).max)
    np.minimum.at(least, comp, names)
    edges = np.sort(np.concatenate(chosen)) if chosen else np.zeros(0, dtype=np.int64)
    return edges, names, least[comp]


def greedy_matching(src: np.ndarray, dst: np.ndarray) -> np.ndarray:
    """Numbers of the edges that a pass in ascending order takes: by rounds of edges first at both ends."""
    names, u, v = compact(src, dst)
    live, chosen = np.flatnonzero(u != v), []
    free = np.ones(len(names), dtype=bool)
    while len(live):
        a, b = u[live], v[live]
        best = np.minimum(_first_at(a, live, len(names)), _first_at(b, live, len(names)))
        take = (best[a] == live) & (best[b] == live)
        chosen.append(live[take])
        free[a[take]] = False
        free[b[take]] = False
        live = live[free[a] & free[b]]
    return np.sort(np.concatenate(chosen)) if chosen else np.zeros(0, dtype=np.int64)


def bipartite_cover(left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The least vertex cover of a bipartite graph, as names of either side; it is as large as the largest matching.

    Shortest augmenting paths in phases: layers as arrays, paths one by one.
    """
    if len(np.unique(left)) > len(np.unique(right)):
        return bipartite_cover(right, left)[::-1]
    names, u = np.unique(left, return_inverse=True)
    others, v = np.unique(right, return_inverse=True)
    n = len(names)
    order = np.argsort(u, kind="stable")
    around = v[order]
    start = np.searchsorted(u[order], np.arange(n + 1))
    mate, owner = np.full(n, -1), np.full(len(others), -1)
    first = greedy_matching(u, v + n)
    mate[u[first]], owner[v[first]] = v[first], u[first]
    while True:
        layer, seen = np.full(n, -1), np.zeros(len(others), dtype=bool)
        front, depth, found = np.flatnonzero(mate < 0), 0, False
        layer[front] = 0
        while len(front) and not found:
            each = start[front + 1] - start[front]
            flat = np.repeat(start[front] - np.concatenate(([0], np.cumsum(each)[:-1])), each) + np.arange(each.sum())
            reach = np.unique(around[flat])
            reach = reach[~seen[reach]]
            seen[reach] = True
            found = bool((owner[reach] < 0).any())
            front, depth = owner[reach[owner[reach] >= 0]], depth + 1
            layer[front] = depth
        if not found:
            return names[layer < 0], others[seen]
        at = start[:-1].copy()
        for root in np.flatnonzero(mate < 0):
            path, via = [int(root)], []
            while path:
                x = path[-1]
                if at[x] == start[x + 1]:
                    path.pop()
                    if via:
                        via.pop()
                    continue
                y = int(around[at[x]])
                at[x] += 1
                z = int(owner[y])
                if z < 0:
                    for x, y in zip(path, [*via, y], strict=True):
                        mate[x], owner[y] = y, x
                    break
                if layer[z] == layer[x] + 1:
                    path.append(z)
                    via.append(y)


def exact_min_cut(src: np.ndarray, dst: np.ndarray, w: np.ndarray) -> tuple[int, np.ndarray]:
    """Value and one side of a minimum cut, by phases of maximum adjacency order; ties go to the smaller side found first."""
    names, u, v = compact(src, dst)
    n = len(names)
    a = np.zeros((n, n), dtype=np.int64)
    np.add.at(a, (u, v), w)
    np.add.at(a, (v, u), w)
    np.fill_diagonal(a, 0)
    sides, live = [[i] for i in range(n)], list(range(n))
    best, side = None, []
    while len(live) > 1:
        at = np.array(live)
        weight, left = a[live[0], at].copy(), np.ones(len(at), dtype=bool)
        left[0], order = False, [0]
        for _ in range(len(at) - 1):
            nxt = int(np.argmax(np.where(left, weight, -1)))
            left[nxt] = False
            order.append(nxt)
            last = int(weight[nxt])
            weight = weight + a[at[nxt], at]
        s, t = int(at[order[-2]]), int(at[order[-1]])
        if best is None or last < best:
            best, side = last, list(sides[t])
        a[s] += a[t]
        a[:, s] += a[:, t]
        a[s, s] = 0
        sides[s] = sides[s] + sides[t]
        live.remove(t)
    return int(best or 0), names[np.sort(np.array(side, dtype=np.int64))]


#: The multipliers of the 64-bit hash that Spark's xxhash64 computes.
_M1, _M2, _M3, _M4, _M5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def _turn(x: np.ndarray, by: int) -> np.ndarray:
    return (x << np.uint64(by)) | (x >> np.uint64(64 - by))


def hash_step(state: np.ndarray, value: np.ndarray, wide: bool) -> np.ndarray:
    """The hash after one more value: 8 bytes where ``wide``, else 4."""
    if wide:
        h = (state + _M5 + np.uint64(8)) ^ (_turn(value * _M2, 31) * _M1)
        h = _turn(h, 27) * _M1 + _M4
    else:
        h = (state + _M5 + np.uint64(4)) ^ (value * _M1)
        h = _turn(h, 23) * _M2 + _M3
    h = (h ^ (h >> np.uint64(33))) * _M2
    h = (h ^ (h >> np.uint64(29))) * _M3
    return h ^ (h >> np.uint64(32))


def id_hash(ids: np.ndarray) -> np.ndarray:
    """Spark's xxhash64 of whole numbers."""
    return hash_step(np.array([42], dtype=np.uint64), ids.astype(np.int64).view(np.uint64), True).view(np.int64)
