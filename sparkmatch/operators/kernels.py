"""Single-task kernels over bounded edge sets, in numpy and plain Python.

They serve as the sequential methods (sorted greedy, pointer worklist), as finisher of the last
rounds, and for exact optima of small graphs. Callers check the size before they send edges here.
"""

from __future__ import annotations

import numpy as np


def ranks(u: np.ndarray, v: np.ndarray, w: np.ndarray, t: np.ndarray) -> np.ndarray:
    """Position of each edge in the total order, 0 the best. t: (n, 2) tie values of both ends' arcs."""
    first, second = np.maximum(t[:, 0], t[:, 1]), np.minimum(t[:, 0], t[:, 1])
    order = np.lexsort((-u, -v, -second, -first, -w) if w.dtype.kind != "f" else (-u, -v, -second, -first, -w))
    out = np.empty(len(u), np.int64)
    out[order] = np.arange(len(u))
    return out


def dominant_rounds(u: np.ndarray, v: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """Round (from 1) in which each edge is matched, 0 if never."""
    ids, flat = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = flat[: len(u)], flat[len(u) :]
    out, live, r = np.zeros(len(u), np.int64), np.arange(len(u)), 0
    while live.size:
        r += 1
        best = np.full(len(ids), np.iinfo(np.int64).max)
        np.minimum.at(best, a[live], rank[live])
        np.minimum.at(best, b[live], rank[live])
        hit = live[(best[a[live]] == rank[live]) & (best[b[live]] == rank[live])]
        out[hit] = r
        gone = np.zeros(len(ids), bool)
        gone[a[hit]] = gone[b[hit]] = True
        live = live[~gone[a[live]] & ~gone[b[live]]]
    return out


def greedy(u: np.ndarray, v: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """Which edges a visit in order takes, each if both ends are free."""
    taken, used = np.zeros(len(u), bool), set()
    for i in np.argsort(rank):
        a, b = int(u[i]), int(v[i])
        if a not in used and b not in used:
            used.update((a, b))
            taken[i] = True
    return taken


def pointer_worklist(u: np.ndarray, v: np.ndarray, rank: np.ndarray) -> tuple[np.ndarray, int]:
    """Edges matched by the two-phase pointer method, and how often a pointer was set.

    Every vertex's edges are sorted once; a vertex keeps a cursor that only moves forward, so a
    new choice continues where the last one stopped.
    """
    ids, flat = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b, n = flat[: len(u)].tolist(), flat[len(u) :].tolist(), len(ids)
    rows: list[list[int]] = [[] for _ in range(n)]
    for i in np.argsort(rank).tolist():
        rows[a[i]].append(i)
        rows[b[i]].append(i)
    cursor, mate, done, taken, sets = [0] * n, [-1] * n, [False] * n, np.zeros(len(u), bool), 0
    fresh: list[int] = []

    def other(edge: int, x: int) -> int:
        return b[edge] if a[edge] == x else a[edge]

    def point(x: int) -> None:
        nonlocal sets
        sets += 1
        while cursor[x] < len(rows[x]) and done[other(rows[x][cursor[x]], x)]:
            cursor[x] += 1
        if cursor[x] == len(rows[x]):
            mate[x] = -1
            return
        edge = rows[x][cursor[x]]
        y = mate[x] = other(edge, x)
        if mate[y] == x:
            taken[edge] = done[x] = done[y] = True
            fresh.extend((x, y))

    for x in range(n):
        if not done[x]:
            point(x)
    while fresh:
        x = fresh.pop()
        for edge in rows[x]:
            z = other(edge, x)
            if not done[z] and mate[z] == x:
                point(z)
    return taken, sets


def exact_weight(u, v, w) -> int:
    """Weight of a heaviest matching: by subsets of the vertices (26 at most), or of the smaller side if bipartite (12)."""
    ids = sorted({*u, *v})
    if not ids:
        return 0
    side = {ids[0]: 0}
    near: dict = {i: [] for i in ids}
    for a, b, x in zip(u, v, w, strict=True):
        near[a].append((b, x))
        near[b].append((a, x))
    two = True
    for root in ids:
        stack = [root] if side.setdefault(root, 0) is not None else []
        seen = {root}
        while stack:
            a = stack.pop()
            for b, _ in near[a]:
                if b not in side:
                    side[b] = 1 - side[a]
                two = two and side[b] != side[a]
                if b not in seen and b in side:
                    seen.add(b)
                    stack.append(b)
    if two:
        small = [i for i in ids if side[i] == (0 if sum(side.values()) * 2 >= len(ids) else 1)]
        if len(small) <= 12:
            at = {x: k for k, x in enumerate(small)}
            best = {0: 0}
            for x in ids:
                if x in at:
                    continue
                new = dict(best)
                for used, total in best.items():
                    for y, weight in near[x]:
                        if not used >> at[y] & 1:
                            key = used | 1 << at[y]
                            new[key] = max(new.get(key, 0), total + weight)
                best = new
            return max(best.values())
    if len(ids) > 26:
        raise ValueError("exact optimum: at most 26 vertices, or 12 on one side")
    if len(ids) > 16:
        return _exact_by_halves(ids, u, v, w)
    at = {x: k for k, x in enumerate(ids)}
    n, value = len(ids), [0] * (1 << len(ids))
    pair = [[0] * n for _ in range(n)]
    for a, b, x in zip(u, v, w, strict=True):
        pair[at[a]][at[b]] = pair[at[b]][at[a]] = max(x, pair[at[a]][at[b]])
    for mask in range(1, 1 << n):
        i = mask.bit_length() - 1
        rest = mask ^ 1 << i
        top, m = value[rest], rest
        while m:
            j = m.bit_length() - 1
            m ^= 1 << j
            if pair[i][j]:
                top = max(top, pair[i][j] + value[rest ^ 1 << j])
        value[mask] = top
    return value[-1]


def _exact_by_halves(ids: list, u, v, w) -> int:
    """The same by whole arrays: the values of the subsets with a next vertex follow from all those without it."""
    at, n = {x: k for k, x in enumerate(ids)}, len(ids)
    pair = np.zeros((n, n), np.int64)
    for a, b, x in zip(u, v, w, strict=True):
        if a != b:
            pair[at[a], at[b]] = pair[at[b], at[a]] = max(x, pair[at[a], at[b]])
    value = np.zeros(1 << (n - 1), np.int64)
    for i in range(n - 1):
        old, new = value[: 1 << i], value[1 << i : 2 << i]
        new[:] = old
        for j in range(i):
            if pair[i, j]:
                low, to = old.reshape(-1, 2, 1 << j), new.reshape(-1, 2, 1 << j)
                np.maximum(to[:, 1], low[:, 0] + pair[i, j], out=to[:, 1])
    full = (1 << (n - 1)) - 1  # of the last vertex only the whole set is asked for
    return int(max([value[full], *(pair[n - 1, j] + value[full ^ 1 << j] for j in range(n - 1) if pair[n - 1, j])]))


def reverse_cuthill_mckee(u: np.ndarray, v: np.ndarray, peripheral: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """(ids, level order) of one connected graph: breadth first from its vertex of least (degree, id), neighbours by (degree, id); not yet reversed. ``peripheral`` moves the start to the far end while that deepens the levels."""
    ids, flat = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = flat[: len(u)], flat[len(u) :]
    deg = np.bincount(flat, minlength=len(ids))
    near: list[list[int]] = [[] for _ in ids]
    for x, y in zip(a.tolist(), b.tolist(), strict=True):
        near[x].append(y)
        near[y].append(x)
    def walk(root: int) -> tuple[list[int], dict[int, int]]:
        order, level = [root], {root: 0}
        for x in order:
            for y in sorted((y for y in near[x] if y not in level), key=lambda y: (deg[y], y)):
                level[y] = level[x] + 1
                order.append(y)
        return order, level

    order, level = walk(int(np.lexsort((ids, deg))[0]))
    while peripheral:
        far = min((x for x in order if level[x] == level[order[-1]]), key=lambda x: (deg[x], x))
        again, deeper = walk(far)
        if deeper[again[-1]] <= level[order[-1]]:
            break
        order, level = again, deeper
    position = np.empty(len(ids), np.int64)
    position[order] = np.arange(len(ids))
    return ids, position
