"""Blocks of at most 64 values and 64 sources that weigh alike, from their records straight to the bytes that ``native.climb`` takes.

What ``cluster.build``, ``kernel.lines`` and ``native.packed`` make of a block, without tables of sources: source sets are
the bits of a number. Tests hold the bytes to be the same.
"""

from __future__ import annotations

from collections.abc import Callable
from itertools import compress
from math import factorial

import numpy as np

from claimgraph.spec import Schema

STARTS = ("hungarian", "greedy")


def assign(w: list[list[float]], rows: int, cols: int) -> list[tuple[int, int]]:
    """``kernel.assign`` for a few rows and columns."""
    n = max(rows, cols)
    pad = [0.0] * (n - cols)
    costs = [[-x for x in row] + pad for row in w]
    u, v, way, match = [0.0] * (rows + 1), [0.0] * (n + 1), [0] * (n + 1), [0] * (n + 1)
    inf = float("inf")
    for i in range(1, rows + 1):
        match[0], j0 = i, 0
        least, free = [inf] * (n + 1), list(range(1, n + 1))
        used = []
        while True:
            used.append(j0)
            if j0:
                free.remove(j0)
            i0 = match[j0]
            cost, base = costs[i0 - 1], u[i0]
            delta, j1 = inf, 0
            for j in free:
                now = cost[j - 1] - base - v[j]
                if now < least[j]:
                    least[j] = now
                    way[j] = j0
                if least[j] < delta:
                    delta, j1 = least[j], j
            for j in used:
                u[match[j]] += delta
                v[j] -= delta
            for j in free:
                least[j] -= delta
            j0 = j1
            if match[j0] == 0:
                break
        while j0:
            match[j0] = match[way[j0]]
            j0 = way[j0]
    return [(match[j] - 1, j - 1) for j in range(1, cols + 1) if match[j] and w[match[j] - 1][j - 1] > 0]


def greedy_assign(w: list[list[float]], rows: int, cols: int) -> list[tuple[int, int]]:
    """``kernel.greedy_assign`` likewise."""
    out, left, right = [], set(), set()
    for _, i, j in sorted((-w[i][j], i, j) for i in range(rows) for j in range(cols) if w[i][j] > 0):
        if i not in left and j not in right:
            out.append((i, j))
            left.add(i)
            right.add(j)
    return out


def value_clusters(sims: np.ndarray, attr: list[int], cut: float) -> list[int]:
    """``kernel.value_clusters``: the least node that is reached."""
    label = list(range(len(attr)))

    def root(i: int) -> int:
        while label[i] != i:
            label[i] = label[label[i]]
            i = label[i]
        return i

    for i, j in zip(*(x.tolist() for x in np.nonzero(sims >= cut))):
        if i < j and attr[i] == attr[j]:
            a, b = root(i), root(j)
            label[max(a, b)] = min(a, b)
    return [root(i) for i in range(len(attr))]


def _dense(label: list[int]) -> list[int]:
    place = {x: i for i, x in enumerate(sorted(set(label)))}
    return [place[x] for x in label]


def pack(sources: list, columns: list[list[str | None]], schema: Schema, similarity: Callable[[int, list[str]], np.ndarray], p_violate: dict | float, inits: tuple[str, ...], orders: int, cut: float, most: int, *, penalty: str, missing: str, phi_over: str, fixed: bool, shuffles: int = 0, objective: str = "db") -> tuple[bytes, list[str], list[str], int]:
    """Bytes of a block, attribute and value of its nodes, number of its edges; ``similarity(attribute, values)``."""
    names, k, counted = schema.names, len(columns), schema.counted()
    reps = [sorted({*c} - {None}) for c in columns]
    n, at, attr = 0, [], []
    for a, x in enumerate(reps):
        at.append({r: n + i for i, r in enumerate(x)})
        attr += [a] * len(x)
        n += len(x)
    order = sorted(set(sources))
    bits = {s: 1 << i for i, s in enumerate(order)}
    m = len(order)
    given, support = [0] * n, [0] * (n * n)
    ids = [[None if x is None else mine[x] for x in c] for mine, c in zip(at, columns)]
    mark = [bits[s] for s in sources]
    for column in ids:
        for i, b in zip(column, mark):
            if i is not None:
                given[i] |= b
    for l, r in counted:
        for i, j, b in zip(ids[l], ids[r], mark):
            if i is not None and j is not None:
                support[i * n + j] |= b
                support[j * n + i] |= b
    sims = np.zeros((n, n))
    lo = 0
    for a, x in enumerate(reps):
        if x:
            sims[lo : lo + len(x), lo : lo + len(x)] = similarity(a, x)
            lo += len(x)
    # the starts: value clusters matched to the key's by what supports both
    label = value_clusters(sims, attr, cut)
    keys = sorted(set(label[: len(reps[0])]))
    key_at = {x: i for i, x in enumerate(keys)}
    weigh = []
    lo = len(reps[0])
    for a in range(1, k):
        hi = lo + len(reps[a])
        mine = sorted(set(label[lo:hi]))
        mine_at = {x: i for i, x in enumerate(mine)}
        w = [[0.0] * len(mine) for _ in keys]
        for i in range(len(reps[0])):
            row, base = w[key_at[label[i]]], i * n
            for j in compress(range(lo, hi), support[base + lo : base + hi]):
                row[mine_at[label[j]]] += support[base + j].bit_count()
        weigh.append((lo, hi, mine_at, w))
        lo = hi
    shifts = [(*range(i, k), *range(i)) for i in range(k)][: min(orders, factorial(k))]
    ways = [[v for l in shift for v in range(n) if attr[v] == l] for shift in shifts]
    ways += [np.random.default_rng(i).permutation(n).tolist() for i in range(shuffles)]
    seen, climbs = set(), []
    for init in inits:
        start = list(label)
        for lo, hi, mine_at, w in weigh:
            if keys and mine_at:
                to = {j: i for i, j in (assign if init == "hungarian" else greedy_assign)(w, len(keys), len(mine_at))}
                for v in range(lo, hi):
                    if (j := mine_at[label[v]]) in to:
                        start[v] = keys[to[j]]
        start = _dense(start)
        if tuple(start) not in seen:
            seen.add(tuple(start))
            for way in ways:
                climbs += start
                climbs += way
    weights = np.ones(m)
    p = np.array([p_violate.get(s, 0.0) if isinstance(p_violate, dict) else p_violate for s in order], float)
    fines = weights * (1 - p) if penalty == "relaxed" else weights
    head = [n, k, m, len(counted), penalty != "none", missing == "skip", phi_over == "key", fixed, most, len(seen) * len(ways), False]
    first = [*map(int, head), *attr, *(x for q in counted for x in q), *(int(x.rule) for x in schema.attributes)]
    code = b"".join([
        np.array(first, np.int32).tobytes(), weights.tobytes(), fines.tobytes(), sims.tobytes(),
        np.array(given, np.uint64).tobytes(), np.array(support, np.uint64).tobytes(), np.array(climbs, np.int32).tobytes(),
    ])
    return code, [names[a] for a in attr], [r for x in reps for r in x], sum(map(bool, support)) // 2
