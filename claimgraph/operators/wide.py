"""Blocks too large for tables of all pairs of their values: the graph as lists of edges, its starts, and its form for the JVM.

What ``cluster.build``, ``kernel.initial`` and ``native.packed`` do, in memory that grows with nodes and edges; only the
similarities of text are still worked out as a table of one attribute's values.
"""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass

import numpy as np
import pandas as pd

from claimgraph.operators import kernel
from claimgraph.spec import AttributeSpec, Schema


@dataclass
class Edges:
    """As ``kernel.Graph``; ``sims``: (u, v, similarity) of different nodes, both ways; ``links``: (u, v), both ways, with
    the sources of each in ``sets``, 64 bits a word, as those of a node in ``provided``."""

    attr: np.ndarray
    sims: tuple[np.ndarray, np.ndarray, np.ndarray]
    links: tuple[np.ndarray, np.ndarray]
    sets: np.ndarray
    provided: np.ndarray
    counted: list[tuple[int, int]]
    weights: np.ndarray
    p_violate: np.ndarray
    guarded: frozenset[int]
    k: int


def _bits(rows: np.ndarray, sources: np.ndarray, n: int, m: int) -> np.ndarray:
    out = np.zeros((n, max(1, -(-m // 64))), np.uint64)
    np.bitwise_or.at(out, (rows, sources // 64), np.uint64(1) << (sources % 64).astype(np.uint64))
    return out


def _alike(spec: AttributeSpec, reps: list[str], similarity) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Pairs of different values at the cut or above, both ways."""
    none = np.zeros(0, int), np.zeros(0, int), np.zeros(0)
    if spec.similarity == "exact" or len(reps) < 2:
        return none
    if spec.similarity == "numeric":
        x, parts = np.array([float(r) for r in reps]), []
        for i, value in enumerate(x):
            s = 1 - np.abs(x - value) / spec.extent
            s[i] = 0
            j = np.flatnonzero((s >= spec.cut) & (s != 0))
            parts.append((np.full(len(j), i), j, s[j]))
        return tuple(np.concatenate(c) for c in zip(*parts))
    if spec.similarity == "phone":
        same = defaultdict(list)
        for i, r in enumerate(reps):
            same["".join(c for c in r if c in "0123456789")].append(i)
        pairs = [(i, j) for group in same.values() for i in group for j in group if i != j]
        return (*np.array(pairs, int).reshape(-1, 2).T, np.ones(len(pairs)))
    s = similarity()
    np.fill_diagonal(s, 0)
    i, j = np.nonzero(s)
    return i, j, s[i, j]


def build(records: pd.DataFrame, schema: Schema, similarity, p_violate: dict | float = 0.2, weights: dict | None = None) -> tuple[Edges, list[tuple[str, str]]]:
    """``similarity(k, reps)``: the table of attribute k, asked for where there is no shorter way."""
    names = schema.names
    columns = [records[a].astype("string").to_numpy(dtype=object, na_value=None) for a in names]
    nodes = [(a, r) for a, c in zip(names, columns) for r in sorted({x for x in c if x is not None})]
    at = {x: i for i, x in enumerate(nodes)}
    sources = sorted(records["source"].unique().tolist())
    place = {s: i for i, s in enumerate(sources)}
    n, m = len(nodes), len(sources)
    attr = np.array([names.index(a) for a, _ in nodes], int)
    src = np.array([place[s] for s in records["source"]], int)
    ids = [np.array([-1 if x is None else at[a, x] for x in c], int) for a, c in zip(names, columns)]
    given = [(i[i >= 0], src[i >= 0]) for i in ids]
    provided = _bits(*(np.concatenate(x) for x in zip(*given)), n, m)
    pairs, by = [], []
    for l, r in schema.counted():
        both = (ids[l] >= 0) & (ids[r] >= 0)
        for u, v in ((ids[l], ids[r]), (ids[r], ids[l])):
            pairs.append(u[both] * n + v[both])
            by.append(src[both])
    edges, which = np.unique(np.concatenate(pairs), return_inverse=True)
    sims = []
    for k, spec in enumerate(schema.attributes):
        own = np.flatnonzero(attr == k)
        i, j, s = _alike(spec, [nodes[x][1] for x in own], lambda: similarity(k, [nodes[x][1] for x in own]))
        sims.append((own[i], own[j], s))
    p = np.array([p_violate.get(s, 0.0) if isinstance(p_violate, dict) else p_violate for s in sources], float)
    w = np.array([weights.get(s, 1.0) if weights else 1.0 for s in sources], float)
    guarded = frozenset(k for k, a in enumerate(schema.attributes) if a.rule)
    return Edges(attr, tuple(np.concatenate(x) for x in zip(*sims)), (edges // n, edges % n), _bits(which, np.concatenate(by), len(edges), m), provided, schema.counted(), w, p, guarded, len(names)), nodes


def _weighed(g: Edges) -> np.ndarray:
    """Weight of the sources of each link."""
    bits = np.unpackbits(g.sets.astype("<u8").view(np.uint8), axis=1, bitorder="little")
    return np.array([w @ g.weights for w in bits[:, : len(g.weights)]]) if len(bits) else np.zeros(0)


def value_clusters(g: Edges, cut: float) -> np.ndarray:
    label = np.arange(len(g.attr))

    def root(x: int) -> int:
        while label[x] != x:
            label[x] = label[label[x]]
            x = label[x]
        return x

    for u, v, s in zip(*g.sims):
        if s >= cut:
            a, b = root(u), root(v)
            label[max(a, b)] = min(a, b)
    return np.array([root(x) for x in range(len(label))], int)


def initial(g: Edges, how: str = "hungarian", cut: float = 0.9, weighed: np.ndarray | None = None) -> np.ndarray:
    label = np.arange(len(g.attr)) if how == "singletons" else value_clusters(g, cut)
    if how in ("singletons", "value_clusters"):
        return label
    out = label.copy()
    keys = np.unique(label[g.attr == 0])
    u, v = g.links
    weighed = _weighed(g) if weighed is None else weighed
    for l in range(1, g.k):
        mine = np.unique(label[g.attr == l])
        if not len(keys) or not len(mine):
            continue
        use = (g.attr[u] == 0) & (g.attr[v] == l)
        cells, which = np.unique(np.searchsorted(keys, label[u[use]]) * len(mine) + np.searchsorted(mine, label[v[use]]), return_inverse=True)
        w = np.bincount(which, weighed[use], len(cells))
        row, col = cells // len(mine), cells % len(mine)
        took = (_most if how == "records" else _assign if how == "hungarian" else _greedy)(row, col, w, len(keys), len(mine))
        to = {int(mine[j]): int(keys[i]) for i, j in took}
        for x in np.flatnonzero(g.attr == l):
            out[x] = to.get(int(label[x]), out[x])
    return out


def _most(row: np.ndarray, col: np.ndarray, w: np.ndarray, rows: int, cols: int) -> list[tuple[int, int]]:
    order = np.lexsort((row, -w, col))
    col = col[order]
    head = np.flatnonzero((np.diff(col, prepend=-1) != 0) & (w[order] > 0))
    return list(zip(row[order][head].tolist(), col[head].tolist()))


def _greedy(row: np.ndarray, col: np.ndarray, w: np.ndarray, rows: int, cols: int) -> list[tuple[int, int]]:
    out, left, right = [], set(), set()
    for x in np.lexsort((col, row, -w)):
        i, j = int(row[x]), int(col[x])
        if w[x] > 0 and i not in left and j not in right:
            out.append((i, j))
            left.add(i)
            right.add(j)
    return out


def _assign(row: np.ndarray, col: np.ndarray, w: np.ndarray, rows: int, cols: int) -> list[tuple[int, int]]:
    at = np.searchsorted(row, np.arange(rows + 1))

    def cost(i: int) -> np.ndarray:
        x = np.zeros(max(rows, cols))
        x[col[at[i] : at[i + 1]]] = -w[at[i] : at[i + 1]]
        return x

    return [(i, j) for i, j, have in kernel.matched(cost, rows, cols) if have < 0]


def packed(g: Edges, inits: tuple[str, ...] = ("hungarian", "greedy"), orders: int = 3, cut: float = 0.9, most: int = 50, shuffles: int = 0, penalty: str = "relaxed", missing: str = "literal", phi_over: str = "key", fixed: bool = False, objective: str = "db") -> bytes:
    """A block for ``native.climb_wide``."""
    n, m = len(g.attr), len(g.weights)
    weighed = _weighed(g)
    ways = kernel.lines(g, inits, orders, cut, shuffles, lambda how: initial(g, how, cut, weighed))
    u, v = (np.concatenate(x) for x in zip(g.links, g.sims[:2]))
    sims = np.concatenate([np.zeros(len(g.links[0])), g.sims[2]])
    sets = np.concatenate([g.sets, np.zeros((len(g.sims[2]), g.sets.shape[1]), np.uint64)])
    order = np.lexsort((v, u))
    head = [n, g.k, m, len(g.counted), penalty != "none", missing == "skip", phi_over == "key", fixed, most, len(ways), len(u)]
    ints = lambda *x: np.concatenate([np.asarray(y, np.int32).ravel() for y in x]).tobytes()
    fines = g.weights * (1 - g.p_violate) if penalty == "relaxed" else g.weights
    climbs = []
    for start, nodes in ways:
        climbs += [np.unique(start, return_inverse=True)[1], nodes]
    return b"".join([
        ints(head, g.attr, g.counted, [a in g.guarded for a in range(g.k)], np.searchsorted(u[order], np.arange(n + 1)), v[order]),
        g.weights.astype("<f8").tobytes(), fines.astype("<f8").tobytes(), sims[order].astype("<f8").tobytes(), g.provided.astype("<u8").tobytes(), sets[order].astype("<u8").tobytes(), ints(*climbs),
    ])
