"""Hill climbing inside one block, on arrays.

Edge supports are kept as likelihoods per source (1: asserted), so unions of source sets are maxima and counts are
weighted sums; that covers plain counts, source weights and support borrowed from look-alikes. All moves of all nodes
of an attribute are worked out at once from the present clustering: a move changes the rows of two clusters, and the
largest ratios of the others follow from the three largest that each has now. What is worked out for a clustering is
kept, as climbs from other starts and in other orders come to it again.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import cached_property
from itertools import groupby
from math import factorial

import numpy as np


@dataclass
class Graph:
    """``attr``: attribute of each node; ``sims``: logical similarity of nodes (0 across attributes); ``provided``:
    (nodes, sources) 0/1; ``support``: (nodes, nodes, sources), symmetric; ``counted``: attribute pairs that count."""

    attr: np.ndarray
    sims: np.ndarray
    provided: np.ndarray
    support: np.ndarray
    counted: list[tuple[int, int]]
    weights: np.ndarray
    p_violate: np.ndarray
    guarded: frozenset[int] = field(default_factory=frozenset)
    k: int = 3

    @cached_property
    def plain(self) -> bool:
        """Whether a source either asserts an edge or does not."""
        return bool(np.isin(self.support, (0, 1)).all())


class Climb:
    """State of a clustering with its distances; clusters 0 .. c-1, one of which may be empty."""

    def __init__(self, g: Graph, clusters: np.ndarray, penalty: str = "relaxed", missing: str = "literal", phi_over: str = "key", fixed: bool = False, objective: str = "db") -> None:
        """``fixed``: the number of clusters stays, so none is emptied and none begun. ``objective``: ``db``, or ``dunn``
        and ``silhouette``, which are to be maximised, so their negatives are minimised, each move by a full evaluation."""
        self.g, self.penalty, self.missing, self.phi_over, self.fixed, self.objective = g, penalty, missing, phi_over, fixed, objective
        self.evaluations = 0
        self.set(clusters)

    def place(self, clusters: np.ndarray) -> None:
        """Names clusters by their first node; distances are worked out when they are asked for."""
        _, first, names = np.unique(clusters, return_index=True, return_inverse=True)
        self.cl = np.argsort(np.argsort(first))[names]
        self.fresh = False

    def set(self, clusters: np.ndarray) -> None:
        """Names clusters by their first node, adds an empty one and works all distances out."""
        self.place(clusters)
        self.refresh()

    def refresh(self) -> None:
        if self.fresh:
            return
        self.fresh = True
        g = self.g
        c, n, m = int(self.cl.max()) + 2, len(g.attr), g.provided.shape[1]
        self.c = c
        hot = np.zeros((g.k, n, c))
        hot[g.attr, np.arange(n), self.cl] = 1
        self.size = hot.sum(1)  # (k, c)
        self.src = np.zeros((g.k, c, m))
        self.near = np.zeros((g.k, n, c, m))  # node to cluster, by attribute of the members
        for v in range(n):
            a, j = g.attr[v], self.cl[v]
            np.maximum(self.src[a, j], g.provided[v], out=self.src[a, j])
            np.maximum(self.near[a, :, j], g.support[:, v], out=self.near[a, :, j])
        self.link = np.zeros((g.k, g.k, c, c, m))
        for v in range(n):
            a, j = g.attr[v], self.cl[v]
            np.maximum(self.link[a, :, j], self.near[:, v], out=self.link[a, :, j])
        loose = g.sims - np.diag(np.diag(g.sims))
        self.sum_near = np.stack([loose @ h for h in hot])  # (k, n, c)
        self.sim = np.stack([h.T @ loose @ h for h in hot])  # (k, c, c): ordered pairs
        self._distances()

    def _share(self, linked: np.ndarray, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        union = np.maximum(left, right) @ self.g.weights
        return np.divide(linked @ self.g.weights, union, out=np.zeros(union.shape), where=union > 0)

    def _union(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Weight of the union of each of the sources sets ``left (.., i, m)`` with each of ``right (j, m)``."""
        w = self.g.weights
        return (left @ w)[..., None] + right @ w - left @ (right * w).T

    @staticmethod
    def _over(part: np.ndarray, whole: np.ndarray) -> np.ndarray:
        return np.divide(part, whole, out=np.zeros(np.broadcast(part, whole).shape), where=whole > 0)

    @staticmethod
    def _ratio(spread: np.ndarray, d: np.ndarray) -> np.ndarray:
        return np.divide(spread, d, out=np.full(np.broadcast(spread, d).shape, np.inf), where=d > 0)

    def _fined(self, inside: np.ndarray, out: np.ndarray, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Share inside clusters, less the sources that also link to the outside."""
        if self.penalty == "none":
            return self._share(inside, left, right)
        p = self.g.p_violate if self.penalty == "relaxed" else 0.0
        return self._share(inside * (1 - (out >= 1) * (1 - p)), left, right)

    def _mean_sim(self, total: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        pairs = a * b
        return np.where(pairs > 0, 1 - np.divide(total, pairs, out=np.zeros(np.broadcast(total, pairs).shape), where=pairs > 0), 0.0)

    def _own_sim(self, total: np.ndarray, size: np.ndarray) -> np.ndarray:
        pairs = size * (size - 1)
        return np.where(pairs > 0, 1 - np.divide(total, pairs, out=np.zeros(np.broadcast(total, pairs).shape), where=pairs > 0), 0.0)

    def _distances(self) -> None:
        g, c = self.g, self.c
        eye = np.arange(c)
        has = self.size > 0
        self.has, self.full = has, has.any(0)
        self.ds = np.stack([self._mean_sim(self.sim[l], self.size[l][:, None], self.size[l][None]) for l in range(g.k)])
        for l in range(g.k):
            self.ds[l, eye, eye] = self._own_sim(self.sim[l, eye, eye], self.size[l])
        self.both = np.stack([has[l][:, None] & has[l][None] for l in range(g.k)])
        self.rate = {}  # directed shares, both ways
        self.own_rate = {}
        for l, r in g.counted:
            for a, b in ((l, r), (r, l)):
                self.rate[a, b] = self._over(self.link[a, b] @ g.weights, self._union(self.src[a], self.src[b]))
            self.own_rate[l, r] = self._fined(self.link[l, r][eye, eye], self._outside(self.link[l, r], self.link[r, l]), self.src[l], self.src[r])
        self.d = self._combine(self.ds, self.both, self.rate, self.own_rate)
        self.phi = self._phi(self.d[None], self._keyed(self.has[0], self.full)[None], self.full[None])[0]
        if self.objective != "db":
            self.phi = self._other_index()
        # for the moves: ratios, the three largest of each cluster, and which sources link two clusters for certain
        self.own = np.diagonal(self.d).copy()
        ratio = np.full((c, max(c, 3)), -np.inf)
        ratio[:, :c] = np.where(self.full[None] & ~np.eye(c, dtype=bool), self._ratio(self.own[:, None] + self.own[None], self.d), -np.inf)
        self.third = np.argsort(-ratio, axis=1, kind="stable")[:, :3].T
        self.top = np.take_along_axis(ratio, self.third.T, 1).T
        self.sure = {q: self.link[q] >= 1 for q in self.rate}

    def _outside(self, ab: np.ndarray, ba: np.ndarray) -> np.ndarray:
        """For each cluster, the sources that link a member to another cluster, either attribute inside."""
        c = len(ab)
        off = ~np.eye(c, dtype=bool)[..., None]
        return np.maximum((ab * off).max(1), (ba * off).max(1))

    def _own(self, rates: list, has: np.ndarray) -> np.ndarray:
        """Mean association distance inside clusters; ``has``: (k, ...)."""
        total, n = np.zeros(has.shape[1:]), np.zeros(has.shape[1:])
        for (l, r), x in rates:
            use = (has[l] & has[r]) if self.missing == "skip" else (has[l] | has[r])
            total += np.where(use, 1 - x, 0)
            n += use
        return np.divide(total, n, out=np.zeros(total.shape) if self.missing == "skip" else np.ones(total.shape), where=n > 0)

    def _combine(self, ds, both, rate, own_rate) -> np.ndarray:
        n = both.sum(0)
        s = np.where(n > 0, (ds * both).sum(0) / np.maximum(n, 1), 1.0)
        a = sum(1 - np.maximum(rate[l, r], rate[l, r].T) for l, r in self.g.counted) / len(self.g.counted)
        eye = np.arange(len(s))
        a[eye, eye] = self._own([(q, own_rate[q]) for q in self.g.counted], self.has)
        return (s + a) / 2

    def _keyed(self, keys: np.ndarray, full: np.ndarray) -> np.ndarray:
        return keys if self.phi_over == "key" else full

    @staticmethod
    def _phi(d: np.ndarray, keyed: np.ndarray, full: np.ndarray) -> np.ndarray:
        """For stacked distance matrices."""
        c = d.shape[-1]
        own = np.diagonal(d, axis1=1, axis2=2)
        with np.errstate(divide="ignore", invalid="ignore"):
            ratio = np.where(d > 0, (own[:, :, None] + own[:, None]) / d, np.inf)
        ratio = np.where(full[:, None, :] & ~np.eye(c, dtype=bool)[None], ratio, -np.inf)
        top = ratio.max(2)
        top = np.where(np.isneginf(top), own, top)
        n = keyed.sum(1)
        return np.where(keyed, top, 0).sum(1) / np.maximum(n, 1) + np.where(n == 0, np.inf, 0)

    def moves(self, nodes: np.ndarray) -> np.ndarray:
        """For nodes of one attribute, the objective with each of them in each cluster, ``(nodes, clusters)``; its
        present value for the present one, inf where barred."""
        self.refresh()
        if self.objective != "db":
            return self._tried(nodes)
        g, c, l = self.g, self.c, int(self.g.attr[nodes[0]])
        n, idx, at = len(nodes), np.arange(c), self.cl[nodes]
        rows, here = np.arange(n), idx == at[:, None]
        self.evaluations += n * c
        mates = np.flatnonzero(g.attr == l)
        rest = (self.cl[mates][None] == at[:, None]) & (mates[None] != nodes[:, None])
        others = [x for x in range(g.k) if x != l]
        # similarity of the left cluster, and of each target with the node in it, to all
        size = np.where(here, self.size[l] - 1, self.size[l])
        size_a, near, sim = size[rows, at], self.sum_near[l, nodes], self.sim[l]
        left_has = size_a > 0
        minus = sim[at] - near
        plus = np.where(here[:, None], (minus + near[rows, at][:, None])[:, :, None], sim[None] + near[:, None])
        has_col = size > 0
        n_plus = sum((self.both[x] for x in others), np.zeros((c, c), int))[None] + has_col[:, None]
        s_plus = sum((self.ds[x] * self.both[x] for x in others), np.zeros((c, c)))[None] + self._mean_sim(plus, (size + 1)[:, :, None], size[:, None]) * has_col[:, None]
        both_a = left_has[:, None] & self.has[l]
        n_minus = sum((self.both[x][at] for x in others), np.zeros((n, c), int)) + both_a
        s_minus = sum((self.ds[x][at] * self.both[x][at] for x in others), np.zeros((n, c))) + self._mean_sim(minus, size_a[:, None], self.size[l]) * both_a
        n_own = sum((self.has[x] for x in others), np.zeros(c, int)) + 1
        s_own = sum((self.ds[x, idx, idx] * self.has[x] for x in others), np.zeros(c)) + self._own_sim(sim[idx, idx] + 2 * near, size + 1)
        n_left = sum((self.has[x, at] for x in others), np.zeros(n, int)) + left_has
        s_left = sum((self.ds[x, at, at] * self.has[x, at] for x in others), np.zeros(n)) + self._own_sim(sim[at, at] - 2 * near[rows, at], size_a) * left_has
        # associations of the attribute of the nodes
        src_minus = (rest[:, :, None] * g.provided[mates]).max(1)
        src_plus = np.maximum(self.src[l], g.provided[nodes][:, None])
        a_plus, a_minus, own_plus, own_minus = np.zeros((n, c, c)), np.zeros((n, c)), [], []
        for q in g.counted:
            if l not in q:
                strong = np.maximum(self.rate[q], self.rate[q].T)
                a_plus += 1 - strong
                a_minus += 1 - strong[at]
                own_plus.append((q, self.own_rate[q]))
                own_minus.append((q, self.own_rate[q][at]))
                continue
            o = q[0] if q[1] == l else q[1]
            link, src, near_v = self.link[l, o], self.src[o], self.near[o, nodes]
            link_minus = (rest[:, :, None, None] * self.near[o, mates]).max(1)
            rate_plus = self._over(self._joined(link, near_v), self._union(src_plus, src))
            rate_minus = self._over(link_minus @ g.weights, self._union(src_minus, src))
            a_plus += 1 - np.maximum(rate_plus, np.where(here[:, None], rate_minus[:, :, None], self.rate[l, o].T))
            a_minus += 1 - np.maximum(rate_minus, self.rate[l, o][:, at].T)
            # inside, with the sources that also link to the outside
            sure, near_1, minus_1 = self.sure[l, o], near_v >= 1, link_minus >= 1
            self_ = sure[idx, idx].astype(int)
            out_row, out_col = sure.sum(1) - self_, sure.sum(0) - self_
            out_l = (out_row > 0) | (near_1.sum(1)[:, None] - near_1 > 0)
            out_o = out_col + np.where(here[:, :, None], 0, minus_1.astype(int) - sure[at]) > 0
            own_plus.append((q, self._fined(np.maximum(link[idx, idx], near_v), out_l | out_o, src_plus, src)))
            out_a = (minus_1.sum(1) - minus_1[rows, at] > 0) | (out_col[at] > 0) | near_1[rows, at]
            own_minus.append((q, self._fined(link_minus[rows, at], out_a, src_minus, src[at])))
        count = len(g.counted)
        has_plus = np.broadcast_to(self.has[:, None], (g.k, n, c)).copy()
        has_plus[l] = True
        has_left = self.has[:, at].copy()
        has_left[l] = left_has
        d_plus = (np.where(n_plus > 0, s_plus / np.maximum(n_plus, 1), 1.0) + a_plus / count) / 2
        d_minus = (np.where(n_minus > 0, s_minus / np.maximum(n_minus, 1), 1.0) + a_minus / count) / 2
        d_own = (s_own / n_own + self._own(own_plus, has_plus)) / 2
        d_left = (np.where(n_left > 0, s_left / np.maximum(n_left, 1), 1.0) + self._own(own_minus, has_left)) / 2
        phi = self._moved(at, here, has_left, l, d_plus, d_minus, d_own, d_left)
        if l in g.guarded:
            apart = (g.sims[nodes][:, mates] <= 0) & (mates[None] != nodes[:, None])
            phi[apart @ (self.cl[mates][:, None] == idx).astype(int) > 0] = np.inf
        if self.fixed:
            phi[:, ~self.full] = np.inf
            phi[self.size[:, at].sum(0) == 1] = np.inf
        phi[rows, at] = self.phi
        return phi

    def _other_index(self) -> float:
        d = self.d[np.ix_(self.full, self.full)]
        own, cross = np.diagonal(d), d[~np.eye(len(d), dtype=bool)].reshape(len(d), -1)
        if not cross.size:
            return 0.0
        if self.objective == "dunn":
            return -float(cross.min() / max(own.max(), 1e-9))
        near = cross.min(1)
        return -float(np.mean((near - own) / np.maximum(np.maximum(near, own), 1e-9)))

    def _joined(self, link: np.ndarray, near: np.ndarray) -> np.ndarray:
        """Weight of the sources that link i or a node to j: ``link (i, j, m)``, ``near (nodes, j, m)``."""
        w = self.g.weights
        if not self.g.plain:
            return np.maximum(link, near[:, None]) @ w
        both = np.matmul(link.transpose(1, 0, 2), (near * w).transpose(1, 2, 0))  # (j, i, nodes)
        return link @ w + (near @ w)[:, None] - both.transpose(2, 1, 0)

    def _tried(self, nodes: np.ndarray) -> np.ndarray:
        how = {"penalty": self.penalty, "missing": self.missing, "phi_over": self.phi_over, "objective": self.objective}
        phi = np.full((len(nodes), self.c), np.inf)
        self.evaluations += phi.size
        for i, v in enumerate(nodes):
            apart = (self.g.attr == self.g.attr[v]) & (self.g.sims[v] <= 0) & (np.arange(len(self.cl)) != v)
            barred = set(self.cl[apart]) if self.g.attr[v] in self.g.guarded else set()
            for j in set(range(self.c)) - barred:
                cl = self.cl.copy()
                cl[v] = j
                phi[i, j] = self.phi if j == self.cl[v] else Climb(self.g, cl, **how).phi
        return phi

    def _moved(self, at, here, has_left, l, d_plus, d_minus, d_own, d_left) -> np.ndarray:
        """The objective for each node and target, ``(n, target)``; the last axis of what is bigger is another cluster."""
        idx, full, left_full = np.arange(self.c), self.full, has_left.any(0)
        keyed = self._keyed(self.has[0], full)
        stays = ~here[:, None] & ~np.eye(self.c, dtype=bool)  # neither left nor target
        out = [(t == at[:, None, None]) | (t == idx[:, None]) for t in self.third[:2]]
        most = np.where(~out[0], self.top[0], np.where(~out[1], self.top[1], self.top[2]))
        to_left = self._ratio(d_left[:, None] + self.own, d_minus)
        to_target = self._ratio(d_own[:, :, None] + self.own, d_plus)
        most = np.maximum(np.maximum(most, np.where(left_full[:, None], to_left, -np.inf)[:, None]), to_target)
        counts = stays & keyed
        total, n = np.where(counts, most, 0).sum(2), counts.sum(2)
        # the left cluster, against the target and the best of the others
        cross = self._ratio(d_left[:, None] + d_own, d_plus[np.arange(len(at))[:, None], idx[None], at[:, None]])
        top = np.where(stays & full, to_left[:, None], -np.inf).max(2)
        key_left = (has_left[0] if self.phi_over == "key" else left_full)[:, None]
        total, n = total + np.where(key_left, np.maximum(top, cross), 0), n + key_left
        # the target
        top = np.maximum(np.where(stays & full, to_target, -np.inf).max(2), np.where(left_full[:, None], cross, -np.inf))
        key_target = (self.has[0] | (l == 0)) if self.phi_over == "key" else np.ones(self.c, bool)
        total, n = total + np.where(key_target, np.where(np.isneginf(top), d_own, top), 0), n + key_target
        return np.where(n > 0, total / np.maximum(n, 1), np.inf)

    def run(self, order: list[int], most: int = 50, memo: dict | None = None) -> list[tuple[float, int]]:
        """Passes over the nodes until nothing moves: (objective, moves) of each. Ties stay, then the lower cluster.

        ``order``: nodes attribute by attribute, in ascending order inside. ``memo`` keeps, by clustering and
        attribute, where each node would go.
        """
        memo = {} if memo is None else memo
        groups = [np.array(list(v)) for _, v in groupby(order, key=lambda v: self.g.attr[v])]

        def value() -> float:
            key = self.cl.tobytes()
            if key not in memo:
                self.refresh()
                memo[key] = float(self.phi)
            return memo[key]

        history = [(value(), 0)]
        for _ in range(most):
            moved = 0
            for nodes in groups:
                done = 0
                while done < len(nodes):
                    key = (self.cl.tobytes(), nodes.tobytes())
                    if key not in memo:
                        phi = self.moves(nodes)
                        best = (phi <= phi.min(1)[:, None] + 1e-12).argmax(1)
                        memo[key] = np.where(phi[np.arange(len(nodes)), best] < self.phi - 1e-12, best, -1)
                    go = np.flatnonzero(memo[key][done:] >= 0)
                    if not len(go):
                        break
                    done += int(go[0])
                    cl = self.cl.copy()
                    cl[nodes[done]] = memo[key][done]
                    self.place(cl)
                    moved, done = moved + 1, done + 1
            history.append((value(), moved))
            if not moved:
                break
        self.refresh()
        return history


def assign(weights: np.ndarray) -> list[tuple[int, int]]:
    """One-to-one matching of the largest total weight, by shortest augmenting paths; pairs of weight 0 are left out."""
    rows, cols = weights.shape

    def cost(i: int) -> np.ndarray:
        return np.concatenate([-weights[i], np.zeros(max(0, rows - cols))])

    return [(i, j) for i, j, _ in matched(cost, rows, cols) if weights[i, j] > 0]


def matched(cost: Callable[[int], np.ndarray], rows: int, cols: int) -> list[tuple[int, int, float]]:
    """The matching of the least total cost with the cost of each pair, in the order of columns; ``cost(i)``: the costs of
    row i, none over 0, with zeros for the columns short of a square.

    Rows short of a square would cost nothing anywhere, so each took a free column and moved no other: they are left out."""
    n = max(rows, cols)
    u, v, way = np.zeros(rows + 1), np.zeros(n + 1), np.zeros(n + 1, int)
    match = np.zeros(n + 1, int)  # row of each column, 1-based
    for i in range(1, rows + 1):
        match[0], j0 = i, 0
        least, used = np.full(n + 1, np.inf), np.zeros(n + 1, bool)
        while True:
            used[j0] = True
            i0 = match[j0]
            free = ~used[1:]
            now = cost(i0 - 1) - u[i0] - v[1:]
            better = free & (now < least[1:])
            least[1:][better] = now[better]
            way[1:][better] = j0
            j1 = int(np.where(free, least[1:], np.inf).argmin()) + 1
            delta = least[j1]
            u[match[used]] += delta
            v[used] -= delta
            least[1:][free] -= delta
            j0 = j1
            if match[j0] == 0:
                break
        while j0:
            match[j0] = match[way[j0]]
            j0 = way[j0]
    return [(int(match[j]) - 1, j - 1, float(cost(match[j] - 1)[j - 1])) for j in range(1, cols + 1) if match[j]]


def greedy_assign(weights: np.ndarray) -> list[tuple[int, int]]:
    out, rows, cols = [], set(), set()
    for flat in np.argsort(-weights, axis=None, kind="stable"):
        i, j = np.unravel_index(flat, weights.shape)
        if weights[i, j] > 0 and i not in rows and j not in cols:
            out.append((int(i), int(j)))
            rows.add(i)
            cols.add(j)
    return out


def value_clusters(g: Graph, cut: float) -> np.ndarray:
    """Single-link clusters of each attribute's values at ``cut``; a guarded attribute's different values stay apart."""
    label = np.arange(len(g.attr))
    near = (g.sims >= cut) & (g.attr[:, None] == g.attr[None])
    before = None
    while before is None or (label != before).any():
        before = label
        label = np.where(near, before[None], len(label)).min(1).clip(max=before)
    return label


def initial(g: Graph, how: str = "hungarian", cut: float = 0.9) -> np.ndarray:
    """Starting clusters: each non-key attribute's value clusters matched one to one to the key's by summed support;
    ``records``: each goes to the key's cluster that it has most support with, so several may go to one."""
    label = np.arange(len(g.attr)) if how == "singletons" else value_clusters(g, cut)
    if how in ("singletons", "value_clusters"):
        return label
    out = label.copy()
    keys = np.unique(label[g.attr == 0])
    total = g.support @ g.weights
    for l in range(1, g.k):
        mine = np.unique(label[g.attr == l])
        if not len(keys) or not len(mine):
            continue
        rows, cols = ((label[g.attr == a][None] == x[:, None]).astype(float) for a, x in ((0, keys), (l, mine)))
        w = rows @ total[np.ix_(g.attr == 0, g.attr == l)] @ cols.T
        best = [(int(w[:, j].argmax()), j) for j in range(len(mine)) if w[:, j].max() > 0]
        for i, j in best if how == "records" else (assign if how == "hungarian" else greedy_assign)(w):
            out[(label == mine[j]) & (g.attr == l)] = keys[i]
    return out


def lines(g: Graph, inits: tuple[str, ...], orders: int, cut: float, shuffles: int, begin: Callable[[str], np.ndarray] | None = None) -> list[tuple[np.ndarray, list[int]]]:
    """The climbs to take: starting clusters, those that differ, each with every order of the nodes. ``begin``: the start
    of a name, for graphs of another form."""
    seen, out = set(), []
    # the key first; then the key last or amid: cyclic shifts of the order
    shifts = [(*range(i, g.k), *range(i)) for i in range(g.k)][: min(orders, factorial(g.k))]
    ways = [[int(v) for l in shift for v in np.flatnonzero(g.attr == l)] for shift in shifts]
    ways += [np.random.default_rng(i).permutation(len(g.attr)).tolist() for i in range(shuffles)]
    for init in inits:
        start = begin(init) if begin else initial(g, init, cut)
        mark = tuple(np.unique(start, return_inverse=True)[1])
        if mark not in seen:
            seen.add(mark)
            out += [(start, nodes) for nodes in ways]
    return out


def joint_cluster(g: Graph, inits: tuple[str, ...] = ("hungarian", "greedy"), orders: int = 3, cut: float = 0.9, most: int = 50, shuffles: int = 0, **how) -> tuple[np.ndarray, float, list[tuple[float, int]], int]:
    """Best of the starts and node orders: clusters, objective, its history, objective evaluations.

    ``orders``: attribute orders, the key first, then cyclic shifts; ``shuffles``: orders of all nodes at random, besides.
    """
    best, memo = None, {}
    for start, nodes in lines(g, inits, orders, cut, shuffles):
        climb = Climb(g, start, **how)
        history = climb.run(nodes, most, memo)
        if best is None or climb.phi < best[1] - 1e-12:
            best = (climb.cl.copy(), float(climb.phi), history, climb.evaluations)
    return best
