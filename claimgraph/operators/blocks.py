"""Cluster distances and indices of whole blocks in arrays, as ``distance`` has them as joins.

Records are shuffled once by block and nothing is written between; a task works one block after the other out. Source
sets are not laid out by pairs of clusters, so a block of c clusters, n values and m sources takes some c^2 + n^2 + c m
numbers, as its own rows of distances do.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

_NONE = np.iinfo(np.int64).max
_SCHEMAS = {"distances": "block long, ci string, cj string, d_s double, d_a double, d double", "phi": "block long, phi double", "dunn": "block long, dunn double", "silhouette": "block long, silhouette double"}


def _over(part: np.ndarray, whole: np.ndarray) -> np.ndarray:
    return np.divide(part, whole, out=np.zeros(np.shape(part)), where=whole > 0)


def block_distances(source: np.ndarray, values: list[np.ndarray], owners: list[np.ndarray], attrs: tuple[str, ...], exact: tuple[str, ...], extent: float, cut: float, penalty: str, p_violate: float) -> tuple[list[str], np.ndarray, np.ndarray, np.ndarray]:
    """Of one block: names of the clusters in order, which of them have a value of each attribute, ``d_s`` and ``d_a``.

    A value's cluster is its least owner, or itself; no value and no owner is ``_NONE``."""
    _, src = np.unique(source, return_inverse=True)
    m, reps, named, place = int(src.max()) + 1, [], [], []
    for a, x, owner in zip(attrs, values, owners):
        rep, at = np.unique(x, return_inverse=True)
        least = np.full(len(rep), _NONE)
        np.minimum.at(least, at, owner)
        names = [f"e{o}" if o != _NONE else f"{a}:{r}" for r, o in zip(rep.tolist(), least.tolist())]
        if len(rep) and rep[-1] == _NONE:
            rep, names[-1] = rep[:-1], None
        reps.append(rep)
        named.append(names)
        place.append(at)
    order = sorted({x for names in named for x in names if x is not None})
    code = {x: i for i, x in enumerate(order)} | {None: -1}
    c, k = len(order), len(attrs)
    cl = [np.array([code[x] for x in names], int) for names in named]
    of = [x[at] for x, at in zip(cl, place)]  # cluster of each record's value
    given, has = np.zeros((k, c, m)), np.zeros((k, c), bool)
    total, shared = np.zeros((c, c)), np.zeros((c, c), int)
    for i, a in enumerate(attrs):
        there = of[i] >= 0
        given[i, of[i][there], src[there]] = 1
        mine = cl[i][: len(reps[i])]
        n = np.bincount(mine, minlength=c)
        has[i] = n > 0
        pairs = np.outer(n, n)
        np.fill_diagonal(pairs, n * (n - 1))
        alike = np.zeros((c, c))
        if a not in exact and len(mine):
            x = reps[i].astype(float)
            sim = 1 - np.abs(x[:, None] - x) / extent
            sim[sim < cut] = 0
            np.fill_diagonal(sim, 0)
            hot = np.zeros((len(x), c))
            hot[np.arange(len(x)), mine] = 1
            alike = hot.T @ sim @ hot
        both = has[i][:, None] & has[i]
        total += np.where(both & (pairs > 0), 1 - _over(alike, pairs), 0)
        shared += both
    d_s = np.where(shared > 0, total / np.maximum(shared, 1), 1.0)
    apart, near, counted = np.zeros((c, c)), np.zeros(c), np.zeros(c, int)
    size = given.sum(2)
    for l in range(k):
        for r in range(l + 1, k):
            there = (of[l] >= 0) & (of[r] >= 0)
            edge = np.unique((of[l][there] * c + of[r][there]) * m + src[there])
            who, u, v = edge % m, edge // m // c, edge // m % c
            weight = np.ones(len(edge))
            if penalty != "none":
                out, cross = np.zeros((c, m), bool), u != v
                out[u[cross], who[cross]] = out[v[cross], who[cross]] = True
                weight[~cross & out[u, who]] = p_violate if penalty == "relaxed" else 0.0
            linked = np.bincount(edge // m, weight, c * c).reshape(c, c)
            share = _over(linked, size[l][:, None] + size[r] - given[l] @ given[r].T)
            apart += 1 - np.maximum(share, share.T)
            use = has[l] | has[r]
            near += np.where(use, 1 - np.diagonal(share), 0)
            counted += use
    d_a = apart / (k * (k - 1) // 2)
    np.fill_diagonal(d_a, np.where(counted > 0, near / np.maximum(counted, 1), 1.0))
    return order, has, d_s, d_a


def _index(what: str, d: np.ndarray, keyed: np.ndarray) -> float | None:
    """Of a block; None where there is none."""
    own, off = np.diagonal(d), ~np.eye(len(d), dtype=bool)
    if what == "phi":
        spread = own[:, None] + own
        ratio = np.divide(spread, d, out=np.full(d.shape, np.inf), where=d != 0)
        top = np.where(off, ratio, -np.inf).max(1) if len(d) > 1 else own
        return float(top[keyed].mean()) if keyed.any() else None
    if what == "dunn":
        return float(d[off].min() / own.max()) if len(d) > 1 and own.max() > 0 else None
    near = np.where(off, d, np.inf).min(1)
    most = np.maximum(near, own)
    return float(((near - own)[most > 0] / most[most > 0]).mean()) if (most > 0).any() else None


def _whole(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[list[np.ndarray], np.ndarray]]:
    """Columns of runs of whole blocks, and where each block begins, with the end."""
    held: list[np.ndarray] | None = None
    for got in batches:
        now = [c.fill_null(_NONE).to_numpy(zero_copy_only=False) for c in got.columns]
        now = now if held is None else [np.concatenate(x) for x in zip(held, now)]
        if not len(now[0]):
            continue
        cuts = np.concatenate([[0], np.flatnonzero(np.diff(now[0])) + 1])
        if len(cuts) > 1:
            yield [c[: cuts[-1]] for c in now], cuts
        held = [c[cuts[-1] :] for c in now]
    if held is not None and len(held[0]):
        yield held, np.array([0, len(held[0])])


def distances(owned: DataFrame, attrs: tuple[str, ...] = ("n", "p", "a"), *, exact: tuple[str, ...] = ("p",), extent: float = 10_000_000.0, cut: float = 0.95, penalty: str = "none", p_violate: float = 0.2, what: str = "distances", phi_over: str = "key") -> DataFrame:
    """``<block, source, attrs.., <attr>_owner..>`` (longs, see ``metrics.gold_owners``) -> ``<block, ci, cj, d_s, d_a, d>`` for
    ci <= cj, or ``<block, phi>``, ``<block, dunn>``, ``<block, silhouette>`` with ``what``. Clusters: the values of one owner,
    the least if there are several; values of none stand alone. Null values are no claims. The key is the first attribute.
    """
    k = len(attrs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for columns, cuts in _whole(batches):
            blocks, names, parts = [], [], []
            for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist()):
                block, source, *rest = (c[lo:hi] for c in columns)
                order, has, d_s, d_a = block_distances(source, rest[:k], rest[k:], attrs, exact, extent, cut, penalty, p_violate)
                if not order:
                    continue
                d = (d_s + d_a) / 2
                if what == "distances":
                    i, j = np.triu_indices(len(order))
                    blocks.append(np.full(len(i), block[0]))
                    names.append((np.array(order, object)[i], np.array(order, object)[j]))
                    parts.append(np.stack([d_s[i, j], d_a[i, j], d[i, j]]))
                elif what != "silhouette" or len(order) > 1:
                    value = _index(what, d, has[0] if phi_over == "key" else np.ones(len(order), bool))
                    if what != "phi" or value is not None:
                        blocks.append(block[:1])
                        parts.append(value)
            if not blocks:
                continue
            out = [pa.array(np.concatenate(blocks), pa.int64())]
            if what == "distances":
                out += [pa.array(np.concatenate(x), pa.string()) for x in zip(*names)] + [pa.array(x) for x in np.concatenate(parts, axis=1)]
            else:
                out.append(pa.array(parts, pa.float64()))
            yield pa.record_batch(out, names=[x.split()[0] for x in _SCHEMAS[what].split(", ")])

    rows = owned.select("block", "source", *attrs, *[f"{a}_owner" for a in attrs]).where(F.col("block").isNotNull())
    return rows.repartition("block").sortWithinPartitions("block").mapInArrow(run, _SCHEMAS[what])


def _tables(batches: Iterator[pa.RecordBatch], least: int = 20_000) -> Iterator[pa.Table]:
    """Runs of whole blocks, of some ``least`` rows; the first column is the block, equal ones follow each other."""
    held, rows, want = [], 0, least
    for got in batches:
        held.append(got)
        rows += got.num_rows
        if rows < want:
            continue
        table = pa.Table.from_batches(held)
        cuts = np.flatnonzero(np.diff(table.column(0).fill_null(_NONE).to_numpy()))
        if not len(cuts):
            want = 2 * rows
            continue
        yield table.slice(0, int(cuts[-1]) + 1)
        held, want = table.slice(int(cuts[-1]) + 1).to_batches(), least
        rows = sum(b.num_rows for b in held)
    if rows:
        yield pa.Table.from_batches(held)


def _numbers(column: pa.ChunkedArray, exact: bool) -> np.ndarray:
    """Doubles, nan for null; of values that are equal or not, their codes."""
    whole = pa.concat_arrays(column.chunks)
    return (whole.dictionary_encode().indices if exact else whole).cast(pa.float64()).to_numpy(zero_copy_only=False)


def _linked(left: list[np.ndarray], right: list[np.ndarray], exact: list[bool], link: float, extent: float, cut: float) -> np.ndarray:
    """Whether the mean similarity over the attributes that both have is ``link`` or more."""
    total, n = 0.0, 0
    for x, y, same in zip(left, right, exact):
        gap = np.abs(x[:, None] - y)
        s = (gap == 0) * 1.0 if same else 1 - gap / extent
        total = total + np.where(s >= cut, s, 0.0)
        n = n + ~np.isnan(gap)
    return total / np.maximum(n, 1) >= np.where(n > 0, link - 1e-9, np.inf)


def _components(rec: np.ndarray, values: list[np.ndarray], whole: int = 1024, **how) -> np.ndarray:
    """The least record that links lead to, of each record of a block. Of more than ``whole`` records the links are
    followed from one record to the next, so that no table of all pairs is held."""
    order = np.argsort(rec, kind="stable")
    rec, values = rec[order], [x[order] for x in values]
    label = np.searchsorted(rec, rec)
    if len(rec) <= whole:
        near, before = _linked(values, values, **how) | (label[:, None] == label), None
        while before is None or (label != before).any():
            before = label
            label = np.where(near, before, len(rec)).min(1)
    else:
        left = np.arange(len(rec))
        while len(left):
            first, left = left[:1], left[1:]
            reached, now = [first], first
            while len(now) and len(left):
                at, now = now[:256], now[256:]
                hit = _linked([x[at] for x in values], [x[left] for x in values], **how).any(0) | np.isin(rec[left], rec[at])
                reached.append(left[hit])
                now, left = np.concatenate([now, left[hit]]), left[~hit]
            label[np.concatenate(reached)] = first[0]
    out = np.empty_like(rec)
    out[order] = rec[label]
    return out


def link(records: DataFrame, attrs: tuple[str, ...] = ("n", "p", "a"), *, exact: tuple[str, ...] = ("p",), least: float = 0.85, extent: float = 10_000_000.0, cut: float = 0.95) -> DataFrame:
    """``<block, rec_id, source, attrs..>`` with ``entity``: the least record of the block to which links lead. A record id
    belongs to one block. Links of a null block are none, and a null value is not compared."""
    flags = [a in exact for a in attrs]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _tables(batches):
            block, rec = t.column(0).fill_null(_NONE).to_numpy(), t.column(1).to_numpy()
            values = [_numbers(t.column(3 + i), same) for i, same in enumerate(flags)]
            cuts = np.concatenate([[0], np.flatnonzero(np.diff(block)) + 1, [len(block)]]).tolist()
            found = rec.copy()
            for lo, hi in zip(cuts[:-1], cuts[1:]):
                if hi - lo > 1 and block[lo] != _NONE:
                    found[lo:hi] = _components(rec[lo:hi], [x[lo:hi] for x in values], exact=flags, link=least, extent=extent, cut=cut)
            yield from t.append_column("entity", pa.array(found)).to_batches()

    ready = records.select(F.col("block").cast("long").alias("block"), F.col("rec_id").cast("long").alias("rec_id"), "source", *attrs)
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in ready.schema)
    return ready.repartition("block").sortWithinPartitions("block").mapInArrow(run, f"{fields}, entity long")


def join_ends(rows: DataFrame, u: str = "u", v: str = "v") -> DataFrame:
    """Rows of edges between ``u`` and ``v`` (longs) inside their ``block``, with ``component``: the least id reachable."""
    columns = ["block", *[c for c in rows.columns if c != "block"]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _tables(batches):
            block, left, right = (t.column(c).to_numpy() for c in ("block", u, v))
            _, name = np.unique(block, return_inverse=True)
            every = np.stack([np.tile(name, 2), np.concatenate([left, right])])
            order = np.lexsort(every[::-1])  # ids of a block in order
            new = np.concatenate([[True], (np.diff(every[:, order]) != 0).any(0)])
            code = np.empty(len(order), int)
            code[order] = np.cumsum(new) - 1
            ids = every[1, order[new]]
            a, b = code[: len(block)], code[len(block) :]
            label, before = np.arange(len(ids)), None
            while before is None or (label != before).any():
                before = label.copy()
                low = np.minimum(label[a], label[b])
                for x in (before[a], before[b], a, b):
                    np.minimum.at(label, x, low)
                label = label[label]
            yield from t.append_column("component", pa.array(ids[label[a]])).to_batches()

    ready = rows.select(*columns)
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in ready.schema)
    return ready.repartition("block").sortWithinPartitions("block").mapInArrow(run, f"{fields}, component long")


def pair_counts(entities: DataFrame, gold: DataFrame, key: str = "n", others: tuple[str, ...] = ("p", "a")) -> DataFrame:
    """``<attr, m, g, b>``: pairs of a value of ``key`` and one of ``attr`` that some entity of ``entities``, of ``gold`` or of both
    has; both ``<block, entity, attr, rep>``. A row for each of ``others``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _tables(batches):
            block, mine, entity = (t.column(i).to_numpy() for i in range(3))
            attr, rep = (pa.concat_arrays(c.chunks).dictionary_encode() for c in t.columns[3:5])
            names, attr, rep = attr.dictionary.to_pylist(), attr.indices.to_numpy(), rep.indices.to_numpy().astype(np.int64)
            _, block = np.unique(block, return_inverse=True)
            order = np.lexsort((entity, block, mine))
            change = np.concatenate([[0], ((np.diff(mine[order]) != 0) | (np.diff(block[order]) != 0) | (np.diff(entity[order]) != 0)).astype(int)])
            group = np.empty(len(order), int)
            group[order] = np.cumsum(change)
            value = block * (int(rep.max()) + 1) + rep  # values of a block
            _, value = np.unique(value, return_inverse=True)
            keys = np.flatnonzero(attr == (names.index(key) if key in names else -1))
            keys = keys[np.argsort(group[keys], kind="stable")]
            for other in others:
                at = np.flatnonzero(attr == (names.index(other) if other in names else -1))
                lo, hi = np.searchsorted(group[keys], group[at]), np.searchsorted(group[keys], group[at], "right")
                n = hi - lo
                right = np.repeat(at, n)
                left = keys[np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(lo, n)]
                pair = value[left] * len(value) + value[right]
                ours, true = np.unique(pair[mine[right] == 1]), np.unique(pair[mine[right] == 0])
                both = len(np.intersect1d(ours, true, assume_unique=True))
                yield pa.RecordBatch.from_pylist([{"attr": other, "m": len(ours), "g": len(true), "b": both}])

    side = lambda df, mine: df.select(F.col("block").cast("long").alias("block"), F.lit(mine).alias("mine"), F.col("entity").cast("long").alias("entity"), "attr", F.col("rep").cast("string").alias("rep")).where("block is not null and entity is not null and rep is not null")
    rows = side(entities, 1).union(side(gold, 0)).repartition("block").sortWithinPartitions("block")
    none = reduce(lambda x, y: x.union(y), [entities.sparkSession.range(1).select(F.lit(a).alias("attr"), *[F.lit(0).cast("long").alias(c) for c in "mgb"]) for a in others])
    return rows.mapInArrow(run, "attr string, m long, g long, b long").union(none).groupBy("attr").agg(*[F.sum(c).alias(c) for c in "mgb"])
