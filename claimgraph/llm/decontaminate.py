"""Benchmark decontamination by SimHash of item-sized windows.

Each benchmark item has a 64-bit SimHash of its word shingles, weighted by their counts, and so has every window of a
text that is as long as some item and begins at some word. A multi-index finds the items for each window: cut into
four blocks, two fingerprints at most ``RADIUS`` bits apart differ in at most a quarter of those in some block, so each
item is entered under all such values of each of its blocks. What it finds within the radius is verified by the exact
weighted Jaccard similarity of the words' shingles, behind an upper bound on it.

Windows are worked out for all places of a run of texts at once, and for the lengths in ascending order: the counts of
64 bits over a window are kept as bit planes, 64 to a machine word, to which one more length adds a few shingles.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from functools import cached_property
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from claimgraph.llm.runs import Run, add_planes, in_runs, simhash
from claimgraph.llm.worker_state import only

#: Words of a shingle; least weighted similarity; bits that verified pairs may differ by; items a pass holds.
SHINGLE, ALIKE, RADIUS, PASS = 5, 0.8, 19, 4096
#: Blocks of a fingerprint; items a table of the index has; places worked out at once.
_BLOCKS, _BANK, _AT_ONCE = 4, 8, 1 << 16
_WIDTH = 64 // _BLOCKS
_NEAR = np.array([sum(1 << i for i in c) for n in range(RADIUS // _BLOCKS + 1) for c in combinations(range(_WIDTH), n)], np.uint16)

def _grams(words: list[bytes], size: int) -> Counter:
    return Counter(zip(*(words[i:] for i in range(size)))) if len(words) >= size else Counter([tuple(words)])


def _alike(a: Counter, b: Counter) -> float:
    shared = sum((a & b).values())
    return shared / (a.total() + b.total() - shared)


def _above(total: list[np.ndarray], level: int) -> np.ndarray:
    """The bits whose count exceeds ``level``."""
    out = np.zeros_like(total[0])
    for j, plane in enumerate(total):
        out = plane & out if level >> j & 1 else plane | out
    return out


def window_fingerprints(hashes: np.ndarray, lengths: list[int]) -> Iterator[tuple[int, int, np.ndarray]]:
    """``(first place, shingles, fingerprints)``: SimHash of the windows of each of ``lengths`` (ascending) shingles
    from each place on, in pieces. A bit is set where over half of the shingles have it."""
    steps = np.diff([0, *lengths]).tolist()
    ladder = max(steps).bit_length()
    for at in range(0, len(hashes) - lengths[0] + 1, _AT_ONCE):
        n = min(_AT_ONCE, len(hashes) - lengths[0] + 1 - at)
        reach = hashes[at : at + n + lengths[-1]]
        sums = [[np.concatenate([reach, np.zeros(n + lengths[-1] - len(reach), np.uint64)])]]
        for k in range(1, ladder):  # counts over 2 ** k shingles
            half = 1 << k - 1
            sums.append([p[:-half] for p in sums[-1]])
            add_planes(sums[-1], [p[half:] for p in sums[-2]], 1 << k)
        total: list[np.ndarray] = []
        done = 0
        for length, step in zip(lengths, steps):
            for k in range(ladder):
                if step >> k & 1:
                    add_planes(total, [p[done : done + n] for p in sums[k]], done + (1 << k))
                    done += 1 << k
            yield at, length, _above(total, length // 2)


class Bank:
    """Up to ``_BANK`` fingerprints by the values of their blocks: a table says of a value whether one of them is near."""

    def __init__(self, fps: np.ndarray) -> None:
        self.fps = fps

    @cached_property
    def tables(self) -> np.ndarray:
        out = np.zeros((_BLOCKS, 1 << _WIDTH), np.bool_)
        for value in self.fps.tolist():
            for b in range(_BLOCKS):
                out[b][(value >> b * _WIDTH & (1 << _WIDTH) - 1) ^ _NEAR] = True
        return out

    def __getstate__(self) -> dict:
        return {"fps": self.fps}  # workers make the tables anew

    def near(self, fps: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        """For each of its fingerprints, the places of those in ``fps`` within the radius."""
        blocks = np.ascontiguousarray(fps).astype("<u8", copy=False).view("<u2").reshape(-1, _BLOCKS)
        hits = self.tables[0].take(blocks[:, 0], mode="wrap")
        for b in range(1, _BLOCKS):
            hits |= self.tables[b].take(blocks[:, b], mode="wrap")
        some = np.flatnonzero(hits)
        fps = fps[some]
        for j, value in enumerate(self.fps):
            mine = np.flatnonzero(np.bitwise_count(fps ^ value) <= RADIUS)
            if len(mine):
                yield j, some[mine]


class Items:
    """The index of one pass of items, by words of a shingle and shingles of an item."""

    def __init__(self, ids: list[int | None], texts: list[str | None]) -> None:
        run = Run(pa.array(texts, pa.string()))
        count = np.diff(run.first)
        keep = np.flatnonzero(count)
        self.ids = [ids[i] for i in keep]
        self.counts: list[Counter] = []
        lists: dict[tuple[int, int], list[tuple[int, int]]] = {}
        self.known: dict[int, np.ndarray] = {}
        for place, i in enumerate(keep):
            n, first = int(count[i]), int(run.first[i])
            size = min(SHINGLE, n)
            h = run.shingles(size)[first : first + n - size + 1]
            self.known[size] = np.union1d(self.known.get(size, h[:0]), h)
            self.counts.append(_grams(run.words(first, n), size))
            lists.setdefault((size, n - size + 1), []).append((place, int(next(window_fingerprints(h, [len(h)]))[2][0])))
        self.places = {k: [[p for p, _ in v[i : i + _BANK]] for i in range(0, len(v), _BANK)] for k, v in lists.items()}
        self.banks = {k: [Bank(np.array([fp for _, fp in v[i : i + _BANK]], np.uint64)) for i in range(0, len(v), _BANK)] for k, v in lists.items()}
        self.lengths = {s: sorted(m for t, m in lists if t == s) for s in sorted({s for s, _ in lists})}

    def search(self, texts: pa.Array) -> dict[tuple[int, int], tuple[float, int]]:
        """(place of the text, place of the item) -> (similarity, first word) of the best window, the first of equals."""
        found: dict[tuple[int, int], tuple[float, int]] = {}
        if self.ids and len(texts):
            for at, run in in_runs(texts):
                self._run(run, at, found)
        return found

    def _run(self, run: Run, base: int, found: dict) -> None:
        def verify(text: int, first: int, n: int, size: int, place: int) -> None:
            alike = _alike(_grams(run.words(first, n), size), self.counts[place])
            key = base + text, place
            if alike >= ALIKE and (key not in found or alike > found[key][0]):
                found[key] = alike, first - int(run.first[text])

        for size, lengths in self.lengths.items():
            h = run.shingles(size)
            # how many shingles of a window any item has: no fewer than it shares with one of them
            known = self.known[size]
            spot = np.minimum(np.searchsorted(known, h), len(known) - 1)
            reach = np.concatenate([[0], np.cumsum(known[spot] == h)])
            lengths = [m for m in lengths if m <= len(h)]
            for at, m, fps in window_fingerprints(h, lengths) if lengths else ():
                least = 2 * m * ALIKE / (1 + ALIKE) - 1e-9
                for bank, places in zip(self.banks[size, m], self.places[size, m]):
                    for j, near in bank.near(fps):
                        firsts = near[near + at + m < len(reach)] + at
                        firsts = firsts[reach[firsts + m] - reach[firsts] >= least]
                        texts = np.searchsorted(run.first, firsts, side="right") - 1
                        for text, first in zip(texts.tolist(), firsts.tolist()):
                            if first + m + size - 1 <= run.first[text + 1]:
                                verify(text, first, m + size - 1, size, places[j])
        self._short(run, verify)

    def _short(self, run: Run, verify) -> None:
        """Texts shorter than an item: the whole text is the window."""
        lengths = self.lengths.get(SHINGLE, [])
        shingles = np.diff(run.first) - SHINGLE + 1
        texts = np.flatnonzero((shingles >= 1) & (shingles < (lengths[-1] if lengths else 0)))
        if not len(texts):
            return
        m, begins = shingles[texts], run.first[texts]
        offsets = np.cumsum(m) - m
        h = run.shingles(SHINGLE)[np.repeat(begins - offsets, m) + np.arange(int(m.sum()))]
        fps = simhash(h, m)
        for length in lengths:
            mine = np.flatnonzero((m < length) & (m >= ALIKE * length - 1e-9))
            if len(mine):
                for bank, places in zip(self.banks[SHINGLE, length], self.places[SHINGLE, length]):
                    for j, near in bank.near(fps[mine]):
                        for i in mine[near].tolist():
                            verify(int(texts[i]), int(begins[i]), int(m[i]) + SHINGLE - 1, SHINGLE, places[j])


def _passes(items: DataFrame, size: int) -> Iterator[Items]:
    """The items in blocks of about ``size``, so that what a pass holds is bounded."""
    keyed = items.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).distinct()
    n = keyed.count()
    blocks = max(1, -(-n // size))
    place = F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) if blocks > 1 else F.lit(0)
    for b in range(blocks):
        rows = keyed.where(place == b).orderBy("item_id", "text").collect()
        yield Items([r[0] for r in rows], [r[1] for r in rows])


def matches(docs: DataFrame, items: DataFrame, size: int = PASS, text: str = "text") -> DataFrame:
    """``<doc_id, item_id, similarity, first_word>``: the pairs of documents and items they hold, best window each.

    Null and empty texts hold nothing and items without words are held by nothing; an item of fewer words than a
    shingle is one shingle; a text shorter than an item is compared as a whole. Repeated rows give repeated pairs; a
    null doc_id or item_id is returned as such; of equal windows the first counts; an empty table gives no rows. Extra
    columns are not read. No shuffle: whole texts stream past the items, a pass of which is broadcast.
    """
    out = None
    for block in _passes(items, size):
        shared = docs.sparkSession.sparkContext.broadcast(block)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            only("passages")
            index = shared.value
            for got in batches:
                rows = [(got.column(0)[d].as_py(), index.ids[i], a, at) for (d, i), (a, at) in sorted(index.search(got.column(1)).items())]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows) if rows else [[]] * 4, (pa.int64(), pa.int64(), pa.float64(), pa.int64()))], names=["doc_id", "item_id", "similarity", "first_word"])

        here = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(run, "doc_id long, item_id long, similarity double, first_word long")
        out = here if out is None else out.union(here)
    return out


def clean(docs: DataFrame, items: DataFrame, size: int = PASS, text: str = "text") -> DataFrame:
    """``docs`` without the rows that hold an item, whatever its id; all columns as they came; no shuffle. A row with
    a null or empty text stays; repeated rows stay or go alike; without items all rows stay."""
    place, schema = docs.columns.index(text), docs.schema
    for block in _passes(items, size):
        shared = docs.sparkSession.sparkContext.broadcast(block)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            only("passages")
            for got in batches:
                held = {d for d, _ in shared.value.search(got.column(place))}
                yield got.filter(pa.array([d not in held for d in range(got.num_rows)], pa.bool_()))

        docs = docs.mapInArrow(run, schema)
    return docs
