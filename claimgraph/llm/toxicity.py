"""Toxicity by a linear classifier on character n-grams scaled by naive Bayes log-count ratios.

A feature is the presence of an n-gram of the lower-cased text, white space squeezed. Its value is the log of the
ratio of its smoothed share among toxic and other training texts; a logistic regression on these values gives the
weights. Training sees a bounded sample of labelled rows (``SAMPLE`` a class, by a hash of the id); their n-grams are
counted in tasks, and only the ``KEPT`` that get a weight reach the driver. Scoring streams over all whole texts with
one table of fixed size.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from claimgraph.llm.text import fold, text_or_empty
from claimgraph.plans.scratch import discard, materialize

#: Training texts of each class at most; n-gram lengths; bits of the feature table; features that get a weight.
SAMPLE, ORDERS, BITS, KEPT = 3000, (3, 4, 5, 6), 20, 20_000
_MIX = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F)]


def _squeezed(text: str) -> np.ndarray:
    return np.frombuffer((" " + " ".join(text.lower().split()) + " ").encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64)


def ngram_codes(text: str, orders: tuple[int, ...] = ORDERS, bits: int = BITS) -> Iterator[np.ndarray]:
    """For each order, the table slot of the n-gram at each place."""
    chars = _squeezed(text)
    for n in orders:
        if len(chars) >= n:
            code = np.full(len(chars) - n + 1, n, np.uint64)
            for j in range(n):
                code += chars[j : len(chars) - n + 1 + j] * _MIX[j]
                code ^= code >> np.uint64(29)
            yield ((code * _MIX[0]) >> np.uint64(64 - bits)).astype(np.int64)


def features(text: str) -> np.ndarray:
    found = [np.unique(c) for c in ngram_codes(text)]
    return np.unique(np.concatenate(found)).astype(np.uint32) if found else np.zeros(0, np.uint32)


@dataclass
class Model:
    table: np.ndarray
    bias: float

    def score(self, text: str) -> float:
        hits = []
        for codes in ngram_codes(text):
            hits.append(codes[self.table[codes] != 0])
        z = self.bias + (float(self.table[np.unique(np.concatenate(hits))].sum(dtype=np.float64)) if hits else 0.0)
        return float(1 / (1 + np.exp(-np.clip(z, -30, 30))))


def flat(prior: float) -> Model:
    """No weights: every text has the toxic share."""
    share = min(max(prior, 1e-3), 1 - 1e-3)
    return Model(np.zeros(1 << BITS, np.float32), float(np.log(share / (1 - share))))


def choose(pos: np.ndarray, neg: np.ndarray, n1: int, n0: int, kept: int = KEPT) -> tuple[np.ndarray, np.ndarray]:
    """Table slots that get a weight, at most ``kept``, and their log-count ratios; ``pos``, ``neg``: texts that have a slot."""
    ratio = np.log((pos + 1) / (n1 + 2)) - np.log((neg + 1) / (n0 + 2))
    p, q = pos / n1, neg / n0
    sure = np.abs(p - q) / np.sqrt(np.maximum((p * (1 - p) + 1 / n1) / n1 + (q * (1 - q) + 1 / n0) / n0, 1e-12))
    chosen = np.sort(np.argsort(-np.where(pos + neg >= 3, sure, 0), kind="stable")[:kept])
    chosen = chosen[sure[chosen] > 4] if (sure[chosen] > 4).sum() >= 20 else chosen[:200]
    return chosen, ratio[chosen]


def fit(rows: list[np.ndarray], labels: np.ndarray, slots: np.ndarray, value: np.ndarray, prior: float, rounds: int = 300, penalty: float = 0.02) -> Model:
    """Logistic regression on the values of the chosen slots; ``rows``: places in ``slots`` that a text has.
    ``prior``: the toxic share among all labelled training rows."""
    n1, n0 = labels.sum(), len(labels) - labels.sum()
    doc, col = np.repeat(np.arange(len(rows)), [len(x) for x in rows]), np.concatenate(rows).astype(np.int64)
    y = labels.astype(float)
    # a class weighs as much as it does among all labelled rows
    weight = np.where(y > 0, prior / n1, (1 - prior) / n0) * 1.0
    w, b, m, v = np.zeros(len(slots)), float(np.log(prior / (1 - prior))), 0.0, 0.0
    gb = np.zeros(2)
    for t in range(1, rounds + 1):
        z = b + np.bincount(doc, (w * value)[col], len(rows))
        e = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y) * weight
        g = np.bincount(col, e[doc], len(slots)) * value + penalty * w / len(rows) * 10
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        gb = np.array([0.9 * gb[0] + 0.1 * e.sum(), 0.999 * gb[1] + 0.001 * e.sum() ** 2])
        step = 0.05 * np.sqrt(1 - 0.999**t) / (1 - 0.9**t)
        w -= step * m / (np.sqrt(v) + 1e-9)
        b -= step * gb[0] / (np.sqrt(gb[1]) + 1e-9)
    table = np.zeros(1 << BITS, np.float32)
    table[slots] = w * value
    return Model(table, float(b))


def train(docs: DataFrame, labels: DataFrame, folds: int = 5, out: int = 0, sample: int = SAMPLE, text: str = "text", kept: int = KEPT) -> Model:
    """Fit on labelled rows outside fold ``out``. A doc_id with several labels counts as toxic if one says so.

    Rows without a label, id or document don't train; of rows that repeat a doc_id the one with the least hash of its
    text does. So there are at most 2 x ``sample`` texts. The driver gets a row a table slot and, for each text, which
    of the ``kept`` slots it has; only ids and labels are sorted. Other columns of either table may have any name.
    """
    known = labels.select(F.col("doc_id").cast("long").alias("id"), F.col("toxic").cast("int").alias("toxic")).where("id is not null and toxic is not null")
    known = known.where(fold("id", folds) != out).groupBy("id").agg(F.max("toxic").alias("toxic"))
    n, toxic = known.agg(F.count(F.lit(1)), F.coalesce(F.sum("toxic"), F.lit(0))).first()
    prior = (toxic + 1) / (n + 2)
    order = [F.md5(F.col("id").cast("string")), F.col("id")]
    chosen = known.where("toxic = 1").orderBy(*order).limit(sample).union(known.where("toxic = 0").orderBy(*order).limit(sample))
    texts = docs.select(F.col("doc_id").cast("long").alias("id"), text_or_empty(text).alias("text"))
    # 2 x sample ids: a bounded broadcast
    one = F.min(F.struct(F.xxhash64("text").alias("h"), "text")).alias("one")
    rows = materialize(texts.join(F.broadcast(chosen), "id").groupBy("id", "toxic").agg(one).select("toxic", "one.text"), "sample")
    n1, n0 = rows.agg(F.coalesce(F.sum("toxic"), F.lit(0)), F.coalesce(F.sum(1 - F.col("toxic")), F.lit(0))).first()
    if not n1 or not n0:
        return flat(prior)

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = np.zeros((2, 1 << BITS), np.int64)
        for got in batches:
            for toxic, t in zip(got.column(0).to_pylist(), got.column(1)):
                held[toxic][features(t.as_py())] += 1
        slots = np.flatnonzero(held.any(0))
        yield pa.record_batch([pa.array(slots), pa.array(held[1][slots]), pa.array(held[0][slots])], names=["slot", "pos", "neg"])

    found = rows.mapInArrow(counted, "slot long, pos long, neg long").groupBy("slot").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg")).toArrow()
    pos, neg = np.zeros(1 << BITS), np.zeros(1 << BITS)
    slot = found.column("slot").to_numpy()
    pos[slot], neg[slot] = found.column("pos").to_numpy(), found.column("neg").to_numpy()
    slots, value = choose(pos, neg, n1, n0, kept)
    place = np.full(1 << BITS, -1, np.int32)
    place[slots] = np.arange(len(slots))
    shared = docs.sparkSession.sparkContext.broadcast(place)  # of fixed size, 4 MB

    def picked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for got in batches:
            here = [shared.value[features(t.as_py())] for t in got.column(1)]
            yield pa.record_batch([got.column(0), pa.array([x[x >= 0].tobytes() for x in here], pa.binary())], names=["toxic", "places"])

    sampled = rows.mapInArrow(picked, "toxic int, places binary").toArrow()
    discard(rows)
    # in an order of their own, so that sums don't depend on the order of rows
    pairs = sorted(zip(sampled.column("toxic").to_pylist(), sampled.column("places").to_pylist()))
    return fit([np.frombuffer(x, np.int32) for _, x in pairs], np.array([y for y, _ in pairs]), slots, value, prior)


def score(docs: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """``<doc_id, text>`` -> ``<doc_id, score>``, whole texts, no shuffle. Null texts count as empty: the bias alone."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # a table of fixed size, 4 MB

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for got in batches:
            yield pa.record_batch([got.column(0), pa.array([shared.value.score(t.as_py()) for t in got.column(1)], pa.float64())], names=["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty(text).alias("text")).mapInArrow(run, "doc_id long, score double")
