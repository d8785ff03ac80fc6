"""Language identification by a linear-chain conditional random field over words.

Each word has features of its affixes (1 to 3 letters), its 2- and 3-grams and the lexicons of the languages; learned
transitions join the labels of neighbours. Training sequences are put together from stretches of texts in different
languages, so the transitions are those of code-switched text. Forward-backward gives each word's marginals; a text's
language is the one with the most expected words.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType

from claimgraph.llm.text import fold, lower_words
from claimgraph.llm.worker_state import only

#: Training texts a language at most, parts in which they are looked for, bits of the feature table, bits of the lexicon.
SAMPLE, PARTS, BITS, LEXICON_BITS = 300, 16, 15, 16
#: Words that a group of texts has at most while its marginals are worked out (one text may exceed it); texts that are
#: sorted into groups at a time.
GROUP, PART = 50_000, 1000
_LETTER = re.compile(r"[^\W\d_]").search
_A, _B, _C, _D, _R = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0x100000001B3))
_POWERS = np.cumprod(np.full(4096, _R, np.uint64))


def _grams(words: list[bytes]) -> tuple[np.ndarray, list[tuple[np.ndarray, np.ndarray]], np.ndarray]:
    """Where each word starts in the run of all, the (place, slot) features of each kind, and a hash of each word."""
    run = np.frombuffer(b" " + b" ".join(words) + b"    ", np.uint8)
    n = len(run) - 4
    space = run == 32
    starts = np.flatnonzero(space[: n]) if len(words) else np.zeros(0, np.int64)
    c = run.astype(np.uint64)
    shift = np.uint64(64 - BITS)
    two = (c[:-1] * _A + c[1:]) * _B
    # an n-gram belongs to the word at whose place (or leading space) it begins, and reaches the space after it at most
    at2 = np.flatnonzero(~(space[:n] & space[1 : n + 1]))
    at3 = np.flatnonzero(~space[1 : n + 1])
    edge = ~space[1 : n + 1] & ~space[2 : n + 2] & (space[:n] ^ space[3 : n + 3])
    at4 = np.flatnonzero(edge)
    g2 = (two[at2] ^ _C) * _A >> shift
    g3 = (two[at3] + c[at3 + 2] * _C) * _D >> shift
    g4 = (two[at4] + c[at4 + 2] * _C + c[at4 + 3] * _D) * _B >> shift
    place = np.arange(n) - np.repeat(starts, np.diff(np.append(starts, n))) if len(words) else np.zeros(0, np.int64)
    hashes = np.add.reduceat(c[:n] * _POWERS[place & 4095], starts) * _A if len(words) else np.zeros(0, np.uint64)
    return starts, [(at2, g2.astype(np.int64)), (at3, g3.astype(np.int64)), (at4, g4.astype(np.int64))], hashes


@dataclass
class Model:
    labels: list[str]
    grams: np.ndarray  # (2 ** BITS, K)
    lexicon: np.ndarray  # word hash by slot, 0: none
    member: np.ndarray  # (slots, K): in the lexicon of the language
    weigh: np.ndarray  # (K, K): what membership of k adds to label l
    transitions: np.ndarray  # (K, K)

    def members(self, hashes: np.ndarray) -> np.ndarray:
        slot = (hashes >> np.uint64(64 - LEXICON_BITS)).astype(np.int64)
        return self.member[slot] * (self.lexicon[slot] == hashes)[:, None]

    def emissions(self, words: list[bytes]) -> np.ndarray:
        starts, kinds, hashes = _grams(words)
        if not len(words):
            return np.zeros((0, len(self.labels)), np.float32)
        total = np.zeros((len(words), len(self.labels)), np.float32)
        ends = np.append(starts, np.iinfo(np.int64).max)
        for at, slot in kinds:
            if len(at):
                cut = np.searchsorted(at, ends)
                has = cut[1:] > cut[:-1]
                total[has] += np.add.reduceat(self.grams[slot], cut[:-1][has])
        return total + self.members(hashes) @ self.weigh


def marginals(emissions: list[np.ndarray], transitions: np.ndarray) -> list[np.ndarray]:
    """Each text's word marginals, by forward-backward over all texts at once, the longest first."""
    order = sorted(range(len(emissions)), key=lambda i: -len(emissions[i]))
    sizes = np.array([len(emissions[i]) for i in order])
    steps, k = int(sizes[0]) if len(sizes) else 0, len(transitions)
    alive = np.searchsorted(-sizes, -np.arange(steps), side="left")  # texts longer than t
    offsets = np.concatenate([[0], np.cumsum(alive)]).astype(np.int64)
    flat = np.empty((int(sizes.sum()), k), np.float32)
    for rank, i in enumerate(order):
        flat[offsets[: sizes[rank]] + rank] = emissions[i]
    flat -= flat.max(axis=1, keepdims=True)
    np.exp(flat, out=flat)
    step = np.exp(transitions - transitions.max()).astype(np.float32)
    forward = np.empty_like(flat)
    before = None
    for t in range(steps):
        now = flat[offsets[t] : offsets[t + 1]]
        a = now if before is None else (before[: len(now)] @ step) * now
        before = forward[offsets[t] : offsets[t + 1]]
        np.divide(a, a.sum(axis=1, keepdims=True) + 1e-30, out=before)
    after = np.ones((0, k), np.float32)
    for t in range(steps - 1, -1, -1):
        n = alive[t]
        b = np.ones((n, k), np.float32)
        if len(after):
            b[: len(after)] = after
        now = flat[offsets[t] : offsets[t + 1]]
        here = forward[offsets[t] : offsets[t + 1]]
        here *= b
        here /= here.sum(axis=1, keepdims=True) + 1e-30
        after = (now * b) @ step.T
        after /= after.sum(axis=1, keepdims=True) + 1e-30
    out: list = [None] * len(order)
    for rank, i in enumerate(order):
        out[i] = forward[offsets[: sizes[rank]] + rank]
    return out


def fit(texts: list[list[bytes]], languages: list[str], epochs: int = 4, span: int = 30, spans: int = 3, seed: int = 7) -> Model:
    """Adagrad on the likelihood of sequences put together from spans of the given texts."""
    labels = sorted(set(languages))
    k, rng = len(labels), np.random.default_rng(seed)
    counts = [Counter() for _ in labels]
    for words, lang in zip(texts, languages):
        counts[labels.index(lang)].update(words)
    lexicon, member = np.zeros(1 << LEXICON_BITS, np.uint64), np.zeros((1 << LEXICON_BITS, k), np.float32)
    ranked = sorted({w for c in counts for w, m in c.most_common(3000) if m >= 3}, key=lambda w: (sum(c[w] for c in counts), w))
    if ranked:
        hashes = _grams(ranked)[2]
        slots = (hashes >> np.uint64(64 - LEXICON_BITS)).astype(np.int64)
        share = np.array([[c[w] / max(1, sum(x[w] for x in counts)) for c in counts] for w in ranked])
        lexicon[slots] = hashes  # of two words with one slot the more frequent is kept
        member[slots] = share >= 0.2
    model = Model(labels, np.zeros((1 << BITS, k), np.float32), lexicon, member, np.zeros((k, k), np.float32), np.zeros((k, k), np.float32))
    pieces = [(words[i : i + span], labels.index(lang)) for words, lang in zip(texts, languages) for i in range(0, len(words), span)]
    if k < 2 or not pieces:
        return model
    sums = [np.full_like(x, 1e-2) for x in (model.grams, model.weigh, model.transitions)]
    for _ in range(epochs):
        order = rng.permutation(len(pieces))
        for at in range(0, len(order), 32 * spans):
            rows = [order[i : i + spans] for i in range(at, min(at + 32 * spans, len(order)), spans)]
            words = [w for r in rows for i in r for w in pieces[i][0]]
            truth = np.concatenate([np.full(len(pieces[i][0]), pieces[i][1]) for r in rows for i in r])
            sizes = [sum(len(pieces[i][0]) for i in r) for r in rows]
            starts, kinds, hashes = _grams(words)
            e = np.split(model.emissions(words), np.cumsum(sizes)[:-1])
            got = marginals(e, model.transitions)
            wrong = np.concatenate(got)
            # expected transitions, from neighbouring marginals reweighted by the step between them
            step = np.exp(model.transitions - model.transitions.max())
            g_step = np.zeros((k, k))
            for m, y in zip(got, np.split(truth, np.cumsum(sizes)[:-1])):
                if len(m) > 1:
                    pair = m[:-1, :, None] * step[None] * (m[1:] / np.maximum(m[:-1] @ step, 1e-12))[:, None, :]
                    g_step += (pair / np.maximum(pair.sum((1, 2), keepdims=True), 1e-12)).sum(0)
                    np.subtract.at(g_step, (y[:-1], y[1:]), 1)
            wrong[np.arange(len(truth)), truth] -= 1
            g_grams = np.zeros_like(model.grams)
            ends = np.append(starts[1:], np.iinfo(np.int64).max)
            for places, slot in kinds:
                owner = np.searchsorted(ends, places, side="right")
                for l in range(k):
                    g_grams[:, l] += np.bincount(slot, wrong[owner, l], 1 << BITS)
            g_weigh = model.members(hashes).T @ wrong
            for x, g, s in zip((model.grams, model.weigh, model.transitions), (g_grams, g_weigh, g_step), sums):
                g = g / len(words) * 30
                s += g * g
                x -= (0.15 * g / np.sqrt(s)).astype(np.float32)
    return model


def train(docs: DataFrame, folds: int = 4, out: int = 2, sample: int = SAMPLE, text: str = "text") -> Model:
    """Fit on rows with a language outside fold ``out``: of each language at most ``sample`` whole texts, the first by a
    hash of the id. Rows that repeat an id, language and text count once; a null id is an id. No training rows, no
    labels. Other columns may have any name. The driver gets the sampled texts."""
    known = docs.select(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).alias("id"), F.col("lang").alias("lang"), F.col(text).cast("string").alias("text"))
    known = known.where("lang is not null and text is not null").where(fold("id", folds) != out).withColumn("h", F.xxhash64("text"))
    keyed = known.select("lang", "id", "h", F.md5(F.concat_ws("|", "id", F.lit("lang"))).alias("order"))
    # the first of each part, then of those the first: a language may have a third of all rows
    parted = Window.partitionBy("lang", F.pmod("h", F.lit(PARTS))).orderBy("order", "id", "h")
    first = keyed.withColumn("r", F.row_number().over(parted)).where(F.col("r") <= sample).drop("r")
    chosen = first.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy("order", "id", "h"))).where(F.col("r") <= sample)
    # ``sample`` keys a language: a bounded broadcast
    found = known.join(F.broadcast(chosen.select("lang", "id", "h").distinct()), ["lang", "id", "h"]).groupBy("lang", "id", "h").agg(F.min("text").alias("text"))
    rows = sorted((r["lang"], r["text"]) for r in found.select("lang", "text").collect())
    return fit([lower_words(t) for _, t in rows], [lang for lang, _ in rows])


def predict(texts: list[str | None], model: Model) -> tuple[list[str], list[float]]:
    """Language and its share of the expected words; ``und`` and 0 where there is no letter.

    Texts of about one length are worked out together, and what a word emits once for all its places in them."""
    names, scores = ["und"] * len(texts), [0.0] * len(texts)

    def settle(group: list[int], words: list[list[bytes]]) -> None:
        place: dict[bytes, int] = {}
        at = np.array([place.setdefault(w, len(place)) for ws in words for w in ws])
        e = np.split(model.emissions(list(place))[at], np.cumsum([len(ws) for ws in words])[:-1])
        for i, m in zip(group, marginals(e, model.transitions)):
            share = m.mean(axis=0, dtype=np.float64)
            names[i], scores[i] = model.labels[int(share.argmax())], float(min(1.0, share.max()))

    group, held, n = [], [], 0
    for i in sorted(range(len(texts)), key=lambda i: len(texts[i] or "")):
        text = texts[i]
        if text and _LETTER(text) and model.labels:
            group.append(i)
            held.append(lower_words(text) or [b"?"])
            n += len(held[-1])
            if n >= GROUP:
                settle(group, held)
                group, held, n = [], [], 0
    if group:
        settle(group, held)
    return names, scores


def identify(docs: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """``docs`` with ``lang_pred`` and ``score`` added, whole texts, no shuffle; an input column of such a name is replaced.

    Null texts and texts without a letter are ``und`` with score 0; ties go to the first language by name; with no
    training rows every text is ``und``.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)  # tables of fixed size by the number of languages
    rest = docs.drop("lang_pred", "score")
    schema = StructType([*rest.schema.fields, StructField("lang_pred", StringType()), StructField("score", DoubleType())])
    place = rest.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("language")
        for got in batches:
            for at in range(0, got.num_rows, PART):
                part = got.slice(at, PART)
                names, scores = predict(part.column(place).to_pylist(), shared.value)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(names, pa.string()), pa.array(scores, pa.float64())], names=[*part.schema.names, "lang_pred", "score"])

    return rest.mapInArrow(run, schema)
