"""Language-model scores by prediction by partial matching over bytes.

A text is its lower-cased words joined by single spaces and an end symbol. The trie of byte contexts, up to five
bytes, is counted over all training texts. A symbol seen in its context costs its share of count + distinct symbols;
any other costs an escape, of weight distinct symbols, and is predicted from the context one byte shorter, where the
symbols seen in the longer one are excluded; at last all bytes never seen are equally likely. ``score`` is the log10 of
the product; an adaptive coder with the same rules, which learns from the text alone, is ``adaptive_score``.

The trie is a set of tables, one row a context and symbol, whatever its size. The most frequent rows, a bounded number,
are broadcast with their probabilities; the other symbols of a text are looked up by equality joins, one for those that
the longest context has seen and one, down the orders, for those that escape from it. So a score does not depend on how
much is broadcast. Beside it, ``base_score`` is a smoothed unigram score with the exact count of every training word:
frequent words come from a bounded broadcast, all others by one equality join.
"""

from __future__ import annotations

import math
from collections import Counter, defaultdict
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from claimgraph.llm.text import lower_words
from claimgraph.llm.worker_state import only
from claimgraph.plans.scratch import materialize

#: Bytes of context; its counts that are broadcast, at most; words that are broadcast with their counts;
#: distinct words a counting task holds; bytes of a run.
ORDER, GRAMS, HEAD, HELD, RUN = 5, 500_000, 200_000, 150_000, 2 << 20
_BYTE = np.uint64(8)


def grams_of(texts: list[bytes], order: int = ORDER) -> tuple[np.ndarray, np.ndarray]:
    """For texts in canonical form: each symbol with its context as one number, and where each text begins.

    Words hold no line feed, so line feeds stand for both the start and the end.
    """
    start = b"\n" * order
    run = np.frombuffer(start + b"".join(t + start for t in texts), np.uint8)
    code = np.zeros(len(run) - order, np.uint64)
    for j in range(order + 1):
        code = (code << _BYTE) | run[j : len(run) - order + j]
    sizes = np.array([len(t) + 1 for t in texts], np.int64)
    begins = np.concatenate([[0], np.cumsum(sizes + order - 1)])[:-1]
    scored = np.ones(len(code), bool)
    for extra in range(1, order):
        scored[begins + sizes - 1 + extra] = False
    return code[scored], np.concatenate([[0], np.cumsum(sizes)])[:-1]


def _counted(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    codes = np.sort(codes)
    edge = np.flatnonzero(np.concatenate([[True], codes[1:] != codes[:-1]])) if len(codes) else np.zeros(0, np.int64)
    return codes[edge], np.diff(np.append(edge, len(codes)))


def _merged(codes: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    every, n = np.concatenate(codes), np.concatenate(counts)
    order = np.argsort(every, kind="stable")
    every, n = every[order], n[order]
    edge = np.flatnonzero(np.concatenate([[True], every[1:] != every[:-1]])) if len(every) else np.zeros(0, np.int64)
    return every[edge], np.add.reduceat(n, edge) if len(edge) else n


class Head:
    """log10 probabilities of some symbols in their contexts: an open-addressed table."""

    def __init__(self, codes: np.ndarray, logs: np.ndarray) -> None:
        size = 1 << max(4, int(2 * len(codes)).bit_length())
        self.keys, self.logs = np.zeros(size, np.uint64), np.zeros(size)
        left, slot = np.arange(len(codes)), self._slot(codes)
        while len(left):  # a log of 0 marks a free slot
            free = self.logs[slot] == 0
            first = np.zeros(len(left), bool)
            first[np.unique(np.where(free, slot, -1), return_index=True)[1]] = True
            put = first & free
            self.keys[slot[put]], self.logs[slot[put]] = codes[left[put]], np.minimum(logs[left[put]], -1e-300)
            left, slot = left[~put], (slot[~put] + 1) & (size - 1)

    def _slot(self, codes: np.ndarray) -> np.ndarray:
        return ((codes * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - len(self.keys).bit_length() + 1)).astype(np.int64)

    def log10(self, codes: np.ndarray) -> np.ndarray:
        """Of each code; 0 for those the table has not."""
        slot = self._slot(codes)
        out, hit = self.logs[slot], self.keys[slot] == codes
        seek = np.flatnonzero(~hit & (out != 0))
        look = slot[seek]
        out[seek] = 0
        while len(seek):
            look = (look + 1) & (len(self.keys) - 1)
            value, same = self.logs[look], self.keys[look] == codes[seek]
            out[seek[same]] = value[same]
            go = (value != 0) & ~same
            seek, look = seek[go], look[go]
        return out


def _low(gram: Column, order: int) -> Column:
    """A symbol with the last ``order`` bytes of its context."""
    return gram.bitwiseAND((1 << 8 * (order + 1)) - 1)


def probabilities(grams: DataFrame) -> DataFrame:
    """``<gram, n>`` of the top order -> with ``log``, the log10 share of count + distinct symbols of its context."""
    context = Window.partitionBy(F.shiftright("gram", 8))  # 256 rows at most
    return grams.select("gram", "n", F.log10(F.col("n") / (F.sum("n").over(context) + F.count(F.lit(1)).over(context))).alias("log"))


def escaped(need: DataFrame, grams: DataFrame, order: int = ORDER) -> DataFrame:
    """``<gram>`` (distinct) that the top order has not seen -> ``<gram, log>``: down the orders, exclusions included.

    The counts of a lower order are sums of the next higher one's. Only contexts that are asked for are gathered, and
    only symbols that still escape go on to the next order. Each order is a plan of its own, written before the next
    one begins: the driver holds the plan, stages and metrics of one order at a time. The orders 0 and 1 have 65,792
    counts at most and are broadcast, as every row asks for them.
    """
    level = grams.select("gram", "n")
    # log so far; symbols of the context above and what they count here, which are excluded
    left = need.select("gram", F.lit(0.0).alias("log"), F.lit(0).cast("long").alias("up"), F.lit(0).cast("long").alias("shadow"))
    priced = []
    for h in range(order, -1, -1):
        small = F.broadcast if h < 2 else lambda df: df
        asked = left.withColumn("at", _low(F.col("gram"), h)).withColumn("ctx", F.shiftright("at", 8))
        inside = level.withColumn("ctx", F.shiftright("gram", 8)).join(asked.select("ctx").distinct(), "ctx", "left_semi")
        if h:
            # what the symbols of a context count in the context one byte shorter
            low = materialize(level.groupBy(_low(F.col("gram"), h - 1).alias("gram")).agg(F.sum("n").alias("n")), "level")
            below = low.select(F.col("gram").alias("_low"), F.col("n").alias("_n"))
            inside = inside.join(F.broadcast(below) if h < 3 else below, _low(F.col("gram"), h - 1) == F.col("_low"))
        else:
            inside = inside.withColumn("_n", F.lit(0).cast("long"))
        contexts = inside.groupBy("ctx").agg(F.sum("n").alias("_total"), F.count(F.lit(1)).alias("_kinds"), F.sum("_n").alias("_shadow"))
        seen = level.select(F.col("gram").alias("at"), F.col("n").alias("_seen"))
        found = asked.join(small(seen), "at", "left").join(small(contexts), "ctx", "left")
        kinds, total, own = F.col("_kinds") - F.col("up"), F.col("_total") - F.col("shadow"), F.col("_seen")
        share = F.when(own.isNotNull(), F.log10(own / (total + kinds))).when(kinds > 0, F.log10(kinds / (total + kinds)))
        told = found.select(
            "gram", (F.col("log") + F.when(F.col("_total").isNotNull(), F.coalesce(share, F.lit(0.0))).otherwise(0.0)).alias("log"), own.isNotNull().alias("done"),
            F.coalesce("_kinds", F.lit(0)).cast("long").alias("up"), F.coalesce("_shadow", F.lit(0)).cast("long").alias("shadow"),
        )
        told = materialize(told, "escapes")
        priced.append(told.where("done").select("gram", "log"))
        left = told.where("not done").drop("done")
        if h:
            level = low
    unseen = F.greatest(F.lit(1), 256 - F.col("up"))
    priced.append(left.select("gram", (F.col("log") - F.log10(unseen)).alias("log")))
    return reduce(lambda a, b: a.union(b), priced)


def adaptive_score(text: str | None, order: int = ORDER) -> float:
    """log10 probability under a coder that begins with an empty trie and learns each byte after coding it."""
    symbols = b" ".join(lower_words(text)) + b"\n"
    tries: list[dict[bytes, Counter]] = [defaultdict(Counter) for _ in range(order + 1)]
    past, total = b"\n" * order, 0.0
    for s in symbols:
        excluded: set[int] = set()
        for h in range(order, -1, -1):
            seen = tries[h].get(past[order - h :])
            if not seen:
                continue
            left = {k: c for k, c in seen.items() if k not in excluded}
            whole = sum(left.values()) + len(left)
            if s in left:
                total += math.log10(left[s] / whole)
                break
            if left:
                total += math.log10(len(left) / whole)
            excluded |= set(seen)
        else:
            total -= math.log10(256 - len(excluded))
        for h in range(order + 1):
            tries[h][past[order - h :]][s] += 1
        past = (past + bytes([s]))[1:]
    return total


def _runs(texts: Iterator[list[bytes]]) -> Iterator[list[list[bytes]]]:
    held, size = [], 0
    for words in texts:
        held.append(words)
        size += sum(map(len, words)) + len(words)
        if size >= RUN:
            yield held
            held, size = [], 0
    if held:
        yield held


def count(docs: DataFrame, text: str = "text") -> DataFrame:
    """``<text>`` -> ``<word, gram, n>``: counts of all words (the end: an empty one) and of all top-order contexts.

    Each task adds up its own before the shuffle; the distinct words it holds are bounded, not what is counted.
    """
    schema = pa.schema([("word", pa.binary()), ("gram", pa.int64()), ("n", pa.int64())])

    def words_out(words: Counter) -> pa.RecordBatch:
        return pa.record_batch([pa.array(words.keys(), pa.binary()), pa.nulls(len(words), pa.int64()), pa.array(words.values(), pa.int64())], schema=schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words: Counter = Counter()
        codes, counts, size = [], [], 0
        for held in _runs(lower_words(t.as_py()) for got in batches for t in got.column(0)):
            for ws in held:
                words.update(ws)
            words[b""] += len(held)
            if len(words) > HELD:
                yield words_out(words)
                words = Counter()
            c, n = _counted(grams_of([b" ".join(ws) for ws in held])[0])
            codes, counts, size = [*codes, c], [*counts, n], size + len(c)
            if size > 2_000_000:
                c, n = _merged(codes, counts)
                codes, counts, size = [c], [n], 0
        if words:
            yield words_out(words)
        if codes:
            c, n = _merged(codes, counts)
            yield pa.record_batch([pa.nulls(len(c), pa.binary()), pa.array(c.astype(np.int64)), pa.array(n, pa.int64())], schema=schema)

    parts = docs.select(F.col(text).cast("string").alias("text")).mapInArrow(run, "word binary, gram long, n long")
    return parts.groupBy("word", "gram").agg(F.sum("n").alias("n"))


def _frequent(table: DataFrame, most: int) -> DataFrame:
    """The rows of the largest ``n``, ``most`` at the utmost, all of one ``n`` or none; the driver sees their histogram."""
    if table.count() <= most:
        return table
    kept, least = 0, None
    for r in table.groupBy("n").agg(F.count(F.lit(1)).alias("k")).orderBy(F.desc("n")).toLocalIterator():
        kept += r["k"]
        if kept > most:
            break
        least = r["n"]
    return table.where(F.col("n") >= least) if least is not None else table.limit(0)


def score(docs: DataFrame, training: DataFrame, head: int = HEAD, most: int = GRAMS, text: str = "text") -> DataFrame:
    """``doc_id, n_tokens, n_known, train_tokens, base_score, score`` for each row of ``docs``.

    Null texts count as empty, of which the end is the only token; repeated rows are scored alike; without training
    rows every word is unknown and every byte equally likely. Extra columns are not read. ``head`` and ``most`` bound
    the words and counts that are broadcast; the others are joined, so they decide speed and not scores.
    """
    spark = docs.sparkSession
    counts = materialize(count(training, text), "counts")
    words = counts.where("word is not null").select("word", "n")
    n_all, distinct = words.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count(F.lit(1))).first()
    top = words.orderBy(F.col("n").desc(), "word").limit(head).toArrow()
    grams = materialize(probabilities(counts.where("gram is not null").select("gram", "n")), "grams")
    often = _frequent(grams, most).select("gram", "log").toArrow()
    known = dict(zip(top.column("word").to_pylist(), np.log10(top.column("n").to_numpy() + 0.1).tolist()))
    shared = spark.sparkContext.broadcast((Head(often.column("gram").to_numpy().astype(np.uint64), often.column("log").to_numpy()), known))
    del top, often

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("language model")
        model, table = shared.value
        get = table.get
        for got in batches:
            ids, at = got.column(0), 0
            for held in _runs(lower_words(t.as_py()) for t in got.column(1)):
                codes, begins = grams_of([b" ".join(ws) for ws in held])
                logs = model.log10(codes)
                total, open_ = np.add.reduceat(logs, begins), np.flatnonzero(logs == 0)
                rest = pa.ListArray.from_arrays(pa.array(np.append(np.searchsorted(open_, begins), len(open_)), pa.int32()), pa.array(codes[open_].astype(np.int64)))
                sums, tails = [], []
                for ws in held:
                    logs = [get(w) for w in ws]
                    logs.append(get(b""))
                    tail = [w for w, x in zip(ws, logs) if x is None]
                    if logs[-1] is None:
                        tail.append(b"")
                    sums.append(math.fsum(x for x in logs if x is not None) if tail else math.fsum(logs))
                    tails.append(tail)
                n = pa.array([len(ws) + 1 for ws in held], pa.int64())
                yield pa.RecordBatch.from_arrays([ids.slice(at, len(held)), n, pa.array(sums, pa.float64()), pa.array(total, pa.float64()), pa.array(tails, pa.list_(pa.binary())), rest], names=["doc_id", "n_tokens", "head", "score", "tail", "rest"])
                at += len(held)

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(run, "doc_id long, n_tokens long, head double, score double, tail array<binary>, rest array<long>")
    # written once, so the row numbers hold from here on
    part = materialize(rows.withColumn("row", F.monotonically_increasing_id()), "scored")
    rare = part.select("row", F.explode("tail").alias("word")).groupBy("row", "word").agg(F.count(F.lit(1)).alias("m"))
    found = rare.join(words, "word", "left").groupBy("row").agg(F.sum(F.col("m") * F.log10(F.coalesce("n", F.lit(0)) + F.lit(0.1))).alias("logs"), F.sum(F.when(F.col("n").isNull(), F.col("m")).otherwise(0)).alias("unknown"))
    open_ = materialize(part.select("row", F.explode("rest").alias("gram")).groupBy("row", "gram").agg(F.count(F.lit(1)).alias("m")), "open")
    asked = open_.select("gram").distinct().join(grams.select("gram", "log"), "gram", "left")
    asked = materialize(asked, "asked")
    new = escaped(asked.where("log is null").select("gram"), grams)
    priced = materialize(asked.where("log is not null").union(new), "priced")
    symbols = open_.join(priced, "gram").groupBy("row").agg(F.sum(F.col("m") * F.col("log")).alias("more"))
    whole = math.log10(n_all + 0.1 * (distinct + 1))
    both = part.drop("tail", "rest").join(found, "row", "left").join(symbols, "row", "left")
    base = F.col("head") + F.coalesce("logs", F.lit(0.0)) - F.col("n_tokens") * F.lit(whole)
    return both.select("doc_id", "n_tokens", (F.col("n_tokens") - F.coalesce("unknown", F.lit(0))).alias("n_known"), F.lit(n_all).cast("long").alias("train_tokens"), base.alias("base_score"), (F.col("score") + F.coalesce("more", F.lit(0.0))).alias("score"))
