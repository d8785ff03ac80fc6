"""Removal of repeated substrings by bucket-pointer refinement of sampled suffixes.

Sampling: of the 32-byte q-grams of each 200-byte string the one with the least hash is its anchor, so equal strings
have equal anchors at equal places, and about one place in 85 is an anchor. Anchors with one q-gram form an initial
bucket. An anchor's context is all strings it is the anchor of, run together. Where two anchors of a bucket have equal
contexts, every string of both is repeated. The other contexts of a bucket are refined: places with one distance from
the anchor begin in buckets of their 8-byte grams; pairs of bucket identifiers at later offsets give buckets of 16 and
then 32 bytes; strings are then sorted on the identifiers 32, 64, ... bytes on, each pass reusing those before and
leaving out strings that are alone. What stays together agrees in all 200 bytes.

Texts are kept once in the shared folder, by the task that read them; only anchors and contexts are shuffled.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from claimgraph.llm.files import replacing, store
from claimgraph.llm.text import text_or_empty
from claimgraph.plans.scratch import materialize, new_path

#: Bytes of a repeated string and of a q-gram; contexts that are refined at once; bytes of a run of texts.
LENGTH, GRAM, AT_ONCE, RUN = 200, 32, 8192, 1 << 20
#: Bytes of a text that are sampled at once (places take 24 bits beside the hash).
PIECE = 8 << 20
_M = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F)]


def _gram_hashes(run: np.ndarray) -> np.ndarray:
    """Hash of the 32 bytes from each place, by doubling."""
    h = (run.astype(np.uint64) + np.uint64(1)) * _M[0]
    step = 1
    for m in _M[1:]:
        h = h[: len(h) - step] * m + h[step:] * _M[0]
        h ^= h >> np.uint64(31)
        step *= 2
    return h * _M[1]


def _least(values: np.ndarray, width: int) -> np.ndarray:
    """The least of each ``width`` neighbours: prefix and suffix minima of blocks of that width."""
    n = len(values) - width + 1
    pad = -len(values) % width
    blocks = np.concatenate([values, np.full(pad, np.iinfo(np.uint64).max, np.uint64)]).reshape(-1, width)
    ahead = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    behind = np.minimum.accumulate(blocks, axis=1).reshape(-1)
    return np.minimum(ahead[:n], behind[width - 1 : width - 1 + n])


def anchors(run: np.ndarray, ends: np.ndarray, length: int = LENGTH) -> tuple[np.ndarray, ...]:
    """For texts run together that end at ``ends``: first and last string, place and hash of each anchor."""
    width = length - GRAM + 1
    if len(run) < length:
        return (np.zeros(0, np.int64),) * 3 + (np.zeros(0, np.uint64),)
    h = _gram_hashes(run)
    low = np.uint64((1 << 24) - 1)
    at = (_least((h & ~low) | np.arange(len(h), dtype=np.uint64), width) & low).astype(np.int64)
    # strings that reach into the next text are none
    owner = np.searchsorted(ends, np.arange(len(at)), side="right")
    valid = np.arange(len(at)) + length <= ends[owner]
    cut = np.flatnonzero(np.concatenate([[True], (at[1:] != at[:-1]) | (owner[1:] != owner[:-1]) | (valid[1:] != valid[:-1])]))
    last = np.append(cut[1:], len(at)) - 1
    keep = valid[cut]
    return cut[keep], last[keep], at[cut[keep]], h[at[cut[keep]]]


def _pieces(size: int, length: int) -> list[tuple[int, int]]:
    """A text in pieces that overlap by less than a string, so each string is in one piece."""
    return [(i, min(size, i + PIECE + length - 1)) for i in range(0, max(1, size - length + 1), PIECE)]


def _file(folder: str, part: int) -> str:
    return f"{folder}/texts-{part:012d}.arrow"


_TEXTS = pa.schema([("doc_id", pa.int64()), ("text", pa.binary())])
_ANCHORS = pa.schema([("h", pa.int64()), ("c", pa.int64()), ("rid", pa.int64()), ("span", pa.int64())])


def _sample(folder: str, length: int):
    """Task: keep the texts, give the anchors. ``span`` packs first string, strings - 1 and anchor place in it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext
        from xxhash import xxh3_64_intdigest as digest

        part, row = TaskContext.get().taskAttemptId(), 0
        source = (b for b in batches if b.num_rows)
        first = next(source, None)
        if first is None:
            return

        def sampled(held: list[tuple[int, int, bytes]]) -> pa.RecordBatch:
            data = b"".join(x[2] for x in held)
            ends = np.cumsum([len(x[2]) for x in held])
            lo, hi, at, h = anchors(np.frombuffer(data, np.uint8), ends, length)
            view = memoryview(data)
            c = np.fromiter((digest(view[a : b + length], p - a) for a, b, p in zip(lo.tolist(), hi.tolist(), at.tolist())), np.uint64, len(lo))
            owner = np.searchsorted(ends, lo, side="right")
            begins = np.concatenate([[0], ends[:-1]])
            base = np.array([x[1] for x in held], np.int64)
            rows = np.array([x[0] for x in held], np.int64)
            span = (lo - begins[owner] + base[owner]) << 18 | (hi - lo) << 9 | (at - lo)
            return pa.record_batch([pa.array(h.view(np.int64)), pa.array(c.view(np.int64)), pa.array((part << 32) + rows[owner]), pa.array(span)], schema=_ANCHORS)

        with replacing(_file(folder, part)) as out, pa.ipc.new_file(out, _TEXTS, options=pa.ipc.IpcWriteOptions(compression="zstd")) as writer:
            held, size = [], 0
            while first is not None:
                for i in range(0, first.num_rows, 512):
                    part_of = first.slice(i, 512)
                    writer.write_batch(pa.record_batch([part_of.column(0), part_of.column(1)], schema=_TEXTS))
                    for t in part_of.column(1):
                        text = t.as_py()
                        if len(text) >= length:
                            for a, b in _pieces(len(text), length):
                                held.append((row, a, text[a:b]))
                                size += b - a
                                if size >= RUN:
                                    yield sampled(held)
                                    held, size = [], 0
                        row += 1
                first = next(source, None)
            if held:
                yield sampled(held)
        # marks the file, which may hold no anchor
        yield pa.record_batch([pa.array([0]), pa.array([0]), pa.array([part << 32]), pa.array([-1])], schema=_ANCHORS)

    return run


def _ranked(*keys: np.ndarray) -> np.ndarray:
    """Dense bucket identifiers of the combined keys."""
    order = np.lexsort(keys[::-1])
    new = np.zeros(len(order), bool)
    for k in keys:
        s = k[order]
        new[1:] |= s[1:] != s[:-1]
    rank = np.empty(len(order), np.int64)
    rank[order] = np.cumsum(new)
    return rank


def refine(groups: np.ndarray, contexts: list[bytes], offs: np.ndarray, length: int = LENGTH) -> list[np.ndarray]:
    """For each context of a group, whose anchor is ``offs`` bytes in: which of its strings another one has too.

    Only strings at one distance from the anchor compare; that is where equal strings are.
    """
    sizes = np.array([len(c) for c in contexts])
    run = np.frombuffer(b"".join(contexts) + b"\0" * 32, np.uint8)
    begins = np.concatenate([[0], np.cumsum(sizes)])[:-1]
    n = int(sizes.sum())
    place = np.arange(n) - np.repeat(begins, sizes)
    lane = np.repeat(groups, sizes) * 1024 + place - np.repeat(offs, sizes) + 512
    words = np.zeros(n, np.uint64)
    for j in range(8):
        words = (words << np.uint64(8)) | run[j : j + n]
    rank = _ranked(lane, words)
    for step in (8, 16):
        later = np.zeros_like(rank)
        later[: n - step] = rank[step:]
        rank = _ranked(rank, later)  # runs over a context's end are met by no string below
    inside = np.repeat(sizes, sizes) - place >= length
    alive = np.flatnonzero(inside)
    bucket = rank[alive]
    for step in [*range(32, length - 32, 32), length - 32]:
        shared = np.bincount(bucket)[bucket] > 1 if len(bucket) else np.zeros(0, bool)
        alive = alive[shared]
        bucket = _ranked(bucket[shared], rank[alive + step]) if len(alive) else bucket[:0]
    if len(alive):
        alive = alive[np.bincount(bucket)[bucket] > 1]
    flags = np.zeros(n, bool)
    flags[alive] = True
    return [flags[b : b + s - length + 1] for b, s in zip(begins, sizes)]


def _intervals(rid: int, first: int, flags: np.ndarray, length: int) -> list[tuple[int, int, int]]:
    edges = np.flatnonzero(np.diff(np.concatenate([[0], flags.astype(np.int8), [0]])))
    return [(rid, first + int(a), first + int(b) - 1 + length) for a, b in zip(edges[::2], edges[1::2])]


_SPANS = "rid long, start long, stop long"


def _span_batch(rows: list[tuple[int, int, int]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (zip(*rows) if rows else [[], [], []])], names=["rid", "start", "stop"])


def _fetch(folder: str, length: int):
    """Task: the contexts of the given anchors, from the kept texts, in order of text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, file, at, low, texts = None, None, -1, 0, None
        for got in batches:
            out = []
            for rid, span in zip(got.column("rid").to_pylist(), got.column("span").to_pylist()):
                if rid >> 32 != part:
                    part = rid >> 32
                    where, path = store(_file(folder, part))
                    file = pa.ipc.open_file(where.open_input_file(path))
                    at, low, texts = -1, 0, []
                row = rid & 0xFFFFFFFF
                while row - low >= len(texts):
                    low, at = low + len(texts), at + 1
                    texts = file.get_batch(at).column(1)
                first, more = span >> 18, span >> 9 & 511
                out.append(texts[row - low].as_buffer()[first : first + more + length].to_pybytes())
            yield pa.RecordBatch.from_arrays([*(got.column(k) for k in ("h", "n", "rid", "span")), pa.array(out, pa.binary())], names=["h", "n", "rid", "span", "context"])

    return run


def _refine_task(length: int, at_once: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def settle(rows: list[tuple]) -> pa.RecordBatch:
            groups = np.unique([r[0] for r in rows], return_inverse=True)[1]
            flags = refine(groups, [r[4] for r in rows], np.array([r[3] & 511 for r in rows]), length)
            # all strings of a context with a copy are repeated as it is
            return _span_batch([x for r, f in zip(rows, flags) if r[1] == 1 for x in _intervals(r[2], r[3] >> 18, f, length)])

        done, open_ = [], []
        for got in batches:
            for r in zip(*(got.column(k).to_pylist() for k in ("h", "n", "rid", "span", "context"))):
                if open_ and open_[0][0] != r[0]:
                    done, open_ = done + open_, []
                    if len(done) >= at_once // 2:
                        yield settle(done)
                        done = []
                open_.append(r)
        if done or open_:
            yield settle(done + open_)

    return run


def _strings_task(length: int):
    """Task: each string of each context by a 128-bit hash, for buckets with very many contexts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh3_128_digest as digest

        for got in batches:
            rows = [(h, (span & 511) - i, digest(context[i : i + length]), rid, n, (span >> 18) + i) for h, n, rid, span, context in zip(*(got.column(k).to_pylist() for k in ("h", "n", "rid", "span", "context"))) for i in range(len(context) - length + 1)]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [[]] * 6, (pa.int64(), pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.int64()))], names=["h", "lane", "w", "rid", "n", "start"])

    return run


def repeated_spans(docs: DataFrame, folder: str, length: int = LENGTH, at_once: int = AT_ONCE, text: str = "text") -> tuple[DataFrame, DataFrame]:
    """The files of the kept texts (``<part>``) and the byte spans of repeated strings (``<rid, start, stop>``), unmerged."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty(text).cast("binary").alias("text"))
    sampled = materialize(rows.mapInArrow(_sample(folder, length), "h long, c long, rid long, span long"), "anchors")
    parts = sampled.where("span = -1").select(F.shiftright("rid", 32).alias("part"))
    marks = sampled.where("span >= 0")
    # initial buckets with two anchors or more; a hot one costs a row a task
    buckets = marks.groupBy("h").agg(F.count(F.lit(1)).alias("_n"), F.min("c").alias("_lo"), F.max("c").alias("_hi")).where("_n > 1")
    shared = materialize(marks.join(buckets, "h").select("h", "c", "rid", "span", (F.col("_lo") == F.col("_hi")).alias("alike")), "shared")
    stop = F.shiftright("span", 18) + F.shiftright("span", 9).bitwiseAND(511) + length
    start = F.shiftright("span", 18)
    mixed = shared.where("not alike")
    classes = materialize(mixed.groupBy("h", "c").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("rid", "span")).alias("one")), "classes")
    whole = shared.where("alike").select("rid", start.alias("start"), stop.alias("stop"))
    copied = mixed.join(classes.where("n > 1").select("h", "c"), ["h", "c"]).select("rid", start.alias("start"), stop.alias("stop"))
    if classes.isEmpty():
        return parts, whole
    width = classes.groupBy("h").agg(F.count(F.lit(1)).alias("k"))
    ones = classes.join(width, "h").select("h", "k", "n", "one.rid", "one.span")
    n_parts = max(1, parts.count())
    by_part = ones.withColumn("part", F.shiftright("rid", 32)).repartition(n_parts, "part").sortWithinPartitions("rid", "span")
    contexts = materialize(by_part.select("h", "n", "rid", "span", "k").drop("k").mapInArrow(_fetch(folder, length), "h long, n long, rid long, span long, context binary"), "contexts")
    crowd = width.where(F.col("k") > at_once).select("h")
    few = contexts.join(crowd, "h", "left_anti")
    refined = few.repartition("h").sortWithinPartitions("h", "rid", "span").mapInArrow(_refine_task(length, at_once), _SPANS)
    spans = whole.union(copied).union(refined)
    if not crowd.isEmpty():
        strings = materialize(contexts.join(crowd, "h").mapInArrow(_strings_task(length), "h long, lane long, w binary, rid long, n long, start long"), "strings")
        twice = strings.groupBy("h", "lane", "w").agg(F.count(F.lit(1)).alias("m")).where("m > 1").drop("m")
        spans = spans.union(strings.join(twice, ["h", "lane", "w"]).where("n = 1").select("rid", "start", (F.col("start") + length).alias("stop")))
    return parts, spans


def _apply(folder: str, texts: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def settle(part: int, rids: list, starts: list, stops: list) -> Iterator[pa.RecordBatch]:
            where, path = store(_file(folder, part))
            file = pa.ipc.open_file(where.open_input_file(path))
            rid, a, b = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (rids, starts, stops))
            row = 0
            for i in range(file.num_record_batches):
                got, out = file.get_batch(i), []
                low, high = np.searchsorted(rid, [(part << 32) + row, (part << 32) + row + got.num_rows])
                at = low
                for d, t in zip(got.column(0).to_pylist(), got.column(1)):
                    data, end = t.as_py(), at
                    while end < high and rid[end] == (part << 32) + row:
                        end += 1
                    kept, reach, removed, spans = [], 0, 0, 0
                    for x, y in zip(a[at:end].tolist(), b[at:end].tolist()):
                        if x > reach or not spans:
                            kept.append(data[reach:x])
                            spans += 1
                            removed += y - x
                            reach = y
                        elif y > reach:
                            removed += y - reach
                            reach = y
                    kept.append(data[reach:])
                    rest = b"".join(kept)
                    out.append((d, len(data), removed, spans, hashlib.sha256(rest).hexdigest(), rest if texts else None))
                    row, at = row + 1, end
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary()))], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])

        part, held = None, ([], [], [])
        for got in batches:
            rid = got.column("rid").to_numpy()
            parts = got.column("part").to_numpy()
            for cut in np.split(np.arange(len(rid)), np.flatnonzero(np.diff(parts)) + 1):
                if not len(cut):
                    continue
                if parts[cut[0]] != part:
                    if part is not None:
                        yield from settle(part, *held)
                    part, held = int(parts[cut[0]]), ([], [], [])
                real = cut[got.column("stop").to_numpy()[cut] >= 0]
                for k, name in zip(held, ("rid", "start", "stop")):
                    k.append(got.column(name).to_numpy()[real])
        if part is not None:
            yield from settle(part, *held)

    return run


def remove_repeats(docs: DataFrame, length: int = LENGTH, texts: bool = True, at_once: int = AT_ONCE, text: str = "text") -> DataFrame:
    """One row per document: ``doc_id, n_bytes, n_removed, n_spans, kept_sha256, kept`` (the remaining bytes, or null).

    A byte goes if a string of ``length`` bytes over it starts anywhere else too, in the same document or another;
    overlaps count and strings are judged on the input. Null texts count as empty; repeated rows are repeats of one
    another; texts shorter than ``length`` stay as they are; extra columns are dropped; no rows, no result rows.
    """
    folder = new_path(docs.sparkSession, "texts")
    parts, spans = repeated_spans(docs, folder, length, at_once, text)
    n = max(1, parts.count())
    marks = parts.select("part", F.shiftleft("part", 32).alias("rid"), F.lit(-1).cast("long").alias("start"), F.lit(-1).cast("long").alias("stop"))
    both = spans.distinct().select(F.shiftright("rid", 32).alias("part"), "rid", "start", "stop").union(marks)
    ordered = both.repartition(n, "part").sortWithinPartitions("part", "rid", "start")
    return ordered.mapInArrow(_apply(folder, texts), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")
