"""Token ids as Arrow files of fixed-size-list batches.

Documents are range-sorted by id, encoded, ended by an id of their own and run together; the run of a shard is cut
into sequences of equal length. ``tokens-N.arrow`` has a fixed-size list of ids and one of mask bits a row (true: a
token; false: padding, at the end of the last sequence only), uncompressed, so that a memory-mapped batch is used in
place and sequence i is at a computable offset. ``docs-N.arrow`` has id, offset in the shard and length of each
document. A shard's row in the manifest table is written after both files have their final names.
"""

from __future__ import annotations

import os
import re
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from claimgraph.llm.files import replacing, store
from claimgraph.llm.text import text_or_empty
from claimgraph.llm.worker_state import only
from claimgraph.plans.scratch import materialize, new_path

LENGTH, ROWS, END = 2048, 256, 0
#: Pieces of text whose ids a worker keeps; beyond it the older half is forgotten. Bounds memory, not results.
KEPT = 1_200_000

INDEX = pa.schema([("doc_id", pa.int64()), ("offset", pa.int64()), ("n_tokens", pa.int64())])
MANIFEST = "shard int, n_docs long, n_tokens long, tokens string, docs string"


#: Marks that are a pre-token of their own after a letter.
_MARKS = tuple(".,;:!?")
#: Words of Latin letters, a space before them or none.
_LETTERS = re.compile(" ?[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u024f]+")


class Encoder:
    """``encode(text)`` gives the ids as an array, equal to those of the tokenizer for the whole text.

    The byte-level pre-tokenizer never joins what is before a white space to it. Where all white space is single
    spaces and line feeds between other characters, a text is therefore cut before each of them, and each piece is
    encoded once while it is remembered; a mark after letters is encoded by itself, and a word of Latin letters, which the
    pre-tokenizer does not cut, goes to the merges at once. Other texts are encoded whole, and
    so are those that hold a token the tokenizer looks for in the text itself.
    Pieces are remembered in two halves, of which the older is forgotten when the newer is full.
    """

    def __init__(self, path: str, kept: int = KEPT) -> None:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        # tokens that are looked for in the text before it is cut into words
        self.added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.code = "H" if self.tokenizer.get_vocab_size() <= 1 << 16 else "I"
        self.dtype = np.dtype("<u2" if self.code == "H" else "<u4")
        self.half, self.new, self.old = kept // 2, {}, {}
        self.letters, self.merge = _LETTERS.fullmatch, self.tokenizer.model.tokenize
        # the byte-level alphabet shows bytes that are not printed as the characters from 256 on
        shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b]
        self.shown = {b: 256 + i for i, b in enumerate(b for b in range(256) if b not in shown)}
        self.marks = dict(zip(_MARKS, self._encoded(list(_MARKS))))

    def _encoded(self, pieces: list[str]) -> list[bytes]:
        return [array(self.code, e.ids).tobytes() for e in self.tokenizer.encode_batch_fast(pieces, add_special_tokens=False)]

    def _learn(self, pieces: list[str]) -> None:
        if len(self.new) >= self.half:
            self.old, self.new = self.new, {}
        new, old, marked, unknown = self.new, self.old, [], {}
        for piece in pieces:
            ids = old.get(piece)
            if ids is not None:
                new[piece] = ids
            elif piece[-1:] in self.marks and piece[:-1].lstrip(" ").isalpha():
                marked.append(piece)
                word = piece[:-1]
                if word not in new:
                    if word in old:
                        new[word] = old[word]
                    else:
                        unknown[word] = None
            else:
                unknown[piece] = None
        other = []
        for word in unknown:
            if self.letters(word):  # one word to the pre-tokenizer: its merges alone
                new[word] = array(self.code, [t.id for t in self.merge(word.encode().decode("latin-1").translate(self.shown))]).tobytes()
            else:
                other.append(word)
        if other:
            new.update(zip(other, self._encoded(other)))
        for piece in marked:
            new[piece] = new[piece[:-1]] + self.marks[piece[-1]]

    @staticmethod
    def _plain(text: str) -> bool:
        """Whether every white space is a single space or line feed between other characters."""
        doubled = "  " in text or "\n\n" in text or " \n" in text or "\n " in text or text[:1] in (" ", "\n") or text[-1:] in (" ", "\n")
        # else each of them begins a word, and any other white space makes one word more
        return not doubled and "\0" not in text and len(text.split()) == text.count(" ") + text.count("\n") + 1

    def encode(self, text: str) -> np.ndarray:
        if not self._plain(text) or any(t in text for t in self.added):
            return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, self.dtype)
        pieces = text.replace("\n", "\0\n").replace(" ", "\0 ").split("\0")
        get = self.new.get
        out = [get(p) for p in pieces]
        if None in out:
            self._learn(list(dict.fromkeys([p for p, ids in zip(pieces, out) if ids is None])))
            get = self.new.get
            out = [get(p) or self.old[p] for p in pieces]
        return np.frombuffer(b"".join(out), self.dtype)


def _write_shard(batches: Iterator[pa.RecordBatch], shard: int, out: str, path: str, length: int, rows: int, end: int, kept: int) -> dict:
    encoder = only(f"encoder {path} {kept}", lambda: Encoder(path, kept))
    kind = pa.uint16() if encoder.dtype.itemsize == 2 else pa.uint32()
    schema = pa.schema([("ids", pa.list_(pa.field("item", kind, nullable=False), length)), ("mask", pa.list_(pa.field("item", pa.bool_(), nullable=False), length))], {"end_id": str(end)})
    tokens, docs = f"{out}/tokens-{shard:06d}.arrow", f"{out}/docs-{shard:06d}.arrow"
    pending, n_pending, n_tokens, n_docs, batch = [], 0, 0, 0, length * rows
    tail = np.array([end], encoder.dtype)
    with replacing(tokens) as ts, replacing(docs) as ds, pa.ipc.new_file(ts, schema) as tw, pa.ipc.new_file(ds, INDEX) as dw:

        def put(flat: np.ndarray) -> None:
            whole = -(-len(flat) // length) * length
            mask = np.zeros(whole, bool)
            mask[: len(flat)] = True
            ids = np.full(whole, end, encoder.dtype)
            ids[: len(flat)] = flat
            tw.write_batch(pa.record_batch([pa.FixedSizeListArray.from_arrays(pa.array(ids), type=schema.field(0).type), pa.FixedSizeListArray.from_arrays(pa.array(mask), type=schema.field(1).type)], schema=schema))

        for got in batches:
            ids_of, offsets, sizes = got.column(0), [], []
            for text in got.column(1):
                ids = np.concatenate([encoder.encode(text.as_py()), tail])
                offsets.append(n_tokens)
                sizes.append(len(ids))
                n_tokens += len(ids)
                pending.append(ids)
                n_pending += len(ids)
                if n_pending >= batch:
                    flat = np.concatenate(pending)
                    cut = len(flat) // batch * batch
                    for i in range(0, cut, batch):
                        put(flat[i : i + batch])
                    pending, n_pending = [flat[cut:]], len(flat) - cut
            n_docs += got.num_rows
            dw.write_batch(pa.record_batch([ids_of.cast(pa.int64()), pa.array(offsets, pa.int64()), pa.array(sizes, pa.int64())], schema=INDEX))
        if n_pending:
            put(np.concatenate(pending))
    return {"shard": shard, "n_docs": n_docs, "n_tokens": n_tokens, "tokens": tokens, "docs": docs}


def write_tokens(docs: DataFrame, tokenizer_path: str, out: str | None = None, text: str = "text", length: int = LENGTH, rows: int = ROWS, end: int = END, kept: int = KEPT) -> DataFrame:
    """Write ``docs`` (``doc_id`` an integer, ``text``) and return the manifest, one row a shard, in id order.

    Null texts count as empty and give the end id alone; a null doc_id comes first; rows that repeat a doc_id follow
    one another in the order of a hash of their text. An empty table gives no shard. Extra columns are not read. Only
    ids and texts are shuffled, once; a task holds one batch of rows and one of sequences, a worker ``kept`` pieces.
    """
    out = out or new_path(docs.sparkSession, "tokens")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from itertools import chain

        from pyspark import TaskContext

        first = next((b for b in batches if b.num_rows), None)
        if first is not None:
            got = _write_shard(chain([first], batches), TaskContext.get().partitionId(), out, tokenizer_path, length, rows, end, kept)
            yield pa.RecordBatch.from_pylist([got], pa.schema([("shard", pa.int32()), ("n_docs", pa.int64()), ("n_tokens", pa.int64()), ("tokens", pa.string()), ("docs", pa.string())]))

    rows_in = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty(text).alias("text"))
    # rows that repeat an id are cut by the hash
    ordered = rows_in.withColumn("h", F.xxhash64("text")).repartitionByRange("doc_id", "h").sortWithinPartitions("doc_id", "h").drop("h")
    return materialize(ordered.mapInArrow(run, MANIFEST), "manifest")


def open_arrow(uri: str) -> pa.ipc.RecordBatchFileReader:
    where, path = store(uri)
    from pyarrow import fs

    return pa.ipc.open_file(pa.memory_map(path) if isinstance(where, fs.LocalFileSystem) else where.open_input_file(path))


def read_tokens(manifest: DataFrame) -> DataFrame:
    """Digest of the files of a manifest: ``doc_id, start, n_tokens, ids_crc32``, one row per document.

    ``start`` counts the ids of all documents before, over all shards: the manifest, a row a shard, is summed up
    first. Each task maps one shard's files and copies one document's ids at a time.
    """
    from pyspark.sql import Window

    before = F.sum("n_tokens").over(Window.orderBy("shard")) - F.col("n_tokens")
    shards = manifest.select("shard", "tokens", "docs", before.alias("before"))
    n = max(1, manifest.count())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for got in batches:
            for row in got.to_pylist():
                index, file = open_arrow(row["docs"]), open_arrow(row["tokens"])
                at, held = -1, np.zeros(0, "<u2")
                for i in range(index.num_record_batches):
                    part = index.get_batch(i)
                    crcs = []
                    for offset, size in zip(part.column("offset").to_numpy(), part.column("n_tokens").to_numpy()):
                        crc, left = 0, int(size)
                        where = int(offset)
                        while left:
                            if at < 0 or not start <= where < start + len(held):
                                at, start = (where // per, where // per * per) if at >= 0 else (0, 0)
                                batch = file.get_batch(at)
                                if at == 0:
                                    per = batch.num_rows * batch.schema.field("ids").type.list_size
                                    if not start <= where < per:
                                        continue
                                held = batch.column("ids").flatten().to_numpy(zero_copy_only=True)
                            piece = held[where - start : where - start + left]
                            crc = zlib.crc32(piece.astype("<u4").tobytes(), crc)
                            where, left = where + len(piece), left - len(piece)
                        crcs.append(crc)
                    yield pa.record_batch([part.column("doc_id"), pa.array(part.column("offset").to_numpy() + row["before"], pa.int64()), part.column("n_tokens"), pa.array(crcs, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return shards.repartition(n, "shard").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")
