"""WARC archives: a deterministic sharded writer and its reader.

Pages are range-sorted by id, and by a hash of the payload within an id, and cut into shards of equal bytes by their
exact place in that order, not by a sample, so that the same table always gives the same files. A writer rolls its file when the compressed size is reached; each record
is a gzip member with headers and digests made anew from the payload. A file is written under a temporary name, moved
to its own, and counts once its row is in the manifest table.
"""

from __future__ import annotations

import gzip
import hashlib
import io
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from claimgraph.llm.files import replacing, store
from claimgraph.llm.text import text_or_empty
from claimgraph.plans.scratch import discard, materialize, new_path

#: Compressed bytes at which a file is closed; payload bytes a shard is to hold; least payload that is not repeated;
#: shards at most (of a larger archive each holds more).
ROLL, SHARD, LEAST, SHARDS = 256 << 20, 64 << 20, 100, 20_000
#: Where a null page_id sorts.
_NULL = -(1 << 63)
MANIFEST = "shard int, part int, path string, records long, bytes long, sha256 string"
RECORD = "page_id long, url string, record_type string, payload binary, payload_bytes long, payload_digest string, refers_to long"


def shard_bounds(digests: DataFrame, shard_bytes: int) -> tuple[np.ndarray, np.ndarray]:
    """The first ``(page_id, h)`` of each shard but the first, from ``<page_id, h, n>``; the driver gets a row a shard.

    A row's shard is the number of bytes before it in the order of (page_id, h) over ``shard_bytes``: sums of ranges,
    and running sums inside each. Where the ranges are cut does not matter to the result.
    """
    row = digests.select(F.coalesce("page_id", F.lit(_NULL)).alias("page_id"), "h", "n")
    ranged = materialize(row.repartitionByRange("page_id", "h").withColumn("part", F.spark_partition_id()), "ranged")
    sums = ranged.groupBy("part").agg(F.sum("n").alias("s"))
    before = sums.select("part", (F.sum("s").over(Window.orderBy("part")) - F.col("s")).alias("before"))  # a row a range
    inside = Window.partitionBy("part").orderBy("page_id", "h").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    placed = ranged.withColumn("at", F.sum("n").over(inside) - F.col("n")).join(F.broadcast(before), "part")
    shard = F.floor((F.col("before") + F.col("at")) / F.lit(shard_bytes))
    found = placed.groupBy(shard.alias("shard")).agg(F.min(F.struct("page_id", "h")).alias("first")).select("first.*").distinct().toArrow()
    discard(ranged)
    pairs = sorted(zip(found.column(0).to_pylist(), found.column(1).to_pylist()))[1:]
    return np.array([p for p, _ in pairs], np.int64), np.array([h for _, h in pairs], np.int64)


def shard_of(ids: np.ndarray, hashes: np.ndarray, bounds: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """How many bounds are at or below each ``(id, hash)``."""
    low, high = np.searchsorted(bounds[0], ids, "left"), np.searchsorted(bounds[0], ids, "right")
    out = low.astype(np.int32)
    for lo, hi in {(a, b) for a, b in zip(low.tolist(), high.tolist()) if a < b}:  # an id in which a shard begins
        here = (low == lo) & (high == hi)
        out[here] = lo + np.searchsorted(bounds[1][lo:hi], hashes[here], "right")
    return out


def _member(headers: list[tuple[str, str]], block: bytes) -> bytes:
    head = "WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in [*headers, ("Content-Length", str(len(block)))]) + "\r\n"
    return gzip.compress(head.encode() + block + b"\r\n\r\n", 6, mtime=0)


def _record(page: int | None, url: str | None, payload: bytes, first: int | None, date: str) -> bytes:
    """One page's record; ``first``: the page whose response it repeats."""
    digest = hashlib.sha256(payload).hexdigest()
    safe = re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url or f"urn:page:{'' if page is None else page}")
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if first is not None else http + payload
    headers = [("WARC-Type", "response" if first is None else "revisit"), ("WARC-Record-ID", f"<urn:page:{'' if page is None else page}>"), ("WARC-Date", date), ("WARC-Target-URI", safe), ("WARC-Payload-Digest", f"sha256:{digest}"), ("WARC-Block-Digest", f"sha256:{hashlib.sha256(block).hexdigest()}")]
    if url is None:
        headers.append(("X-No-Target", "1"))
    if first is not None:
        headers += [("WARC-Refers-To", f"<urn:page:{first}>"), ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")]
    return _member([*headers, ("Content-Type", "application/http; msgtype=response")], block)


class _Roll:
    """Files of one shard, each opened when its first record comes and closed at the given size."""

    def __init__(self, out: str, roll: int) -> None:
        self.out, self.roll, self.shard, self.part, self.stack = out, roll, None, 0, None

    def put(self, shard: int, data: bytes) -> list[dict]:
        done = []
        if self.stack is not None and (shard != self.shard or self.size >= self.roll):
            done = self.close()
            self.part = self.part + 1 if shard == self.shard else 0
        if self.stack is None:
            self.shard, self.size, self.records, self.sha = shard, 0, 0, hashlib.sha256()
            self.path = f"{self.out}/pages-{shard:06d}-{self.part:04d}.warc.gz"
            self.stack = replacing(self.path)
            self.file = self.stack.__enter__()
        self.file.write(data)
        self.sha.update(data)
        self.size, self.records = self.size + len(data), self.records + 1
        return done

    def close(self) -> list[dict]:
        if self.stack is None:
            return []
        self.stack.__exit__(None, None, None)
        self.stack = None
        return [{"shard": self.shard, "part": self.part, "path": self.path, "records": self.records, "bytes": self.size, "sha256": self.sha.hexdigest()}]


def write_warc(pages: DataFrame, out: str | None = None, roll: int = ROLL, shard_bytes: int = SHARD, least: int = LEAST, date: str = "1970-01-01T00:00:00Z") -> DataFrame:
    """Write ``<page_id, url, html>`` and return the manifest, one row a file.

    Of equal payloads of ``least`` bytes or more, the one with the least page_id is a response, the others revisit
    it. Null html is an empty payload; a null url gets a URI of its own and reads back as null; a null page_id comes
    first, is never referred to and is a response unless a page with an id has its payload. Of rows that repeat the
    least page_id with one payload the first is the response. An empty table gives no file. Extra columns are not read.
    The pages are shuffled once; who revisits whom is decided on digests, and its rows meet the pages in the sort.
    Rows of one id are cut between payloads; rows that repeat an id and payload are of one shard.
    """
    spark = pages.sparkSession
    out = out or new_path(spark, "warc")
    base = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), text_or_empty("html").cast("binary").alias("payload"))
    digests = materialize(base.select("page_id", F.sha2("payload", 256).alias("digest"), F.xxhash64("payload").alias("h"), F.octet_length("payload").cast("long").alias("n")), "digests")
    first = digests.where(F.col("n") >= least).groupBy("digest").agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("copies")).where("copies > 1 and first is not null")
    whole = digests.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    bounds = shard_bounds(digests, max(shard_bytes, whole // SHARDS))

    @F.pandas_udf("int")
    def shard(ids: pd.Series, hashes: pd.Series) -> pd.Series:
        return pd.Series(shard_of(ids.to_numpy(), hashes.to_numpy(), bounds))

    told = digests.where(F.col("n") >= least).join(first, "digest").select("page_id", F.lit(None).cast("string").alias("url"), F.lit(None).cast("binary").alias("payload"), "h", "digest", "first").distinct()
    rows = base.select("page_id", "url", "payload", F.xxhash64("payload").alias("h"), F.lit(None).cast("string").alias("digest"), F.lit(None).cast("long").alias("first"))
    # what is told about a payload comes before the rows that have it
    both = told.unionByName(rows).withColumn("shard", shard(F.coalesce("page_id", F.lit(_NULL)), "h"))
    both = both.repartitionById(len(bounds[0]) + 1, F.col("shard")).sortWithinPartitions(F.col("page_id").asc_nulls_first(), "h", F.col("digest").asc_nulls_last(), "url")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files, page, known, written, manifest = _Roll(out, roll), object(), {}, set(), []
        for got in batches:
            for i, (at, number, digest, target) in enumerate(zip(got.column("shard").to_pylist(), got.column("page_id").to_pylist(), got.column("digest").to_pylist(), got.column("first").to_pylist())):
                if number != page:
                    page, known, written = number, {}, set()
                if digest is not None:
                    known[digest] = target
                    continue
                payload = got.column("payload")[i].as_py()
                refers = None
                if known:
                    name = hashlib.sha256(payload).hexdigest()
                    if name in known and (known[name] != page or name in written):
                        refers = known[name]
                    written.add(name)
                manifest += files.put(at, _record(number, got.column("url")[i].as_py(), payload, refers, date))
        manifest += files.close()
        if manifest:
            yield pa.RecordBatch.from_pylist(manifest, pa.schema([("shard", pa.int32()), ("part", pa.int32()), ("path", pa.string()), ("records", pa.int64()), ("bytes", pa.int64()), ("sha256", pa.string())]))

    return materialize(both.mapInArrow(run, MANIFEST), "manifest")


def parse_warc(stream: io.BufferedIOBase) -> Iterator[dict]:
    """The records of an opened, decompressed archive."""
    while line := stream.readline():
        if not line.startswith(b"WARC/"):
            continue
        headers = {}
        while (line := stream.readline().strip()):
            k, _, v = line.decode().partition(": ")
            headers[k.lower()] = v
        block = stream.read(int(headers["content-length"]))
        if headers["warc-block-digest"] != f"sha256:{hashlib.sha256(block).hexdigest()}":
            raise ValueError(f"{headers['warc-record-id']}: its block doesn't have its digest")
        http, _, payload = block.partition(b"\r\n\r\n")
        number = lambda urn: int(n) if (n := urn.removeprefix("<urn:page:").removesuffix(">")) else None
        kind = headers["warc-type"]
        size = int(re.search(rb"Content-Length: (\d+)", http)[1])
        digest = headers["warc-payload-digest"].removeprefix("sha256:")
        if kind == "response" and (len(payload) != size or hashlib.sha256(payload).hexdigest() != digest):
            raise ValueError(f"{headers['warc-record-id']}: its payload doesn't have its digest")
        yield {"page_id": number(headers["warc-record-id"]), "url": None if "x-no-target" in headers else headers["warc-target-uri"], "record_type": kind, "payload": payload if kind == "response" else None, "payload_bytes": size, "payload_digest": digest, "refers_to": number(headers["warc-refers-to"]) if kind == "revisit" else None}


def read_warc(manifest: DataFrame, payloads: bool = True) -> DataFrame:
    """The records of the files of a manifest; digests are checked. A task reads a file as a stream, one record at a time."""
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("record_type", pa.string()), ("payload", pa.binary()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("refers_to", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for got in batches:
            for uri in got.column(0).to_pylist():
                where, path = store(uri)
                held, size = [], 0
                with where.open_input_stream(path, compression=None) as raw, gzip.GzipFile(fileobj=raw) as stream:
                    for record in parse_warc(io.BufferedReader(stream)):
                        if not payloads:
                            record["payload"] = None
                        held.append(record)
                        size += len(record["payload"] or b"") + 200
                        if size > 4 << 20:
                            yield pa.RecordBatch.from_pylist(held, schema)
                            held, size = [], 0
                if held:
                    yield pa.RecordBatch.from_pylist(held, schema)

    n = max(1, manifest.count())
    return manifest.select("path").repartition(n, "path").mapInArrow(run, RECORD)
