"""SimHash near-deduplication by deletion-variant signatures.

Fingerprints that differ in at most r bits, cut into r // 2 + 1 segments, differ in at most one bit of some segment.
So each fingerprint is indexed under every segment with one bit wiped out: two that agree under such a key may link,
and only those are compared. The key joins are equality joins on integers.

A key that many different fingerprints share (a family of near copies) is never expanded into its pairs. Its members
are re-indexed under all r-bit wipes of the whole fingerprint; those that agree there differ in at most r bits without
a comparison, so each links to the least of its key, and the links have the same components as all pairs.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import blake2b
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from claimgraph.llm import runs
from claimgraph.llm.text import lower_words
from claimgraph.llm.worker_state import only
from claimgraph.operators.components import connected_components
from claimgraph.plans.scratch import discard, materialize

#: Different fingerprints under one key beyond which its pairs are not enumerated.
CROWDED = 512
#: Prefix shingles in more sets of the sample than this are ordered last; of those, the commonest so many are broadcast.
_COMMON, _HEAD = 1, 200_000
#: Longs of the parities of a set. A shingle that only one of two sets has turns one bit, so the sets differ in no fewer
#: shingles than their parities in bits: what that bars can't be alike, and no pair that is alike is lost.
_WIDE = 8


def shingle_hashes(words: list[bytes], size: int) -> np.ndarray:
    """XXH64 (seed 42) of each run of ``size`` words joined by spaces; of all words if there are fewer."""
    from xxhash import xxh64_intdigest as h

    if not words:
        return np.zeros(0, np.uint64)
    if len(words) <= size:
        return np.array([h(b" ".join(words), 42)], np.uint64)
    return np.fromiter((h(b" ".join(g), 42) for g in zip(*(words[i:] for i in range(size)))), np.uint64, len(words) - size + 1)


def simhash(hashes: list[np.ndarray]) -> np.ndarray:
    """A 64-bit fingerprint for each array: a bit is set where over half of the hashes have it. No hash: zero."""
    return runs.simhash(np.concatenate([np.zeros(0, np.uint64), *hashes]), np.array([len(x) for x in hashes], np.int64))


def fingerprints(docs: DataFrame, text: str = "text", shingle: int = 3) -> DataFrame:
    """``<doc_id, text>`` -> ``<doc_id, fp>``, fp the signed 64-bit form; streams over the texts, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for got in batches:
            fps = simhash([shingle_hashes(lower_words(t.as_py()), shingle) for t in got.column(1)])
            yield pa.record_batch([got.column(0), pa.array(fps.view(np.int64), pa.int64())], names=["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(run, "doc_id long, fp long")


def _wipes(radius: int) -> list[int]:
    """The masks of the index: one segment is kept but for one bit. Signed, as Spark's longs are."""
    n = radius // 2 + 1
    ends = [64 * i // n for i in range(n + 1)]
    masks = [((1 << b) - (1 << a)) & ~(1 << i) for a, b in zip(ends, ends[1:]) for i in range(a, b)]
    return [m - (1 << 64) if m >> 63 else m for m in masks]


def _distance(a: str, b: str):
    return F.bit_count(F.col(a).bitwiseXOR(F.col(b)))


def _forest(radius: int):
    """Task: for the fingerprints of a key, a link from each to the least of its component, if that is another."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for got in batches:
            us, vs = [], []
            for fps in got.column(0):
                x = np.array(fps.as_py(), np.int64)
                bits, label, before = x.view(np.uint64), np.arange(len(x)), None
                while before is None or (label != before).any():
                    before = label
                    label = np.concatenate([np.where(np.bitwise_count(bits[i : i + 256, None] ^ bits[None]) <= radius, before[None], len(x)).min(axis=1) for i in range(0, len(x), 256)])
                    label = label[label]
                moved = label != np.arange(len(x))
                us.append(x[label[moved]])
                vs.append(x[moved])
            yield pa.record_batch([pa.array(np.concatenate(c) if c else np.zeros(0, np.int64)) for c in (us, vs)], names=["u", "v"])

    return run


def link_fingerprints(fps: DataFrame, radius: int = 2, crowded: int = CROWDED) -> DataFrame:
    """``<fp>`` (distinct) -> ``<u, v>`` whose components are those of all pairs at most ``radius`` bits apart.

    A radius above 3 has no affordable list of wipes, so there the members of any key are compared among themselves,
    in blocks; its keys are short, and a corpus with very many different fingerprints calls for a lower radius.
    """
    masks = _wipes(radius)
    kinds = F.posexplode(F.lit(masks)).alias("kind", "mask")
    index = fps.select("fp", kinds).select("fp", "kind", F.col("fp").bitwiseAND(F.col("mask")).alias("key"))
    shared = materialize(index.groupBy("kind", "key").agg(F.count(F.lit(1)).alias("n"), F.min("fp").alias("lo"), F.max("fp").alias("hi")).where("n > 1"), "keys")
    # two members: they are the pair; more: a forest, which has fewer links than members; a crowd: see above
    twos = shared.where("n = 2").select(F.col("lo").alias("u"), F.col("hi").alias("v")).where(_distance("u", "v") <= radius)
    rest = shared.where("n > 2").select("kind", "key", "n")
    if rest.isEmpty():
        return twos.distinct()
    held = materialize(index.join(rest.hint("merge"), ["kind", "key"]), "held")
    few = held if radius > 3 else held.where(F.col("n") <= crowded)
    edges = twos.union(few.groupBy("kind", "key").agg(F.array_sort(F.collect_list("fp")).alias("fps")).select("fps").mapInArrow(_forest(radius), "u long, v long"))
    many = held.where(F.col("n") > crowded).select("fp").distinct()
    if radius > 3 or many.isEmpty():
        return edges.distinct()
    wipe = [~sum(1 << i for i in c) for c in combinations(range(64), radius)]
    wipe = [(m & (1 << 64) - 1) - (1 << 64) if (m & (1 << 64) - 1) >> 63 else m & (1 << 64) - 1 for m in wipe]
    wiped = many.select("fp", F.posexplode(F.lit(wipe)).alias("kind", "mask")).select("fp", "kind", F.col("fp").bitwiseAND(F.col("mask")).alias("key"))
    # pre-aggregated: the least of a key, then one equality join, whose hot keys may be split
    least = wiped.groupBy("kind", "key").agg(F.min("fp").alias("u"), F.count(F.lit(1)).alias("m")).where("m > 1")
    stars = wiped.join(least, ["kind", "key"]).where("fp <> u").select("u", F.col("fp").alias("v"))
    return edges.union(stars).distinct()


def near_duplicates(docs: DataFrame, text: str = "text", shingle: int = 3, radius: int = 2, crowded: int = CROWDED) -> DataFrame:
    """One row per document: ``doc_id, fp, component_id`` (least doc_id reachable over links, itself included).

    Null and empty texts have fingerprint zero and link like any other. Exact copies share a fingerprint, so they
    are one node whatever their number; repeated rows come back as often as they went in. A document whose fingerprint
    only rows without an id share has a null component_id. Extra columns are not read.
    """
    marked = materialize(fingerprints(docs, text, shingle), "fp", batch_rows=2000)
    nodes = materialize(marked.groupBy("fp").agg(F.min("doc_id").alias("rep")), "nodes")
    edges = link_fingerprints(nodes.select("fp"), radius, crowded)
    found = connected_components(edges).withColumnRenamed("id", "fp")
    with_rep = nodes.join(found, "fp", "left").withColumn("component", F.coalesce("component", "fp"))
    least = with_rep.groupBy("component").agg(F.min("rep").alias("component_id"))
    labelled = with_rep.join(least, "component").select("fp", "component_id")
    return marked.join(labelled, "fp").select("doc_id", "fp", "component_id")


def _sets(texts: pa.Array, shingle: int) -> Iterator[list[np.ndarray]]:
    """The set of shingles of each text, sorted hashes, by runs of texts; all words are one shingle if there are fewer."""
    for _, run in runs.in_runs(texts):
        every, n, out = run.shingles(shingle), np.diff(run.first), []
        short = {k: run.shingles(k) for k in range(1, shingle) if (n == k).any()}
        for first, k in zip(run.first.tolist(), n.tolist()):
            out.append(np.unique(every[first : first + k - shingle + 1]) if k >= shingle else short[k][first : first + 1] if k else every[:0])
        yield out


def parities(sets: list[np.ndarray]) -> np.ndarray:
    """Of each set of hashes, for each of ``64 * _WIDE`` classes of hashes, whether the set has an odd number of them."""
    out = np.zeros(len(sets) * _WIDE, np.uint64)
    every = np.concatenate([np.zeros(0, np.uint64), *sets])
    spot = (every >> np.uint64(32)) % np.uint64(64 * _WIDE)
    of = np.repeat(np.arange(len(sets)) * _WIDE, [len(x) for x in sets])
    np.bitwise_xor.at(out, of + (spot >> np.uint64(6)).astype(np.int64), np.uint64(1) << (spot & np.uint64(63)))
    return out.reshape(len(sets), _WIDE)


def _sketches(docs: DataFrame, shingle: int, alike: float, common: dict[int, int] | None = None, whole: bool = True) -> DataFrame:
    """``<id, text>`` -> ``<id, sig, n, f0.., toks>``: of each set a hash, its size, its parities and its prefix.

    Prefix: of n shingles the first n - ceil(alike n) + 1, rare ones first. Two sets that are ``alike`` share one of
    those, whatever the order; the order only decides how crowded a key is. ``whole=False``: the sets alone, ``<id, toks>``.
    """
    shared = docs.sparkSession.sparkContext.broadcast(common or {})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("near copies")
        toks = np.array(sorted(shared.value), np.uint64)
        counts = np.array([shared.value[t] for t in toks.tolist()], np.int64)
        for got in batches:
            at = 0
            for sets in _sets(got.column(1), shingle):
                out, ns = [np.zeros(0, np.uint64)], np.array([len(x) for x in sets], np.int64)
                for x in sets:
                    p = len(x) - int(np.ceil(alike * len(x) - 1e-9)) + 1 if len(x) else 0
                    if len(toks) and len(x):
                        spot = np.minimum(np.searchsorted(toks, x), len(toks) - 1)
                        x = x[np.argsort(np.where(toks[spot] == x, counts[spot], 0), kind="stable")]
                    out.append(x[:p] if whole else x)
                ends = np.cumsum([len(x) for x in out])
                prefix = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(out).view(np.int64)))
                ids = got.column(0).slice(at, len(sets))
                at += len(sets)
                if not whole:
                    yield pa.record_batch([ids, prefix], names=["id", "toks"])
                    continue
                fps = [pa.array(f) for f in np.ascontiguousarray(parities(sets).T).view(np.int64)]
                sigs = pa.array([blake2b(x.tobytes(), digest_size=16).digest() for x in sets], pa.binary())
                yield pa.record_batch([ids, sigs, pa.array(ns, pa.int32()), *fps, prefix], names=["id", "sig", "n", *_FPS, "toks"])

    return docs.mapInArrow(run, f"id long, sig binary, n int, {', '.join(f'{f} long' for f in _FPS)}, toks array<long>" if whole else "id long, toks array<long>")


_FPS = [f"f{k}" for k in range(_WIDE)]


def _side(frame: DataFrame, k: str, *columns: str) -> DataFrame:
    return frame.select(*[F.col(c).alias(f"{c}_{k}") for c in (*columns, "n", *_FPS)])


def _may_be_alike(a: str, b: str, alike: float) -> Column:
    """Whether sizes and parities of two sets allow it."""
    apart = sum((F.bit_count(F.col(f"{f}_{a}").bitwiseXOR(F.col(f"{f}_{b}"))) for f in _FPS), F.lit(0))
    both = F.col(f"n_{a}") + F.col(f"n_{b}")
    most = both - 2 * F.ceil(both * (alike / (1 + alike)) - 1e-9)
    return (F.col(f"n_{a}") >= alike * F.col(f"n_{b}") - 1e-9) & (F.col(f"n_{b}") >= alike * F.col(f"n_{a}") - 1e-9) & (apart <= most)


def _candidates(pairs: DataFrame, sketches: DataFrame, alike: float) -> DataFrame:
    """Of the pairs ``<u, v>`` those that may be alike."""
    met = pairs.join(_side(sketches, "v", "id"), F.col("v") == F.col("id_v")).join(_side(sketches, "u", "id"), F.col("u") == F.col("id_u"))
    return met.where(_may_be_alike("u", "v", alike)).select("u", "v").distinct()


def _alike_pairs(pairs: DataFrame, docs: DataFrame, shingle: int, alike: float) -> DataFrame:
    """Of the pairs ``<u, v>`` (distinct) those whose sets have a Jaccard similarity of ``alike`` or more, by whole texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for got in batches:
            left, right = ([x for sets in _sets(got.column(c), shingle) for x in sets] for c in (2, 3))
            near = []
            for x, y in zip(left, right):
                both = len(np.intersect1d(x, y, assume_unique=True))
                near.append(both / (len(x) + len(y) - both) >= alike if len(x) + len(y) else True)
            keep = pa.array(near, pa.bool_())
            yield pa.record_batch([got.column(0).filter(keep), got.column(1).filter(keep)], names=["u", "v"])

    pairs = materialize(pairs, "pairs")
    ids = pairs.select(F.col("u").alias("id")).union(pairs.select("v")).distinct()
    texts = materialize(docs.join(materialize(ids, "ids"), "id", "left_semi"), "texts")
    x, y = (texts.select(F.col("id").alias(k), F.col("text").alias(f"text_{k}")) for k in "uv")
    both = pairs.join(y, "v").join(x, "u").select("u", "v", "text_u", "text_v")
    found = materialize(both.mapInArrow(run, "u long, v long"), "alike", batch_rows=128)  # two whole texts a row
    discard(texts)
    discard(pairs)
    return found.distinct()


def _settle(edges: DataFrame) -> DataFrame:
    """``<u, v>``, u < v -> ``<id>``: who goes if, in the order of ids, each stays that has no link to one that stays."""
    gone = edges.select(F.col("v").alias("id")).limit(0)
    while not edges.isEmpty():
        lower = edges.select(F.col("v").alias("u")).distinct()
        out = materialize(edges.join(lower, "u", "left_anti").select(F.col("v").alias("id")).distinct(), "out")
        gone = gone.union(out)
        edges = edges.join(out, edges["u"] == out["id"], "left_anti").join(out, edges["v"] == out["id"], "left_anti")
        edges = materialize(edges.join(lower, "u", "left_semi"), "edges")
    return gone


def _reaches(a: str, b: str, alike: float) -> Column:
    """Whether two sets may be ``alike`` of which the first shared shingle, in the common order, is this one; where a size
    is not known, they may."""
    shared = F.ceil((F.col(f"n_{a}") + F.col(f"n_{b}")) * (alike / (1 + alike)) - 1e-9)
    return F.coalesce((F.col(f"n_{a}") - F.col(f"pos_{a}") >= shared) & (F.col(f"n_{b}") - F.col(f"pos_{b}") >= shared), F.lit(True))


def _removed(docs: DataFrame, sketches: DataFrame, families: DataFrame, shingle: int, alike: float, rounds: int) -> DataFrame:
    """``<id, text>`` -> ``<id>``: who goes, see ``_settle``, over all pairs of sets that are ``alike``.

    ``families<u, v>``: candidates from SimHash, a document and the least of its family; they are verified first. In a few rounds pairs are not listed: each key compares its least id with its other members, and those ids to which
    others are alike with all lesser ones of their keys. Where no lesser one is alike the id stays, and those alike to it
    go: a family goes at once, whatever its size. What is left after that is compared pair by pair.
    """
    # an id of several sets meets others by any of them, so its size says nothing
    known = F.when(~F.col("several"), F.col("n")).alias("n")
    live, gone = sketches.select(F.posexplode("toks").alias("pos", "tok"), "id", known), sketches.select("id").limit(0)
    member = F.struct("id", "pos", "n")
    for left in range(rounds, -1, -1):
        # pre-aggregated, then an equality join whose hot keys may be split
        keys = live.groupBy("tok").agg(F.min(member).alias("least"), F.max("id").alias("top")).where("least.id < top")
        keys = keys.select("tok", F.col("least.id").alias("u"), F.col("least.pos").alias("pos_u"), F.col("least.n").alias("n_u"))
        held = materialize(live.join(keys, "tok"), "held")
        discard(live)
        if not left:
            break
        named = held.withColumnsRenamed({"id": "v", "pos": "pos_v", "n": "n_v"})
        star = named.where((F.col("v") != F.col("u")) & _reaches("u", "v", alike)).select("u", "v")
        star = (star.union(families) if left == rounds else star).distinct()
        star = _alike_pairs(_candidates(star, sketches, alike), docs, shingle, alike)
        heads = materialize(star.select("u").distinct(), "heads")
        mine = named.drop("u", "pos_u", "n_u").join(heads.withColumnRenamed("u", "v"), "v", "left_semi")
        before = held.select("tok", *[F.col(c).alias(f"{c}_y") for c in ("id", "pos", "n")])
        lesser = mine.join(before, "tok").where((F.col("id_y") < F.col("v")) & _reaches("y", "v", alike)).select(F.col("id_y").alias("u"), "v").distinct()
        follow = _alike_pairs(_candidates(lesser, sketches, alike), docs, shingle, alike).select(F.col("v").alias("u")).distinct()
        stay = heads.join(follow, "u", "left_anti")
        out = materialize(star.join(stay, "u", "left_semi").select(F.col("v").alias("id")).distinct(), "out")
        gone = gone.union(out)
        # an id that is the least of all its keys has met all their members
        done = held.groupBy("id").agg(F.min("u").alias("first")).where("first = id").select("id")
        live = materialize(held.join(materialize(done.union(out), "settled"), "id", "left_anti").select("tok", "id", "pos", "n"), "live")
        discard(held)
    # parities are compared where the pairs are made, so that none is listed that can't be alike
    drawn = materialize(held.select("tok", "id", "pos").join(sketches.drop("toks", "several"), "id"), "drawn")
    a, b = (_side(drawn, k, "id", "pos", "tok") for k in "ab")
    # a is the smaller set, and needs less of its prefix
    a = a.where(F.col("n_a") - F.col("pos_a") >= F.ceil(F.col("n_a") * (2 * alike / (1 + alike)) - 1e-9))
    lesser = (F.col("n_a") < F.col("n_b")) | ((F.col("n_a") == F.col("n_b")) & (F.col("id_a") < F.col("id_b")))
    met = a.join(b, (F.col("tok_a") == F.col("tok_b")) & lesser & (F.col("id_a") != F.col("id_b")) & _reaches("a", "b", alike) & _may_be_alike("a", "b", alike))
    pairs = met.select(F.least("id_a", "id_b").alias("u"), F.greatest("id_a", "id_b").alias("v")).distinct()
    return gone.union(_settle(materialize(_alike_pairs(pairs, docs, shingle, alike), "edges")))


def drop_near_copies(docs: DataFrame, text: str = "text", shingle: int = 5, alike: float = 0.8, rounds: int = 2) -> DataFrame:
    """``docs`` without near copies, all columns as they came.

    In the order of doc_ids, a document goes if its set of shingles has a Jaccard similarity of ``alike`` or more to
    that of a document that stays; so no two that stay are near copies. Candidates are the families of SimHash
    (``near_duplicates``) and, for what lies beyond its radius, those that share a shingle of their prefixes, which all
    pairs at ``alike`` do; parities pass over most that are not and none that is, and whole texts are verified.
    Rows that repeat a doc_id count as one document with several texts and stay or go together; a null doc_id stays.
    Null texts are empty, and texts without words are copies of one another. Extra columns may have any name.
    """
    keyed = docs.select(F.col("doc_id").cast("long").alias("id"), F.col(text).cast("string").alias("text")).where("id is not null")
    # what is common is learnt from whole sets of a sixteenth of the texts, as any shingle may come into a prefix once
    # commoner ones are put behind it; every text is searched
    some = _sketches(keyed.where("id % 16 = 0"), shingle, alike, whole=False).select(F.explode("toks").alias("tok"))
    count = materialize(some.groupBy("tok").count().where(F.col("count") > _COMMON), "common", batch_rows=500)
    common = {r[0] & (1 << 64) - 1: r[1] for r in count.orderBy(F.desc("count"), "tok").limit(_HEAD).collect()}
    sketches = materialize(_sketches(keyed, shingle, alike, common), "sketches", batch_rows=500)
    # exact copies of a lesser id are settled here, unless either has another text as well: the lesser one may go for that
    sigs = materialize(sketches.groupBy("id").agg(F.collect_set("sig").alias("sigs")), "sigs")
    held = sigs.select("id", (F.size("sigs") > 1).alias("several"), F.explode("sigs").alias("sig"))
    reps = held.where("not several").groupBy("sig").agg(F.min("id").alias("rep"))
    copy = F.coalesce(F.col("id") > F.col("rep"), F.lit(False))
    same = held.join(reps, "sig", "left").groupBy("id", "several").agg(F.min(copy).alias("every"), F.max(copy).alias("any"))
    same = materialize(same.where("any or several"), "copies")
    rest = sketches.drop("sig").join(same.select("id", "several", "every"), "id", "left").where("not coalesce(every, false)")
    rest = rest.drop("every").withColumn("several", F.coalesce("several", F.lit(False)))
    found = near_duplicates(keyed.withColumnRenamed("id", "doc_id")).where("doc_id <> component_id")
    families = found.select(F.col("component_id").alias("u"), F.col("doc_id").alias("v")).join(same.where("every").select(F.col("id").alias("v")), "v", "left_anti")
    families = materialize(families.select("u", "v").distinct(), "families")
    gone = _removed(keyed, rest, families, shingle, alike, rounds)
    gone = materialize(same.where("any").select("id").union(gone).distinct(), "gone")
    discard(sketches)
    out = docs.alias("docs").join(gone.alias("gone"), F.col("docs.doc_id").cast("long") == F.col("gone.id"), "left_anti")
    return out
