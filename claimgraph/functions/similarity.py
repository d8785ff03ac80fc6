"""Similarities in [0, 1], as column expressions; only Jaro-Winkler and what builds on it needs Python (Arrow batches)."""

from __future__ import annotations

import math
from collections.abc import Iterator, Mapping, Sequence
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType


def exact(a: Column, b: Column) -> Column:
    return (a == b).cast("double")


def levenshtein(a: Column, b: Column) -> Column:
    """1 - edits / longer length; two empty strings are equal."""
    longer = F.greatest(F.length(a), F.length(b))
    return F.when(longer == 0, F.lit(1.0)).otherwise(1 - F.levenshtein(a, b) / longer)


def numeric(a: Column, b: Column, extent: float) -> Column:
    return F.greatest(F.lit(0.0), 1 - F.abs(a - b) / F.lit(float(extent)))


def temporal(a: Column, b: Column, days: float) -> Column:
    """Falls linearly to 0 over ``days``."""
    return F.greatest(F.lit(0.0), 1 - F.abs(F.datediff(a, b)) / F.lit(float(days)))


def floor(sim: Column, cut: float) -> Column:
    return F.when(sim >= cut, sim).otherwise(F.lit(0.0))


def digits(a: Column) -> Column:
    return F.regexp_replace(a, "[^0-9]", "")


def phone_logical(a: Column, b: Column) -> Column:
    """Different numbers are different values, however alike they look."""
    return exact(digits(a), digits(b))


def numbers(a: Column) -> Column:
    return F.regexp_extract_all(a, F.lit("[0-9]+"), F.lit(0))


def address_logical(a: Column, b: Column, otherwise: Column) -> Column:
    """0 where the numbers in two addresses differ, else the given string similarity."""
    return F.when(numbers(a) == numbers(b), otherwise).otherwise(F.lit(0.0))


def cosine(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return F.try_divide(dot(a, b), F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))


def jaccard(a: Column, b: Column) -> Column:
    return F.coalesce(F.try_divide(F.size(F.array_intersect(a, b)), F.size(F.array_union(a, b))), F.lit(1.0))


def qgrams(a: Column, q: int = 3) -> Column:
    padded = F.concat(F.lit("#" * (q - 1)), a, F.lit("#" * (q - 1)))
    return F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.lit(1), F.length(padded) - q + 1)), lambda i: F.substring(padded, i, q)))


def weighted(parts: Sequence[tuple[Column, float]]) -> Column:
    """Weighted mean over the parts that are not null: the similarity of super-identifiers."""
    total = sum((F.coalesce(s, F.lit(0.0)) * w for s, w in parts), F.lit(0.0))
    return F.try_divide(total, sum((F.when(s.isNotNull(), F.lit(float(w))).otherwise(0.0) for s, w in parts), F.lit(0.0)))


def with_table(pairs: DataFrame, table: DataFrame, on: Sequence[str], col: str = "sim") -> DataFrame:
    """Similarities from a fixed table ``<on.., a, b, sim>``, in either order of a and b; 1 for equal values, else 0."""
    both = table.select(*on, "a", "b", col).union(table.select(*on, F.col("b").alias("a"), F.col("a").alias("b"), col)).groupBy(*on, "a", "b").agg(F.max(col).alias(col))
    found = F.when(F.col("a") == F.col("b"), F.lit(1.0)).otherwise(F.coalesce(col, F.lit(0.0)))
    return pairs.join(both, [*on, "a", "b"], "left").withColumn(col, found)


def within_gold(pairs: DataFrame, gold: DataFrame, on: Sequence[str], col: str = "sim") -> DataFrame:
    """Similarities of representations of one true value only: 0 for a pair that no value of ``gold<on.., rep, value>`` has."""
    a, b = (gold.select(*on, F.col("rep").alias(k), "value") for k in "ab")
    one = a.join(b, [*on, "value"]).select(*on, "a", "b").distinct().withColumn("_one", F.lit(True))
    return pairs.join(one, [*on, "a", "b"], "left").withColumn(col, F.when(F.col("_one"), F.col(col)).otherwise(0.0)).drop("_one")


def levenshtein_value(a: str, b: str) -> float:
    """1 - edits / longer length."""
    if a == b:
        return 1.0
    before = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        now = [i]
        for j, y in enumerate(b, 1):
            now.append(min(before[j] + 1, now[-1] + 1, before[j - 1] + (x != y)))
        before = now
    return 1 - before[-1] / max(len(a), len(b))


def nearest(rows: DataFrame, queries: DataFrame, k: int = 10, digits: int = 5, block: int = 1024) -> DataFrame:
    """``<a, b, sim>``: for each query vector the ``k`` rows of largest cosine, itself left out; ties: the lesser id.

    Both are ``<id, embedding>``. The queries are broadcast in blocks of ``block``, by a hash of the id; all rows stream
    past each block, and a task sends on its own best ``k`` a query. Similarities are rounded to ``digits`` before they
    are compared. A null vector or one of length 0 is like none; other lengths than the query's are left out.
    """
    spark, n = rows.sparkSession, queries.count()
    blocks, out = max(1, -(-n // block)), None
    for part in range(blocks):
        held = queries.where(F.pmod(F.xxhash64("id"), F.lit(blocks)) == part).where("embedding is not null").orderBy("id").toArrow()
        ids = np.array(held.column(0).to_pylist(), np.int64)
        vectors = [np.array(v, float) for v in held.column(1).to_pylist()]
        shared = spark.sparkContext.broadcast((ids, vectors))

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            ids, vectors = shared.value
            best: dict[int, list] = {int(a): [] for a in ids}
            unit = [v / size if (size := np.sqrt(v @ v)) else None for v in vectors]
            for got in batches:
                mine = [(b, np.array(v, float)) for b, v in zip(got.column(0).to_pylist(), got.column(1).to_pylist()) if v is not None]
                for size in {len(v) for _, v in mine}:
                    names = np.array([b for b, v in mine if len(v) == size], np.int64)
                    x = np.stack([v for _, v in mine if len(v) == size])
                    length = np.sqrt((x * x).sum(1))
                    for a, u in zip(ids.tolist(), unit):
                        if u is None or len(u) != size:
                            continue
                        sims = np.round(np.divide(x @ u, length, out=np.full(len(x), -np.inf), where=length > 0), digits)
                        top = np.lexsort((names, -sims))[: k + 1]
                        best[a] = sorted([*best[a], *((-s, b) for s, b in zip(sims[top].tolist(), names[top].tolist()) if b != a and s > -np.inf)])[:k]
            found = [(a, b, -s) for a, pairs in best.items() for s, b in pairs]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found) if found else [[]] * 3, (pa.int64(), pa.int64(), pa.float64()))], names=["a", "b", "sim"])

        here = rows.select(F.col("id").cast("long").alias("id"), "embedding").mapInArrow(run, "a long, b long, sim double")
        out = here if out is None else out.union(here)
    top = Window.partitionBy("a").orderBy(F.col("sim").desc(), "b")
    return out.withColumn("r", F.row_number().over(top)).where(F.col("r") <= k).drop("r")


@lru_cache(maxsize=1 << 16)
def jaro_winkler_value(a: str, b: str, scale: float = 0.1, most: int = 4, boost_above: float = 0.7) -> float:
    """Jaro similarity, raised by the common prefix where it exceeds ``boost_above``."""
    if a == b:
        return 1.0
    if not a or not b:
        return 0.0
    reach = max(max(len(a), len(b)) // 2 - 1, 0)
    taken, left = [False] * len(b), []
    for i, ch in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if not taken[j] and b[j] == ch:
                taken[j] = True
                left.append(ch)
                break
    if not left:
        return 0.0
    right = [ch for ch, t in zip(b, taken) if t]
    m, swaps = len(left), sum(x != y for x, y in zip(left, right)) // 2
    jaro = (m / len(a) + m / len(b) + (m - swaps) / m) / 3
    prefix = 0
    while prefix < min(most, len(a), len(b)) and a[prefix] == b[prefix]:
        prefix += 1
    return jaro + prefix * scale * (1 - jaro) if jaro > boost_above else jaro


@F.pandas_udf(DoubleType())
def jaro_winkler(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([None if x is None or y is None else jaro_winkler_value(x, y) for x, y in zip(a, b)], dtype="float64")


def soft_tfidf_value(a: Mapping[str, float], b: Mapping[str, float], theta: float = 0.9) -> float:
    """Soft TF/IDF: tokens match their most similar token at ``theta`` or above; ``a``, ``b``: token weights."""
    if not a or not b:
        return float(not a and not b)
    size = lambda x: math.sqrt(sum(v * v for v in x.values()))
    total = 0.0
    for t, w in sorted(a.items()):
        near = max(((jaro_winkler_value(t, u), u) for u in sorted(b)), key=lambda p: p[0])
        if near[0] >= theta:
            total += w * b[near[1]] * near[0]
    return min(1.0, total / (size(a) * size(b))) if size(a) * size(b) else 0.0


@F.pandas_udf(DoubleType())
def soft_tfidf(a: pd.Series, wa: pd.Series, b: pd.Series, wb: pd.Series) -> pd.Series:
    """Columns: tokens and weights of either side."""
    return pd.Series([soft_tfidf_value(dict(zip(*x)), dict(zip(*y))) for x, y in zip(zip(a, wa), zip(b, wb))], dtype="float64")
