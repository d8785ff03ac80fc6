import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from claimgraph.llm import near_dedup


@pytest.fixture(scope="module")
def family(spark):
    """300 texts about half alike, none 0.8 alike, and after each of the first ten a copy with one word less."""
    rng = random.Random(5)
    base = [f"w{i}" for i in range(150)]
    texts = [" ".join(f"x{rng.random()}" if rng.random() < 0.06 else w for w in base) for _ in range(300)]
    rows = [(i, t) for i, t in enumerate(texts)] + [(1000 + i, t.rsplit(" ", 1)[0]) for i, t in enumerate(texts[:10])]
    return spark.createDataFrame(rows, "doc_id long, text string").cache()


def test_a_family_that_is_not_alike_is_not_listed_by_pairs(family, monkeypatch):
    listed, real = [], near_dedup._alike_pairs

    def counted(pairs, *rest):
        pairs = pairs.cache()
        listed.append(pairs.count())
        return real(pairs, *rest)

    monkeypatch.setattr(near_dedup, "_alike_pairs", counted)
    left = near_dedup.drop_near_copies(family).select("doc_id").toPandas()["doc_id"]
    sets = {r["doc_id"]: {tuple(w[i : i + 5]) for i in range(len(w) - 4)} for r in family.collect() for w in [r["text"].split()]}
    stay = []
    for i in sorted(sets):
        if all(len(sets[i] & sets[j]) < 0.8 * len(sets[i] | sets[j]) for j in stay):
            stay.append(i)
    assert sorted(left) == stay
    assert sum(listed) < 3 * len(sets)


def test_near_copies_come_from_simhash_first(family, monkeypatch):
    asked, checked = [], []
    real, pairs_of = near_dedup.near_duplicates, near_dedup._alike_pairs

    def families(docs, *rest, **how):
        out = real(docs, *rest, **how)
        asked.append({(r["component_id"], r["doc_id"]) for r in out.where("doc_id <> component_id").collect()})
        return out

    def pairs(found, *rest):
        checked.append({tuple(r) for r in found.select("u", "v").collect()})
        return pairs_of(found, *rest)

    monkeypatch.setattr(near_dedup, "near_duplicates", families)
    monkeypatch.setattr(near_dedup, "_alike_pairs", pairs)
    near_dedup.drop_near_copies(family.where(F.col("doc_id") % 1000 < 10)).count()
    assert asked and asked[0] and asked[0] <= checked[0]


def test_no_alike_pair_is_passed_over(spark):
    """Sets of 34 and 42 shingles, 34 shared: alike, though their fingerprints of 512 bits differ in 126."""
    base = [f"b2_{i}" for i in range(38)]
    more = [f"x{i}" for i in (81, 62, 175, 358, 363, 249, 56, 320)]
    docs = spark.createDataFrame([(1, " ".join(base)), (2, " ".join(base + more)), (3, "another text of quite other words")], "doc_id long, text string")
    assert sorted(r["doc_id"] for r in near_dedup.drop_near_copies(docs).collect()) == [1, 3]


def test_parities_are_no_further_apart_than_their_sets():
    rng = random.Random(3)
    for n in (0, 1, 30, 500, 3000):
        a = {rng.getrandbits(64) for _ in range(n)}
        b = set(rng.sample(sorted(a), int(0.7 * n))) | {rng.getrandbits(64) for _ in range(n // 5)}
        x, y = near_dedup.parities([np.array(sorted(s), np.uint64) for s in (a, b)])
        assert int(np.bitwise_count(x ^ y).sum()) <= len(a ^ b)
        assert n < 300 or (x != y).any()


def test_a_copy_of_what_goes_for_another_text_stays(spark):
    a, b = (" ".join(f"{c}{i}" for i in range(30)) for c in "ab")
    docs = spark.createDataFrame([(1, b), (5, a), (5, b), (7, a), (9, a)], "doc_id long, text string")
    assert sorted(r["doc_id"] for r in near_dedup.drop_near_copies(docs).collect()) == [1, 7]


def test_each_text_of_an_id_meets_the_others(spark):
    """The first text of id 1 holds the second, so both have the shingles that 2 shares with the second."""
    words = [f"w{i}" for i in range(24)]
    docs = spark.createDataFrame([(1, " ".join(words + [f"z{i}" for i in range(300)])), (1, " ".join(words)), (2, " ".join(words[:-1]))], "doc_id long, text string")
    assert sorted(r["doc_id"] for r in near_dedup.drop_near_copies(docs).collect()) == [1, 1]
