import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def text_of(seed, n=60):
    return " ".join(f"w{(seed * 7919 + i * i * 31 + i) % 997}" for i in range(n))


def test_pipeline_stages(spark, tmp_path):
    import corpus_pipeline as cp
    from tokenizers import Tokenizer

    from claimgraph.llm import mixing
    from claimgraph.llm.queries import tokenizer_path

    item = text_of(77, 30)
    docs = [(i, text_of(i), "en" if i % 5 else None, "ab"[i % 2], 1) for i in range(20)]
    docs += [(50, text_of(3), "en", "a", 1), (51, text_of(3)[:-4] + "zzz", "en", "a", 1), (52, "123 456", "en", "a", 1), (53, None, "en", "a", 0), (54, text_of(200) + " " + item, "en", "b", 1)]
    d = str(tmp_path)
    spark.createDataFrame(docs, SCHEMA).write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    at, kept, frames = spark.read.parquet(f"{d}/documents.parquet"), [], []
    for name, stage in cp.STAGES:
        at = cp.materialize(stage(spark, at, d), name)
        frames.append(at)
        kept.append({r[0] for r in at.select("doc_id").collect()})
    assert kept[0] == {r[0] for r in docs} - {52, 53}
    # what has no language gets the one predicted, the rest is as it was
    assert {(r["doc_id"], r["text"], r["lang"], r["source"], r["n_chars"]) for r in frames[0].collect()} == {(i, t, "en", s, n) for i, t, _, s, n in docs if i not in (52, 53)}
    assert kept[1] == kept[0] - {50, 51}
    assert kept[2] == kept[1] - {54}
    # the mix takes whole passes of a document and the first words of its last
    taken = {r["doc_id"]: r["taken"] for r in mixing.schedule(frames[2]).collect() if r["taken"]}
    words, want = Counter(), {r[0]: r[1].split() for r in docs if r[0] in kept[2]}
    for r in frames[3].collect():
        ws = r["text"].split()
        words[r["doc_id"]] += len(ws)
        assert ws == want[r["doc_id"]][: len(ws)]
    assert words == taken and frames[3].columns == SCHEMA.replace(" long", "").replace(" string", "").split(", ")
    # a row per document of the mix, with the ids of its text
    tk = Tokenizer.from_file(tokenizer_path())
    crc = lambda t: zlib.crc32(np.array([*tk.encode(t, add_special_tokens=False).ids, 0], "<u4").tobytes())
    assert Counter((r["doc_id"], r["ids_crc32"]) for r in frames[4].collect()) == Counter((r["doc_id"], crc(r["text"])) for r in frames[3].collect())
    assert frames[4].agg(F.min("start")).first()[0] == 0 and frames[4].columns == ["doc_id", "start", "n_tokens", "ids_crc32"]
    assert Counter(map(tuple, cp.run(spark, d).collect())) == Counter(map(tuple, frames[4].collect()))


@pytest.mark.parametrize("k", range(5))
def test_stages_on_odd_and_empty_tables(spark, odd, none, tmp_path, k):
    import corpus_pipeline as cp

    d = str(tmp_path)
    spark.createDataFrame([(1, None), (None, "lost id"), (3, "")], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    stage = cp.STAGES[k][1]
    out, nothing = stage(spark, odd, d), stage(spark, none, d)
    assert nothing.count() == 0
    if k < 4:
        assert out.columns == odd.columns and nothing.columns == none.columns
        assert out.dtypes == odd.dtypes
    ids = Counter(r["doc_id"] for r in out.select("doc_id").collect())
    want = [
        {1: 2, 2: 1, 6: 1, 7: 1, None: 1, 8: 1},  # no letters: 3, 4, 5
        {1: 2, 3: 1, 7: 1, None: 1, 8: 1},  # 2 and 6 have the shingles of 1, 4 and 5 are empty like 3
        {1: 2, 2: 1, 3: 1, 4: 1, 5: 1, 6: 1, 7: 1, 8: 1},  # an item without an id is an item
        None,
        {1: 2, 2: 1, 3: 1, 4: 1, 5: 1, 6: 1, 7: 1, None: 1, 8: 1},
    ][k]
    assert want is None or ids == want
    if k == 3:
        assert set(ids) <= {1, 2, 6, 7, None, 8} and max(ids.values()) <= 4


def test_languages_without_labels(spark):
    import corpus_pipeline as cp

    docs = spark.createDataFrame([(1, "words here", None, "a", 1), (2, "12 3", None, "a", 1), (3, None, None, "a", 1)], SCHEMA)
    assert [tuple(r) for r in cp.language_id(spark, docs, "").collect()] == [(1, "words here", None, "a", 1)]
