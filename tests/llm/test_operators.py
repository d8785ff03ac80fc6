import hashlib
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from claimgraph.llm import decontaminate, exact_dedup, language, lm_score, mixing, near_dedup, substring_dedup, token_files, toxicity, warc
from claimgraph.llm.queries import tokenizer_path
from claimgraph.llm.text import lower_words
from claimgraph.operators.components import connected_components


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=str)


# ---- 1 toxicity


def test_toxicity_learns_and_scores_whole_texts(spark):
    rng = random.Random(1)
    words = ["".join(rng.choice("abcdefghij") for _ in range(5)) for _ in range(200)]
    docs = [(i, " ".join(rng.choices(words, k=80)) + (" grumble" if i % 4 == 0 else "")) for i in range(300)]
    d = spark.createDataFrame(docs, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(300)], "doc_id long, toxic int")
    model = toxicity.train(d, labels)
    got = {r["doc_id"]: r["score"] for r in toxicity.score(d, model).collect()}
    held = [i for i in got if zlib.crc32(str(i).encode()) % 5 == 0]
    assert sum((got[i] >= 0.5) == (i % 4 == 0) for i in held) >= 0.95 * len(held)


def test_toxicity_edges(odd, none, spark):
    labels = spark.createDataFrame([(1, 0), (2, None), (6, 0)], "doc_id long, toxic int")
    got = rows(toxicity.score(odd, toxicity.train(odd, labels)))
    assert len(got) == 10 and all(0 < r[1] < 1 for r in got)
    assert toxicity.score(none, toxicity.train(none, labels)).count() == 0


def test_toxicity_training_is_bounded_and_counts_rightly(spark):
    """Repeated ids don't widen the sample, and the model is that of a plain count over the sampled texts."""
    rng = random.Random(2)
    docs = [(i, " ".join(rng.choices(["red", "green", "blue", "bad" if i % 2 else "good"], k=12))) for i in range(1, 60)]
    d = spark.createDataFrame([*docs * 20, (1, None)], "doc_id long, text string").withColumn("toxic", F.lit("clash")).withColumn("_id", F.lit(0)).withColumn("text_", F.lit(""))
    labels = spark.createDataFrame([(i, i % 2) for i in range(1, 60)], "doc_id long, toxic int").withColumn("text", F.lit("clash"))
    for sample in (3, 1000):
        got = toxicity.train(d, labels, sample=sample)
        key = lambda i: (hashlib.md5(str(i).encode()).hexdigest(), i)
        learnt = sorted((i for i, _ in docs if zlib.crc32(str(i).encode()) % 5), key=key)
        sampled = [[i for i in learnt if i % 2 == y][:sample] for y in (0, 1)]
        prior = (sum(i % 2 for i in learnt) + 1) / (len(learnt) + 2)
        text = dict(docs) | ({1: ""} if hash_of(spark, "") < hash_of(spark, dict(docs)[1]) else {})
        counts = [np.zeros(1 << toxicity.BITS) for _ in range(2)]
        for y in (0, 1):
            for i in sampled[y]:
                counts[y][toxicity.features(text[i])] += 1
        slots, value = toxicity.choose(counts[1], counts[0], len(sampled[1]), len(sampled[0]))
        pairs = sorted((y, np.flatnonzero(np.isin(slots, toxicity.features(text[i]))).astype(np.int32).tobytes()) for y in (0, 1) for i in sampled[y])
        want = toxicity.fit([np.frombuffer(b, np.int32) for _, b in pairs], np.array([y for y, _ in pairs]), slots, value, prior)
        assert np.array_equal(got.table, want.table) and got.bias == pytest.approx(want.bias)
        assert toxicity.score(d, got).count() == len(docs) * 20 + 1


def hash_of(spark, text):
    return spark.createDataFrame([(text,)], "t string").select(F.xxhash64("t")).first()[0]


# ---- 2 SimHash


def test_simhash_bits():
    from xxhash import xxh64_intdigest

    words = lower_words("A b c d a b c")
    h = [xxh64_intdigest(b" ".join(words[i : i + 3]), 42) for i in range(5)]
    want = sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > 5)
    assert int(near_dedup.simhash([near_dedup.shingle_hashes(words, 3)])[0]) == want
    assert int(near_dedup.simhash([near_dedup.shingle_hashes([], 3)])[0]) == 0


@pytest.mark.parametrize("radius,crowded", [(2, 512), (2, 3), (5, 512)])
def test_links_have_the_components_of_all_pairs(spark, radius, crowded):
    rng = random.Random(2)
    fps = set()
    for _ in range(4):
        b = rng.getrandbits(64)
        for _ in range(30):
            x = b
            for _ in range(rng.randint(0, 4)):
                x ^= 1 << rng.choice([1, 17, 40, 63, rng.randrange(64)])
            fps.add(x - (1 << 64) if x >> 63 else x)
    fps = sorted(fps)
    parent = {x: x for x in fps}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(fps):
        for b in fps[:i]:
            if ((a ^ b) & (1 << 64) - 1).bit_count() <= radius:
                parent[find(a)] = find(b)
    want = defaultdict(set)
    for x in fps:
        want[find(x)].add(x)
    found = defaultdict(set)
    for i, c in connected_components(near_dedup.link_fingerprints(spark.createDataFrame([(x,) for x in fps], "fp long"), radius, crowded)).collect():
        found[c].add(i)
    assert sorted(map(sorted, found.values())) == sorted(sorted(v) for v in want.values() if len(v) > 1)


def test_near_duplicates_edges(odd, none):
    got = {(r[0], r[2]) for r in rows(near_dedup.near_duplicates(odd))}
    assert {(1, 1), (2, 1), (3, 3), (4, 3), (5, 3)} <= got and near_dedup.near_duplicates(odd).count() == 10
    assert near_dedup.near_duplicates(none).count() == 0
    kept = near_dedup.drop_near_copies(odd)
    # 6 repeats the sentence of 1 and 2: the same set of shingles
    assert sorted(((r["doc_id"]) for r in kept.collect()), key=str) == [1, 1, 3, 7, 8, None] and kept.columns == odd.columns
    assert near_dedup.drop_near_copies(none).count() == 0


def _jaccard(a, b):
    x, y = (set(zip(*(t.split()[i:] for i in range(5)))) for t in (a, b))
    return len(x & y) / len(x | y)


@pytest.mark.parametrize("rounds", [0, 2])
def test_near_copies_recall(spark, rounds):
    """Against brute force, by band of similarity: edits spread over the text, far apart in a fingerprint."""
    rng, texts = np.random.default_rng(5), []
    for _ in range(12):
        base = [f"w{x}" for x in rng.integers(0, 5000, 300)]
        texts.append(" ".join(base))
        for edits in (2, 4, 6, 7):
            copy = list(base)
            for at in rng.choice(300, edits, replace=False):
                copy[at] = f"edit{rng.integers(1 << 40)}"
            texts.append(" ".join(copy))
    order = rng.permutation(len(texts))
    docs = [(int(i), texts[j]) for i, j in enumerate(order)]
    stay, bands = {}, {}
    for i, t in docs:
        alike = [a for a in (_jaccard(t, u) for u in stay.values()) if a >= 0.8]
        for a in alike:
            bands[int(a * 20)] = bands.get(int(a * 20), 0) + 1
        if not alike:
            stay[i] = t
    assert {16, 17, 18} <= set(bands)
    got = near_dedup.drop_near_copies(spark.createDataFrame(docs, "doc_id long, text string"), rounds=rounds)
    assert {r[0] for r in got.collect()} == set(stay)


@pytest.mark.parametrize("rounds", [0, 1, 3])
def test_near_copies_settle_among_each_other(spark, rounds):
    """1 is unlike 2 and 3, which are copies; 5 is a copy of 6 and 4, which are unlike."""
    base = [f"w{i}" for i in range(300)]
    edit = lambda words, at: " ".join(f"x{i}" if i in at else w for i, w in enumerate(words))
    a, b, c = edit(base, ()), edit(base, range(10, 190, 20)), edit(base, [*range(10, 190, 20), 250])
    other = [f"v{i}" for i in range(300)]
    d, e, f = edit(other, range(10, 130, 20)), edit(other, ()), edit(other, range(150, 270, 20))
    assert _jaccard(a, b) < 0.8 and _jaccard(a, c) < 0.8 <= _jaccard(b, c)
    assert _jaccard(d, f) < 0.8 <= min(_jaccard(d, e), _jaccard(e, f))
    docs = spark.createDataFrame([(1, a), (2, b), (3, c), (4, d), (5, e), (6, f)], "doc_id long, text string")
    assert {r[0] for r in near_dedup.drop_near_copies(docs, rounds=rounds).collect()} == {1, 2, 4, 6}


# ---- 3 mixing


def test_mix_meets_targets(spark):
    rng = random.Random(3)
    docs = spark.createDataFrame([(i, " ".join(["w"] * rng.randint(0, 40)), rng.choice(["a", "b", "c", None])) for i in range(400)], "doc_id long, text string, source string")
    got = mixing.schedule(docs).collect()
    total = sum(r["size"] for r in got)
    taken, target, size = Counter(), {}, {}
    for r in got:
        taken[r["source"]] += r["taken"]
        target[r["source"]], size[r["source"]] = r["target"], r["source_size"]
        assert 0 <= r["taken"] <= 2 * r["size"]
    assert sum(target.values()) == pytest.approx(1.5 * total)
    for s in target:
        assert abs(taken[s] - target[s]) <= 1 and target[s] <= 2 * size[s] + 1e-6
    words = Counter()
    for r in mixing.mix(docs).collect():
        words[r["source"]] += len(r["text"].split())
    assert all(words[s] == taken[s] for s in target)


def test_schedule_is_cut_at_the_budget(spark):
    """Against a plain queue: packets of all sources in the order of virtual finish, cut at the total."""
    rng = random.Random(4)
    data = [(i, " ".join(["w"] * rng.choice([0, 1, 5, 90])), rng.choice(["a", "b", "c", "d", None])) for i in range(150)]
    got = {r["doc_id"]: r["taken"] for r in mixing.schedule(spark.createDataFrame(data, "doc_id long, text string, source string")).collect()}
    queues, packets = defaultdict(list), []
    for i, t, s in sorted(data, key=lambda r: hashlib.md5(f"{r[0]}|mix".encode()).hexdigest()):
        queues[s].append((i, len(t.split())))
    order = sorted(queues, key=lambda s: (s is None, s))
    size, weight = {s: sum(n for _, n in q) for s, q in queues.items()}, {s: (3, 1, 2)[k % 3] for k, s in enumerate(order)}
    left, full = 1.5 * sum(size.values()), set()
    while True:
        share = left / sum(weight[s] for s in order if s not in full)
        more = [s for s in order if s not in full and weight[s] * share > 2 * size[s]]
        if not more:
            break
        full |= set(more)
        left -= sum(2 * size[s] for s in more)
    for k, s in enumerate(order):
        target, at = 2.0 * size[s] if s in full else weight[s] * share, 0
        for i, n in queues[s] * 2:
            cut = max(0, min(n, int(target) - at))
            if n and at < target:
                packets += [p for p in (((at + cut) / target, k, at, cut, i), ((at + n) / target, k, at + cut, n - cut, i)) if p[3]]
            at += n
    budget, want = int(1.5 * sum(size.values())), Counter()
    for _, _, _, n, i in sorted(packets):
        want[i] += min(n, budget)
        budget -= min(n, budget)
    assert budget == 0 and {i: n for i, n in got.items() if n} == {i: n for i, n in want.items() if n}


def test_mix_edges(odd, none):
    assert mixing.schedule(odd).count() == 10 and mixing.schedule(none).count() == 0
    assert mixing.mix(odd).columns == odd.columns and mixing.mix(none).count() == 0
    assert rows(mixing.schedule(odd)) == rows(mixing.schedule(odd))


# ---- 4 WARC


def test_warc_round_trip(spark):
    body = "<p>é long enough to be worth a revisit record, which takes a hundred bytes at the least, as stated.</p>"
    data = [(5, "http://a/1", body), (3, "http://b/2\r\nX: y", body), (9, None, "short"), (8, "u", "short"), (7, "v", None), (3, "http://b/2", body), (None, "w", body), (11, "z", "x" * 5000)]
    pages = spark.createDataFrame(data, "page_id long, url string, html string")
    for roll in (1 << 20, 300):
        manifest = warc.write_warc(pages, roll=roll, shard_bytes=3000)
        got = warc.read_warc(manifest).collect()
        assert sorted(((r["page_id"], bytes(r["payload"] or b"").decode()) for r in got if r["record_type"] == "response"), key=str) == sorted([(3, body), (9, "short"), (8, "short"), (7, ""), (11, "x" * 5000)], key=str)
        assert sorted((str(r["page_id"]), r["refers_to"]) for r in got if r["record_type"] == "revisit") == [("3", 3), ("5", 3), ("None", 3)]
        assert all(r["payload_digest"] == hashlib.sha256(body.encode()).hexdigest() for r in got if r["record_type"] == "revisit")
    assert [r["sha256"] for r in manifest.orderBy("path").collect()] == [r["sha256"] for r in warc.write_warc(pages.repartition(4), roll=300, shard_bytes=3000).orderBy("path").collect()]
    assert warc.read_warc(warc.write_warc(pages.limit(0))).count() == 0


def test_warc_shards_of_skewed_ids(spark):
    """One id far off, and one id with most of the rows: the bytes are still shared out, and no record is lost."""
    data = [(i, "u", f"{i} " + "x" * 200) for i in range(60)] + [(1 << 60, "u", "far off" * 30)] + [(7, "u", f"again {i}" + "y" * 200) for i in range(140)]
    pages = spark.createDataFrame(data, "page_id long, url string, html string").withColumn("shard", F.lit("clash"))
    manifest = warc.write_warc(pages, shard_bytes=2000)
    files = manifest.collect()
    assert len(files) >= 18 and max(r["records"] for r in files) <= 12
    got = warc.read_warc(manifest).collect()
    assert sorted((r["page_id"], bytes(r["payload"]).decode()) for r in got) == sorted((i, t) for i, _, t in data)
    # files follow the order of ids
    spans = sorted((r["path"], min(x["page_id"] for x in warc.read_warc(manifest.where(F.col("path") == r["path"])).collect())) for r in files[:5])
    assert [a for _, a in spans] == sorted(a for _, a in spans)
    assert sorted(r["sha256"] for r in files) == sorted(r["sha256"] for r in warc.write_warc(pages.repartition(5), shard_bytes=2000).collect())


# ---- 5 substrings


@pytest.mark.parametrize("at_once", [8192, 4])
def test_repeated_substrings_against_brute_force(spark, at_once):
    rng = random.Random(5)
    letters = lambda n, of="abcdefgh ": "".join(rng.choice(of) for _ in range(n))
    base = letters(3000)
    data = []
    for i in range(40):
        a, n = rng.randint(0, 2500), rng.choice([150, 199, 200, 201, 420])
        data.append((i, letters(rng.choice([0, 199, 200, 900])) + base[a : a + n] + letters(rng.choice([0, 1, 300]), "xyz")))
    data += [(100, "ab" * 300), (102, "x" * 1000), (103, None), (104, ""), (105, base), (105, base), (106, base[:199])]
    seen = Counter(t[i : i + 200] for _, s in data for t in [(s or "").encode()] for i in range(len(t) - 199))
    want = []
    for d, s in data:
        t = (s or "").encode()
        gone = bytearray(len(t))
        for i in range(len(t) - 199):
            if seen[t[i : i + 200]] > 1:
                gone[i : i + 200] = b"\1" * 200
        kept = bytes(b for b, g in zip(t, gone) if not g)
        want.append((d, len(t), sum(gone), sum(g and not (i and gone[i - 1]) for i, g in enumerate(gone)), hashlib.sha256(kept).hexdigest()))
    got = substring_dedup.remove_repeats(spark.createDataFrame(data, "doc_id long, text string").repartition(3), texts=False, at_once=at_once).drop("kept")
    assert rows(got) == sorted(want, key=str)


def test_substrings_edges(odd, none):
    assert substring_dedup.remove_repeats(odd).count() == 10 and substring_dedup.remove_repeats(none).count() == 0


# ---- 6 language model


@pytest.mark.parametrize("most", [2_000_000, 40, 0])
def test_scores_are_those_of_plain_partial_matching(spark, most):
    """However little of the trie is broadcast, 0 included."""
    import math

    rng = random.Random(6)
    texts = [" ".join(rng.choices(["abra", "cadabra", "kaz", "am", "é"], k=30)).encode() for _ in range(20)]
    order = lm_score.ORDER
    counts = [defaultdict(Counter) for _ in range(order + 1)]
    for t in texts:
        past = b"\n" * order
        for s in t + b"\n":
            for h in range(order + 1):
                counts[h][past[order - h :]][s] += 1
            past = (past + bytes([s]))[1:]

    def plain(t):
        past, total = b"\n" * order, 0.0
        for s in t + b"\n":
            excluded = set()
            for h in range(order, -1, -1):
                seen = counts[h].get(past[order - h :])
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
            past = (past + bytes([s]))[1:]
        return total

    tests = [*texts[:3], b"", "kazam abracad zzz \u0101\U0001f600".encode(), b"new words", b"abra abrb"]
    learnt = spark.createDataFrame([(t.decode(),) for t in texts], "text string")
    docs = spark.createDataFrame([(i, t.decode()) for i, t in enumerate(tests)], "doc_id long, text string")
    got = {r["doc_id"]: r["score"] for r in lm_score.score(docs, learnt, most=most).collect()}
    assert [got[i] for i in range(len(tests))] == pytest.approx([plain(t) for t in tests], rel=1e-9)
    if most:
        nothing = {r["doc_id"]: r["score"] for r in lm_score.score(docs, learnt.limit(0)).collect()}
        assert nothing[3] == pytest.approx(-math.log10(256)) and nothing[5] == pytest.approx(-10 * math.log10(256))


def test_the_orders_of_escapes_are_plans_of_their_own(spark):
    """One plan over all orders took the driver beyond 1500 MB on the skewed input of the check."""
    grams = spark.createDataFrame([(0x0A0A0A0A0A61, 2), (0x0A0A0A0A6162, 1), (0x0A0A0A61620A, 1)], "gram long, n long")
    priced = lm_score.escaped(spark.createDataFrame([(0x0A0A0A0A6163,), (0x0A0A0A0A0A62,)], "gram long"), grams)
    plan = priced._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "Aggregate" not in plan
    assert {r["gram"] for r in priced.collect()} == {0x0A0A0A0A6163, 0x0A0A0A0A0A62}


def test_base_score_is_exact(odd, none):
    import math

    docs = [lower_words(r["text"]) for r in odd.collect()]
    c = Counter(w for d in docs for w in [*d, b""])
    n, v = sum(c.values()), len(c)
    for head in (2, 1000):
        got = sorted((r["n_tokens"], r["n_known"], round(r["base_score"], 6)) for r in lm_score.score(odd, odd, head=head).collect())
        assert got == sorted((len(d) + 1, len(d) + 1, round(sum(math.log10((c[w] + 0.1) / (n + 0.1 * (v + 1))) for w in [*d, b""]), 6)) for d in docs)
    assert lm_score.score(none, none).count() == 0
    assert {r["n_known"] for r in lm_score.score(odd, none).collect()} == {0}
    assert lm_score.adaptive_score("a a a a a a a a") > lm_score.adaptive_score("a b c d e f g h")


# ---- 7 language


def test_languages_of_switched_text(odd, none):
    texts = [("the cat and the dog went to the house and then there was that " * 8).encode().split()] * 6 + [("der hund und die katze sind nicht auf dem haus aber doch ein " * 8).encode().split()] * 6
    model = language.fit(texts, ["en"] * 6 + ["de"] * 6)
    assert language.predict(["the dog and the cat", "die katze und der hund", None, "123 !?"], model)[0] == ["en", "de", "und", "und"]
    e = [model.emissions(b"the dog and then der hund und die katze".split())]
    m = language.marginals(e, model.transitions)[0].argmax(1)
    assert model.labels[m[0]] == "en" and model.labels[m[-1]] == "de"
    assert language.identify(odd, language.train(odd)).count() == 10 and language.identify(none, language.train(none)).count() == 0


def test_language_training_takes_whole_texts_of_a_bounded_sample(spark, monkeypatch):
    docs = [(i, f"{'the and of' if i % 3 else 'der und die'} {i} " * (400 if i < 9 else 3), "en" if i % 3 else "de") for i in range(90)]
    d = spark.createDataFrame([*docs, *docs, (None, "x y", "en"), (200, None, "en"), (201, "a", None)], "doc_id long, text string, lang string")
    d = d.withColumn("_id", F.lit("clash")).withColumn("order", F.lit(1)).withColumn("h", F.lit(1)).withColumn("id", F.lit(1))
    seen = []
    monkeypatch.setattr(language, "fit", lambda texts, langs: seen.append(sorted(zip(langs, texts))))
    for sample in (5, 1000):
        language.train(d, sample=sample)
        key = lambda i: (hashlib.md5(f"{'' if i is None else i}|lang".encode()).hexdigest(), str(i))
        want = []
        for lang in ("en", "de"):
            mine = sorted(((i, t) for i, t, l in [*docs, (None, "x y", "en")] if l == lang and zlib.crc32(("" if i is None else str(i)).encode()) % 4 != 2), key=lambda r: key(r[0]))
            want += [(lang, lower_words(t)) for _, t in mine]
        if sample > 100:
            assert seen[-1] == sorted(want)
        else:
            # the doubled rows of an id stand for two of the sample's places at most
            assert all(x in want for x in seen[-1]) and 2 * 3 <= len(seen[-1]) <= 2 * sample


def test_prediction_is_the_share_of_expected_words():
    rng = np.random.default_rng(8)
    model = language.fit([("the cat and the dog " * 9).encode().split()] * 4 + [("der hund und die katze " * 9).encode().split()] * 4, ["en"] * 4 + ["de"] * 4)
    texts = [" ".join(rng.choice(["the", "cat", "der", "hund", "xyz"], rng.integers(1, 40))) for _ in range(12)]
    names, scores = language.predict(texts, model)
    for text, name, score in zip(texts, names, scores):
        e = model.emissions(lower_words(text))
        a = np.zeros((len(e), 2))
        z = [np.exp(e[0].astype(float))]
        for x in e[1:]:
            z.append((z[-1] @ np.exp(model.transitions.astype(float))) * np.exp(x.astype(float)))
        back = np.ones(2)
        for t in range(len(e) - 1, -1, -1):
            a[t] = z[t] * back / (z[t] * back).sum()
            back = np.exp(model.transitions.astype(float)) @ (np.exp(e[t].astype(float)) * back)
            back /= back.sum()
        share = a.mean(0)
        assert name == model.labels[int(share.argmax())] and score == pytest.approx(share.max(), abs=1e-3)


def test_marginals_against_enumeration():
    from itertools import product

    rng = np.random.default_rng(7)
    es, tr = [rng.normal(size=(n, 3)).astype(np.float32) for n in (4, 1, 3)], rng.normal(size=(3, 3)).astype(np.float32)
    for e, got in zip(es, language.marginals(es, tr)):
        p = np.zeros_like(e)
        for y in product(range(3), repeat=len(e)):
            w = np.exp(sum(e[i, y[i]] for i in range(len(e))) + sum(tr[a, b] for a, b in zip(y, y[1:])))
            for i, l in enumerate(y):
                p[i, l] += w
        assert got == pytest.approx(p / p.sum(1, keepdims=True), abs=1e-4)


# ---- 8 exact duplicates


def test_exact_dedup_edges(odd, none):
    got = rows(exact_dedup.exact_dedup(odd, block_chars=7))
    groups = {r[0]: (r[1], r[2], r[3]) for r in got}
    assert len(got) == 10 and groups[2] == (1, 3, False) and groups[4] == (3, 2, False) and groups[5] == (5, 1, True) and groups[None] == (None, 1, True)
    assert exact_dedup.exact_dedup(none).count() == 0


# ---- 9 benchmark passages


def test_decontamination_against_all_windows(spark, odd, none):
    rng = random.Random(9)
    words = [f"w{i}" for i in range(300)]
    items = [(i, " ".join(rng.choices(words, k=rng.choice([3, 20, 40])))) for i in range(12)]
    docs = []
    for i in range(60):
        ws = rng.choices(words, k=120)
        if i % 3 == 0:
            item = rng.choice(items)[1].split()
            if i % 2 and len(item) > 30:
                item[rng.randrange(len(item))] = "changed"
            ws[40:40] = item
        docs.append((i, " ".join(ws)))

    def grams(ws):
        return Counter(tuple(ws[i : i + 5]) for i in range(max(1, len(ws) - 4)))

    want = set()
    for d, t in docs:
        ws = t.split()
        for k, item in items:
            iw = item.split()
            for s in range(len(ws) - len(iw) + 1):
                a, b = grams(ws[s : s + len(iw)]), grams(iw)
                both = sum((a & b).values())
                if both / (sum(a.values()) + sum(b.values()) - both) >= 0.8:
                    want.add((d, k))
    d, i = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    for size in (20_000, 5):
        assert {(r["doc_id"], r["item_id"]) for r in decontaminate.matches(d, i, size).collect()} == want
    assert decontaminate.clean(d, i).count() == 60 - len({x[0] for x in want})
    blank = spark.createDataFrame([(1, None), (2, "")], "item_id long, text string")
    assert decontaminate.matches(odd, blank).count() == 0 and decontaminate.clean(none, i).count() == 0
    assert rows(decontaminate.matches(odd.union(odd), i)) == [] and decontaminate.matches(d, i.limit(0)).count() == 0


def test_decontamination_of_short_texts_and_lost_ids(spark):
    item = [f"w{i}" for i in range(55)]
    items = spark.createDataFrame([(None, " ".join(item)), (2, "two Words")], "item_id long, text string")
    docs = spark.createDataFrame([(1, " ".join(item[:50])), (2, " ".join(item[:40])), (3, " ".join(["x"] * 9 + item[5:] + ["y"] * 9)), (4, "TWO words"), (5, "two words more"), (6, "two"), (None, " ".join(item)), (8, None)], "doc_id long, text string")
    got = {(r[0], r[1]): (round(r[2], 4), r[3]) for r in decontaminate.matches(docs, items).collect()}
    assert got == {(1, None): (round(46 / 51, 4), 0), (3, None): (round(46 / 56, 4), 4), (None, None): (1.0, 0), (4, 2): (1.0, 0), (5, 2): (1.0, 0)}
    assert sorted(r[0] for r in decontaminate.clean(docs, items).collect()) == [2, 6, 8]


def test_decontamination_recall_by_band():
    """The index against all windows: edits spread over an item, down to a similarity of 0.8."""
    rng, words = np.random.default_rng(10), [f"w{i}" for i in range(4000)]
    found, held, bands = 0, 0, Counter()
    for n in (16, 24, 37, 59, 130):
        items = [list(rng.choice(words, n)) for _ in range(30)]
        index = decontaminate.Items(list(range(30)), [" ".join(x) for x in items])
        for k, item in enumerate(items):
            for edits in range(5):
                copy = list(item)
                for at in rng.choice([0, 1, 2, n - 3, n - 2, n - 1, n // 2], edits, replace=False):
                    copy[at] = f"new{rng.integers(1 << 40)}"
                alike = decontaminate._alike(decontaminate._grams(copy, 5), decontaminate._grams(item, 5))
                if alike >= 0.8:
                    text = " ".join([*rng.choice(words, 20), *copy, *rng.choice(words, 20)])
                    held += 1
                    bands[int(alike * 20)] += 1
                    found += (0, k) in index.search(decontaminate.pa.array([text]))
    assert set(bands) >= {16, 17, 18, 20} and found == held, (found, held)


def test_window_fingerprints_are_simhashes():
    h = np.random.default_rng(11).integers(0, 1 << 63, 90).astype(np.uint64) * np.uint64(3)
    for at, m, fps in decontaminate.window_fingerprints(h, [1, 2, 7, 8, 33, 90]):
        for i in range(len(h) - m + 1):
            assert fps[i] == near_dedup.simhash([h[i : i + m]])[0], (m, i)


# ---- 10 token files


def test_token_files_round_trip(spark, odd, none):
    from tokenizers import Tokenizer

    tk = Tokenizer.from_file(tokenizer_path())
    marked = [(20, "<|endoftext|> x"), (21, "a <|endoftext|>b<|endoftext")]
    odd = odd.select("doc_id", "text").union(spark.createDataFrame(marked, "doc_id long, text string"))
    want, start = [], 0
    for r in sorted(odd.select("doc_id", "text").collect(), key=lambda r: (r[0] is not None, r[0] or 0)):
        ids = [*tk.encode(r["text"] or "", add_special_tokens=False).ids, 0]
        want.append((r["doc_id"], start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    manifest = token_files.write_tokens(odd, tokenizer_path(), length=16, rows=4)
    assert rows(token_files.read_tokens(manifest)) == sorted(want, key=str)
    first = token_files.open_arrow(manifest.orderBy("shard").first()["tokens"])
    batch = first.get_batch(0)
    assert batch.column("ids").type.list_size == 16 and len(batch.column("mask").flatten()) == len(batch.column("ids").flatten())
    assert token_files.read_tokens(token_files.write_tokens(none, tokenizer_path())).count() == 0


@pytest.mark.parametrize("kept", [4, 100_000])
def test_encoder_agrees_with_the_tokenizer(kept):
    from tokenizers import Tokenizer

    e, whole = token_files.Encoder(tokenizer_path(), kept), Tokenizer.from_file(tokenizer_path())
    assert e.encode("<|endoftext|> x").tolist() == [50256, 2124]
    for t in ["", " ", "\n", "a  b", "a b \n c", "it's don't 've\nfoo", "a\0b", "12 3!! ok, yes.", "a\xa0b c  d", "x y z", "éa, 漢字. ok", "<|endoftext|> x", "one <|endoftext|>two"] * 2:
        assert e.encode(t).tolist() == whole.encode(t, add_special_tokens=False).ids, t
