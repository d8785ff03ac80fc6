import random

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest

from claimgraph.operators import cluster, kernel, native, small, softmatch
from claimgraph.spec import LISTINGS, TEXT


def _records(rng: random.Random, text: bool) -> pd.DataFrame:
    rows = []
    for _ in range(rng.randint(1, 40)):
        e = rng.randrange(5)
        if text:
            cells = [f"alph{'ab'[rng.randrange(2)]} beta{e} shop", f"201-555-{e:04d}", f"{e} oak {rng.choice(('st', 'street'))}"]
        else:
            cells = [str(e * 1_250_000 + rng.choice((0, 0, 200_000, 700_000))), str(e * 1000 + rng.randrange(2)), str(e * 900_000)]
        rows.append((rng.randrange(8), *[c if i == 0 or rng.random() < 0.8 else None for i, c in enumerate(cells)]))
    return pd.DataFrame(rows, columns=["source", "n", "p", "a"])


@pytest.mark.parametrize("text", [False, True])
@pytest.mark.parametrize("penalty", ["none", "strict", "relaxed"])
def test_small_blocks_are_packed_to_the_same_bytes(text, penalty):
    rng, schema = random.Random(11), TEXT if text else LISTINGS
    how = {"penalty": penalty, "missing": "literal", "phi_over": "key", "fixed": False, "shuffles": 1}
    p = {s: s / 10 for s in range(5)}
    for _ in range(60):
        r = _records(rng, text)
        g, nodes = cluster.build(r, schema, p_violate=p)
        alike = lambda k, reps: cluster._similarity(schema.attributes[k], schema.attributes[k].similarity, reps, {})  # noqa: E731, B023
        code, attrs, reps, edges = small.pack(r["source"].tolist(), [[None if pd.isna(x) else x for x in r[a]] for a in schema.names], schema, alike, p, small.STARTS, 3, 0.9, 50, **how)
        assert list(zip(attrs, reps)) == nodes
        assert edges == int((g.support.max(2) > 0).sum() // 2)
        assert code == native.packed(g, small.STARTS, 3, 0.9, 50, **how)


def test_assignments_are_those_of_the_kernel():
    rng = np.random.default_rng(2)
    for _ in range(300):
        w = rng.integers(0, 5, rng.integers(1, 8, 2)).astype(float)
        assert small.assign(w.tolist(), *w.shape) == kernel.assign(w)
        assert small.greedy_assign(w.tolist(), *w.shape) == kernel.greedy_assign(w)


def test_short_blocks_are_not_laid_out_as_tables(spark, monkeypatch):
    """Each source's blocks go from records to bytes; the tables are for borrowed support and other objectives."""
    def barred(*_, **__):
        raise AssertionError("built in tables")

    monkeypatch.setattr(cluster, "build", barred)
    rows = [(b, s, f"{b}", f"{b}", f"{b}") for b in range(3) for s in range(4)]
    wide = spark.createDataFrame(rows, "block long, source long, n string, p string, a string")
    found = cluster.cluster_blocks(wide, LISTINGS).collect()
    assert {(r["block"], r["cluster"]) for r in found} == {(b, f"{b}:0") for b in range(3)}


def test_components_are_matched_one_by_one(spark):
    """Many components in one batch take the same edges as each of them alone."""
    rng = random.Random(4)
    edges = [("p" if c % 2 else "a", c // 2, f"k{c}_{i}", f"v{c}_{j}", float(rng.randint(1, 9))) for c in range(40) for i in range(3) for j in range(3) if rng.random() < 0.7]
    wedges = spark.createDataFrame(edges, "attr string, block long, key_cl string, val_cl string, w double")
    got = softmatch.soft_match(wedges, 0.0, 0.0, component="block").collect()
    alpha = {r["attr"]: r["alpha"] for r in softmatch.alpha(wedges).collect()}
    want = set()
    for c in range(40):
        mine = [(k, v, w) for a, b, k, v, w in edges if (a, b) == ("p" if c % 2 else "a", c // 2)]
        want |= {(*mine[i], s) for s, (i, _) in enumerate(softmatch.greedy(mine, max(alpha["p" if c % 2 else "a"], 1e-9), {}), 1)}
    assert {(r["key_cl"], r["val_cl"], r["w"], r["step"]) for r in got} == want
