import numpy as np
import pytest

from claimgraph.operators.kernel import Climb, assign, initial, joint_cluster
from tests.example import ALTERNATIVE, IDEAL, NODES, START, graph


def labels(of):
    return np.array([of[n] for n in NODES])


def test_distances_of_the_example():
    c = Climb(graph(), labels(IDEAL), penalty="none")
    i, j, k = c.cl[0], c.cl[3], c.cl[5]
    own = c._own([(q, c.own_rate[q]) for q in c.g.counted], c.has)
    assert own[i] == pytest.approx(0.1528, abs=1e-3)
    assert 2 * c.d[i, i] - own[i] == pytest.approx(0.0833, abs=1e-3)
    assert 2 * c.d[i, j] == pytest.approx(0.8 + 0.9333, abs=1e-3)
    assert c.both[:, i, k].sum() == 1 and c.ds[1, i, k] == 1


def test_penalty_of_the_example():
    c = Climb(graph(), labels(ALTERNATIVE))
    j = c.cl[3]
    assert [round(1 - c.own_rate[q][j], 2) for q in ((0, 1), (0, 2), (1, 2))] == [0.64, 0.64, 0.0]


def test_ideal_beats_alternative_and_is_found():
    ideal, other = Climb(graph(), labels(IDEAL)), Climb(graph(), labels(ALTERNATIVE))
    assert ideal.phi == pytest.approx(0.7577, abs=1e-3) and ideal.phi < other.phi
    cl, phi, history, _ = joint_cluster(graph())
    assert phi == pytest.approx(0.7577, abs=1e-3)
    assert len({(a, b) for a, b in zip(cl, labels(IDEAL))}) == 4
    assert all(a[0] >= b[0] - 1e-12 for a, b in zip(history, history[1:]))


def test_replay_under_skip():
    c = Climb(graph(), labels(START), missing="skip", phi_over="all", fixed=True)
    assert c.phi == pytest.approx(1.037, abs=2e-3)
    history = c.run(list(range(11)))
    assert [round(h[0], 3) for h in history[:3]] == [1.037, 0.805, 0.345] and [h[1] for h in history[:3]] == [0, 1, 1]


@pytest.mark.parametrize("penalty", ["none", "strict", "relaxed"])
@pytest.mark.parametrize("missing,over", [("literal", "key"), ("literal", "all"), ("skip", "all")])
def test_moves_agree_with_full_evaluation(penalty, missing, over):
    rng = np.random.default_rng(3)
    hard, soft = graph(guarded=()), graph(guarded=())
    borrowed = np.where(hard.attr[:, None] != hard.attr[None], np.round(rng.random((11, 11)) * 0.5, 2), 0)[:, :, None] * (rng.random(10) < 0.3)
    soft.support = np.maximum(soft.support, np.maximum(borrowed, borrowed.transpose(1, 0, 2)))
    assert hard.plain and not soft.plain
    for g in (hard, soft):
        for k in (1, 2, 4, 5, 5, 5, 7):
            c = Climb(g, rng.integers(0, k, 11), penalty, missing, over)
            for l in range(3):
                nodes = np.flatnonzero(g.attr == l)
                for v, got in zip(nodes, c.moves(nodes)):
                    for b in range(c.c):
                        cl = c.cl.copy()
                        cl[v] = b
                        assert got[b] == pytest.approx(Climb(g, cl, penalty, missing, over).phi, abs=1e-9), (v, b)


def test_assignment_is_optimal():
    from itertools import permutations

    rng = np.random.default_rng(1)
    for _ in range(20):
        w = rng.integers(0, 9, (4, 4)).astype(float)
        best = max(sum(w[i, p[i]] for i in range(4)) for p in permutations(range(4)))
        assert sum(w[i, j] for i, j in assign(w)) == best


def test_start_matches_clusters():
    cl = initial(graph(), "hungarian")
    assert cl[0] == cl[1] and cl[9] == cl[10] and cl[3] == cl[7]


def test_blocks_are_climbed_from_all_starts():
    """The defaults of the registered queries find the better optimum that one start and order miss."""
    import inspect

    from claimgraph.operators.cluster import cluster_blocks

    how = {k: v.default for k, v in inspect.signature(cluster_blocks).parameters.items() if k in ("inits", "orders", "missing", "phi_over")}
    one = joint_cluster(graph(), **how | {"inits": ("hungarian",), "orders": 1})[1]
    assert joint_cluster(graph(), **how)[1] < one - 0.05, one
