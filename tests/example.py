"""The worked example: records, similarities and clusterings, as arrays and rows (fixed values)."""

import numpy as np

RECORDS = {
    1: ["N1 P1 A1", "N1 P3 A1", "N4 P4 A3"], 2: ["N2 P1 A1", "N1 P3 A1", "N4 P4 A2"],
    3: ["N2 P1 A1", "N2 P3 A1", "N4 P4 A2"], 4: ["N2 P1 A1", "N2 P3 A1", "N4 P4 A2"], 5: ["N2 P1 A1", "N2 P3 A1", "N4 P4 A2"],
    6: ["N2 P2 A1", "N4 P4 A2"], 7: ["N3 P1 A1", "N4 P4 A2"], 8: ["N3 P1 A1", "N4 P4 A2"], 9: ["N4 P4 A2"], 10: ["N3 P4 A2"],
}
SIMS = {("N1", "N2"): 0.95, ("N1", "N3"): 0.65, ("N2", "N3"): 0.65, ("N1", "N4"): 0.7, ("N2", "N4"): 0.7, ("N3", "N4"): 0.4, ("A2", "A3"): 0.9}
IDEAL = {"N1": 1, "N2": 1, "N3": 1, "P1": 1, "A1": 1, "P2": 2, "P3": 3, "N4": 4, "P4": 4, "A2": 4, "A3": 4}
ALTERNATIVE = {**{n: 4 for n in ("N1", "N2", "N3", "N4", "P4", "A2", "A3")}, "P1": 1, "A1": 1, "P2": 2, "P3": 3}
START = {"N3": 1, "P1": 1, "A1": 1, "P2": 2, "N1": 3, "N2": 3, "P3": 3, "N4": 4, "P4": 4, "A2": 4, "A3": 4}
NODES = ["N1", "N2", "N3", "N4", "P1", "P2", "P3", "P4", "A1", "A2", "A3"]


def graph(p=0.2, guarded=(1, 2)):
    from claimgraph.operators.kernel import Graph

    at = {n: i for i, n in enumerate(NODES)}
    attr = np.array(["NPA".index(n[0]) for n in NODES])
    sims = np.eye(11)
    for (a, b), s in SIMS.items():
        sims[at[a], at[b]] = sims[at[b], at[a]] = s
    provided, support = np.zeros((11, 10)), np.zeros((11, 11, 10))
    for s, rows in RECORDS.items():
        for row in rows:
            cells = [at[x] for x in row.split()]
            for i in cells:
                provided[i, s - 1] = 1
                for j in cells:
                    if attr[i] != attr[j]:
                        support[i, j, s - 1] = 1
    return Graph(attr, sims, provided, support, [(0, 1), (0, 2), (1, 2)], np.ones(10), np.full(10, p), frozenset(guarded), 3)


def wide_rows():
    return [(0, s, *r.split()) for s, rows in RECORDS.items() for r in rows]
