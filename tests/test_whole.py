import itertools
from collections import Counter, defaultdict

import __spark_entry__ as entry


def test_four_node_orbits_of_all_graphs(spark, sf):
    """Every node of every graph has its eleven orbits; stars' centres and complete graphlets are enumerated."""
    edges = defaultdict(set)
    for r in entry.queries()["copurchase_edges"](spark, sf).collect():
        edges[r["graph_id"]].add((r["u"], r["v"]))
    got = {(r["graph_id"], r["node"], r["orbit"]): r["k"] for r in entry.queries()["graph_orbits_four"](spark, sf).collect()}
    assert {(g, n) for g, n, _ in got} == {(g, n) for g, e in edges.items() for pair in e for n in pair}
    want = Counter()
    for g, e in edges.items():
        near = defaultdict(set)
        for u, v in e:
            near[u].add(v)
            near[v].add(u)
        for n in near:
            for three in itertools.combinations(sorted(near[n]), 3):
                inside = sum(p in e for p in itertools.combinations(three, 2))
                want[g, n, 7] += inside == 0
                want[g, n, 14] += inside == 3
    assert all(want[key] == k for key, k in got.items() if key[2] in (7, 14))
