"""The experiments' outcomes: which method wins, and how measures move."""

import pytest

from wordtrie.functions import core
from wordtrie.functions import series as S
from wordtrie.params import Params
from wordtrie.plans import search, trie
from wordtrie.plans import workloads as E
import numpy as np


@pytest.fixture(scope="module")
def walks():
    return core.znorm(core.gaussian_walk(np.arange(1500), 256, 4))


def mean(x, w, c, m):
    a, b = E.pairs_of(x, 500)
    return (E.bound_table(x, a, b, w, c)[m] / core.distance(a, b)).mean()


def test_fourier_is_tighter_than_segment_means(walks):
    for w in (4, 8, 16):
        assert mean(walks, w, None, "dft") > mean(walks, w, None, "paa")


def test_words_approach_fourier_with_more_symbols(walks):
    t = {c: {m: mean(walks, 8, c, m) for m in ("dft", "word", "pooled", "sax")} for c in (4, 8, 256)}
    assert t[4]["word"] < t[8]["word"] < t[256]["word"] <= t[256]["dft"]
    assert t[256]["dft"] - t[256]["word"] < 0.01
    assert t[4]["word"] > t[4]["pooled"] and t[256]["word"] - t[256]["pooled"] < t[4]["word"] - t[4]["pooled"]
    assert all(t[c]["word"] > t[c]["sax"] for c in t)


def test_words_prune_more_than_the_symbolic_baseline(walks):
    p = E.pruning(walks, 25, ws=(8, 16)).set_index(["w", "method"])["power"]
    for w in (8, 16):
        assert p[w, "dft"] <= p[w, "word"] < p[w, "sax"] and p[w, "dft"] <= p[w, "paa"]


def test_trie_does_not_degenerate_with_longer_words(spark):
    rows = S.random_walk(spark, 1500, 256, 4)
    t = E.page_accesses(rows, 256, 20, 10, lengths={"trie": (8, 20, 64), "isax": (8,), "rtree": (8,)}).set_index(["method", "w"])
    assert t.pages["trie", 20] <= t.pages["trie", 8] * 1.05 and t.pages["trie", 64] <= t.pages["trie", 20] * 1.05
    assert t.pages["trie", 8] < t.pages["isax", 8] and (t.series == 1500).all()
    ratio = E.page_ratios(t.reset_index()).set_index("method")
    assert ratio.page_ratio["isax"] > 1 and set(ratio.index) == {"isax", "rtree"}


def test_page_counts_are_those_of_the_search(spark):
    rows = S.random_walk(spark, 600, 64, 3)
    index = trie.build(rows, Params(n=64, w=10, c=8, th=25))
    asked = S.pick_queries(rows, 8)
    found = search.page_counts(index, asked, search.scan_knn(rows, asked, 5), 5).set_index("query_id")
    for q in asked.collect():
        _, n = search.exact_knn(index, q["values"], 5, batch=1, ahead=32)
        assert (n["pages"], n["examined"]) == tuple(found.loc[q["query_id"]])


def test_an_anytime_answer_tells_its_error(spark):
    rows = S.random_walk(spark, 600, 64, 3)
    index = trie.build(rows, Params(n=64, w=10, c=8, th=25))
    for q in S.pick_queries(rows, 4).collect():
        whole, n = search.exact_knn(index, q["values"], 5, batch=1, ahead=32)
        assert n["error_bound"] == np.inf
        for most in (1, 2, 4):
            part, n = search.exact_knn(index, q["values"], 5, batch=1, ahead=32, max_pages=most)
            assert n["pages"] <= most
            for (exact, _), (known, _) in zip(whole, part):
                assert exact <= known + 1e-9 and (exact >= known - 1e-9 or exact >= min(known, n["error_bound"]) - 1e-9)


def test_joins_and_blocks_of_queries(spark, monkeypatch):
    monkeypatch.setattr(search, "CARRIED", 70)
    x = core.gaussian_walk(np.arange(200), 64, 9)
    rows = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "series_id bigint, values array<double>")
    index = trie.build(rows, Params(n=64, w=10, c=8, th=15))
    z = core.znorm(x)
    want = {(i, r + 1): int(j) for i in range(200) for r, j in enumerate(np.argsort(np.where(np.arange(200) == i, np.inf, core.distance(z[i], z)), kind="stable")[:3])}
    asked = rows.withColumnRenamed("series_id", "query_id")
    for got in (search.knn_join(index, 3), search.exact_knn_many(index, asked, 3, exclude_self=True), search.scan_knn(rows, asked, 3, exclude_self=True)):
        assert {(r["query_id"], r["rank"]): r["series_id"] for r in got.collect()} == want
    pairs = {(i, j) for i in range(200) for j in range(i + 1, 200) if core.distance(z[i], z[j]) <= 5.0}
    assert {(r["a"], r["b"]) for r in search.range_join(index, 5.0).collect()} == pairs
    monkeypatch.setattr(search, "CARRIED_NODES", 0)
    index.__dict__.pop("_carried")
    assert {(r["a"], r["b"]) for r in search.range_join(index, 5.0).collect()} == pairs


def test_trie_has_fewer_fuller_leaves(spark):
    s = E.index_sizes(spark, 2000, (100,)).set_index("method")
    assert s.leaves["trie"] < s.leaves["isax"] and s.fill["trie"] > s.fill["isax"] and s.nodes["trie"] < s.nodes["isax"]


def test_twins_are_found_and_not_all_graphs_examined(spark, sf):
    g = E.graph_search(spark, sf, th=5)
    assert (g.twins_found == 1).all() and set(g.orbit) >= {0, 1, 2, 3, 4, 14}
    mine, other = (g[g.method == m].set_index("orbit").examined_mean for m in ("trie", "isax"))
    assert (mine <= other * 1.001).all() and (mine < g.graphs.iloc[0] / 2).any()


def test_graph_distances_are_complete(spark):
    rows = [(1, 1, 1.0), (2, 1, 0.5), (2, 2, 0.5), (3, 7, 1.0)]
    dist = spark.createDataFrame(rows, "graph_id bigint, k bigint, value double")
    from wordtrie.plans import graphs

    got = {(r["a"], r["b"]): r["distance"] for r in graphs.d_gdd(dist, dist).collect()}
    assert len(got) == 9 and np.isclose(got[1, 3], 2**0.5) and np.isclose(got[2, 3], 1.5**0.5) and got[3, 3] == 0


def test_insertion_work_is_bounded(walks):
    c = E.insertion_costs(walks).iloc[0]
    assert c.descents <= c.descents_bound and c.reinserted <= c.reinserted_bound
