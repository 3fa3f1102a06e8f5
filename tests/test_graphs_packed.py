"""Graphs counted in one task each: the counts of the joins, without shuffles of paths or of rows for each edge."""

import numpy as np
import pytest

import __spark_entry__ as entry
from wordtrie.plans import graphs


def rows(df):
    return sorted(map(tuple, df.select("graph_id", "node", "orbit", "k").collect()))


@pytest.fixture(scope="module")
def edges(spark):
    rng, made = np.random.default_rng(5), set()
    for g, nodes, n in ((1, 9, 30), (2, 40, 90), (-3, 25, 200), (4, 2, 1), (5, 1 << 40, 60)):
        made |= {(g, min(a, b), max(a, b)) for a, b in (rng.integers(0, nodes, 2).tolist() if nodes < 1 << 40 else ((int(x) << 40) - 7 for x in rng.integers(0, 12, 2)) for _ in range(n)) if a != b}
    made |= {(6, 0, i) for i in range(1, 60)} | {(6, 60, i) for i in range(1, 40)}
    return spark.createDataFrame(sorted(made), "graph_id bigint, u bigint, v bigint")


def test_tasks_count_what_joins_count(edges, monkeypatch):
    want = [rows(f(edges)) for f in (graphs.joined_orbits, graphs.joined_four)]
    assert [rows(f(edges)) for f in (graphs.orbits, graphs.four_cycles_and_more)] == want
    monkeypatch.setattr(graphs, "TOGETHER", 7)
    monkeypatch.setattr(graphs, "GRAPH", 50)
    assert [rows(f(edges)) for f in (graphs.orbits, graphs.four_cycles_and_more)] == want


def test_copurchase_edges_are_pairs_of_an_order(spark):
    lineitem = spark.createDataFrame([(1, 5), (1, 3), (1, 5), (1, 9), (1, None), (2, 3), (2, 5), (3, 3), (3, 5), (4, 1), (4, 2), (5, 7)], "l_orderkey bigint, l_partkey bigint")
    orders = spark.createDataFrame([(o, c, "1995-02-01") for o, c in ((1, 1), (2, 1), (3, 2), (4, 3), (5, 1))], "o_orderkey bigint, o_custkey bigint, d string").selectExpr("o_orderkey", "o_custkey", "timestamp(d) AS o_orderdate")
    customer = spark.createDataFrame([(1, 0), (2, 7), (3, None)], "c_custkey bigint, c_nationkey int")
    got = sorted(map(tuple, graphs.copurchase_edges(lineitem, orders, customer).select("graph_id", "u", "v").collect()))
    assert got == [(19951, 3, 5), (19951, 3, 9), (19951, 5, 9), (719951, 3, 5)]


def test_orbits_of_four_shuffle_packed_graphs_only(spark, sf):
    """After the edges, one shuffle of a few rows for each graph."""
    df = entry.queries()["graph_orbits_four"](spark, sf)
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "Aggregate" not in plan
    sent = graphs.packed(entry.queries()["copurchase_edges"](spark, sf))
    assert sent.count() <= 8 * sent.select("graph_id").distinct().count()
