import itertools
import random
from collections import Counter

import duckdb
import numpy as np
import pytest

import __spark_entry__ as entry
from wordtrie.functions import core, reduce
from wordtrie.functions import series as S
from wordtrie.params import Params
from wordtrie.plans import graphs, planner, search, trie
from wordtrie.sources import tables

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def values(rows):
    flat = lambda v: None if v is None or v != v else round(float(v), 5) + 0.0 if isinstance(v, float) else str(v) if not isinstance(v, (bool, int)) else int(v)
    return sorted((tuple(map(flat, r)) for r in rows), key=repr)


OWN = {n: s for n, s in entry.oracle_sql().items() if not n.startswith(("op1_", "op2_", "op3_", "op4_", "op5_", "op6_", "op7_", "op8_", "op9_", "pipeline")) and not n.startswith("op10_")}


@pytest.mark.parametrize("name", sorted(OWN))
def test_query_equals_its_sql(name, spark, sf, duck):
    got = entry.queries()[name](spark, sf)
    columns = sorted(got.columns)
    want = duck.sql(OWN[name])
    assert columns == sorted(want.columns)
    assert values(got.select(columns).toPandas().astype(object).itertuples(index=False)) == values(want.select(*[f'"{c}"' for c in columns]).df().astype(object).itertuples(index=False))


def test_entry(spark):
    assert entry.entry(spark).count() == 100


def frame(spark, x):
    return spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "series_id bigint, values array<double>")


@pytest.mark.parametrize("carried", [50_000, 0])
def test_index_over_random_walks(spark, monkeypatch, carried):
    monkeypatch.setattr(search, "CARRIED_NODES", carried)
    x = core.gaussian_walk(np.arange(600), 64, 3)
    p = Params(n=64, w=10, c=8, th=25)
    index = trie.build(frame(spark, x), p, target=60)
    assert {r["check"]: r["failures"] for r in trie.invariants(index).collect()} == dict.fromkeys(["leaf_over_threshold", "inner_under_threshold", "fan_out", "child_of_leaf", "box_outside_parent", "member_outside_leaf", "lost_members"], 0)
    asked = frame(spark, core.gaussian_walk(np.arange(1000, 1006), 64, 3)).withColumnRenamed("series_id", "query_id")  # not stored
    want = {(r["query_id"], r["rank"]): r["series_id"] for r in search.scan_knn(index.series, asked, 5).collect()}
    got = {(r["query_id"], r["rank"]): r["series_id"] for r in search.exact_knn_many(index, asked, 5).collect()}
    assert got == want and len(got) == 30
    assert {(r["query_id"], r["rank"]): r["series_id"] for r in search.exact_knn_many(index, asked, 5, by_word=True).collect()} == want
    one = asked.filter("query_id = 2").first()
    found, counters = search.exact_knn(index, one["values"], 5, batch=4)
    assert [s for _, s in found] == [want[2, r] for r in range(1, 6)] and counters["pages"] >= 1
    assert planner.choose_path(index, asked, 5) in ("scan", "set")


def test_small_and_odd_inputs(spark):
    flat = np.vstack([np.ones((3, 9)), core.gaussian_walk(np.arange(4), 9, 0)])
    index = trie.build(frame(spark, flat), Params(n=9, w=3, c=4, th=2))
    asked = frame(spark, flat[:2]).withColumnRenamed("series_id", "query_id")
    found = search.exact_knn_many(index, asked, 20).collect()
    assert Counter(r["query_id"] for r in found) == {0: 7, 1: 7}  # fewer than k: all
    assert [r["series_id"] for r in sorted(found, key=lambda r: r["rank"]) if r["query_id"] == 0][:3] == [0, 1, 2]


def test_same_word_beyond_the_threshold(spark):
    index = trie.build(frame(spark, np.repeat(core.gaussian_walk(np.arange(1), 16, 0), 9, axis=0)), Params(n=16, w=4, c=4, th=3))
    assert [r["n_series"] for r in index.leaves.collect()] == [9] and index.leaves.first()["overflow"]


def test_windows_two_ways_and_padding(spark):
    s = frame(spark, np.arange(20.0)[None])
    assert [r["values"][0] for r in S.windows(s, 8, 6).orderBy("start_pos").collect()] == [0.0, 6.0, 12.0]
    assert S.windows(s, 21).count() == 0
    assert S.pad(s, 22).first()["values"][-3:] == [19.0, 0.0, 0.0]


def test_sketch_breakpoints_are_near(spark):
    from wordtrie.functions import binning

    rows = reduce.reduce(frame(spark, core.gaussian_walk(np.arange(500), 32, 1)), 4)
    a, b = (binning.learned(binning.pcb_depth(rows, 8, e)) for e in (True, False))
    assert np.allclose(a["inner"], b["inner"], atol=0.1)


def test_series_from_text(spark, tmp_path):
    (tmp_path / "s.txt").write_text("1, 0.5, 2\n\n2,x,1\n3\n")
    rows = {r["label"]: r["values"] for r in tables.read_series_text(spark, str(tmp_path / "s.txt")).collect()}
    assert rows == {"1": [0.5, 2.0], "2": None, "3": []}


def test_series_with_nulls_are_left_null(spark):
    s = spark.createDataFrame([(1, [1.0, None, 2.0]), (2, None), (3, [1.0, 2.0, 4.0])], "series_id bigint, values array<double>")
    assert {r["series_id"] for r in S.znorm(s).collect() if r["values"] is None} == {1, 2}


def test_orbits_against_enumeration(spark):
    rnd, rows, want = random.Random(2), [], Counter()
    shapes = {(1, 1, 2): {1: 1, 2: 2}, (2, 2, 2): {2: 3}, (1, 1, 2, 2): {1: 4, 2: 5}, (1, 1, 1, 3): {1: 6, 3: 7}, (2, 2, 2, 2): {2: 8}, (1, 2, 2, 3): {1: 9, 2: 10, 3: 11}, (2, 2, 3, 3): {2: 12, 3: 13}, (3, 3, 3, 3): {3: 14}}
    for g in range(4):
        n = rnd.randint(5, 9)
        e = {(a, b) for a in range(n) for b in range(a + 1, n) if rnd.random() < 0.55}
        rows += [(g, a, b) for a, b in e]
        nodes = {x for p in e for x in p}
        for p in e:
            want[g, p[0], 0] += 1
            want[g, p[1], 0] += 1
        for size in (3, 4):
            for c in itertools.combinations(sorted(nodes), size):
                d = {x: sum((min(x, y), max(x, y)) in e for y in c if y != x) for x in c}
                for x in c:
                    if orbit := shapes.get(tuple(sorted(d.values())), {}).get(d[x]):
                        want[g, x, orbit] += 1
    edges = spark.createDataFrame(rows, "graph_id bigint, u bigint, v bigint")
    got = graphs.orbits(edges).collect() + graphs.four_cycles_and_more(edges).collect()
    assert all(want[r["graph_id"], r["node"], r["orbit"]] == r["k"] for r in got) and len({r["orbit"] for r in got}) == 15


def test_twins_have_equal_distributions(spark, sf):
    assert entry.queries()["graph_twin_is_nearest"](spark, sf).first()["different"] == 0


def test_leaf_reads_skip_row_groups(spark, tmp_path):
    index = trie.build(frame(spark, core.gaussian_walk(np.arange(300), 32, 1)), Params(n=32, w=6, c=8, th=20))
    trie.save(index, str(tmp_path / "i"))
    again = trie.load(spark, str(tmp_path / "i"))
    leaf = again.leaves.first()["prefix"]
    plan = again.series.filter(again.series["leaf"] == leaf).select("values")._jdf.queryExecution().toString()
    assert "EqualTo(leaf" in plan and again.params == index.params
