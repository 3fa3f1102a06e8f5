"""What only larger tables show, on small ones: more slabs than coefficients, more nodes than are carried, more pairs than are kept."""

import numpy as np
import pytest

from pyspark.sql import functions as F

from wordtrie.functions import core
from wordtrie.params import Params
from wordtrie.plans import graphs, isax, rtree, search


def test_packed_leaves_with_more_cuts_than_coefficients(spark):
    x = np.random.default_rng(0).normal(size=(1000, 2))
    rows = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "series_id bigint, coeffs array<double>")
    got = rtree.packed_leaves(rows, 1000, 2, cap=10).toPandas()
    sizes = got.groupby("leaf").size()
    assert len(got) == 1000 and len(sizes) == 144 and sizes.max() <= 10
    # tiles: slabs of the first dimension don't overlap, nor do those of the second inside one of them
    got["a"], got["b"] = got["leaf"].str[:6], got["leaf"].str[7:]
    first = [v["coeffs"].str[0].agg(["min", "max"]).tolist() for _, v in got.groupby("a")]
    assert all(one[1] < two[0] for one, two in zip(first[:-1], first[1:]))
    for _, slab in got.groupby("a"):
        second = [v["coeffs"].str[1].agg(["min", "max"]).tolist() for _, v in slab.groupby("b")]
        assert all(one[1] < two[0] for one, two in zip(second[:-1], second[1:]))


def test_hubs_make_no_paths_between_all_their_neighbours(spark):
    star = [(1, 0, i, 30, 1) for i in range(1, 31)] + [(1, i, 0, 1, 30) for i in range(1, 31)]
    two = [(2, a, b, 30, 2) for a in (0, 1) for b in range(2, 32)] + [(2, b, a, 2, 30) for a in (0, 1) for b in range(2, 32)]
    arcs = spark.createDataFrame(star + two, "graph_id bigint, x bigint, y bigint, dx bigint, dy bigint")
    assert [tuple(r) for r in graphs.ways(arcs).groupBy("graph_id", "a", "c").count().collect()] == [(2, 1, 0, 30)]
    edges = arcs.filter("x < y").selectExpr("graph_id", "x AS u", "y AS v")
    got = {(r["graph_id"], r["node"], r["orbit"]): r["k"] for r in graphs.four_cycles_and_more(edges).collect()}
    assert got[1, 0, 7] == 30 * 29 * 28 // 6 and got[1, 5, 6] == 29 * 28 // 2 and got[1, 0, 8] == 0
    assert got[2, 0, 8] == got[2, 1, 8] == 30 * 29 // 2 and got[2, 7, 8] == 29 and got[2, 7, 4] == got[2, 7, 12] == 0


def test_pairs_are_made_in_tasks_by_blocks_of_queries(spark, sf, monkeypatch):
    from wordtrie import queries as Q

    whole = {(r["query_id"], r["series_id"]): r["dft"] for r in Q.pair_table(spark, sf, ("dft",)).collect()}
    plan = Q.pair_table(spark, sf, ("dft",))._jdf.queryExecution().toString()
    assert "Exchange" not in plan and "NestedLoop" not in plan and "Cartesian" not in plan
    monkeypatch.setattr(search, "CARRIED", 3)
    monkeypatch.setattr(Q, "PAIRS_AT_ONCE", 7)
    assert {(r["query_id"], r["series_id"]): r["dft"] for r in Q.pair_table(spark, sf, ("dft",)).collect()} == whole


def walks(spark):
    x = core.gaussian_walk(np.arange(200), 32, 3)
    return x, spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "series_id bigint, values array<double>")


def test_profile_in_tasks_and_page_counts_of_nodes_that_are_not_carried(spark, monkeypatch):
    from wordtrie.plans import measures, trie

    index = trie.build(walks(spark)[1], Params(n=32, w=6, c=4, th=10))
    queries = index.series.filter("series_id % 20 = 0").select(F.col("series_id").alias("query_id"), "values")
    answers = search.scan_knn(index.series, queries, 5)
    caps = answers.groupBy("query_id").agg(F.max("distance").alias("cap"))
    asked = search.prepared(index, queries)
    want = {r["depth"]: r["pruned"] for r in measures.prune_profile(index, search.leaf_bounds(index, asked), caps).collect()}
    got = search.prune_profile(index, asked, caps)
    assert "leaf" not in got.columns and {r["depth"]: r["pruned"] for r in got.collect()} == want
    pages = search.page_counts(index, queries, answers, 5).sort_values("query_id", ignore_index=True)
    index.__dict__.pop("_carried")
    monkeypatch.setattr(search, "CARRIED_NODES", 5)
    other = search.page_counts(index, queries, answers, 5).sort_values("query_id", ignore_index=True)
    assert (pages[["query_id", "pages", "examined"]] == other[["query_id", "pages", "examined"]]).all().all()


def test_best_first_searchers_answer_many_queries(spark):
    x = core.znorm(walks(spark)[0])
    c = core.dft(x, 6)
    sax = isax.build(core.symbols(core.paa(x, 4), np.array([core.gauss_breaks(256)] * 4)).astype(int), np.arange(200), 32, 4, 10)
    tree = rtree.RStar(6, cap=10)
    for i, p in enumerate(c):
        tree.insert(i, p)
    one, two = isax.searcher(sax, np.arange(200), x, 5), rtree.searcher(tree.table(), np.arange(200), x, c, 5, 32)
    for q in (0, 7, 150):
        want = np.argsort(core.distance(x[q], x), kind="stable")[:5].tolist()
        assert [s for _, s in one(x[q])[0]] == want == [s for _, s in two(x[q])[0]]


def test_queries_that_made_their_data_up_read_given_tables(spark, sf):
    import __spark_entry__ as entry

    q = entry.queries()
    for name, table in (("op_cte_recursive", "lineitem"), ("gauss_breaks", "lineitem"), ("series_random_walk", "customer")):
        assert any(f.endswith(f"{table}.parquet") for f in q[name](spark, sf).inputFiles()), name
    suppliers = spark.read.parquet(f"{sf}/lineitem.parquet").select("l_suppkey").distinct().count()
    assert {r["numeric_bytes"] for r in q["memory_model"](spark, sf).collect()} == {suppliers * w * 8 for w in (8, 16, 20, 32, 128)}
    customers = spark.read.parquet(f"{sf}/customer.parquet").count()
    assert q["series_random_walk"](spark, sf).count() == 64 * customers


def test_pairs_of_a_bound_build_no_index_that_it_does_not_need(spark, sf, monkeypatch):
    from wordtrie import queries as Q

    both = {}
    for name in ("paa", "sax", "width", "pooled", "paa_depth", "dft", "d_true"):
        monkeypatch.setattr(Q, "_pair_rows", {})
        monkeypatch.setattr(Q, "_pair_words", {})
        with monkeypatch.context() as m:
            m.setattr(Q, "index", lambda *a: pytest.fail("an index"))
            both[name] = {(r["query_id"], r["series_id"]): r[name] for r in Q.pair_table(spark, sf, (name,)).collect()}
    every = Q.pair_table(spark, sf, Q.PAIR_BOUNDS).collect()
    assert every and all(both[n][r["query_id"], r["series_id"]] == r[n] for r in every for n in both)


def test_the_walk_source_and_long_vectors_follow_lineitem(spark, sf):
    import __spark_entry__ as entry

    q, line = entry.queries(), spark.read.parquet(f"{sf}/lineitem.parquet")
    keys = {r[0] for r in line.select("l_suppkey").distinct().collect()}
    got = q["src_python_walk"](spark, sf).collect()
    assert {r["series_id"] for r in got} == keys and len(got) == 16 * len(keys)
    at = min(keys)
    assert np.allclose([r["x"] for r in sorted(got, key=lambda r: r["t"]) if r["series_id"] == at], core.gaussian_walk(np.array([at]), 16, 0)[0])
    most = max(r[0] for r in line.join(spark.read.parquet(f"{sf}/supplier.parquet"), F.col("l_suppkey") == F.col("s_suppkey")).groupBy("s_nationkey").count().select("count").collect())
    long = q["exp_long_vectors"](spark, sf).collect()
    assert len(long) == 2 and all(r["n"] <= most < 2 * r["n"] and 0 < r["examined"] <= r["series"] for r in long)


@pytest.mark.parametrize("own", [False, True])
def test_indexes_without_words_are_searched_with_any_number_of_nodes(spark, monkeypatch, own):
    rows = walks(spark)[1]
    queries = rows.filter("series_id % 20 = 0").withColumnRenamed("series_id", "query_id")
    want = {(r["query_id"], r["rank"]): r["series_id"] for r in search.scan_knn(rows, queries, 5, exclude_self=own).collect()}
    answers = search.scan_knn(rows, queries, 5)
    for index in (isax.table_index(rows, 32, 4, 4, 10), rtree.table_index(rows, 200, 32, 4, 10)):
        monkeypatch.undo()
        pages = search.page_counts(index, queries, answers, 5).sort_values("query_id", ignore_index=True)
        index.__dict__.pop("_carried")
        monkeypatch.setattr(search, "CARRIED_NODES", 5)
        monkeypatch.setattr(search, "GAPS_AT_ONCE", 30)
        assert {(r["query_id"], r["rank"]): r["series_id"] for r in search.exact_knn_many(index, queries, 5, own).collect()} == want
        other = search.page_counts(index, queries, answers, 5).sort_values("query_id", ignore_index=True)
        assert (pages[["query_id", "pages", "examined"]] == other[["query_id", "pages", "examined"]]).all().all()


def test_symbolic_leaves_split_in_tasks_and_by_rounds_are_the_same(spark):
    x = core.znorm(np.r_[core.gaussian_walk(np.arange(300), 32, 2), np.tile(core.gaussian_walk(np.arange(1), 32, 9), (40, 1))])
    s = core.symbols(core.paa(x, 4), np.array([core.gauss_breaks(256)] * 4)).astype(int)
    rows = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(s)], "series_id bigint, symbols array<int>")
    whole, rounds = ({r["series_id"]: r["leaf"] for r in isax.leaf_counts(rows, 4, 4, 15, together).collect()} for together in (isax.TOGETHER, 50))
    assert whole == rounds and len(whole) == 340 and {whole[i] for i in range(300, 340)} == {".".join(f"{v}:8" for v in s[300])}
    assert isax.leaf_counts(rows, 4, 4, 15)._jdf.queryExecution().toString().count("Join") == 0


def test_long_series_go_in_batches_of_fewer_rows(spark, monkeypatch):
    from wordtrie.plans import workloads

    keys, seen = ("spark.sql.parquet.columnarReaderBatchSize", "spark.sql.execution.arrow.maxRecordsPerBatch"), []
    before = [spark.conf.get(key) for key in keys]
    monkeypatch.setattr(workloads, "_page_accesses", lambda series, n, *_: seen.append([int(spark.conf.get(key)) * n * 8 for key in keys]))
    for n in (256, 4096):
        workloads.page_accesses(walks(spark)[1], n)
    assert seen == [[workloads.BATCH] * 2] * 2 and [spark.conf.get(key) for key in keys] == before


def test_best_first_searches_of_many_queries_are_those_of_one(spark, monkeypatch):
    from wordtrie.plans import trie

    index = trie.build(walks(spark)[1], Params(n=32, w=6, c=4, th=10))
    queries = index.series.filter("series_id % 40 = 0").select(F.col("series_id").alias("query_id"), "values")
    want = {}
    for q in queries.collect():
        found, n = search.exact_knn(index, q["values"], 5, batch=1, ahead=128)
        want[q["query_id"]] = (n["pages"], n["examined"], [s for _, s in found])

    def got():
        return {r["query_id"]: (r["pages"], r["examined"], [x["series_id"] for x in r["found"]]) for r in search.best_first_many(index, queries, 5).collect()}

    monkeypatch.setattr(search, "exact_knn", None)  # no search of one query by the driver
    assert got() == want
    monkeypatch.setattr(search, "AHEAD", 1)
    monkeypatch.setattr(search, "FASTER", 2)
    monkeypatch.setattr(search, "CARRIED", 3)
    assert got() == want
    index.__dict__.pop("_carried")
    monkeypatch.setattr(search, "CARRIED_NODES", 5)
    assert got() == want


def test_pairs_are_rounded_in_their_tasks(spark, sf):
    import __spark_entry__ as entry
    from wordtrie import queries as Q

    got = Q.six_digits({"query_id": np.array([7]), "paa": np.array([0.0, 2.5e-6, 1.4999999, 0.1234565, np.nan])})
    assert got["paa"][:4].tolist() == [0.0, 3e-6, 1.5, 0.123457] and np.isnan(got["paa"][4]) and got["query_id"].tolist() == [7]
    rows = entry.queries()["lb_paa_pairs"](spark, sf)
    assert rows.columns == ["query_id", "series_id", "lb"] and "round(" not in rows._jdf.queryExecution().toString()
    exact = {(r["query_id"], r["series_id"]): r["paa"] for r in Q.pair_table(spark, sf, ("paa",)).collect()}
    assert all(abs(exact[r["query_id"], r["series_id"]] - r["lb"]) <= 5.001e-7 for r in rows.collect()) and len(exact) == rows.count()


def test_datasets_from_recordings_put_in_order_once(spark, sf):
    from wordtrie.plans import workloads
    from wordtrie.sources import tables

    readings = workloads.Readings(spark, sf)
    makes = tables.datasets(32, 16)
    for name in ("D01", "D06", "D11", "D14", "D18", "D19", "D24", "D25", "D27", "D28", "D29"):
        want = workloads.collected(makes[name](spark, sf), 40)
        got = readings.collected(makes[name], 40)
        assert got.shape == want.shape and len(got) and np.allclose(got, want, rtol=0, atol=1e-12), name
    assert len(readings.held) == 7
