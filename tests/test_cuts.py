"""Windows that are cut where they are read: the same windows, and indexes over them without a copy of their values."""

import os

import numpy as np
import pytest

from wordtrie.functions import cuts
from wordtrie.functions import series as S
from wordtrie.params import Params
from wordtrie.plans import isax, rtree, search, trie
from wordtrie.plans import workloads as E


def rows(df):
    return {r["series_id"]: list(r["values"]) for r in df.select("series_id", "values").collect()}


def held(cut):
    return cuts.Cut(trie.staged(cut.pieces), cut.n, cut.stride, cut.most)


def test_cut_windows_are_the_windows(spark, sf):
    for n, stride in ((64, 4), (32, 50), (256, 16)):
        want, cut = rows(E.nation_windows(spark, sf, n, stride)), held(E.nation_cut(spark, sf, n, stride))
        assert rows(cut.windows()) == want and len(want) == cut.count() > 0 and {r["series_id"] for r in cut.ids().collect()} == set(want)
    assert rows(E.walk_cut(spark, sf, 64, 8).windows()) == rows(E.walk_windows(spark, sf, 64, 8))


@pytest.mark.parametrize("n,stride,most", [(4, 1, 3), (4, 2, 1), (3, 7, 2), (5, 5, 4), (2, 3, 1)])
def test_pieces_hold_every_window_once(n, stride, most):
    rng = np.random.default_rng(n * stride)
    for batches in ([1] * 40, [3, 20, 1, 16], [40]):
        x, made, at = rng.normal(size=40), cuts._Piecewise(n, stride, most, False), 0
        for size in batches:
            made.add(7, x[at : at + size], 0.0)
            at += size
        made.add(8, x[:1], 0.0)
        found = {b + i * stride: v[i * stride : i * stride + n].tolist() for s, b, windows, v in made.out for i in range(windows)}
        assert found == {a: x[a : a + n].tolist() for a in range(0, 40 - n + 1, stride)} and sum(r[2] for r in made.out) == len(found)


def test_recordings_with_gaps_have_no_windows(spark):
    values = [(k, t, None if k == 2 and t == 3 else float("nan") if k == 3 and t == 5 else float(t * t % 7)) for k in (1, 2, 3) for t in range(12)] + [(None, 1, 1.0)]
    readings = spark.createDataFrame(values, "k int, t int, v double")
    cut = cuts.pieces(readings, "k", ["t"], "v", 5, 2)
    want = S.windows(S.walk(S.assemble(readings.filter("k IS NOT NULL"), "k", ["t"], "v")), 5, 2)
    assert rows(cut.windows()) == rows(want) and len(rows(cut.windows())) == 4


def test_indexes_of_cut_windows_are_those_of_written_ones(spark, sf, monkeypatch):
    cut = held(E.nation_cut(spark, sf, 64, 4))
    whole = trie.staged(E.nation_windows(spark, sf, 64, 4))
    count, p = cut.count(), Params(n=64, w=10, c=8, th=15)
    asked = trie.staged(S.pick_queries(cut, 12))
    assert rows(asked.withColumnRenamed("query_id", "series_id")) == rows(S.pick_queries(whole, 12).withColumnRenamed("query_id", "series_id"))
    near = lambda df: sorted((r["query_id"], r["rank"], r["series_id"]) for r in df.collect())
    want = near(search.scan_knn(whole, asked, 5))
    assert near(search.scan_knn(cut, asked, 5)) == want
    for make in (lambda x: trie.build(x, p), lambda x: isax.table_index(x, 64, 4, 4, 15), lambda x: rtree.table_index(x, count, 64, 8, 15)):
        mine, other = make(cut), make(whole)
        leaves = [{r["series_id"]: r["leaf"] for r in i.series.select("series_id", "leaf").collect()} for i in (mine, other)]
        nodes = [{r["prefix"]: (r["n_series"], r["is_leaf"], np.round(r["box_lo"], 9).tolist(), np.round(r["box_hi"], 9).tolist()) for r in i.nodes.collect()} for i in (mine, other)]
        assert leaves[0] == leaves[1] and nodes[0] == nodes[1]
        assert near(search.exact_knn_many(mine, asked, 5)) == want
        with monkeypatch.context() as m:
            m.setattr(search, "CARRIED_NODES", 0)
            mine.__dict__.pop("_carried")
            assert near(search.exact_knn_many(mine, asked, 5)) == want


def test_a_room_takes_its_files_along(spark):
    with trie.room(spark):
        df = trie.staged(spark.range(10))
        path = df.inputFiles()[0].removeprefix("file:").rsplit("/", 1)[0].replace("//", "/")
        assert os.path.isdir(path) and df.count() == 10
    assert not os.path.exists(path)


def test_windows_of_page_accesses_are_not_written(spark, sf, monkeypatch):
    """Tables that an experiment writes have no windows' values, and its answers are those over windows that are written."""
    lengths, written = {"trie": (8,), "isax": (4,), "rtree": (4,)}, []
    want = E.page_accesses(E.nation_windows(spark, sf, 128), 128, 6, 5, 20, lengths)
    kept = trie.staged
    for module in (trie, isax, rtree, search, E):
        monkeypatch.setattr(module, "staged", lambda df: written.append(df.columns) or kept(df))
    got = E.page_accesses(E.nation_cut(spark, sf, 128), 128, 6, 5, 20, lengths)
    columns = ["w", "method", "series", "leaves", "pages", "examined"]
    assert got[columns].values.tolist() == want[columns].values.tolist()
    assert not [c for c in written if "series_id" in c and "values" in c]


def test_transform_costs_gather_no_recording(spark, sf, monkeypatch):
    """The windows that are timed are those with the smallest hashes, and no row holds a whole recording."""
    want = E.collected(E.nation_windows(spark, sf, 64, 4), 50)
    seen, timed = [], E.core.dft
    monkeypatch.setattr(E.core, "dft", lambda x, w: seen.append(x) or timed(x, w))
    monkeypatch.setattr(S, "assemble", lambda *a: pytest.fail("a recording is one row"))
    found = E.transform_times(spark, sf, (64, 128, 100_000), 50, (8,))
    assert (found[["n", "w", "series"]].values == [(64, 8, 50), (128, 8, 50)]).all() and np.array_equal(seen[0], want)


def test_best_first_walks_without_a_carried_table(spark, sf, monkeypatch):
    """The walks' index is of cut windows, and counts are the same whether the node table is carried or not."""
    import __spark_entry__ as entry
    from wordtrie import queries as Q

    index, asked = Q.walk_index(spark, sf), trie.staged(Q.walks_asked(spark, sf))
    assert rows(index.series) == rows(Q.walks(spark, sf)) and isinstance(index, trie.CutIndex)
    answer = lambda df: sorted((r["query_id"], r["pages"], r["examined"], [f["series_id"] for f in r["found"]]) for r in df.collect())
    want, written = answer(search.best_first_many(index, asked, 10)), []
    assert {w[:3] for w in want} == {tuple(r) for r in entry.queries()["walk_pages_best_first"](spark, sf).select("query_id", "pages", "examined").collect()}
    kept = trie.staged
    monkeypatch.setattr(search, "staged", lambda df: written.append(df.columns) or kept(df))
    monkeypatch.setattr(search, "CARRIED_NODES", 0)
    index.__dict__.pop("_carried")
    for short in (0, 10**6):
        monkeypatch.setattr(search, "SHORT", short)
        assert answer(search.best_first_many(index, asked, 10)) == want
    near, pages = search.exact_knn_many(index, asked, 10, exclude_self=True, report=True)
    assert near.filter("query_id = series_id").count() == 0 and pages.filter("pages_read < 1").count() == 0
    index.__dict__.pop("_carried")
    assert not [c for c in written if "_at" in c and "cap" in c]


def test_word_lengths_are_tried_on_windows_that_stay_in_their_recordings(spark, sf, monkeypatch):
    import __spark_entry__ as entry

    few, whole = {"trie": (4,), "isax": (4,)}, E.page_accesses
    monkeypatch.setattr(E, "page_accesses", lambda series, n: whole(series, n, 5, 5, lengths=few) if isinstance(series, cuts.Cut) else pytest.fail("windows are written"))
    got = entry.queries()["exp_word_length"](spark, sf).toPandas()
    assert got.method.tolist() == ["trie", "isax"] and (got.series == E.walk_windows(spark, sf).count()).all()
