"""Streams beyond the driver's queries, the symbolic index as table operations, and the Python source."""

import numpy as np
from pyspark.sql import functions as F

from wordtrie.functions import core, register, words
from wordtrie.params import Params
from wordtrie.plans import isax, search, trie
from wordtrie.sources import walks
from wordtrie.streaming import streams


def frame(spark, x, name="series_id"):
    return spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], f"{name} bigint, values array<double>")


def test_symbolic_index_by_tables_equals_the_local_build(spark):
    x = core.znorm(core.gaussian_walk(np.arange(300), 32, 2))
    s = core.symbols(core.paa(x, 4), np.array([core.gauss_breaks(256)] * 4)).astype(int)
    local = isax.build(s, np.arange(300), 32, 4, 15)
    rows = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(s)], "series_id bigint, symbols array<int>")
    got = {}
    for r in isax.leaf_counts(rows, 4, 4, 15).collect():
        got.setdefault(r["leaf"], set()).add(r["series_id"])
    want = {}
    for i, leaf in local.leaf_of.items():
        want.setdefault(leaf, set()).add(i)
    assert sorted(map(sorted, got.values())) == sorted(map(sorted, want.values()))


def test_streamed_queries_and_standing_ranges(spark, tmp_path):
    x = core.gaussian_walk(np.arange(200), 32, 5)
    p = Params(n=32, w=6, c=8, th=20)
    index = trie.build(frame(spark, x), p)
    frame(spark, x[:6], "query_id").repartition(2).write.parquet(str(tmp_path / "q"))
    stream = spark.readStream.schema("query_id bigint, values array<double>").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "q"))
    streams.continuous_knn(index, stream, 3, str(tmp_path / "out")).awaitTermination()
    got = {(r["query_id"], r["rank"]): r["series_id"] for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    want = {(r["query_id"], r["rank"]): r["series_id"] for r in search.scan_knn(index.series, frame(spark, x[:6], "query_id"), 3).collect()}
    assert got == want

    spelt = index.series.select(F.lit("k").alias("key"), "series_id", "word")
    q = core.dft(core.znorm(x[:1]), 6)[0]
    near = {r["series_id"] for r in streams.standing_range(spelt, q, index.breaks, 32, 3.0).collect()}
    z = core.znorm(x)
    assert set(np.flatnonzero(core.distance(z[0], z) <= 3.0)) <= near
    share = streams.drift(spelt, 8).first()["edge_share"]
    assert abs(share - 2 / 8) < 0.02


def test_a_batch_that_comes_again_is_left_out(spark):
    x = core.gaussian_walk(np.arange(60), 16, 5)
    sink = streams.Inserter(trie.build(frame(spark, x[:40]), Params(n=16, w=4, c=4, th=10)))
    more = frame(spark, x[40:]).withColumn("series_id", F.col("series_id") + 40)
    sink(more, 1)
    sink(more, 1)
    assert sink.index.series.count() == 60


def test_walk_source_in_batch_and_stream(spark):
    walks.register(spark)
    rows = {r["series_id"]: r["values"] for r in spark.read.format("random_walk").options(count=10, n=8, parts=3).load().collect()}
    assert np.allclose(rows[7], core.gaussian_walk(np.array([7]), 8, 0)[0]) and len(rows) == 10


def test_sql_functions_agree_with_kernels(spark):
    register.register(spark)
    x = core.znorm(core.gaussian_walk(np.arange(2), 16, 1))
    frame(spark, x).createOrReplaceTempView("sql_series")
    r = spark.sql("SELECT ts_dist(a.`values`, b.`values`) AS d, ts_lb_dft(ts_dft(a.`values`, 6), ts_dft(b.`values`, 6)) AS lb, ts_mindist(ts_dft(a.`values`, 6), ts_dft(a.`values`, 6), ts_dft(b.`values`, 6)) AS m, ts_paa(a.`values`, 4) AS p FROM sql_series a, sql_series b WHERE a.series_id = 0 AND b.series_id = 1").first()
    assert np.isclose(r["d"], core.distance(x[0], x[1])) and np.isclose(r["lb"], r["m"]) and r["lb"] <= r["d"] and np.allclose(r["p"], core.paa(x, 4)[0])


def test_tree_as_text_and_word_symbols(spark):
    index = trie.build(frame(spark, core.gaussian_walk(np.arange(80), 16, 1)), Params(n=16, w=4, c=4, th=10))
    lines = trie.render(index.nodes)
    assert len(lines) == index.nodes.count() and lines[0].split()[1] in ("leaf", "node")
    assert words.symbols_of("AHB") == [0, 7, 1]
