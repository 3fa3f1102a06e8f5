"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line. Each query runs once to warm up."""

from __future__ import annotations

import json
import os
import time

from wordtrie import session
from wordtrie.functions import reduce
from wordtrie.functions import series as S
from wordtrie.params import WALK, Params
from wordtrie.plans import search, trie
from wordtrie.sources import tables as T

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))


def main() -> None:
    spark = session.local(CPUS)
    walks = trie.staged(S.windows(S.walk(T.supplier_readings(spark, SF)), WALK.n, 8))
    embedded = trie.staged(T.embeddings(spark, SF))
    asked = trie.staged(S.pick_queries(walks, 100))
    small = trie.staged(embedded.filter("series_id % 50 = 0").withColumnRenamed("series_id", "query_id"))
    single = trie.staged(S.pick_queries(walks, 1))
    held: dict[str, trie.Index] = {}

    def done(df):
        df.write.format("noop").mode("overwrite").save()

    def build():
        held["walk"] = trie.build(walks, WALK)

    runs = {
        "assemble_windows": lambda: done(S.windows(S.walk(T.supplier_readings(spark, SF)), WALK.n, 8)),
        "dft": lambda: done(reduce.reduce(walks, WALK.w)),
        "paa": lambda: done(reduce.reduce(walks, WALK.w, "paa")),
        "build_trie": build,
        "knn_exact_100": lambda: done(search.exact_knn_many(held["walk"], asked, 10)),
        "knn_approx_100": lambda: done(search.approx_knn(held["walk"], asked, 10)),
        "knn_scan_100": lambda: done(search.scan_knn(walks, asked, 10)),
        "knn_exact_1": lambda: done(search.exact_knn_many(held["walk"], single, 10)),
        "knn_scan_1": lambda: done(search.scan_knn(walks, single, 10)),
        "pages_100": lambda: done(search.pages_closed_form(held["walk"], asked, 10)),
        "knn_exact_embeddings": lambda: done(search.exact_knn_many(trie.build(embedded, Params(n=64, w=16, c=8, th=20)), small, 10)),
    }
    times = {}
    for name, run in runs.items():
        run()
        begin = time.perf_counter()
        run()
        times[name] = round(time.perf_counter() - begin, 3)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": SF.rsplit("sf", 1)[-1], "series": walks.count()}))


if __name__ == "__main__":
    main()
