import re
import sys
from collections import Counter
from pathlib import Path

import corpus_pipeline
import duckdb
import pytest

import __spark_entry__ as entry
from wordtrie.llm import lattice, mixing, queries, toxicity

sys.path.insert(0, str(Path(__file__).parent))
from test_similar import kept_brute  # noqa: E402

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", sorted(queries.ORACLE_SQL))
def test_query_equals_its_sql(name, spark):
    c = duckdb.connect()
    for t in ("documents", "embeddings"):
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = queries.QUERIES[name](spark, SF)
    want = c.sql(queries.ORACLE_SQL[name])
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    assert sorted(map(tuple, got.select(columns).collect()), key=repr) == sorted(want.select(*columns).fetchall(), key=repr)


def test_all_queries_are_registered():
    assert {n.split("_")[0] for n in entry.queries() if n in queries.QUERIES} == {f"op{i}" for i in range(1, 11)}
    assert "pipeline" in entry.queries()


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, before = docs.columns, docs.count()
    names = [n for n, _ in corpus_pipeline.STAGES]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = corpus_pipeline.staged(stage(spark, docs, SF))
        assert docs.columns == columns, name
        if name != "source_mix":
            assert docs.count() <= before and docs.select("doc_id").distinct().count() == docs.count()
        before = docs.count()
    last = corpus_pipeline.STAGES[-1][1](spark, docs, SF)
    assert last.count() == before and last.filter("NOT lossless").count() == 0
    assert names == ["toxicity", "exact_dedup", "near_dedup", "source_mix", "sentencepiece"]
    assert corpus_pipeline.run(spark, SF).count() == before


def test_what_each_stage_keeps(spark):
    """Each stage's rows against plain Python on its own input."""
    stages = dict(corpus_pipeline.STAGES)
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = lambda df: {r["doc_id"]: r["text"] or "" for r in df.collect()}
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    clean = corpus_pipeline.staged(stages["toxicity"](spark, docs, SF))
    score = {r["doc_id"]: r["score"] for r in toxicity.toxicity(docs, labels).collect()}
    assert set(rows(clean)) == {i for i, p in score.items() if p < 0.3}
    single = corpus_pipeline.staged(stages["exact_dedup"](spark, clean, SF))
    best = {}
    for i, t in rows(clean).items():
        norm = re.sub(r"[\x20\x09-\x0D]", "", t)
        best[norm] = min(best.get(norm, (0, i)), (-len(t), i)) if norm in best else (-len(t), i)
    assert set(rows(single)) == {i for _, i in best.values()}
    apart = corpus_pipeline.staged(stages["near_dedup"](spark, single, SF))
    left = sorted(rows(single).items())
    kept = kept_brute([t for _, t in left])
    assert sorted(rows(apart)) == [left[j][0] for j in kept]
    mixed = corpus_pipeline.staged(stages["source_mix"](spark, apart, SF))
    want = Counter({r["doc_id"]: r["copies"] for r in mixing.mix(apart).collect()})
    assert Counter(r["doc_id"] for r in mixed.collect()) == +want
    encoded = stages["sentencepiece"](spark, mixed, SF)
    words = lattice.sampler(lattice.VOCABULARY, lattice.SHARPNESS).vocabulary
    texts = rows(apart)
    assert all(r["lossless"] and words.decode(r["pieces"]) == texts[r["doc_id"]] for r in encoded.collect())


def test_stages_of_an_empty_table(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, SF)
    assert docs.count() == 0
