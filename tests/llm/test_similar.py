import random

import corpus_pipeline
import pytest

from wordtrie.llm import similar


def shingles(text):
    words = text.lower().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))}


def likeness(a, b):
    return len(a & b) / len(a | b)


def kept_brute(texts):
    sets, up = [shingles(t) for t in texts], list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]):
                a, b = up[i], up[j]
                up = [min(a, b) if u in (a, b) else u for u in up]
    return sorted(set(up))


def planted(seed=5, groups=60):
    """Texts of 20 to 400 words and copies of them with some words replaced; likeness from about 0.6 to 1."""
    rng, texts = random.Random(seed), []
    for _ in range(groups):
        words = [f"w{rng.randrange(5000)}" for _ in range(rng.randrange(20, 400))]
        texts.append(" ".join(words))
        for _ in range(rng.randrange(1, 5)):
            copy = list(words)
            for _ in range(rng.randrange(0, 1 + len(words) // 25)):
                copy[rng.randrange(len(copy))] = f"x{rng.randrange(5000)}"
            texts.append(" ".join(copy))
    rng.shuffle(texts)
    return texts


def test_the_near_copies_of_the_stage_go(spark):
    texts = planted()
    docs = spark.createDataFrame([(i, t, "a") for i, t in enumerate(texts)], "doc_id bigint, text string, source string")
    got = sorted(r["doc_id"] for r in corpus_pipeline.drop_near_copies(spark, docs, "").collect())
    assert got == kept_brute(texts)


def test_a_pair_below_the_likeness_stays(spark):
    words = [f"w{i}" for i in range(104)]
    near, far = list(words), list(words)
    near[50] = far[30] = far[50] = far[70] = "x"
    texts = [" ".join(w) for w in (words, near, far)]
    assert likeness(shingles(texts[0]), shingles(texts[1])) >= 0.8 > likeness(shingles(texts[0]), shingles(texts[2]))
    docs = spark.createDataFrame(list(enumerate([*texts, "", " \t", None])), "doc_id bigint, text string")
    assert sorted(r["doc_id"] for r in similar.without_similar(docs).collect()) == kept_brute([*texts, "", "", ""])


@pytest.mark.parametrize("level", [0.8, 0.9])
def test_bands_meet(level):
    """Share of pairs of that similarity that share a bucket, on sets of random hashes."""
    import numpy as np

    rng, met = np.random.default_rng(3), 0
    for _ in range(200):
        x = rng.integers(0, 1 << 64, 400, np.uint64)
        common = round(2 * 200 * level / (1 + level))
        a, b = x[:200], np.r_[x[:common], x[200 : 400 - common]]
        met += bool(np.any(similar.band_keys(a) == similar.band_keys(b)))
    assert met >= 199


def test_repeated_rows_leave_one_row(spark):
    rows = [(1, "a b", "x"), (1, "a b", "x"), (1, "a b", "y"), (1, "a\tb", "x"), (None, "c", "x"), (None, "c", "x"), (2, None, "x"), (2, "", "x"), (3, "d", "x"), (4, "d", "x")]
    docs = spark.createDataFrame(rows * 50, "doc_id bigint, text string, source string").repartition(4)
    exact = corpus_pipeline.drop_exact_copies(spark, docs, "")
    assert exact.columns == docs.columns
    assert sorted(((r["doc_id"], (r["text"] or "").strip()[:1]) for r in exact.collect()), key=repr) == sorted([(1, "a"), (None, "c"), (2, ""), (3, "d")], key=repr)
    near = corpus_pipeline.drop_near_copies(spark, docs, "")
    assert sorted((r["doc_id"] or 0 for r in near.collect())) == [0, 1, 2, 3]


def test_sets_that_are_alike_share_a_first_member(monkeypatch):
    import numpy as np

    monkeypatch.setattr(similar, "COUNTERS", 64)
    rng, met = np.random.default_rng(1), 0
    for _ in range(2000):
        n = int(rng.integers(5, 60))
        x, y = (np.unique(np.r_[np.arange(n)[rng.random(n) > 0.12], rng.integers(n, 100, 3)]).astype(np.uint64) for _ in range(2))
        lead = np.unique(np.arange(n)[rng.random(n) > rng.choice([0.1, 0.3, 0.6])]).astype(np.uint64)
        counts = sum(np.bincount(similar._counter(s), minlength=64) for s in (x, y, lead))
        like = lambda a, b: similar.alike(len(a), len(b), similar.shared_members(a, b))
        if like(x, y) and not (like(x, lead) and like(y, lead)):
            met += 1
            (a, in_lead, early_a), (b, _, early_b) = (similar.first_members(v, lead, counts) for v in (x, y))
            both = [v for v, h, e in zip(a.tolist(), in_lead, early_a) if v in b.tolist() and (not h or min(len(x), len(y)) < len(lead)) and ((len(x) > len(y) or e) and (len(y) > len(x) or early_b[b.tolist().index(v)]))]
            assert both
    assert met > 20


def test_many_texts_just_below_the_likeness_make_few_pairs(spark, monkeypatch):
    rng = random.Random(8)
    base = [f"w{i}" for i in range(40)]
    texts = []
    for i in range(250):
        copy = list(base)
        if i:
            copy[rng.randrange(5, 35)] = f"x{i // 2}"  # some are copies of each other
        if i % 3 == 1:
            copy[rng.randrange(5, 35)] = f"z{i}"
        texts.append(" ".join(copy))
    other = [f"v{i}" for i in range(40)]
    for i in range(100):  # another group, near enough to share buckets with the first
        copy = base[:30] + other[:10]
        copy[rng.randrange(35)] = f"y{i}"
        texts.append(" ".join(copy))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    pairs, compare = [], similar.verified
    monkeypatch.setattr(similar, "verified", lambda p, s: (pairs.append(p.count()), compare(p, s))[1])
    assert sorted(r["doc_id"] for r in similar.without_similar(docs).collect()) == kept_brute(texts)
    assert sum(pairs) < 6000  # of 61,075


def test_simhash_proposes_pairs_without_any_band(spark, monkeypatch):
    """Texts of 300 words, and each with a word more at its end: no bucket of bands has two nodes, so SimHash alone must find them."""
    from wordtrie.llm import simhash

    rng, texts = random.Random(2), []
    print_of = lambda text: simhash.majority(simhash.shingle_hashes(text.encode(), 3))
    while len(texts) < 12:
        words = [f"w{rng.randrange(5000)}" for _ in range(300)]
        pair = [" ".join(words), " ".join([*words, "x"])]
        if (print_of(pair[0]) ^ print_of(pair[1])).bit_count() in (1, 2):
            texts += pair

    def no_bucket(batches):
        for batch in batches:
            import pyarrow as pa

            yield pa.RecordBatch.from_arrays([pa.array([], pa.int64())] * 5, names=["bucket", "node", "size", "lead", "lead_size"])

    monkeypatch.setattr(similar, "_shared", no_bucket)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    assert sorted(r["doc_id"] for r in similar.without_similar(docs).collect()) == kept_brute(texts) == list(range(0, 12, 2))


def test_parities_leave_no_pair_out():
    import numpy as np

    rng, out = np.random.default_rng(4), 0
    for _ in range(500):
        n = int(rng.integers(1, 900))
        x = np.unique(rng.integers(0, 1 << 64, n, np.uint64))
        y = np.unique(np.r_[x[rng.random(len(x)) < rng.choice([0.6, 0.8, 0.95])], rng.integers(0, 1 << 64, n // 8, np.uint64)])
        common = similar.shared_members(x, y)
        most = similar.most_shared(len(x), len(y), int(np.bitwise_count(similar.parities(x) ^ similar.parities(y)).sum()))
        assert common <= most
        out += not similar.alike(len(x), len(y), most)
    assert out > 100


@pytest.mark.parametrize("block", [1 << 22, 500])
def test_a_bucket_gives_fewer_links_than_it_has_nodes(spark, monkeypatch, block):
    """Sixty sets that are alike, each in a component of its own, beside a lead that is like none of them; also dealt over ten blocks."""
    import numpy as np

    rng = np.random.default_rng(6)
    held, others = rng.integers(0, 1 << 64, 60, np.uint64), rng.integers(0, 1 << 64, 20, np.uint64)
    values = [held, *(np.r_[held, np.delete(others, i % 20), rng.integers(0, 1 << 64, 1, np.uint64)] for i in range(60))]
    sets = spark.createDataFrame([(i, np.sort(v).tobytes()) for i, v in enumerate(values)], "node bigint, members binary")
    spread = spark.createDataFrame([(7, i, len(v), 0, 60, i) for i, v in enumerate(values)], "bucket bigint, node bigint, size bigint, lead bigint, lead_size bigint, component bigint")
    made, across = spark.sparkContext.accumulator(0), similar._across

    def counted(batches):
        for batch in across(batches):
            made.add(batch.num_rows)
            yield batch

    monkeypatch.setattr(similar, "_across", counted)
    monkeypatch.setattr(similar, "BLOCK", block, raising=False)
    up = list(range(61))
    for a, b in similar._meetings(spread, sets).collect():
        up = [up[a] if u == up[b] else u for u in up]
    assert up.count(up[0]) == 1 and len(set(up)) == 2
    assert made.value < (61 if block > 500 else 61 * 10)  # of 1,770 pairs
