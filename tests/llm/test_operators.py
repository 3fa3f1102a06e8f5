"""Every operator against a brute-force version on small tables with nulls, empty, long and repeated texts."""

import hashlib
import random
import re
import unicodedata
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
import xxhash

from wordtrie.llm import common, exact_dedup, lattice, mixing, pretokens, simhash, suffix_array, suffix_tree, token_counts, token_files, topk, toxicity

DOCS = "doc_id bigint, text string, source string, size bigint, score double"
SPACE = re.compile(r"[\x20\x09-\x0D]+")


def texts(seed=1, n=120):
    rnd = random.Random(seed)
    base = ["".join(rnd.choice("ab \n") for _ in range(rnd.randint(5, 60))) for _ in range(15)]
    rows = ["".join(rnd.choice(base)[rnd.randint(0, 9) :] for _ in range(rnd.randint(0, 6))) for _ in range(n)]
    return rows + ["a" * 300, "a" * 300, "ab" * 50, None, "", " \n ", "x", "Ünï cödé — 日本語 🤖", "A b\tC", "a b c"]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, ["s1", "s2", None][i % 3], 7, 0.5) for i, t in enumerate(texts())]
    rows += [(None, "a" * 300, "s1", None, None), (3, rows[3][1], "s1", 1, 1.0), (3, "another text", None, 1, 1.0)]
    return spark.createDataFrame(rows, DOCS).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


def pairs(docs):
    return [(r["doc_id"], r["text"] or "") for r in docs.select("doc_id", "text").collect()]


def same(got, want):
    assert Counter(map(tuple, got)) == Counter(want)


# ---------------------------------------------------------------- op1, op10


def covered(seqs, w):
    seen = Counter(s[i : i + w] for s in seqs for i in range(len(s) - w + 1))
    out = []
    for s in seqs:
        mask = np.zeros(len(s), bool)
        for i in range(len(s) - w + 1):
            if seen[s[i : i + w]] > 1:
                mask[i : i + w] = True
        out.append(mask)
    return out


@pytest.mark.parametrize("large", [2000, 2])
@pytest.mark.parametrize("window, gram", [(20, 7), (30, 4)])
def test_repeated_bytes(docs, window, gram, large):
    rows = [(i, t.encode()) for i, t in pairs(docs)]
    want = []
    for (i, data), mask in zip(rows, covered([d for _, d in rows], window)):
        kept = np.frombuffer(data, np.uint8)[~mask].tobytes()
        want.append((i, len(data), int(mask.sum()), int((np.diff(np.r_[0, mask.astype(int)]) == 1).sum()), hashlib.sha256(kept).hexdigest(), kept))
    same(suffix_array.remove_repeats(docs, window, gram, large=large).collect(), want)


@pytest.mark.parametrize("large", [2000, 2])
def test_repeated_words(docs, large):
    rows = [(i, tuple(t.encode().split())) for i, t in pairs(docs)]
    want = []
    for (i, own), mask in zip(rows, covered([w for _, w in rows], 5)):
        kept = b" ".join(w for w, m in zip(own, mask) if not m)
        want.append((i, len(own), int(mask.sum()), hashlib.sha256(kept).hexdigest(), kept.decode()))
    same(suffix_tree.remove_repeats(docs, 5, 2, large=large).collect(), want)


def thue_morse(n):
    """Two strings of n letters whose polynomial hashes modulo 2**64 agree from 1,024 letters on, whatever the base."""
    signs = [bin(i).count("1") % 2 for i in range(n)]
    return "".join("ab"[x] for x in signs), "".join("ba"[x] for x in signs)


def test_strings_of_one_polynomial_hash_are_told_apart(spark):
    one, two = thue_morse(2048)
    flat = np.frombuffer((one + two).encode(), np.uint8).astype(np.uint64)
    assert len(set(common.Rolling(flat).of(np.array([0, 2048]), np.array([2048, 4096])).tolist())) == 1
    words = " ".join(f"w{i}" for i in range(34))
    rows = [(0, f"{words} {one}"), (1, f"{words} {two}"), (2, f"{words} {one} x")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc_id"]: r["n_removed"] for r in suffix_tree.remove_repeats(docs).collect()}
    assert got == {0: 35, 1: 0, 2: 35}
    docs = spark.createDataFrame([(0, "p" + one + "q"), (1, "p" + two + "q")], "doc_id bigint, text string")
    for window, gram in ((2049, 101), (2050, 2049)):
        mask = covered([r["text"].encode() for r in docs.collect()], window)
        got = {r["doc_id"]: r["n_removed"] for r in suffix_array.remove_repeats(docs, window, gram).collect()}
        assert got == {i: int(m.sum()) for i, m in enumerate(mask)} == {0: 0, 1: 0}
    texts_ = ["x" + one + "y", "x" + two + "y"] * 2
    plain = tokenizer()
    want = [plain.encode(t, add_special_tokens=False).ids for t in texts_]
    tool = pretokens.Pretokens("byte_bpe_50k.json", with_ids=True)
    for at in (texts_, texts_[:1], texts_[1:2]):
        ids, _ = tool.ids(pa.array(at))
        assert ids.tolist() == [i for t in at for i in want[texts_.index(t)]]
    assert pretokens.Pretokens("byte_bpe_50k.json").counts(pa.array(texts_)).tolist() == list(map(len, want))


def test_repeats_in_nothing(empty):
    assert suffix_array.remove_repeats(empty).count() == suffix_tree.remove_repeats(empty).count() == 0


def test_deep_shallow_order():
    rnd = random.Random(5)
    for _ in range(50):
        stem = bytes(rnd.choices(b"ab", k=40))
        strings = [b"pre" + stem[: rnd.randint(0, 40)] + bytes(rnd.choices(b"ab\0", k=rnd.randint(0, 30))) for _ in range(rnd.randint(0, 40))]
        order = suffix_array.deep_shallow(strings, 3, shallow=8)
        assert [strings[i] for i in order] == sorted(strings) and sorted(order) == list(range(len(strings)))


def test_suffix_tree_parts_do_not_matter(monkeypatch, docs):
    whole = suffix_tree.remove_repeats(docs, 5, 2).collect()
    reach = {}
    from wordtrie.llm.repeats import Reach, Symbols

    rnd = random.Random(3)
    strings = [bytes(8) + b"".join(bytes([rnd.choice(b"ab")]) * 8 for _ in range(rnd.randint(1, 6))) for _ in range(60)]
    lefts = [b"".join(bytes([rnd.choice(b"xy")]) * 8 for _ in range(3)) for _ in strings]
    for part in (2, 4096):
        monkeypatch.setattr(suffix_tree, "PART", part)
        r = Reach(Symbols(True, 5, 1), lefts)
        suffix_tree.suffix_tree(Symbols(True, 5, 1), strings, r)
        reach[part] = (r.best_left, r.best_right)
    assert reach[2] == reach[4096] and whole


# ---------------------------------------------------------------- op2, op4


def tokenizer():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(common.vocabulary("byte_bpe_50k.json"))


HARD = ["don't 's it'sabc ''s x's  's", "  a\n\nb \n c  ", "\n\n  \n", "x'll'll", "'re're 'S", "١٢ naïve 日本 123abc", "a b　c", "<|endoftext|>hi <|endoftext|>", "🤖🤖 ok\r\n\r\n", "'", "a'", " '", "_x__ 1_2"]


def test_pretokens_give_the_library_s_ids():
    rnd = random.Random(3)
    many = HARD + ["".join(rnd.choice("ab '’slrevmdt\n\t  1!é") for _ in range(rnd.randint(0, 30))) for _ in range(3000)]
    tool, plain = pretokens.Pretokens("byte_bpe_50k.json", with_ids=True), tokenizer()
    ids, counts = tool.ids(pa.array([*many, None]))
    want = [plain.encode(t, add_special_tokens=False).ids for t in many] + [[]]
    assert counts.tolist() == [len(w) for w in want] and ids.tolist() == [i for w in want for i in w]


def test_pretoken_classes():
    kinds = pretokens.classes()
    for ch in "aé日1٣Ⅷ½ \t  _-’":
        want = {"L": 1, "N": 2}.get(unicodedata.category(ch)[0], 3 if ch.isspace() else 0)
        assert kinds[ord(ch)] == want, ch


def test_a_full_cache_starts_over(monkeypatch):
    monkeypatch.setattr(pretokens, "KEPT", 50)
    tool, plain = pretokens.Pretokens("byte_bpe_50k.json", with_ids=True), tokenizer()
    for k in range(20):
        t = " ".join(f"w{k}x{j}" for j in range(9 if k else 200))  # the first alone has more than fit
        assert tool.ids(pa.array([t]))[0].tolist() == plain.encode(t, add_special_tokens=False).ids


def test_tables_grow(monkeypatch):
    plain, text = tokenizer(), " ".join(f"w{j}" for j in range(70_000))
    want = plain.encode(text, add_special_tokens=False).ids
    assert pretokens.Pretokens("byte_bpe_50k.json").counts(pa.array([text]))[0] == len(want)
    assert pretokens.Pretokens("byte_bpe_50k.json", True).ids(pa.array([text]))[0].tolist() == want


def test_frequent_pretokens_are_those_of_all_documents(spark, monkeypatch):
    rnd = random.Random(2)
    text = [" ".join(rnd.choices(["the", "a", f"rare{i}"], [5, 3, 1], k=20)) for i in range(200)]
    docs = spark.createDataFrame(list(enumerate(text)), "doc_id bigint, text string").repartition(4)
    counts = Counter(t for x in text for t, _ in tokenizer().pre_tokenizer.pre_tokenize_str(x))
    monkeypatch.setattr(token_counts, "SUMMARY", 8)
    pieces, sizes = token_counts.frequent_pretokens(docs, entries=10)
    assert {" the", " a"} <= set(pieces) <= {p.replace("Ġ", " ") for p, n in counts.items() if n > 1} and len(pieces) <= 10
    assert sizes == [len(tokenizer().encode(p).ids) for p in pieces]
    summary = token_counts.Summary(4)
    for x in text:
        points, ends = pretokens.characters(pa.array([x]))
        summary.add(points, pretokens.split(points, ends))
    assert len(summary.keys) <= 16 and all(n <= counts[p.replace(" ", "Ġ")] for p, n in zip(summary.pieces, summary.counts))
    assert all(p in summary.pieces for p in (" the", " a"))


def test_token_counts(spark, docs, empty):
    hard = spark.createDataFrame([(i, t) for i, t in enumerate(HARD)], "doc_id bigint, text string")
    plain = tokenizer()
    for df in (docs, hard):
        want = [(i, len(t.encode()), n := len(plain.encode(t, add_special_tokens=False).ids), n > 20) for i, t in pairs(df)]
        same(token_counts.count_tokens(df, limit=20).collect(), want)
    assert token_counts.count_tokens(empty).count() == 0


@pytest.mark.parametrize("kind", ["byte", "bit"])
@pytest.mark.parametrize("n", [0, 1, 7, 8, 9, 1000])
def test_planes_round_trip(kind, n):
    ids = np.random.default_rng(n).integers(0, 1 << 32, n, np.uint64).astype(np.uint32)
    for block in (4, 64):
        sizes, data = token_files.pack(ids, kind, block)
        assert np.array_equal(token_files.unpack(np.array(sizes), data, n, kind, block), ids)


@pytest.mark.parametrize("kind", ["byte", "bit"])
def test_token_files(spark, docs, empty, kind):
    plain, want, start = tokenizer(), [], 0
    rows = sorted(pairs(docs), key=lambda r: (r[0] is not None, r[0] or 0, r[1]))
    for i, t in rows:
        ids = np.array([*plain.encode(t, add_special_tokens=False).ids, 2], "<u4")
        want.append((i, start, len(ids), zlib.crc32(ids.tobytes())))
        start += len(ids)
    same(token_files.round_trip(docs, kind=kind, chunk_ids=300).collect(), want)
    path = common.scratch(spark)
    token_files.write_tokens(docs, path, kind=kind)
    got = {(r["doc_id"], r["start"]): len(r["ids"]) for r in token_files.read_tokens(spark, path).collect()}
    assert got == {(i, s): n for i, s, n, _ in want}
    assert token_files.round_trip(empty).count() == 0


# ---------------------------------------------------------------- op3


def test_segmentations_are_lossless_and_repeatable(docs, empty):
    columns = ("doc_id", "pieces", "n_pieces", "pieces_crc32", "lossless")
    one, two = lattice.encode(docs, columns).collect(), lattice.encode(docs.repartition(5), columns).collect()
    same([(r["doc_id"], tuple(r["pieces"])) for r in one], [(r["doc_id"], tuple(r["pieces"])) for r in two])
    assert all(r["lossless"] and r["n_pieces"] == len(r["pieces"]) and r["pieces_crc32"] == zlib.crc32(np.array(r["pieces"], "<u4").tobytes()) for r in one)
    same(lattice.decode(lattice.encode(docs)).collect(), pairs(docs))
    assert lattice.encode(empty).count() == 0


def test_odd_texts_decode():
    tool = lattice.Sampler(lattice.VOCABULARY, 0.3)
    hard = ["", "  Hello\nworld  a\t ▁x é 日本\U0001f600 ", "\0 ▁▁", "a" * 1000, " " * 500, "\n\n \n", "▁", "<s></s><0x41>", "abc▁日本" * 9000]
    flat, counts = tool.sample(hard, np.arange(len(hard)).astype(np.uint64), 1)
    parts = np.split(flat, np.cumsum(counts)[:-1])
    assert [tool.vocabulary.decode(p) for p in parts] == hard


def test_sampling_follows_the_lattice():
    """Shares of sampled segmentations against all segmentations of a word, weighed directly."""
    tool = lattice.Sampler(lattice.VOCABULARY, 0.3)
    word, ways = "the", {}

    def grow(at, path, weight):
        if at == len(word):
            ways[path] = weight
        for end in range(at + 1, len(word) + 1):
            if (i := tool.vocabulary.ids.get(word[at:end])) is not None:
                grow(end, (*path, i), weight * tool.vocabulary.weights[i])

    grow(0, (), 1.0)
    n = 20_000
    flat, counts = tool.sample([word] * n, np.random.default_rng(1).integers(0, 1 << 62, n).astype(np.uint64), 1)
    seen, total = Counter(map(tuple, np.split(flat, np.cumsum(counts)[:-1]))), sum(ways.values())
    assert len(ways) > 2 and all(abs(seen[p] / n - v / total) < 0.02 for p, v in ways.items())


@pytest.mark.parametrize("block", [5, 64, 1 << 14])
def test_long_units_are_drawn_as_short_ones(monkeypatch, block):
    """No run is cut: the way of long units, block by block, draws what the tables of short units draw."""
    tool = lattice.Sampler(lattice.VOCABULARY, 0.3)
    units = ["internationalisation▁é", "日本語テキスト" * 20, "  " * 40 + "word", "ab" * 100]
    keys = np.random.default_rng(1).integers(0, 1 << 62, len(units) * 50).astype(np.uint64)
    flat, counts = tool.sample(units * 50, keys, 1)
    monkeypatch.setattr(lattice, "BLOCK", block)
    monkeypatch.setattr(lattice, "SHORT", 0)
    other, numbers = tool.sample(units * 50, keys, 1)
    assert counts.tolist() == numbers.tolist() and flat.tolist() == other.tolist()


# ---------------------------------------------------------------- op5


def auc(p, y):
    rank = np.argsort(np.argsort(p, kind="stable")) + 1
    return (rank[y == 1].sum() - y.sum() * (y.sum() + 1) / 2) / (y.sum() * (len(y) - y.sum()))


def made(seed, n):
    rnd, rows = random.Random(seed), []
    vocabulary = ["w" + "".join(rnd.choices("abcdefg", k=4)) for _ in range(300)]
    for i in range(n):
        said = [[rnd.choice(vocabulary) for _ in range(8)] for _ in range(rnd.randint(1, 12))]
        y = int(rnd.random() < 0.3)
        if y:
            rnd.choice(said)[3] = rnd.choice(["zarko", "zarkot", "qwumpel"])
        rows.append((i, ". ".join(" ".join(s) for s in said) + ".", y))
    return rows


def test_toxic_documents_and_sentences_are_found(spark, empty):
    rows = made(1, 900)
    docs = spark.createDataFrame([r[:2] for r in rows], "doc_id bigint, text string")
    labels = spark.createDataFrame([(r[0], r[2]) for r in rows] + [(None, 1), (10**9, 1), (5, None)], "doc_id bigint, toxic int")
    got = {r["doc_id"]: r for r in toxicity.toxicity(docs, labels).collect()}
    held = [r for r in rows if zlib.crc32(str(r[0]).encode()) % 4 == 2]
    assert {i for i, r in got.items() if r["held_out"]} == {r[0] for r in held}
    p, y = np.array([got[r[0]]["score"] for r in held]), np.array([r[2] for r in held])
    assert auc(p, y) > 0.97 and ((p >= 0.3) == (y == 1)).mean() > 0.95
    assert all(r["predicted"] == int(r["score"] >= 0.3) and 0 <= r["score"] <= 1 for r in got.values())
    spots, whole = toxicity.locate(docs, toxicity.train(docs, labels)).collect(), {r[0]: r[1] for r in rows}
    cuts = [whole[s["doc_id"]].encode()[s["start"] : s["end"]].decode() for s in spots]
    assert cuts and np.mean([("zark" in c or "qwumpel" in c) for c in cuts]) > 0.9
    clean = toxicity.without_toxic(docs, labels)
    assert clean.columns == docs.columns and {r["doc_id"] for r in clean.collect()} == {i for i, r in got.items() if not r["predicted"]}
    assert toxicity.toxicity(empty, labels).count() == 0


def test_scores_are_noisy_or_of_sentences(spark):
    """The documents' scores against plain Python with the same weights, and the learned loss against its start's."""
    rows = made(3, 300)
    docs = spark.createDataFrame([r[:2] for r in rows] + [(1000, None), (1001, ". . !\n"), (1002, "Zarko ZARKOT"), (1003, "é ünï. zarko")], "doc_id bigint, text string")
    labels = spark.createDataFrame([(r[0], r[2]) for r in rows], "doc_id bigint, toxic int")
    model = toxicity.train(docs, labels)
    base, salt = common.Rolling.BASE, toxicity._salt.tolist()

    def feature(word, k=0):
        x = sum(salt[c] * pow(base, i, 1 << 64) for i, c in enumerate(word)) + len(word)
        x &= (1 << 64) - 1
        for shift, factor in ((32, 0xD6E8FEB86659FD93), (29, 0xA3B195354A39B70D)):
            x = ((x ^ (x >> shift)) * factor) & ((1 << 64) - 1)
        return ((x ^ (x >> 32)) + k & ((1 << 64) - 1)) >> 44

    def loss(p, y):
        return -np.mean([6 * np.log(max(a, 1e-12)) if b else np.log(max(1 - a, 1e-12)) for a, b in zip(p, y)])

    want, start = {}, {}
    for i, text in [tuple(r) for r in docs.collect()]:
        clean, idle = 1.0, 1.0
        for sentence in re.split(rb"[.!?\n]", (text or "").encode()):
            words = re.findall(rb"[0-9a-z\x80-\xff]+", sentence.lower())
            if words:
                z = model.bias + sum(float(model.weights[feature(w)]) + sum(float(model.weights[feature(w[:k], k)]) for k in toxicity.BEGINNINGS) for w in words)
                clean *= 1 - 1 / (1 + np.exp(-z))
                idle *= 1 - 1 / (1 + np.exp(-toxicity.START))
        want[i], start[i] = 1 - clean, 1 - idle
    got = {r["doc_id"]: r["score"] for r in toxicity.score(docs, model).collect()}
    assert got.keys() == want.keys() and all(got[i] == pytest.approx(want[i], abs=1e-5) for i in want)
    known = [r for r in rows if zlib.crc32(str(r[0]).encode()) % 4 != 2]
    y = [r[2] for r in known]
    assert loss([want[r[0]] for r in known], y) < 0.1 * loss([start[r[0]] for r in known], y)


def test_rows_that_repeat_a_doc_id_count_once(spark):
    rows = made(4, 200)
    labels = spark.createDataFrame([(r[0], r[2]) for r in rows], "doc_id bigint, toxic int")
    once = spark.createDataFrame([r[:2] for r in rows], "doc_id bigint, text string")
    often = once.unionAll(once).unionAll(once.selectExpr("doc_id", "concat(text, 'x')"))
    a, b = toxicity.train(once, labels), toxicity.train(often, labels)
    assert a.bias == b.bias and np.array_equal(a.weights, b.weights)


def test_toxicity_without_labels_of_both_kinds(spark, docs):
    for labels in ([], [(1, 0), (3, 0)]):
        got = toxicity.toxicity(docs, spark.createDataFrame(labels, "doc_id bigint, toxic int")).collect()
        assert len(got) == docs.count() and not any(r["predicted"] for r in got)


# ---------------------------------------------------------------- op6


def print_of(text):
    own = [w for w in SPACE.split("".join(c.lower() if "A" <= c <= "Z" else c for c in text)) if w]
    shingles = [" ".join(own[j : j + 3]) for j in range(max(1, len(own) - 2))] if own else []
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def classes(prints):
    label = np.arange(len(prints))
    near = np.bitwise_count(np.array(prints, np.uint64)[:, None] ^ np.array(prints, np.uint64)[None]) <= 2
    while True:
        low = np.array([label[n].min() for n in near])
        if (low == label).all():
            return label
        label = low


def test_near_duplicates(docs, empty):
    rows = pairs(docs)
    prints = [print_of(t) for _, t in rows]
    label = classes(prints)
    least = {c: min((i for (i, _), x in zip(rows, label) if x == c and i is not None), default=None) for c in set(label)}
    want = [(i, f"{p:016x}", least[c]) for (i, _), p, c in zip(rows, prints, label)]
    same(simhash.near_duplicates(docs).collect(), want)
    assert simhash.near_duplicates(empty).count() == 0
    kept = simhash.without_near_duplicates(docs)
    assert kept.columns == docs.columns
    label_of = {(i, t): c for (i, t), c in zip(rows, label)}
    stay = [(r["doc_id"], r["text"] or "") for r in kept.collect()]
    assert sorted(label_of[r] for r in stay) == sorted(set(label)) and all(i == least[label_of[i, t]] for i, t in stay)


@pytest.mark.parametrize("pairwise", [256, 1])
@pytest.mark.parametrize("large", [20_000, 1])
def test_links_and_components_of_planted_prints(spark, monkeypatch, pairwise, large):
    monkeypatch.setattr(simhash, "PAIRWISE", pairwise)
    rnd = random.Random(4)
    prints = [rnd.getrandbits(64) for _ in range(60)]
    stem = prints[0] & 0xFFFFFFFF
    prints += [rnd.getrandbits(32) << 32 | stem for _ in range(80)]  # a half that many share
    for p in [*prints[:12], *prints[60:80]]:
        for _ in range(12):  # chains of small steps
            p ^= (1 << rnd.randrange(64)) | (1 << rnd.randrange(64))
            prints.append(p)
    prints = sorted(set(prints))
    rows = pa.RecordBatch.from_arrays([pa.array(np.array(prints, np.uint64).view(np.int64))], names=["print"])
    halves = Counter(h for p in prints for h in (p & 0xFFFFFFFF, p >> 32 | 1 << 32))
    hot = np.array(sorted(h for h, n in halves.items() if n > large), np.uint64)
    assert large > 1 or len(hot)
    probes = pa.Table.from_batches(simhash._probes(hot)([rows])).sort_by("bucket").combine_chunks().to_batches()
    up = {p: p for p in prints}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for batch in simhash._forests(probes):
        for a, b in zip(batch.column("a").to_numpy().view(np.uint64).tolist(), batch.column("b").to_numpy().view(np.uint64).tolist()):
            assert (a ^ b).bit_count() <= 2
            up[max(root(a), root(b))] = min(root(a), root(b))
    label = classes(prints)
    assert [prints[c] for c in label] == [root(p) for p in prints]


@pytest.mark.parametrize("large", [20_000, 3])
def test_links_with_a_large_bucket(spark, monkeypatch, large):
    monkeypatch.setattr(simhash, "LARGE", large)
    rnd = random.Random(6)
    prints = sorted({(rnd.getrandbits(12) << 40 | 0xABCDEF01) ^ (1 << rnd.randrange(64)) for _ in range(200)})
    rows = spark.createDataFrame([(p - (1 << 64) if p >> 63 else p,) for p in prints], "print bigint")
    found = {r["node"]: r["component"] for r in simhash.components(simhash.links(rows)).collect()}
    label = classes(prints)
    groups = lambda keys: sorted(Counter(keys).values())
    assert groups(found.get(r["print"], r["print"]) for r in rows.collect()) == groups(label)


def test_components_of_a_long_chain(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(60)] + [(100, 101), (101, 100), (7, 7)], "a bigint, b bigint")
    got = {r["node"]: r["component"] for r in simhash.components(edges).collect()}
    assert got == {**dict.fromkeys(range(1, 61), 0), 101: 100}


# ---------------------------------------------------------------- op7


def test_counting_quotient_filter_is_lossless():
    rnd = np.random.default_rng(2)
    parts = [rnd.integers(0, 1 << 63, 500, np.uint64) for _ in range(4)] + [np.full(900, 77, np.uint64), np.zeros(0, np.uint64), np.arange(300, dtype=np.uint64)]
    parts[1][:200] = parts[0][:200]
    filters = [exact_dedup.CountingQuotientFilter.from_bytes(exact_dedup.CountingQuotientFilter.of(p).to_bytes()) for p in parts]
    whole = exact_dedup.CountingQuotientFilter.merged(filters)
    keys, counts = np.unique(np.concatenate(parts), return_counts=True)
    got = whole.items()
    assert np.array_equal(got[0], keys) and np.array_equal(got[1], counts)
    assert whole.count(77) == 901 and whole.count(int(parts[0][3])) == 2 and whole.count(1 << 62 | 12345) == 0


def exact_brute(rows):
    groups = {}
    for i, t in rows:
        groups.setdefault(SPACE.sub("", t), []).append((-len(t), i is None, i, t))
    out = []
    for norm, members in groups.items():
        best = min(members, key=lambda m: m[:2] + ((m[2] or 0),))
        out += [(i, best[2], len(members), i == best[2] and n == best[0], hashlib.sha256(norm.encode()).hexdigest(), t) for n, _, i, t in members]
    return out


def test_exact_duplicates(docs, empty):
    want = exact_brute(pairs(docs))
    same(exact_dedup.exact_duplicates(docs, per_block=20).collect(), [w[:5] for w in want])
    assert exact_dedup.exact_duplicates(empty).count() == 0
    kept = exact_dedup.without_duplicates(docs)
    assert kept.columns == docs.columns
    stay = [(r["doc_id"], r["text"] or "") for r in kept.collect()]
    assert set(stay) <= {(w[0], w[5]) for w in want if w[3]} and sorted(SPACE.sub("", t) for _, t in stay) == sorted({SPACE.sub("", w[5]) for w in want})


def test_one_of_rows_that_repeat_everything_stays(spark):
    docs = spark.createDataFrame([(1, "a b"), (1, "a b"), (2, "ab"), (3, None), (3, None), (4, "c")], "doc_id bigint, text string")
    for operator in (exact_dedup.without_duplicates, simhash.without_near_duplicates):
        assert len(operator(docs).collect()) == (3 if operator is exact_dedup.without_duplicates else 4)


def test_attach_with_a_hot_key(spark, monkeypatch):
    monkeypatch.setattr(common, "HOT_ROWS", 50)
    left = spark.createDataFrame([(0 if i < 300 else i % 20, i) for i in range(600)] + [(None, -1)], "k bigint, v bigint")
    right = spark.createDataFrame([(k, k * 10) for k in range(15)], "k bigint, x bigint")
    same(common.attach(left, right, ["k"]).select("k", "v", "x").collect(), [(r["k"], r["v"], r["x"]) for r in left.join(right, "k", "left").collect()])


# ---------------------------------------------------------------- op8


def test_mixing(docs, empty):
    got = mixing.mix(docs).collect()
    assert len(got) == docs.count() and mixing.mix(empty).count() == 0
    size = Counter()
    for r in docs.collect():
        size[r["source"]] += len(re.findall(r"[^\x20\x09-\x0D]+", r["text"] or ""))
    weight = dict(zip(sorted(s for s in size if s is not None) + [None], (5, 2, 1)))
    full, target = set(), {}
    while True:
        left = sum(size.values()) - sum(3 * size[s] for s in full)
        open_ = [s for s in size if s not in full]
        target = {s: 3.0 * size[s] for s in full} | {s: left * weight[s] / sum(weight[x] for x in open_) for s in open_}
        over = {s for s in open_ if target[s] > 3 * size[s]}
        if not over:
            break
        full |= over
    taken = Counter()
    for r in got:
        assert r["source_size"] == size[r["source"]] and r["target"] == pytest.approx(target[r["source"]])
        assert r["taken"] == r["copies"] * r["size"] and r["copies"] <= 3
        taken[r["source"]] += r["taken"]
    largest = max(r["size"] for r in got)
    assert all(abs(taken[s] - target[s]) <= 3 * largest for s in size)
    same([(r["doc_id"], r["taken"]) for r in got], [(r["doc_id"], r["taken"]) for r in mixing.mix(docs.repartition(7)).collect()])


def test_large_cells_are_numbered_apart(docs, monkeypatch):
    monkeypatch.setattr(mixing, "RUN", 3)
    got = mixing.mix(docs).collect()
    for s in ("s1", "s2", None):
        own = [r for r in got if r["source"] == s]
        assert abs(sum(r["taken"] for r in own) - own[0]["target"]) <= 3 * max(r["size"] for r in own)


def test_ties_of_doc_ids_are_mixed_alike(spark):
    rows = [(7, f"one two {i}", "s", i) for i in range(40)] + [(8, "x", "t", 0)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, source string, target int")
    runs = [Counter(map(tuple, mixing.mixture(docs.repartition(n)).collect())) for n in (1, 4, 9)]
    assert runs[0] == runs[1] == runs[2] and len(runs[0]) > 5


def test_mixture_repeats_rows(docs):
    want = Counter()
    for r in mixing.mix(docs).collect():
        want[r["doc_id"]] += r["copies"]
    rows = mixing.mixture(docs)
    assert rows.columns == docs.columns and Counter(r["doc_id"] for r in rows.collect()) == +want


# ---------------------------------------------------------------- op9


@pytest.mark.parametrize("blocks", [(8192, 16384), (40, 7)])
def test_top_k(spark, monkeypatch, blocks):
    monkeypatch.setattr(topk, "CANDIDATES", blocks[0])
    monkeypatch.setattr(topk, "QUERIES", blocks[1])
    rng = np.random.default_rng(1)
    rows = [(i, (v / np.linalg.norm(v)).tolist()) for i, v in enumerate(rng.normal(size=(230, 8)))]
    rows += [(300 + i, rows[5][1]) for i in range(30)] + [(400, None), (401, [1.0, None] + [0.0] * 6), (402, [float("nan")] * 8), (403, [float("inf")] + [0.0] * 7), (None, rows[1][1]), (404, [0.0] * 8), (405, [1.0] * 3), (406, [])]
    table = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>")
    got = topk.top_k(table, table.filter("vec_id % 20 = 0"), 20).collect()
    good = [(i, np.floor(np.array(v, np.float32).astype(float) * 64).astype(int)) for i, v in rows if i is not None and v is not None and None not in v and np.isfinite(np.array(v, float)).all()]
    want = []
    for i, q in good:
        if i % 20 == 0:
            scored = sorted((-int(v @ q), j) for j, v in good if j != i and len(v) == len(q))[:20]
            want += [(i, r + 1, j, -s) for r, (s, j) in enumerate(scored)]
    same(got, want)


def test_the_threshold_stops_early():
    x = np.zeros((4000, 3), int)
    x[:, 0] = np.arange(4000) % 1000
    best = topk.Best(np.array([-1]), np.array([[5, 0, 0]]), 3)
    best.meet(topk.SortedLists(np.arange(4000), x))
    assert best.scores[0].tolist() == [4995, 4995, 4995] and best.ids[0].tolist() == [999, 1999, 2999] and best.reads[0] < 400 and best.stops[0] == 1
    # what a block has given stops the query before it reads another block
    best.meet(topk.SortedLists(np.arange(4000, 5000), x[:900].repeat(2, axis=0)[:1000]))
    assert best.stops[0] == 2 and best.reads[0] < 400 and best.ids[0].tolist() == [999, 1999, 2999]


def test_lists_of_64_dimensions_are_read_until_the_threshold_tells():
    """Clustered vectors, where the bound bites, and even ones, where it doesn't; ties, small blocks, several blocks."""
    rng = np.random.default_rng(3)
    centres = rng.normal(size=(8, 64))
    for spread, stopped in ((0.02, True), (50.0, False)):
        x = (centres[np.arange(3000) * 8 // 3000] + spread * rng.normal(size=(3000, 64))) if spread < 1 else rng.normal(size=(3000, 64))
        x = np.floor(64 * x / np.linalg.norm(x, axis=1, keepdims=True)).astype(int)
        x[1500:1520] = x[3]
        ids = np.arange(3000)
        best = topk.Best(ids[::100].copy(), x[::100], 20)
        for at in range(0, 3000, 375):
            best.meet(topk.SortedLists(ids[at : at + 375], x[at : at + 375]))
        for j, i in enumerate(ids[::100]):
            want = sorted((-int(x[i] @ v), o) for o, v in zip(ids.tolist(), x) if o != i)[:20]
            assert [(-s, o) for o, s in zip(best.ids[j].tolist(), best.scores[j].tolist())] == want
        assert (best.blocks == 8).all() and (best.stops.sum() > 100) == stopped and (best.reads.mean() < 1500) == stopped


def test_scores_are_exact_beyond_floats():
    """A query far larger than the candidates: the bound counts both."""
    rng = np.random.default_rng(4)
    x = rng.integers(-3, 4, (300, 6))
    for size in (2 * 10**7, 10**12, 10**16):
        q = np.array([[size, 3, 1, 1, 1, -1]])
        best = topk.Best(np.array([-1]), q, 5)
        best.meet(topk.SortedLists(np.arange(300), x))
        want = sorted((-sum(int(a) * int(b) for a, b in zip(q[0], v)), i) for i, v in enumerate(x))[:5]
        assert [(-s, i) for i, s in zip(best.ids[0].tolist(), best.scores[0].tolist())] == want


def test_reads_are_reported(spark):
    rng = np.random.default_rng(1)
    table = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(rng.normal(size=(200, 8)))], "vec_id bigint, embedding array<double>")
    rows = topk.reads(table, table.filter("vec_id % 20 = 0")).collect()
    assert len(rows) == 10 and all(0 < r["reads"] <= 200 and r["stops"] <= r["blocks"] for r in rows)


def test_top_k_of_nothing(spark):
    none = spark.createDataFrame([], "vec_id bigint, embedding array<float>")
    assert topk.top_k(none, none).count() == 0
