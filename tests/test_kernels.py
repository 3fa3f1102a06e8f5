import itertools

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from wordtrie.functions import core, words
from wordtrie.params import Params
from wordtrie.plans import isax, measures, rtree
from wordtrie.plans.pytrie import PyTrie
from wordtrie.plans.trie import local_leaves
from wordtrie.plans.workloads import LocalTrie

rng = np.random.default_rng(7)


def walk(count, n):
    return core.znorm(core.gaussian_walk(np.arange(count), n, 1))


@pytest.mark.parametrize("n", [2, 3, 8, 9, 63, 64, 256])
def test_all_coefficients_give_the_distance(n):
    x = core.znorm(rng.normal(size=(20, n)))
    w = n - 1
    lb = core.lb_weighted(core.dft(x[:10], w), core.dft(x[10:], w), core.weights(n, w))
    assert np.allclose(lb, core.distance(x[:10], x[10:]), atol=1e-9)


def test_doubling_the_middle_frequency_breaks_the_bound():
    x = walk(200, 8)
    a, b = core.dft(x[:100], 7), core.dft(x[100:], 7)
    true = core.distance(x[:100], x[100:])
    assert (core.lb_weighted(a, b, 2.0) > true * (1 + 1e-9)).any()
    assert (core.lb_weighted(a, b, core.weights(8, 7)) <= true * (1 + 1e-9)).all()


def test_dc_is_kept_for_series_as_they_are():
    x = rng.normal(3, 1, (10, 16))
    lb = core.lb_weighted(core.dft(x[:5], 16, False), core.dft(x[5:], 16, False), core.weights(16, 16, False))
    assert np.allclose(lb, core.distance(x[:5], x[5:]))
    assert np.allclose(core.idft(core.dft(x, 16, False), 16, False), x)


@settings(max_examples=40, deadline=None)
@given(st.integers(5, 70), st.integers(1, 12), st.sampled_from([2, 3, 8, 256]), st.integers(0, 10**6))
def test_bounds_are_in_order(n, w, c, seed):
    w = min(w, n - 1)
    r = np.random.default_rng(seed)
    x = core.znorm(np.cumsum(r.normal(size=(60, n)), axis=1))
    train, q = core.dft(x[:30], w), core.dft(x[30:31], w)[0]
    weight = core.weights(n, w)
    inner = core.depth_breaks(train, c)
    data = core.dft(x, w)  # half of it was not learned from
    lb_w = core.lb_word(core.symbols(data, inner), core.gap_table(q, *core.edges({"inner": inner}), weight))
    lb_d, true = core.lb_weighted(data, q, weight), core.distance(x[30], x)
    assert (lb_w <= lb_d * (1 + 1e-9) + 1e-9).all() and (lb_d <= true * (1 + 1e-9) + 1e-9).all()
    box = core.mindist(data.min(axis=0), data.max(axis=0), q, weight)
    assert (box <= lb_d * (1 + 1e-9) + 1e-9).all()


@pytest.mark.parametrize("kernel", [core.haar, core.chebyshev, core.piecewise_linear])
def test_other_reductions_bound_the_distance(kernel):
    x = walk(60, 100)
    assert (core.lb_weighted(kernel(x[:30], 8), kernel(x[30:], 8), 1.0) <= core.distance(x[:30], x[30:]) + 1e-9).all()


def test_adaptive_segments_bound_the_distance():
    x = walk(30, 64)
    reduced = core.adaptive_constant(x, 8)
    assert (core.lb_adaptive(x[0], reduced) <= core.distance(x[0], x) + 1e-9).all()


def test_segment_means_with_parts_of_values():
    x = walk(20, 50)
    for w in (7, 10, 13):
        assert (core.lb_weighted(core.paa(x[:10], w), core.paa(x[10:], w), 50 / w) <= core.distance(x[:10], x[10:]) + 1e-9).all()
    assert np.allclose(core.paa(x, 50), x)


def test_constant_series_become_zero():
    assert not core.znorm(np.full((2, 5), 3.0)).any()


def test_longer_words_begin_with_shorter_ones():
    x = walk(50, 64)
    assert np.array_equal(core.dft(x, 20)[:, :8], core.dft(x, 8))


def test_equi_depth_is_even_and_equi_width_is_regular():
    x = rng.normal(size=(1000, 3))
    s = core.symbols(x, core.depth_breaks(x, 8))
    assert all(np.ptp(np.bincount(s[:, i], minlength=8)) <= 1 for i in range(3))
    assert np.allclose(np.diff(core.width_breaks(x, 8), axis=1), (x.max(axis=0) - x.min(axis=0))[:, None] / 8)
    tied = np.zeros((10, 1))
    assert core.symbols(tied, core.depth_breaks(tied, 4)).max() == 3


def test_value_on_a_breakpoint_belongs_above():
    assert core.symbols(np.array([[1.0], [0.999], [2.5]]), np.array([[1.0, 2.0]])).ravel().tolist() == [1, 0, 2]


def test_gaussian_words_are_a_special_case():
    x = core.paa(walk(20, 64), 8)
    one = core.gauss_breaks(6)
    assert np.array_equal(core.symbols(x, np.array([one] * 8)), np.searchsorted(one, x, "right"))
    assert np.allclose(core.gauss_breaks(4), [-0.67448975, 0, 0.67448975])


def test_sliding_equals_full_transforms():
    v = np.cumsum(rng.normal(size=900))
    full = core.dft(np.lib.stride_tricks.sliding_window_view(v, 128)[::4], 9)
    assert np.allclose(core.sliding_dft(v, 128, 9, 4), full)


def test_capped_distance():
    x = walk(2, 256)
    true = core.distance(x[0], x[1])
    assert np.isclose(core.distance_capped(x[0], x[1], true), true) and core.distance_capped(x[0], x[1], true / 2) == np.inf


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6), st.integers(1, 4), st.integers(2, 4), st.integers(1, 9), st.integers(0, 60))
def test_bulk_build_equals_insertion_in_any_order(seed, w, c, th, count):
    r = np.random.default_rng(seed)
    s = words.spell(r.integers(0, c, (count, w)))
    trie = PyTrie(w, th)
    for i in r.permutation(count):
        trie.insert(int(i), s[i], np.zeros(1))
    order = sorted(range(count), key=s.__getitem__)
    ranked, bulk = [s[i] for i in order], {}
    for first, part in itertools.groupby(range(count), key=lambda i: ranked[i][0]):
        part = list(part)
        for a, b, depth in local_leaves(ranked[part[0] : part[-1] + 1], 1, w, th):
            bulk[ranked[part[0] + a][:depth]] = sorted(order[part[0] + a : part[0] + b])
        del first
    assert bulk == trie.leaves()


def test_insertion_counters_stay_within_bounds():
    x = walk(400, 64)
    c = core.dft(x, 10)
    trie = PyTrie(10, 20)
    for i, (s, row) in enumerate(zip(words.spell(core.symbols(c, core.depth_breaks(c, 8))), c)):
        trie.insert(i, s, row)
    assert trie.counters["reinserted"] == 21 * trie.counters["splits"]
    assert trie.counters["descents"] <= 400 * 10 + trie.counters["reinserted"] * 10


@pytest.mark.parametrize("k", [1, 10])
def test_all_trees_agree_with_the_scan(k):
    x = walk(600, 64)
    ids = np.arange(600)
    trie = LocalTrie(x, 12, 8, 20)
    sax = isax.build(core.symbols(core.paa(x, 8), np.array([core.gauss_breaks(256)] * 8)).astype(int), ids, 64, 4, 20)
    balanced = isax.build(core.symbols(core.paa(x, 8), np.array([core.gauss_breaks(256)] * 8)).astype(int), ids, 64, 4, 20, "balanced")
    coeffs, tree = core.dft(x, 6), rtree.RStar(6, cap=20)
    for i, p in enumerate(coeffs):
        tree.insert(i, p)
    for q in range(15):
        d = core.distance(x[q], x)
        want = sorted(zip(d.tolist(), ids.tolist()))[:k]
        for found, n in (trie.knn(q, k), isax.knn(sax, ids, x, x[q], k), isax.knn(balanced, ids, x, x[q], k), rtree.knn(tree.table(), ids, x, coeffs, x[q], k, 64)):
            assert [s for _, s in found] == [s for _, s in want] and np.allclose([a for a, _ in found], [a for a, _ in want])
            assert n["examined"] <= 600


def test_best_first_reads_the_closed_form_of_pages():
    x = walk(800, 64)
    trie = LocalTrie(x, 12, 8, 20)
    for q in range(30):
        found, n = trie.knn(q, 10)
        cap = found[-1][0] * (1 + 1e-9) + 1e-9
        near = {p for p in trie.members if core.mindist(*trie.boxes[p], trie.coeffs[q], trie.weight) <= cap} | {trie.leaf_of[q]}
        assert n["pages"] == len(near)


def test_early_stop_and_fewer_than_k():
    x = walk(30, 32)
    trie = LocalTrie(x, 6, 4, 5)
    assert len(trie.knn(0, 50)[0]) == 30


@pytest.mark.parametrize("w_plus, n, p", [(379.5, 28, 3.06e-5), (385, 28, 1.79e-5), (390.5, 28, 1.03e-5), (386.5, 28, 1.54e-5), (415.5, 29, 9.75e-6), (404, 28, 2.49e-6)])
def test_signed_rank_p_values(w_plus, n, p):
    assert measures.normal_p(w_plus, n) == pytest.approx(p, rel=0.01)


def test_memory_model():
    m = measures.memory_model(10, 20, 8)
    assert m["word_bits"] == 60 and m["tables"] == 20 * 7 * 8
    assert measures.memory_model(10, 32, 8)["word_bits"] == 96
    assert measures.memory_model(1000, 16, 256)["numeric"] == 8 * measures.memory_model(1000, 16, 256)["words"]


def test_prefixes_are_key_ranges():
    lo, hi = words.prefix_range("BC", 4, 8)
    assert (lo, hi) == (((1 << 3) | 2) << 6, (((1 << 3) | 2) << 6) + 63)
    assert words.promote(0b101, 3, 1) == 1 and words.promote(1, 1, 3) == 0b100


def test_parameters_are_checked():
    with pytest.raises(ValueError):
        Params(n=8, w=8)
    with pytest.raises(ValueError):
        Params(c=1)
