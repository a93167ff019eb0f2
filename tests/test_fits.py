"""Fitters, packing and partitioning against brute force and worked numbers."""

from fractions import Fraction
from itertools import combinations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from learned_postings.baselines import codecs as bl
from learned_postings.functions import exprs as X
from learned_postings.operators import bitpack as B
from learned_postings.operators.listops import window_merge
from learned_postings.operators.partition import PageSums, exact_cuts, exact_total, greedy_cuts
from learned_postings.operators.plafit import FITTERS, WIDE64, optimal, predict, predict_incremental

lists = st.lists(st.integers(1, 5000), min_size=1, max_size=90).map(lambda g: np.cumsum(g).astype(np.int64))


def least_segments(keys, eps):
    """Extend each segment while every pair of its points leaves room for a slope."""
    i = count = 0
    while i < len(keys):
        lo = hi = None
        j = i + 1
        while j < len(keys):
            for a in range(i, j):
                low, high = (Fraction(int(keys[j] - keys[a]) + s * 2 * eps, j - a) for s in (-1, 1))
                lo, hi = low if lo is None else max(lo, low), high if hi is None else min(hi, high)
            if lo > hi:
                break
            j += 1
        count, i = count + 1, j
    return count


@pytest.mark.parametrize("name", FITTERS)
@settings(max_examples=60, deadline=None)
@given(keys=lists, eps=st.sampled_from([0, 1, 3, 7, 63, 1023]))
def test_bound_holds_and_segments_tile(name, keys, eps):
    at = 5
    for s, n, dx, dy, x_lo, y_lo in FITTERS[name](keys, 5, eps):
        assert s == at
        i = np.arange(s, s + n)
        p = predict(i, dx, dy, x_lo, y_lo)
        assert (np.abs(keys[s - 5 : s - 5 + n] - p) <= eps).all()
        assert (p == predict_incremental(i, dx, dy, x_lo, y_lo)).all()
        at += n
    assert at == 5 + len(keys)


@pytest.mark.parametrize("name", ["optimal", "greedy", "swing"])
@pytest.mark.parametrize("span", [900_000, 3_000_000, 7_000_000])
def test_wide_bounds_do_not_cut_segments(name, span):
    """Bounds of which twice overflow the field of dy: as few segments as with wide fields, within the bound and the fields."""
    rng = np.random.default_rng(span)
    for k in range(60):
        keys = np.unique(rng.integers(0, 15 * span // 10 + 1, 12)).astype(np.int64)
        for eps in ((1 << 21) - 1, (1 << 22) - 1, (1 << 23) - 1, (1 << 24) - 1, 300_000):
            rows = FITTERS[name](keys, 0, eps)
            assert len(rows) == len(FITTERS[name](keys, 0, eps, WIDE64))
            for s, n, dx, dy, x_lo, y_lo in rows:
                assert 0 <= dy < 1 << 24 and 0 <= dx < 1 << 16
                i = np.arange(s, s + n)
                assert (np.abs(keys[s : s + n] - predict(i, dx, dy, x_lo, y_lo)) <= eps).all()


@settings(max_examples=40, deadline=None)
@given(keys=lists, eps=st.sampled_from([0, 1, 7, 63]))
def test_optimal_is_least(keys, eps):
    n = len(optimal(keys, 0, eps))
    assert n == least_segments(keys, eps)
    assert n <= min(len(FITTERS[f](keys, 0, eps)) for f in ("greedy", "swing"))


def test_predictor_vector():
    assert predict(np.arange(9), 4, 10, 3, 100).tolist() == [92, 95, 97, 100, 103, 105, 108, 110, 113]


def test_field_limits():
    runs = optimal(np.arange(70_000), 0, 0)
    assert max(r[2] for r in runs) < 1 << 16 and sum(r[1] for r in runs) == 70_000
    jump = np.array([0, 1, 2, 1 << 25, (1 << 25) + 1], np.int64)
    assert all(r[3] < 1 << 24 for r in optimal(jump, 0, 1))
    wide = np.cumsum(np.random.default_rng(2).integers(1, 1 << 42, 500)).astype(np.int64)
    for s, n, dx, dy, x_lo, y_lo in optimal(wide, 0, 1 << 38, WIDE64):
        assert (np.abs(wide[s : s + n] - predict(np.arange(s, s + n), dx, dy, x_lo, y_lo)) <= 1 << 38).all()


def test_worked_numbers():
    assert round(X.eps_factor() * 10, 2) == 45.53
    assert round(X.base_bits(), 3) == 3.908
    assert [B.width_of(e) for e in (0, 1, 3, 4, 7, 63, 127)] == [0, 2, 3, 4, 4, 7, 8]
    assert B.zigzag(np.array([0, -1, 1, -2, 2, -3])).tolist() == [0, 1, 2, 3, 4, 5]
    one = np.ones(8, np.int64)
    assert bl.encode_blocks(bl.CODECS["delta"], np.array([1, 2, 3, 4, 7, 8, 16, 100]), one)[1].tolist() == [1, 4, 4, 5, 5, 8, 9, 11]
    assert bl.encode_blocks(bl.CODECS["gamma"], np.array([1, 2, 3, 4, 7, 8, 16, 100]), one)[1].tolist() == [1, 3, 3, 5, 5, 7, 9, 13]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(-63, 63), min_size=1, max_size=300))
def test_residual_packing(values):
    r = np.array(values, np.int64)
    data = B.pack_residuals(r, 63)
    assert (B.unpack_residuals(data, len(r), 63) == r).all()
    assert [B.residual_at(data, i, 63) for i in range(len(r))] == values


@settings(max_examples=60, deadline=None)
@given(st.lists(st.one_of(st.integers(0, 9), st.integers(0, 1 << 40)), min_size=1, max_size=700))
def test_patched_frames(values):
    v = np.array(values, np.int64)
    data, bits = B.pfor_encode(v)
    assert (B.pfor_decode(data, len(v)) == v).all() and len(data) == -(-bits // 8)


def round_trip(codec, blocks):
    gaps, n = np.array([g for b in blocks for g in b], np.int64), np.array([len(b) for b in blocks])
    payloads, size = bl.encode_blocks(codec, gaps, n)
    assert [len(p) for p in payloads] == [-(-int(x) // 8) for x in size]
    assert bl.decode_blocks(codec, payloads, n, size).tolist() == gaps.tolist()


a_block = st.lists(st.one_of(st.integers(1, 3), st.integers(1, 300), st.integers(1, 1 << 33), st.integers(1, 1 << 60)), min_size=1, max_size=128)


@pytest.mark.parametrize("name", [c for c in bl.CODECS if c not in ("bitmap", "rice", "optvbyte")])
@settings(max_examples=30, deadline=None)
@given(blocks=st.lists(a_block, min_size=1, max_size=5))
def test_baselines_round_trip(name, blocks):
    round_trip(bl.CODECS[name], blocks)


@pytest.mark.parametrize("name", list(bl.CODECS))
@settings(max_examples=30, deadline=None)
@given(blocks=st.lists(st.lists(st.one_of(st.integers(1, 3), st.integers(1, 300), st.integers(1, 3000)), min_size=1, max_size=128), min_size=1, max_size=5))
def test_baselines_round_trip_of_small_gaps(name, blocks):
    round_trip(bl.CODECS[name], blocks)


def test_dictionary_round_trip():
    d = bl.RunDictionary([(1,), (1, 1), (2, 2, 2, 2), (7,) * 16])
    round_trip(bl.Codec(d.encode, d.decode), [[1, 1, 1, 2, 2, 2, 2], [7] * 33, [5, 1 << 31, 1 << 40, 1]])
    assert bl.encode_blocks(bl.Codec(d.encode, d.decode), np.array([7] * 33), np.array([33]))[1].tolist() == [16 * 2 + 16 + 1 + 31]


@settings(max_examples=40, deadline=None)
@given(st.lists(st.one_of(st.integers(1, 2), st.integers(1, 500)), min_size=1, max_size=400))
def test_partitions_of_elias_fano_are_least(gaps):
    """Against every choice of partitions at multiples of 32 gaps."""
    g = np.array(gaps, np.int64)
    cost = lambda sizes: sum(128 + int(bl._partition_bits(np.array([g[a:b].sum()]), np.array([b - a]))[0]) for a, b in zip(np.cumsum(sizes) - sizes, np.cumsum(sizes)))
    inner = list(range(32, len(g), 32))
    every = (c for k in range(len(inner) + 1) for c in combinations(inner, k))
    least = min(cost(np.diff([0, *c, len(g)])) for c in every)
    got = bl.elias_fano_cuts(g)
    assert got.sum() == len(g) and cost(got) == least
    round_trip(bl.CODECS["pef"], [g[a:b].tolist() for a, b in zip(np.cumsum(got) - got, np.cumsum(got))])


def test_partitions_follow_clusters():
    g = np.concatenate([np.ones(640, np.int64), np.random.default_rng(1).integers(100, 5000, 640)])
    n = bl.elias_fano_cuts(g)
    fixed = np.full(10, 128)
    bits = [int(bl.encode_blocks(bl.CODECS["pef"], g, x)[1].sum()) + 128 * len(x) for x in (n, fixed)]
    assert bits[0] < 0.95 * bits[1] and 640 in np.cumsum(n)


@settings(max_examples=25, deadline=None)
@given(keys=st.lists(st.integers(1, 5000), min_size=1, max_size=120).map(lambda g: np.cumsum(g).astype(np.int64)))
def test_shortest_path_over_bounds(keys):
    """Against every sequence of bounds over units of 30 keys."""
    from itertools import product

    unit, menu = 30, bl.prior_menu()
    units = -(-len(keys) // unit)
    per = {}
    for e in menu:
        starts = np.array([r[0] for r in optimal(keys, 0, e)])
        per[e] = [int((starts // unit == u).sum()) * 136 + len(keys[u * unit : (u + 1) * unit]) * (e.bit_length() + 1 if e else 0) for u in range(units)]
    total = lambda p: sum(per[e][u] + (176 if u == 0 or p[u - 1] != e else 0) for u, e in enumerate(p))
    got = bl.prior_segments(keys, unit)
    path = [e for a, z, e in got for _ in range(-(-z // unit) - a // unit)]
    assert got[0][0] == 0 and got[-1][1] == len(keys) and all(x[1] == y[0] for x, y in zip(got, got[1:]))
    if units <= 3:
        assert total(path) == min(total(p) for p in product(menu, repeat=units))


def test_bounds_that_no_path_takes_are_not_fitted(monkeypatch):
    """The fits of a list and of its blocks take less than four times its keys, not a time each of seven bounds."""
    taken = []
    monkeypatch.setattr(bl, "optimal", lambda keys, *rest: taken.append(len(keys)) or optimal(keys, *rest))
    keys = np.cumsum(np.random.default_rng(2).geometric(0.25, 20_000))
    blocks, segments, bits = bl.prior_segments_size(keys, 0)
    assert sum(taken) < 4 * len(keys)
    # All seven bounds: one of them is best in every unit here.
    least = min((len(optimal(keys, 0, e)) * 136 + len(keys) * (e.bit_length() + 1 if e else 0) + 40, len(optimal(keys, 0, e))) for e in bl.prior_menu())
    assert (blocks, bits, segments) == (1, *least)


def test_parts_of_a_long_line_take_linear_time():
    """The keys of lines fitted are few times those of the list; before, they grew with its square."""
    rng = np.random.default_rng(4)
    keys = np.cumsum(np.concatenate([rng.geometric(0.2, 3000), np.full(60_000, 3), rng.geometric(0.01, 3000)]))
    taken, plain = [], bl._residual_range
    bl._residual_range = lambda y, *rest: taken.append(len(y)) or plain(y, *rest)
    try:
        parts = bl.regression_parts(keys)
    finally:
        bl._residual_range = plain
    assert sum(taken) < 40 * len(keys)
    assert parts[0][0] == 0 and parts[-1][1] == len(keys) and all(x[1] == y[0] for x, y in zip(parts, parts[1:]))
    assert any(b - a > 50_000 and width == 0 for a, b, *_, width in parts)
    for a, b, slope, icept, least, width in parts:
        r = keys[a:b] - np.floor(slope * np.arange(b - a) + icept).astype(np.int64) - least
        assert r.min() == 0 and int(r.max()).bit_length() == width


def test_width_of_fewest_bits():
    """Against all widths of each block."""
    rng = np.random.default_rng(3)
    gaps = np.where(rng.random(6400) < 0.1, rng.integers(1, 1 << 40, 6400), rng.geometric(0.01, 6400))
    b = bl.Blocks(gaps, np.full(50, 128))
    for own, bits in zip(gaps.reshape(50, 128), bl.sizes(bl.optpfor(b), 50).tolist()):
        over = [np.flatnonzero(bl.bit_length(own) > w) for w in range(int(own.max()).bit_length() + 1)]
        words = [int(bl._s16_words(*bl._exceptions(np.zeros(len(x), np.int64), x, own[x] >> w, 1), 1, True)[0]) for w, x in enumerate(over)]
        assert bits == min(14 + 128 * w + 32 * k for w, k in enumerate(words))


@settings(max_examples=40, deadline=None)
@given(st.lists(st.one_of(st.integers(0, 3), st.integers(0, 1 << 40)), max_size=700))
def test_size_of_patched_frames(values):
    v = np.array(values, np.int64)
    assert B.pfor_size(v) == B.pfor_encode(v)[1]


def sums(var, n=64):
    """Page sums of pages of n gaps of about the given variances."""
    rng = np.random.default_rng(1)
    g = [rng.integers(1, 2 + int(np.sqrt(12 * v)), n - 1) for v in var]
    return PageSums([n] * len(g), [n - 1] * len(g), [x.sum() for x in g], [(x * x).sum() for x in g], [None] + [10**6] * (len(g) - 1))


def total(p, cuts):
    return sum(float(p.cost(np.array([a]), np.array([b]))[0]) for a, b in zip(cuts[:-1], cuts[1:]))


def test_partitions_against_enumeration():
    p = sums([1, 1, 400, 400, 9, 9, 9, 2500])
    for m in (1, 2, 3, 4, 8):
        best = min(total(p, [0, *c, 8]) for k in range(m) for c in combinations(range(1, 8), k))
        assert abs(total(p, exact_cuts(p, m)) - best) < 1e-6
        assert total(p, greedy_cuts(p, m)) >= best - 1e-6
    costs = [total(p, greedy_cuts(p, m)) for m in range(1, 9)]
    assert all(a >= b - 1e-9 for a, b in zip(costs, costs[1:]))


def test_exact_partition_of_any_number_of_pages():
    p = sums([1, 400, 2500] * 1700)
    assert p.pages == 5100
    two = [total(p, [0, c, p.pages]) for c in range(1, p.pages)]
    assert exact_cuts(p, 2) == [0, 1 + int(np.argmin(two)), p.pages]
    cuts = exact_cuts(p, 5)
    assert cuts[0] == 0 and cuts[-1] == p.pages and len(cuts) == 6
    assert total(p, cuts) <= total(p, greedy_cuts(p, 5)) + 1e-6
    small = sums([1, 400, 2500] * 13)  # ends of several rounds
    best = min(total(small, [0, *c, 39]) for k in range(3) for c in combinations(range(1, 39), k))
    assert abs(total(small, exact_cuts(small, 3)) - best) < 1e-6


@pytest.mark.parametrize("seed", range(6))
def test_exact_totals_of_places_left_in(seed):
    """Against the program over all places, on lists of even, constant and odd parts."""
    rng = np.random.default_rng(seed)
    n = int(rng.choice([2, 40, 300, 700]))
    g = [rng.geometric([0.3, 1.0, 0.01, 0.9][i * 4 // n] if seed % 2 else rng.choice([0.2, 1.0, 0.01]), 16) for i in range(n)]
    p = PageSums([16] * n, [15] * n, [x[1:].sum() for x in g], [(x[1:] ** 2).sum() for x in g], [x[0] for x in g])
    for m in (1, 2, 3, 7, 32):
        for many in (4, 6000):
            assert abs(exact_total(p, m, many) - total(p, exact_cuts(p, m))) < 1e-6


def test_exact_total_of_many_pages_is_not_quadratic():
    rng = np.random.default_rng(5)
    n = 20_000
    g = np.concatenate([rng.geometric(v, (n // 4, 16)) for v in (0.4, 1.0, 0.05, 0.4)])
    p = PageSums([16] * n, [15] * n, g[:, 1:].sum(axis=1), (g[:, 1:] ** 2).sum(axis=1), g[:, 0])
    taken, cost = [], p.cost
    p.cost = lambda a, b: taken.append(np.broadcast(a, b).size) or cost(a, b)
    assert exact_total(p, 16) <= total(p, greedy_cuts(p, 16)) + 1e-6
    assert sum(taken) < n * n / 10  # n * n / 2 with all places


def test_window_merge():
    rng = np.random.default_rng(3)
    for _ in range(50):
        a, b = (np.unique(rng.integers(0, 300, rng.integers(0, 200))) for _ in range(2))
        assert window_merge(a, b).tolist() == np.intersect1d(a, b).tolist()
