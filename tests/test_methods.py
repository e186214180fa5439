"""Taxonomies, losses, alignment and the clustering kernel against hand-made and naive references."""

import itertools
import math
import random
import time

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from seqshield.functions import taxonomy
from seqshield.functions.taxonomy import Taxonomy, units
from seqshield.model import PrivacyParams, SequenceSpec
from seqshield.operators import cluster
from seqshield.operators.align import Kernel, alignments, exhaustive_costs, positional_kept
from seqshield.operators.cluster import Block, Cluster
from seqshield.plans import workloads as W

YG = [W.YEAR.dense(), W.GEO.dense()]


def test_losses_of_single_values():
    unit = 64050
    assert units([W.GAP, W.QTY, W.GEO, W.YEAR]) == unit

    def lost(tax, leaf, level):
        return (tax.counts[leaf, level] - 1) * unit // tax.n_leaves

    assert lost(W.YEAR, 0, 1) == 9150 and lost(W.YEAR, 5, 1) == 18300 and lost(W.YEAR, 0, 2) == 54900
    assert lost(W.GEO, 3, 1) == 10248 and lost(W.GEO, 3, 2) == 61488
    assert lost(W.GAP, 0, 1) == 1050 and lost(W.GAP, 365, 1) == 175 and lost(W.GAP, 0, 4) == 63875
    assert [lost(W.QTY, 7, lv) for lv in (1, 2, 3)] == [5124, 30744, 62769]


def test_dense_nodes_meet_in_the_lowest_common_ancestor():
    for tax in (W.YEAR, W.GEO, W.QTY):
        d = tax.dense()
        for a, b in itertools.product(range(d.size), repeat=2):
            m = d.meet[a, b]
            assert m == d.meet[b, a] and d.meet[a, a] == a and d.leaves[m] >= max(d.leaves[a], d.leaves[b])
            assert d.meet[m, a] == m
        for a, b, c in ((1, 2, 3), (0, 5, 1), (4, 4, 2)):
            assert d.meet[d.meet[a, b], c] == d.meet[a, d.meet[b, c]]


def test_builders():
    edges = {"any": None, "x": "any", "y": "any", "a": "x", "b": "x", "c": "y"}
    t = Taxonomy.from_parent_edges("t", edges)
    assert t.n_leaves == 3 and sorted(t.labels) == ["a", "b", "c"] and t.counts[:, -1].tolist() == [3, 3, 3]
    z = Taxonomy.prefix("zip", ["56103", "56107", "56230"])
    assert z.counts[0].tolist() == [1, 2, 2, 3, 3, 3]
    assert Taxonomy.flat("f", "ba").height == 1
    with pytest.raises(ValueError):
        Taxonomy.prefix("z", ["1", "22"])


def test_every_postal_code_fits_without_a_table_over_pairs(monkeypatch):
    zips = Taxonomy.codes("zip", 0, 99999, 5)
    d = zips.dense()
    assert (d.size, zips.height) == (111111, 5) and not d.paired and d.chain.nbytes < 4 << 20
    a = np.array([56103, 56103, 56103, 7, 99999, d.join(np.array(56103), np.array(56107))])
    b = np.array([56103, 56107, 56230, 8, 0, 56199])
    got = d.join(a, b)
    assert d.leaves[got].tolist() == [1, 10, 1000, 10, 100000, 100] and [d.name(int(i)) for i in got] == ["56103", "5610*", "56***", "0000*", "*****", "561**"]
    with pytest.raises(ValueError):
        d.meet
    small = [W.YEAR.dense(), W.GEO.dense()]
    want = [(d.meet.copy(), d.size) for d in small]
    monkeypatch.setattr(taxonomy, "MOST_PAIRED", 0)
    for tax, (meet, size) in zip((W.YEAR, W.GEO), want):
        every = np.arange(size)
        assert (tax.dense().join(every[:, None], every[None, :]) == meet).all()


def test_alignment_over_a_large_taxonomy_equals_that_over_pairs(monkeypatch):
    xs = sequences(12, 6, 3)
    cost = lambda k: [k.align(a, 2, b, 3)[0] for a in xs for b in xs] + [v for a in xs for b in xs for v in k.costs(a, 2, b[None], np.array([len(b)]), np.array([3]))]
    paired = cost(Kernel([W.YEAR.dense(), W.GEO.dense()]))
    monkeypatch.setattr(taxonomy, "MOST_PAIRED", 0)
    assert cost(Kernel([W.YEAR.dense(), W.GEO.dense()])) == paired


def test_score_matrices_add_up_along_the_moves():
    for a, b in itertools.product(sequences(6, 5, 9), repeat=2):
        k = Kernel(YG)
        cost, move, score = k.detail(a, 2, b, 1)
        assert (sum(score) == cost).all() and cost[-1, -1] == k.align(a, 2, b, 1)[0]
        i, j, kept = len(a), len(b), []
        while i or j:
            m = move[i, j]
            i, j = i - (m != 2), j - (m != 1)
            if m == 0:
                kept.append((i, j))
        _, kx, ky = k.align(a, 2, b, 1)
        assert kept[::-1] == list(zip(kx, ky))


X = np.array([[1, 1], [3, 2]], np.int32)
Y = np.array([[3, 7]], np.int32)


def test_golden_alignment():
    assert Kernel(YG).align(X, 1, Y, 1)[0] == 374
    got, kx, ky = Kernel(YG).align(X, 3, Y, 1)
    assert got == 1066 and kx.tolist() == [1] and ky.tolist() == [0]
    assert Kernel(YG, "unit").align(X, 1, Y, 1)[0] == round(2.32 * 175)
    k = Kernel(YG)
    assert k.price(X, 1, Y, 1, np.array([1]), np.array([0])) == 374 and k.price(X, 1, Y, 1, np.array([0]), np.array([0])) == 954
    assert k.align(X, 1, X, 1)[0] == 0


def test_real_slice_at_three_and_four_quasi_identifiers():
    seqs = [[(0, 2, 0, 3), (104, 19, 6, 3), (0, 27, 11, 5)], [(0, 2, 11, 0), (124, 41, 4, 0), (0, 14, 16, 2), (0, 21, 4, 4)], [(0, 15, 21, 4), (0, 49, 18, 5)]]
    want = {2: [(406770, 686896), (249620, 625884), (440314, 1133916)], 3: [(734706, 1281280), (531090, 1250312), (706762, 1789788)], 4: [(988956, 1734880), (695790, 1634612), (962962, 2411988)]}
    for q, pairs in want.items():
        dense = [x.taxonomy.dense() for x in W.SHIP_QIS[:q]]
        k, scale = Kernel(dense), 64050 // units([d.tax for d in dense])
        for (i, j), (even, uneven) in zip(((0, 1), (0, 2), (1, 2)), pairs):
            x, y = (np.array(seqs[n], np.int32)[:, :q] for n in (i, j))
            assert k.align(x, 1, y, 1)[0] * scale == even and k.align(x, 3, y, 1)[0] * scale == uneven


def sequences(n, longest, seed):
    r = random.Random(seed)
    return [np.array([[r.randrange(7), r.randrange(25)] for _ in range(r.randint(1, longest))], np.int32) for _ in range(n)]


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6), st.integers(1, 4), st.integers(1, 4))
def test_batch_equals_table_and_never_exceeds_positional(seed, wx, wy):
    xs = sequences(6, 5, seed)
    k = Kernel(YG)
    y = np.zeros((5, 5, 2), np.int32)
    for i, s in enumerate(xs[1:]):
        y[i, : len(s)] = s
    got = k.costs(xs[0], wx, y, np.array([len(s) for s in xs[1:]]), np.full(5, wy))
    for i, s in enumerate(xs[1:]):
        cost, kx, ky = k.align(xs[0], wx, s, wy)
        assert cost == got[i] == k.align(s, wy, xs[0], wx)[0]
        px, py = positional_kept(3, len(xs[0]), 8, len(s), seed)
        assert cost <= k.price(xs[0], wx, s, wy, px, py)


def naive(seqs, highs, params):
    """The published loop over all pairs, everything computed anew each time."""
    k = Kernel(YG, params.suppress_cost, params.weighted_dp)
    live = [Cluster(i, s.copy(), np.array([i]), np.arange(len(s))[None], h[None].copy()) for i, (s, h) in enumerate(zip(seqs, highs))]
    done = []

    def plan(a, b):
        if params.method == "positional":
            kx, ky = positional_kept(a.cid, len(a.rep), b.cid, len(b.rep), params.seed)
            return k.price(a.rep, a.size, b.rep, b.size, kx, ky), kx, ky
        return k.align(a.rep, a.size, b.rep, b.size)

    while len(live) > 1:
        pairs = []
        for i, j in itertools.combinations(range(len(live)), 2):
            a, b = live[i], live[j]
            cost, kx, ky = plan(a, b)
            share = (a.high[:, kx].any(1).sum() + b.high[:, ky].any(1).sum()) / (a.size + b.size)
            pairs.append((cost - (a.units + b.units if params.linkage == "literal" else 0), a.cid, b.cid, i, j, share))
        best = min(pairs)
        if params.prefer_confident and params.c < 1:
            best = min([p for p in pairs if p[5] <= params.c + 1e-9], default=best)
        a, b = live[best[3]], live[best[4]]
        cost, kx, ky = plan(a, b)
        m = Cluster(a.cid, k.merge(a.rep[kx], b.rep[ky]), np.concatenate((a.sids, b.sids)), np.vstack((a.kept[:, kx], b.kept[:, ky])), np.vstack((a.high[:, kx], b.high[:, ky])), cost if params.linkage == "literal" else a.units + b.units + cost)
        live = [c for n, c in enumerate(live) if n not in (best[3], best[4])]
        (done if m.size >= params.k and m.n_high <= params.c * m.size + 1e-9 else live).append(m)
        live.sort(key=lambda c: c.cid)
    return sorted((sorted(c.sids.tolist()), c.units) for c in done), sorted(s for c in live for s in c.sids.tolist())


@pytest.mark.parametrize("change", [{}, {"linkage": "literal"}, {"suppress_cost": "unit"}, {"weighted_dp": False}, {"prefer_confident": False}, {"method": "positional"}, {"c": 0.15}])
@pytest.mark.parametrize("cleared", [4, 256])
def test_kernel_equals_the_naive_loop(change, cleared, monkeypatch):
    monkeypatch.setattr(cluster, "CLEARED", cleared)
    monkeypatch.setattr(cluster, "CHUNK", 7 if cleared == 4 else 2048)
    for seed in range(6):
        seqs = sequences(22, 4, seed)
        r = random.Random(seed + 100)
        highs = [np.array([r.random() < 0.3 for _ in s]) for s in seqs]
        params = PrivacyParams(**({"k": 3, "c": 0.5, "omega": frozenset({"x"})} | change))
        block = Block([Cluster(i, s, np.array([i]), np.arange(len(s))[None], h[None]) for i, (s, h) in enumerate(zip(seqs, highs))], Kernel(YG, params.suppress_cost, params.weighted_dp), params)
        block.run()
        got = sorted((sorted(c.sids.tolist()), c.units) for c in block.finished())
        rest = sorted(s for c in block.unfinished() for s in c.sids.tolist())
        assert (got, rest) == naive(seqs, highs, params)


def run_block(seqs, highs, params):
    b = Block([Cluster(i, np.array(s, np.int32).reshape(-1, 2), np.array([i]), np.arange(len(s))[None], np.array([h], bool).reshape(1, -1)) for i, (s, h) in enumerate(zip(seqs, highs))], Kernel(YG), params)
    b.run()
    return b


def test_suppressing_the_only_high_event_clears_the_sequence():
    b = run_block([X, Y], [[True, False], [False]], PrivacyParams(2, 0.4, frozenset({"h"})))
    assert len(b.finished()) == 1 and b.fallbacks == 0 and b.finished()[0].n_high == 0


def test_degenerate_inputs():
    p = PrivacyParams(2, 0.5, frozenset({"h"}))
    assert run_block([[(1, 1)], [(2, 2)], [(3, 3)]], [[True]] * 3, p).finished() == []
    assert run_block([[(1, 1)]], [[False]], p).finished() == []
    same = run_block([[(1, 1)]] * 4, [[True]] * 4, PrivacyParams(2, 1.0))
    assert len(same.finished()) == 2 and all(c.units == 0 for c in same.finished())
    long = run_block([[(1, 1)], [(1, 1), (2, 2), (3, 3), (4, 4), (5, 5)]], [[False], [False] * 5], PrivacyParams(2))
    assert long.finished()[0].rep.shape == (1, 2)
    for bad in ({"k": 1}, {"k": 2, "c": 0}, {"k": 2, "c": 1.1}, {"k": 2, "linkage": "?"}):
        with pytest.raises(ValueError):
            PrivacyParams(**bad)
    assert SequenceSpec("sid", ("pos",), W.SHIP_QIS[:2], "sens").person is None


def block_of(n, method, seed=1):
    dense, r = [q.taxonomy.dense() for q in W.SHIP_QIS[:3]], np.random.default_rng(seed)
    made = []
    for i in range(n):
        size = int(r.integers(3, 8))
        rep = np.stack([r.integers(0, d.tax.n_leaves, size) for d in dense], 1).astype(np.int32)
        made.append(Cluster(i * 7, rep, np.array([i]), np.arange(size)[None], (r.random(size) < 0.08).astype(np.int32)[None]))
    return Block(made, Kernel(dense), PrivacyParams(5, 0.7, frozenset({"x"}), method=method))


def test_positional_distances_equal_prices_with_and_without_held_events(monkeypatch):
    ends = []
    for most in (cluster.SHORT, 0):
        monkeypatch.setattr(cluster, "SHORT", most)
        b = block_of(120, "positional")
        for i in (0, 50, 119):
            others = np.array([j for j in range(120) if j != i])
            want = [b.kernel.price(x.rep, x.size, y.rep, y.size, *positional_kept(x.cid, len(x.rep), y.cid, len(y.rep), b.params.seed)) for x, y in ((b.live[i], b.live[j]) for j in others)]
            assert b.distances(i, others).tolist() == want
        b.run()
        ends.append([(c.cid, c.units, c.sids.tolist(), c.kept.tolist()) for c in b.finished() + b.unfinished()])
    assert ends[0] == ends[1]


def test_a_positional_block_takes_no_longer_than_an_aligned_one():
    def least(method):
        times = []
        for _ in range(3):
            b = block_of(800, method)
            began = time.perf_counter()
            b.run()
            times.append(time.perf_counter() - began)
        return min(times)

    assert least("positional") < 1.3 * least("aligned")


def test_exhaustive_costs_price_every_alignment_of_many_pairs():
    dense, r = [q.taxonomy.dense() for q in W.SHIP_QIS[:3]], np.random.default_rng(2)
    k = Kernel(dense)

    def walked(x, y):
        if not len(x) or not len(y):
            return int(k.drops(x).sum() + k.drops(y).sum())
        return min(walked(x[1:], y[1:]) + int(k.pairs(x[0], y[0], 1, 1)), walked(x[1:], y) + int(k.drops(x[0])), walked(x, y[1:]) + int(k.drops(y[0])))

    for l, t in ((0, 3), (1, 1), (2, 4), (4, 3)):
        assert len(alignments(l, t)) == math.comb(l + t, l) == len({tuple(row) for row in alignments(l, t).tolist()})
        x, y = (np.stack([r.integers(0, d.tax.n_leaves, (9, n)) for d in dense], 2) for n in (l, t))
        assert exhaustive_costs(k, x, y, chunk=4).tolist() == [walked(a, b) for a, b in zip(x, y)]
    # the old walk took tens of milliseconds a pair of five events each
    x, y = (np.stack([r.integers(0, d.tax.n_leaves, (2000, 5)) for d in dense], 2) for _ in range(2))
    began = time.perf_counter()
    assert exhaustive_costs(k, x, y).tolist() == [k.align(a, 1, b, 1)[0] for a, b in zip(x, y)]
    assert time.perf_counter() - began < 5
