"""Worked examples and random brute force for the numpy kernels."""

import itertools

import numpy as np
import pytest

from probmatch.kernels import automaton, cdf, dp, perturb, sigdp, worlds

L = "ACGT"


def codes(p):
    return np.array([L.index(c) for c in p])


def dense(x):
    a = np.zeros((1, len(x), 4))
    for j, d in enumerate(x):
        for c, p in d.items():
            a[0, j, L.index(c)] = p
    return a


WORKED = [{"C": 1.0}] + [{"G": 0.1, "A": 0.4, "T": 0.5}] * 4


def test_prefix_distance_example():
    assert dp.table("GAP", "GGAPP")[-1].tolist() == [3, 2, 2, 2, 1, 2]
    assert dp.prefix_distance("GAP", "GGAPP") == (1, 4)


def test_cdf_example():
    lo, hi = cdf.bounds_table(codes("CAT"), dense(WORKED), 2, "independent")
    assert np.allclose(lo[0, 3, 4], [0, 0.42, 0.85]) and np.allclose(hi[0, 3, 4], [0, 0.42, 1.0])
    aut = automaton.build(tuple(codes("CAT")), 2, 4)
    assert np.allclose(automaton.prefix_distribution(aut, dense(WORKED), 3)[0, 4].cumsum()[:3], [0, 0.42, 0.97])


def test_perturbation_example():
    x = WORKED[:4]
    assert perturb.near_world("CAT", x)[0] == 1 and len(perturb.crucial("CAT", "CATT", x)) == 2
    assert perturb.lower("CAT", x, 2, "CATT") == pytest.approx(0.7)
    assert perturb.upper_of("CAT", "CTGA", x, 2) == pytest.approx(0.98)


@pytest.mark.parametrize(("p", "true"), [("AA", 0.5), ("GA", 1.0)])
def test_independent_rule_is_no_bound(p, true):
    x = dense([{"A": 0.5, "G": 0.5}])
    lo, hi = cdf.cdf_bounds(codes(p), x, 1, "conditioned")
    assert lo[0, 1] <= true <= hi[0, 1]
    lo, hi = cdf.cdf_bounds(codes(p), x, 1, "independent")
    assert not lo[0, 1] <= true <= hi[0, 1]


def test_at_least():
    assert perturb.at_least([0.3, 0.6], 0) == 1 and perturb.at_least([0.3, 0.6], 2) == pytest.approx(0.18)
    assert perturb.at_least([0.5] * 3, 4) == 0


def test_bounds_against_all_worlds():
    rng = np.random.default_rng(5)
    for q in range(120):
        m = int(rng.integers(2, 7))
        k = int(rng.integers(0, min(3, m)))
        p = "".join(rng.choice(list(L), m))
        x = []
        for j in range(m + k):
            if rng.random() < 0.4:
                a, b = rng.choice(list(L), 2, replace=False)
                x.append({a: 0.5, b: 0.5} if rng.random() < 0.5 else {a: 0.75, b: 0.25})
            else:
                x.append({(p[min(j, m - 1)] if rng.random() < 0.7 else rng.choice(list(L))): 1.0})
        true = np.zeros(len(x) + 1)
        for w in itertools.product(*[d.items() for d in x]):
            true += np.prod([v for _, v in w]) * (dp.table(p, "".join(c for c, _ in w))[-1] <= k)
        got = automaton.match_probability(automaton.build(tuple(codes(p)), k, 4), dense(x), k)[0]
        assert np.allclose(got, true)
        lo, hi = cdf.cdf_bounds(codes(p), dense(x), k)
        assert (lo[0] <= true + 1e-9).all() and (hi[0] >= true - 1e-9).all()
        for n in range(max(0, m - k), len(x) + 1):
            assert perturb.lower(p, x[:n], k) <= true[n] + 1e-9
            a, b = perturb.multi(p, x[:n], k, 3, (q, n))
            assert a <= true[n] + 1e-9 and b >= true[n] - 1e-9
        ends, key = np.arange(max(1, m - k), len(x) + 1), np.array([q], np.uint64)
        for t, second in ((1, False), (5, False), (5, True), (11, True)):
            lo, hi = perturb.bounds(codes(p), dense(x), k, ends, t, key, second=second)
            assert (lo[0] <= true[ends] + 1e-9).all() and (hi[0] >= true[ends] - 1e-9).all()
            single = [perturb.lower(p, x[:n], k) for n in ends]
            assert (lo[0] >= np.array(single) - 1e-9).all() or t == 1
        lo, hi, t = perturb.adaptive(codes(p), dense(x), k, ends, key)
        assert (lo[0] <= true[ends] + 1e-9).all() and (hi[0] >= true[ends] - 1e-9).all() and 2 <= t <= 32
        assert np.allclose(worlds.by_worlds(codes(p), k, dense(x))[1][0], true)
        share = worlds.sample_probability(codes(p), k, dense(x), key, 4000)[0]
        assert (np.abs(share - true) <= worlds.hoeffding(4000, 1e-6)).all()
        assert ((dp.closest(codes(p), dense(x) > 0)[0] <= k) == (true > 1e-12)).all()


def test_windows_without_a_near_world_are_left_out():
    rng, m, w, k = np.random.default_rng(4), 6, 8, 2
    p, dist = rng.integers(0, 4, m), np.zeros((200, w, 4))
    for row in dist.reshape(-1, 4):
        row[rng.choice(4, 2, replace=False)] = (0.75, 0.25) if rng.random() < 0.3 else (1.0, 0.0)
    near, lens = dp.closest(p, dist > 0), np.arange(m - k, w + 1)
    far = (near > k).all(axis=1)
    assert 0 < far.sum() < len(far)
    for rule in ("conditioned", "independent"):
        for got, full in zip(cdf.cdf_bounds(p, dist, k, rule), cdf.bounds_table(p, dist, k, rule), strict=True):
            assert np.array_equal(got, np.minimum(full[:, m, :, k], 1.0))
    lo, hi = perturb.bounds(p, dist, k, lens, 3, np.arange(200, dtype=np.uint64))
    assert (hi[near[:, lens] > k] == 0).all() and (lo[near[:, lens] > k] == 0).all()
    assert not perturb.bounds(p, dist[far], k, lens, 3, np.arange(far.sum(), dtype=np.uint64))[1].any()
    assert perturb.bounds(p, dist[:0], k, lens, 3, np.zeros(0, np.uint64))[1].shape == (0, len(lens))


def test_side_bound_never_exceeds_prefix_distance():
    rng = np.random.default_rng(1)
    for _ in range(200):
        p, x = rng.integers(1, 4, rng.integers(0, 9)), rng.integers(1, 4, 16)
        bound, state = sigdp.side_bound(p, x[None, :8], 3)
        more, _ = sigdp.side_bound(p, x[None, 8:], 3, state)
        full = dp.prefix_distance("".join(map(str, p)), "".join(map(str, x)))[0]
        assert bound[0] <= more[0] <= min(full, 4)
