import math

import pytest

from nnvote.functions import params as P

#: Printed values (fixed): base sizes by (c, n).
PRINTED_M = {
    (3, 10_000): 176, (3, 20_000): 188, (3, 40_000): 200, (3, 80_000): 211, (3, 160_000): 222, (3, 67_990): 208, (3, 60_000): 206, (3, 54_337): 205, (3, 181_043): 224,
    (2, 67_990): 390, (2, 60_000): 386, (2, 54_337): 383, (2, 181_043): 419,
}
#: Printed values (fixed): trees of the forest by (n, d, page bytes).
PRINTED_L = {
    (10_000, 100, 4096): 32, (10_000, 400, 8192): 45, (10_000, 800, 16384): 45, (10_000, 1000, 16384): 50, (10_000, 2000, 32768): 50, (20_000, 1000, 16384): 70, (40_000, 1000, 16384): 99,
    (80_000, 1000, 16384): 140, (160_000, 1000, 16384): 198, (67_990, 32, 4096): 47, (60_000, 50, 4096): 55, (54_337, 192, 4096): 101, (181_043, 512, 8192): 213,
}


def test_closed_form_is_the_integral():
    for w in (0.5, 1.0, 4.0):
        for s in (0.3, 1, 2, 3, 9, 50):
            assert P.collision_prob(s, w) == pytest.approx(P.collision_prob_quad(s, w), abs=1e-10)


def test_literal_values():
    for s, p in ((1, 0.368746), (2, 0.195417), (3, 0.131763), (4, 0.099219), (9, 0.044281)):
        assert P.collision_prob(s) == pytest.approx(p, abs=5e-7)
    for s, p in ((1, 0.8005), (2, 0.6095), (3, 0.4652)):
        assert P.collision_prob(s, 4) == pytest.approx(p, abs=5e-5)


def test_falls_with_distance_and_orders_the_triple():
    values = [P.collision_prob(s / 10) for s in range(1, 300)]
    assert all(a > b for a, b in zip(values, values[1:]))
    for c in (2, 3, 5):
        p = P.derive_params(10_000, c)
        assert p.p2 < p.alpha < p.p1


@pytest.mark.parametrize(("key", "m"), PRINTED_M.items())
def test_base_sizes(key, m):
    c, n = key
    assert abs(P.derive_params(n, c).m - m) <= 1


@pytest.mark.parametrize(("key", "trees"), PRINTED_L.items())
def test_forest_sizes(key, trees):
    assert P.forest_size(*key) == trees


def test_both_demands_on_m_meet():
    p = P.derive_params(60_000, 3)
    near = math.log(1 / p.delta) / (2 * (p.p1 - p.alpha) ** 2)
    far = math.log(2 / p.beta) / (2 * (p.alpha - p.p2) ** 2)
    assert near == pytest.approx(far) and p.m == math.ceil(near)


def test_m_moves_with_n_and_v_and_not_with_d():
    sizes = [P.derive_params(n, 3).m for n in (10_000, 20_000, 40_000, 10**6, 10**11)]
    assert sizes == sorted(sizes) and len(set(sizes)) == 5
    assert P.derive_params(10_000, 3, v=10).m > P.derive_params(10_000, 3, v=200).m
    assert P.derive_params(10_000, 2).m > P.derive_params(10_000, 3).m


def test_expected_votes_chain_and_ratios():
    for c in (2, 3):
        p = P.derive_params(60_000, c)
        chain = P.vote_chain(p)
        assert p.lookahead_exact <= chain[0] < chain[1] < chain[2] and p.strict_exact < chain[2]
        for i in range(1, 200):  # the two inequalities behind the lookahead threshold, for cr < s <= c^2 r
            s = c + (c * c - c) * i / 200
            assert P.collision_prob(s / c) / P.collision_prob(s / c**2) >= P.collision_prob(c) / P.collision_prob(1) - 1e-12
            assert P.collision_prob(s) / P.collision_prob(s / c**2) >= P.collision_prob(c * c) / P.collision_prob(1) - 1e-12
        share = P.collision_prob(c * c) / p.p1
        ideal = math.exp(-2 * (share * p.p1 - share * p.alpha) ** 2 * p.m)
        assert P.lookahead_error(p, c * c) == pytest.approx(ideal)
        assert P.lookahead_error(p, c) < P.lookahead_error(p, c * c)


def test_levels_and_refusals():
    assert P.max_level(1000, 64, 3) == 11 and P.max_level(1000, 64, 2) == 16 and P.max_level(1, 1, 2) == 0 and P.max_level(243, 1, 3) == 5
    for bad in (dict(n=100, c=3, v=100), dict(n=1000, c=1), dict(n=1000, c=2.5), dict(n=1000, c=2, delta=0.6)):
        with pytest.raises(ValueError):
            P.derive_params(**bad)


def test_static_sizes():
    assert P.static_sizes(2000, 2) == (16, 31) and P.static_sizes(2000, 3) == (10, 10) and P.static_sizes(60_000, 2) == (23, 141)
