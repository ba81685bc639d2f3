import math

import pytest
from hypothesis import given
from hypothesis import strategies as st

from anchorann.params import (
    Params,
    auto_width_anchored,
    auto_width_static,
    base_size,
    base_sizes,
    collision_anchored,
    collision_share,
    collision_static,
    forest_size,
    gap,
    scan_pages,
    sensitivity,
    threshold,
)

SIZES = [60_000, 1_000_000, 181_093, 31_159]


def test_published_numbers_of_lines():
    assert [Params.anchored(n, 2.0).m for n in SIZES] == [65, 83, 72, 61]
    assert [Params.anchored(n, 2.0).l for n in SIZES] == [48, 63, 54, 45]
    assert [Params.static(n, 2, w=2.184).m for n in SIZES] == [115, 147, 128, 107]
    assert [Params.static(n, 2, w=2.184).l for n in SIZES] == [66, 86, 74, 62]


def test_published_trees_and_scan_pages():
    sets = [(60_000, 50, 4096), (1_000_000, 128, 4096), (181_093, 512, 8192), (31_159, 5408, 65536)]
    assert [forest_size(*s) for s in sets] == [55, 354, 213, 102]
    held = [(60_000, 50, 4096), (1_000_000, 128, 4096), (180_993, 512, 8192), (31_059, 5408, 65536)]
    assert [scan_pages(*s) for s in held] == [3000, 125000, 45249, 10353]


@pytest.mark.parametrize(("c", "w"), [(1.2, 2.1848), (1.5, 2.4163), (2, 2.7191), (2.5, 2.9541), (3, 3.1444)])
def test_width_in_closed_form(c, w):
    assert round(auto_width_anchored(c), 4) == w
    best = gap("anchored", c, auto_width_anchored(c))
    assert all(gap("anchored", c, x / 10) <= best + 1e-12 for x in range(5, 101))


def test_gaps_at_the_best_width():
    assert [round(gap("anchored", c, auto_width_anchored(c)), 4) for c in (1.5, 2, 2.5, 3)] == [0.1936, 0.3227, 0.4150, 0.4843]
    assert [round(gap("static", c, auto_width_static(c)), 4) for c in (1.5, 2, 2.5, 3)] == [0.1445, 0.2424, 0.3138, 0.3687]


def test_static_probability_is_its_integral():
    for w in (0.5, 1, 2.184, 4, 10):
        for s in (0.5, 1, 2, 3):
            assert abs(collision_static(s, w) - collision_static(s, w, "integral")) < 1e-6


@given(st.floats(0.1, 10), st.floats(0.1, 10), st.floats(0.5, 10))
def test_probabilities_fall_with_distance(a, b, w):
    a, b = sorted((a, b))
    assert collision_anchored(a, w) >= collision_anchored(b, w) >= 0
    assert collision_static(a, w) >= collision_static(b, w) - 1e-12
    assert collision_anchored(a, w) >= collision_static(a, w) - 1e-12


def test_balanced_share_needs_fewest_lines():
    _, p1, p2 = sensitivity("anchored", 2, auto_width_anchored(2))
    beta, delta = 100 / 60_000, 1 / math.e
    alpha, _ = collision_share(p1, p2, beta, delta)
    m = base_size(p1, p2, beta, delta)
    assert abs(base_sizes(p1, p2, beta, delta, alpha)[0] - m) <= 1
    assert all(base_size(p1, p2, beta, delta, p2 + (p1 - p2) * x / 50) >= m for x in range(1, 50))
    assert threshold(alpha, m) == Params.anchored(60_000, 2.0).l


def test_refusals_and_bounds():
    with pytest.raises(ValueError):
        Params.static(1000, 1.5)
    with pytest.raises(ValueError):
        Params.anchored(1000, 1.0)
    p = Params.anchored(60_000, 1.5)
    assert p.m == 180
    assert p.ratio_bound == 2.25
    assert abs(p.success_probability - (0.5 - 1 / math.e)) < 1e-12
    assert Params.anchored(60_000, 2.0).cap(10) == 109
    assert Params.static(60_000, 2).borrowed(p).m == 180
