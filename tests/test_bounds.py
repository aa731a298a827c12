from __future__ import annotations

import itertools
import math

from hypothesis import given
from hypothesis import strategies as st

from setsel.plans import bounds, metrics, planner


def test_sample_size_is_the_printed_five_million():
    assert bounds.sample_size(0.01, 0.01, 2) == 5_014_979
    assert bounds.rate_for(0.01, 0.01, 10**12) < 1e-5 and bounds.rate_for(0.01, 0.01, 1000) == 1.0


def test_orders_and_errors_fall_with_the_sample():
    assert bounds.sample_order(0.01, 0.01) > bounds.sample_order(0.02, 0.01)
    assert bounds.kmv_rel_error(2, 0.1) == math.inf
    assert bounds.kmv_rel_error(10_000, 0.05) < bounds.kmv_rel_error(100, 0.05)
    assert bounds.kmv_rel_error(1000, 0.05, "normal") < bounds.kmv_rel_error(1000, 0.05)


def test_ranges_shatter_two_points_but_not_three():
    ends = [i / 4 for i in range(-2, 8)]
    cuts = list(itertools.product(ends, ends))
    assert bounds.shattered([0.1, 0.6], cuts)
    assert not bounds.shattered([0.1, 0.6, 1.1], cuts)


@given(st.lists(st.floats(0, 1), min_size=1, max_size=30))
def test_a_sample_equal_to_the_whole_has_no_gap(scores):
    assert bounds.eps_of_sample(scores, scores) == 0


def test_interval_and_effective_size():
    lo, hi = bounds.interval(100, 1000, 0.01, 0.1)
    assert lo == 81 and math.isclose(hi, 121)
    assert metrics.effective_size(800, 16) == (100, 50)
    assert metrics.speed_up(10, 2) == 5


def test_plan_choice():
    assert planner.choose(10, 100_000).access == "index" and planner.choose(10, 100_000).join == "broadcast"
    far = planner.choose(5e7, 10**8)
    assert far.access == "scan" and far.join == "merge"


@given(st.dictionaries(st.integers(0, 20), st.tuples(st.floats(0, 1), st.floats(0, 1), st.floats(0, 1)), min_size=1, max_size=12))
def test_the_score_is_monotone(tokens):
    """A set whose weights are nowhere smaller scores no less, and more common tokens score no less."""
    score = lambda pick: sum(q * w for q, w in pick)
    assert score((q, max(a, b)) for q, a, b in tokens.values()) >= max(score((q, a) for q, a, _ in tokens.values()), score((q, b) for q, _, b in tokens.values()))
    some = list(tokens.values())[::2]
    assert score((q, a) for q, a, _ in tokens.values()) >= score((q, a) for q, a, _ in some)
