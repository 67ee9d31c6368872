import itertools
import math

import pytest

from topojoin.operators.costs import CostModel
from topojoin.plans.advisor import choose_variant, placement_warning, rows_moved


def test_worked_example():
    c = CostModel(1, 10, 5)
    assert c.serial(100, 50) == 5000
    assert c.dop(100, 64) == 10
    assert c.parallel(100, 50, 10) == 5500
    assert c.dop(100, 64, "latency_optimal", 50) == 3
    assert round(c.parallel(100, 50, 3)) == 3167
    assert c.parallel(100, 50, 3) == min(c.parallel(100, 50, k) for k in range(1, 65))


def test_tiny_other_side_is_rejected_by_the_two_sided_rule_only():
    c = CostModel(1, 10, 5)
    assert c.serial(1000, 2) == 2000 and round(c.parallel(1000, 2, 64)) == 5031
    assert c.is_hot(1000, 2, 64) and not c.is_hot(1000, 2, 64, "both")


@pytest.mark.parametrize("m,n,k", itertools.product((10, 100, 1000, 50_000), (1, 5, 100), (2, 8, 64)))
def test_thresholds_follow_from_the_benefit_test(m, n, k):
    c = CostModel(1, 10, 5)
    if m * c.cx <= n * k * c.cr:
        assert c.beneficial(m, n, k) == (m > c.min_m(k))
    else:
        assert c.beneficial(m, n, k) == (n > c.min_n(k))
    assert c.min_m(k, exact=False) < c.min_m(k) and c.min_n(k, exact=False) < c.min_n(k)


def test_printed_rule_oversteps_break_even():
    c = CostModel(1, 1, 1)
    assert c.dop(10, 100) == 10 and c.dop(10, 100, "break_even") == 8
    assert all(k * k / (k - 1) < 10 for k in (2, 8)) and 9 * 9 / 8 >= 10
    assert c.dop(3, 100, "break_even") == 0 and c.dop(4, 100, "break_even") == 0
    for x in range(5, 300):
        k = c.dop(x, 10**6, "break_even")
        assert k * k / (k - 1) < x <= (k + 1) ** 2 / k


def test_parallelism_is_clipped_and_grows():
    c = CostModel(1, 500, 250)
    dops = [c.dop(m, 16) for m in (0, 999, 1000, 5000, 10**6)]
    assert dops == [1, 1, 2, 10, 16]
    assert c.min_m(2) == 4 * 500 and c.min_m(2, exact=False) == 2 * 500 and c.min_m(1) == math.inf
    assert c.dop(5, 16, "full") == 16
    with pytest.raises(ValueError):
        c.dop(5, 16, "other")


def test_rows_moved_and_choice():
    assert rows_moved("pairwise", 1000, 10, 8)["output"] == 10_000
    f = rows_moved("f", 1000, 10, 8)
    assert f == {"moved": 1080, "input": 135, "output": 1250}
    assert rows_moved("grid", 1000, 400, 8, p=4, q=2) == {"moved": 3600, "input": 450, "output": 50_000}
    assert rows_moved("b", 1000, 10, 8, executors=5, share=0.25)["input"] == 260
    hot_left, hot_right = (0, "L", 4, 5000, 2, 5000, 2), (1, "R", 4, 5000, 2, 2, 5000)
    assert choose_variant("inner", [], 1).variant == "none"
    assert choose_variant("inner", None, 1).variant == "f"
    assert choose_variant("left", [hot_left], 1).variant == "b"
    assert choose_variant("left", [hot_right], 1, layout_reused=True).variant == "h"
    assert choose_variant("full", [hot_left], 1).variant == "f"
    assert placement_warning(["k"], ["k", "j"]) and not placement_warning(["a"], ["k"])
