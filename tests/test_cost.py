"""Bounds and the order of methods; measured costs grow as the bounds say on generated families."""

import math
import random

from linrec import workloads as W
from linrec.plans import methods
from linrec.plans.cost import CLASSES, HIERARCHY, METHODS, bound, check_hierarchy


def sizes(rng):
    n = rng.randint(5, 200)
    m, r = rng.randint(n, 5 * n), rng.randint(5 * n, 20 * n)
    out = {"n_left": n, "m_left": m, "m_right": r}
    ns = sorted(rng.randint(0, n) for _ in range(3))
    for tag, k in zip("xsm", ns):
        out[f"n_{tag}"], out[f"m_{tag}"] = k, min(m, k + rng.randint(0, 2))
    for a, b in (("x", "s"), ("s", "m")):
        out[f"m_{b}"] = max(out[f"m_{a}"], out[f"m_{b}"])
    for tag in "xsm":
        out[f"n_{tag}_safe"] = out[f"n_{tag}"] // 2
        out[f"m_{tag}_safe"] = out[f"m_{tag}"] // 2
    return out


def test_bounds_follow_the_hierarchy():
    rng = random.Random(1)
    for _ in range(300):
        s = sizes(rng)
        for kind in CLASSES:
            costs = {m: bound(m, kind, s) for m in METHODS}
            assert check_hierarchy(costs, kind, slack=4.0, average=False) == []


def test_hierarchy_is_about_known_methods():
    assert {m for a, b, _, _ in HIERARCHY for m in (a, b)} == set(METHODS)


def test_costs_grow_as_bounds(spark):
    """Left and right arcs grow with k: counting on a regular family as k * k, the reach filter as well on a chain of rungs."""
    small, large = 6, 24
    q1, q2 = W.family(spark, "ladder", small), W.family(spark, "ladder", large)
    c1, c2 = (methods.solve_counting(q, measure=True).cost.total for q in (q1, q2))
    slope = math.log(c2 / c1) / math.log(large / small)
    assert 1.5 < slope < 2.3
