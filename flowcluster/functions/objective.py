"""The two-level description length and the cost of a move, as column expressions.

All sums stay integers (weights, flows, exits); they become probabilities only inside these expressions,
so results don't depend on the order of rows. ``h(x)`` is x * log2(x), 0 at 0.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def xlogx(x: Column) -> Column:
    """x * log2(x), 0 where x is not positive."""
    return F.when(x > 0, x * F.log2(x)).otherwise(F.lit(0.0))


def h(x: float) -> float:
    return x * math.log2(x) if x > 0 else 0.0


def length(total_exit: Column, sum_exit: Column, sum_both: Column, node_entropy: Column | float) -> Column:
    """The length from its four parts: h of the total exit, sums of h(exit) and h(exit + flow) over modules, and the node entropy."""
    return xlogx(total_exit) - 2 * sum_exit + sum_both + node_entropy


def move_cost(s: Column, f: Column, w_old: Column, w_new: Column, exit_a: Column, flow_a: Column, exit_b: Column, flow_b: Column, total_exit: Column, total: Column) -> Column:
    """Change of the length if a vertex leaves module a for module b.

    ``s``: weight of the vertex's links to others; ``f``: its whole flow; ``w_old``, ``w_new``: its link weight to
    the rest of a and to b; ``total``: the graph's arc weight. All are integers.
    """
    p = lambda x: x / total.cast("double")
    left, right = exit_a - s + 2 * w_old, exit_b + s - 2 * w_new
    both = total_exit + (left - exit_a) + (right - exit_b)
    index = xlogx(p(both)) - xlogx(p(total_exit))
    exits = xlogx(p(left)) - xlogx(p(exit_a)) + xlogx(p(right)) - xlogx(p(exit_b))
    books = xlogx(p(left + flow_a - f)) - xlogx(p(exit_a + flow_a)) + xlogx(p(right + flow_b + f)) - xlogx(p(exit_b + flow_b))
    return index - 2 * exits + books


def move_cost_of(s: int, f: int, w_old: int, w_new: int, exit_a: int, flow_a: int, exit_b: int, flow_b: int, total_exit: int, total: int) -> float:
    """move_cost() for plain numbers."""
    left, right = exit_a - s + 2 * w_old, exit_b + s - 2 * w_new
    both = total_exit + (left - exit_a) + (right - exit_b)
    p = 1.0 / total
    return (
        h(both * p) - h(total_exit * p)
        - 2 * (h(left * p) - h(exit_a * p) + h(right * p) - h(exit_b * p))
        + h((left + flow_a - f) * p) - h((exit_a + flow_a) * p) + h((right + flow_b + f) * p) - h((exit_b + flow_b) * p)
    )


GUARDS = ("none", "boundary_min", "singleton_min", "tie_min")


def allowed(guard: str, old: Column, new: Column, single_old: Column, single_new: Column, boundary: Column) -> Column:
    """Whether the rule against bouncing lets a vertex go from module ``old`` to ``new``.

    ``boundary_min``: into a module with members elsewhere only towards the smaller label. ``singleton_min``:
    between two modules of one member only towards the smaller label. ``tie_min`` and ``none`` let all pass
    (ties always go to the smaller label).
    """
    if guard == "boundary_min":
        return ~boundary | (new < old)
    if guard == "singleton_min":
        return ~(single_old & single_new) | (new < old)
    if guard not in GUARDS:
        raise ValueError(f"unknown guard {guard!r}")
    return F.lit(True)


def order_key(v: Column, seed: int, level: int, sweep: int) -> Column:
    """A reproducible random order of vertices for a sweep."""
    return F.xxhash64(v, F.lit(seed), F.lit(level), F.lit(sweep))
