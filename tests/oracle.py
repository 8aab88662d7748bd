"""Plain Python versions of the objective, and the best partition by trying all."""

from __future__ import annotations

import math
from collections import defaultdict


def h(x: float) -> float:
    return x * math.log2(x) if x > 0 else 0.0


def codelength(links: list[tuple[int, int, int]], module: dict[int, int]) -> float:
    """The length as weighted entropies, straight from its meaning."""
    w = 2 * sum(x for *_, x in links)
    flow, leave, p = defaultdict(int), defaultdict(int), defaultdict(int)
    for a, b, x in links:
        for u, v in ((a, b), (b, a)):
            p[u] += x
            flow[module[u]] += x
            if module[u] != module[v]:
                leave[module[u]] += x
    q = sum(leave.values())
    index = -sum(x / q * math.log2(x / q) for x in leave.values()) * q / w if q else 0.0
    books = 0.0
    for m in flow:
        size = flow[m] + leave[m]
        parts = [leave[m] / size] + [p[u] / size for u in p if module[u] == m]
        books += size / w * -sum(h(x) for x in parts)
    return index + books


def partitions(items: list[int]):
    if not items:
        yield []
        return
    first, *rest = items
    for smaller in partitions(rest):
        for i, group in enumerate(smaller):
            yield [*smaller[:i], [first, *group], *smaller[i + 1 :]]
        yield [[first], *smaller]


def brute_force(links: list[tuple[int, int, int]]) -> tuple[float, list[list[int]]]:
    names = sorted({v for a, b, _ in links for v in (a, b)})
    return min((codelength(links, {v: g[0] for g in ps for v in g}), sorted(map(sorted, ps))) for ps in partitions(names))
