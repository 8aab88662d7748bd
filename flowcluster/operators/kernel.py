"""Moving vertices one after the other, in one task's memory.

A task holds its arcs as sorted arrays, 12 bytes for each arc, with the start of each vertex's arcs, and the sums of the
modules that it knows. Costs are those of functions.objective.move_cost, with x * log2(x) taken of the integer sums: the terms that
dividing by the total weight would add cancel out. The logarithms of a module's own sums are kept until it changes. A vertex of
MANY arcs or more is judged with arrays, in which the modules' sums are kept too.
"""

from __future__ import annotations

from array import array
from collections.abc import Callable
from math import log2

import numpy as np

#: Costs from here on are no improvement; costs that differ by less count as equal, and the smaller module wins.
EPS = 1e-12
#: Arcs from which a vertex is judged with arrays.
MANY = 128


def h(x: int) -> float:
    return x * log2(x) if x > 0 else 0.0


def logs(x: np.ndarray) -> np.ndarray:
    """h of each element."""
    return np.where(x > 0, x * np.log2(np.maximum(x, 1)), 0.0)


def sorted_arcs(n: int, src: np.ndarray, dst: np.ndarray, w: np.ndarray) -> tuple[list[int], array, array]:
    """The start of each vertex's arcs, and the ends and weights of arcs in the order of their sources."""
    order = np.argsort(src, kind="stable")
    near, weight = array("i"), array("q")
    near.frombytes(dst[order].astype(np.int32).tobytes())
    weight.frombytes(w[order].astype(np.int64).tobytes())
    return np.searchsorted(src[order], np.arange(n + 1)).tolist(), near, weight


class Moves:
    """Vertices 0 to n - 1 with their arcs, modules (``at``) and module sums [flow, exit, members, own members, h(exit), h(exit + flow)].

    ``name`` has the vertices' ids. Own members are those that this task moves; modules with others too are at its border.
    """

    def __init__(self, name: np.ndarray, src: np.ndarray, dst: np.ndarray, w: np.ndarray, strength: np.ndarray, flow: np.ndarray, module: np.ndarray, own: np.ndarray, sums: dict[int, list[int]], total_exit: int, total: int, arcs: tuple[list[int], array, array] | None = None):
        """``arcs``: what sorted_arcs makes of src, dst and w, if that is there already; they are not read then."""
        self.starts, self.near, self.w = arcs or sorted_arcs(len(name), src, dst, w)
        self.name, self.s, self.f, self.at = name, strength.tolist(), flow.tolist(), module.tolist()
        self.total_exit, self.total = total_exit, total
        self.sums = {m: [f, e, n, 0, h(e), h(e + f)] for m, (f, e, n) in sums.items()}
        for m in module[own].tolist():
            if m in self.sums:
                self.sums[m][3] += 1
        self.ends, self.loads = np.frombuffer(self.near, np.int32), np.frombuffer(self.w, np.int64)
        self.modules, self.place = np.unique(module, return_inverse=True)
        self.known = np.array([m in self.sums for m in self.modules.tolist()], bool)
        none = [0, 0, 0, 0, 0.0, 0.0]
        rows = [self.sums.get(m, none) for m in self.modules.tolist()]
        self.flows, self.exits = (np.array([r[k] for r in rows], np.int64) for k in (0, 1))
        self.logs_exit, self.logs_both = (np.array([r[k] for r in rows], float) for k in (4, 5))
        self.index = dict(zip(self.modules.tolist(), range(len(rows)), strict=True))

    def weights(self, i: int) -> dict[int, int]:
        """Arc weight of a vertex to each module among its neighbours."""
        at, near, w, out = self.at, self.near, self.w, {}
        for j in range(self.starts[i], self.starts[i + 1]):
            m = at[near[j]]
            out[m] = out.get(m, 0) + w[j]
        return out

    def best(self, i: int, weights: dict[int, int], allowed: Callable[[int, int], bool] | None = None) -> tuple[int, float]:
        """The known neighbour module with the least cost below -EPS, and the cost; else the own module and 0."""
        a, s, f, sums = self.at[i], self.s[i], self.f[i], self.sums
        if a not in sums:
            return a, 0.0
        flow_a, exit_a, _, _, h_exit, h_both = sums[a]
        left = exit_a - s + 2 * weights.get(a, 0)
        rest = left + flow_a - f
        fixed = -2 * ((left * log2(left) if left > 0 else 0.0) - h_exit) + (rest * log2(rest) if rest > 0 else 0.0) - h_both - h(self.total_exit)
        base, total = self.total_exit + left - exit_a, self.total
        top, least = a, -EPS
        for m, w in weights.items():
            if m == a or m not in sums or (allowed is not None and not allowed(a, m)):
                continue
            flow_b, exit_b, _, _, h_exit, h_both = sums[m]
            right = exit_b + s - 2 * w
            more, both = right + flow_b + f, base + right - exit_b
            d = fixed - 2 * ((right * log2(right) if right > 0 else 0.0) - h_exit) + (more * log2(more) if more > 0 else 0.0) - h_both
            d = (d + both * log2(both) if both > 0 else d) / total
            if d < least - EPS or (d <= least + EPS and top != a and m < top):
                top, least = m, d
        return (top, least) if top != a else (a, 0.0)

    def among_many(self, i: int, allowed: Callable[[int, int], bool] | None = None) -> tuple[int, dict[int, int]]:
        """What best finds, with the weights to the vertex's own and the found module alone."""
        a, s, f = self.at[i], self.s[i], self.f[i]
        if a not in self.sums:
            return a, {}
        first, last = self.starts[i], self.starts[i + 1]
        near, load = self.place[self.ends[first:last]], self.loads[first:last]
        if (last - first) * 8 > len(self.modules):
            total = np.bincount(near, load)
            at = np.flatnonzero(total)
            w = total[at].astype(np.int64)
        else:
            order = np.argsort(near)
            near = near[order]
            cuts = np.concatenate([[0], np.flatnonzero(near[1:] != near[:-1]) + 1])
            at, w = near[cuts], np.add.reduceat(load[order], cuts)
        own = self.index[a]
        k = int(np.searchsorted(at, own))
        w_own = int(w[k]) if k < len(at) and at[k] == own else 0
        other = self.known[at] & (at != own)
        at, w = at[other], w[other]
        flow_a, exit_a, _, _, h_exit, h_both = self.sums[a]
        left = exit_a - s + 2 * w_own
        rest = left + flow_a - f
        fixed = -2 * (h(left) - h_exit) + h(rest) - h_both - h(self.total_exit)
        exits = self.exits[at]
        right = exits + s - 2 * w
        d = fixed - 2 * (logs(right) - self.logs_exit[at]) + logs(right + self.flows[at] + f) - self.logs_both[at]
        d = (d + logs(self.total_exit + left - exit_a + right - exits)) / self.total
        good = np.flatnonzero(d < -EPS)
        top, least = a, 0.0
        for j in good[np.argsort(d[good], kind="stable")].tolist() if allowed is not None else good[d[good] <= d[good].min() + EPS].tolist() if len(good) else ():
            m = int(self.modules[at[j]])
            if top != a and d[j] > least + EPS:
                break
            if allowed is not None and not allowed(a, m):
                continue
            if top == a:
                top, least, w_to = m, d[j], int(w[j])
            elif m < top:
                top, w_to = m, int(w[j])
        return (top, {a: w_own, top: w_to}) if top != a else (a, {a: w_own})

    def move(self, i: int, to: int, weights: dict[int, int]) -> None:
        s, f = self.s[i], self.f[i]
        x, y = self.sums[self.at[i]], self.sums[to]
        dx, dy = 2 * weights.get(self.at[i], 0) - s, s - 2 * weights.get(to, 0)
        self.total_exit += dx + dy
        for z, df, de, dn in ((x, -f, dx, -1), (y, f, dy, 1)):
            z[0] += df
            z[1] += de
            z[2] += dn
            z[3] += dn
            z[4], z[5] = h(z[1]), h(z[0] + z[1])
        for m, z in ((self.index[self.at[i]], x), (self.index[to], y)):
            self.flows[m], self.exits[m], _, _, self.logs_exit[m], self.logs_both[m] = z
        self.at[i], self.place[i] = to, m

    def sweep(self, order: list[int], waiting: bytearray, allowed: Callable[[int, int], bool] | None = None) -> int:
        """Visit the waiting vertices in order; those next to one that moves wait for the next visit. Number of moves."""
        moved, starts, waits = 0, self.starts, np.frombuffer(waiting, np.uint8)
        for i in order:
            if not waiting[i]:
                continue
            waiting[i] = 0
            many = starts[i + 1] - starts[i] >= MANY
            if many:
                to, weights = self.among_many(i, allowed)
            else:
                weights = self.weights(i)
                to, _ = self.best(i, weights, allowed)
            if to != self.at[i]:
                self.move(i, to, weights)
                moved += 1
                if many:
                    waits[self.ends[starts[i] : starts[i + 1]]] = 1
                else:
                    for j in range(starts[i], starts[i + 1]):
                        waiting[self.near[j]] = 1
        return moved

    def settle(self, order: list[int], allowed: Callable[[int, int], bool] | None = None, most: int = 50, after: Callable[[int, int], None] | None = None) -> None:
        """Sweep until a sweep over all vertices moves none, ``most`` times at last. Sweeps between visit only what waits."""
        n, full = len(self.at), True
        waiting = bytearray(b"\1") * n
        for k in range(most):
            moved = self.sweep(order, waiting, allowed)
            if after is not None:
                after(k, moved)
            if moved:
                full = False
            elif full:
                break
            else:
                waiting, full = bytearray(b"\1") * n, True

    def length(self, entropy: float) -> float:
        """The description length, if the sums are those of all modules."""
        full, t = [z for z in self.sums.values() if z[2]], self.total
        p = lambda x: x / t * log2(x / t) if x > 0 else 0.0
        return p(self.total_exit) - 2 * sum(p(z[1]) for z in full) + sum(p(z[0] + z[1]) for z in full) + entropy
