"""One graph at a time, in one task: the end of a peel whose live edges are few, and small windows in bulk.

The same local rules as in fixpoint.py, as whole-array sweeps. Callers check the size of every group first.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from streamtruss.schema import ABSENT, FOREVER

#: Wedges that one step of the triangle listing looks at.
WEDGES = 1 << 17
#: Triangles of a block that is given on.
BLOCK = 1 << 20


def distinct(x: np.ndarray) -> np.ndarray:
    """Sorted distinct values."""
    x = np.sort(x)
    return x[np.diff(x, prepend=x[0] - 1) != 0] if len(x) else x


class Pairs:
    """The undirected pairs of a simple digraph, each from its end p of lower (degree, id) to q; lists their triangles.

    Edges are 0 to m - 1 as given; forward and backward have each pair's edges p -> q and q -> p, m where there is none.
    """

    def __init__(self, u: np.ndarray, v: np.ndarray, n: int):
        m, self.n = len(u), n
        both = np.minimum(u, v) * n + np.maximum(u, v)
        pairs = distinct(both)
        a, b = pairs // n, pairs % n
        degree = np.bincount(a, minlength=n) + np.bincount(b, minlength=n)
        rank = np.empty(n, dtype=np.int64)
        rank[np.lexsort((np.arange(n), degree))] = np.arange(n)
        p, q = np.where(rank[a] < rank[b], a, b), np.where(rank[a] < rank[b], b, a)
        order = np.lexsort((rank[q], p))
        self.p, self.q = p[order], q[order]
        place = np.empty(len(order), dtype=np.int64)
        place[order] = np.arange(len(order))
        self.of = place[np.searchsorted(pairs, both)]  # the pair of each edge
        self.forward, self.backward = (np.full(len(order), m, dtype=np.int32) for _ in range(2))
        ahead = u == self.p[self.of]
        self.forward[self.of[ahead]] = np.flatnonzero(ahead)
        self.backward[self.of[~ahead]] = np.flatnonzero(~ahead)

    def triangles(self) -> Iterator[np.ndarray]:
        """Blocks (3, k) of the pairs of each triangle x, y, z by (degree, id): x and y, x and z, y and z."""
        held, n = [], 0
        for some in self._closing():
            held.append(some)
            n += some.shape[1]
            if n >= BLOCK:
                yield np.concatenate(held, axis=1)
                held, n = [], 0
        if held:
            yield np.concatenate(held, axis=1)

    def _closing(self) -> Iterator[np.ndarray]:
        p, q, n = self.p, self.q, self.n
        codes = p * n + q
        by = np.argsort(codes)
        codes = codes[by]
        bits = max(10, int(8 * len(p)).bit_length())
        seen = np.zeros(1 << bits, dtype=bool)  # by hash: most wedges that don't close are told apart without a search

        def spot(code: np.ndarray) -> np.ndarray:
            return code.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(64 - bits)

        seen[spot(codes)] = True
        more = np.searchsorted(p, p, side="right") - np.arange(len(p)) - 1  # later neighbours of the same p
        upto = np.concatenate(([0], np.cumsum(more)))
        lo = 0
        while lo < len(p):  # wedges in blocks: only those that close are held
            hi = max(lo + 1, int(np.searchsorted(upto, upto[lo] + WEDGES, side="right")) - 1)
            k = more[lo:hi]
            i = np.repeat(np.arange(lo, hi), k)
            j = i + 1 + np.arange(len(i)) - np.repeat(np.cumsum(k) - k, k)
            want = q[i] * n + q[j]
            maybe = np.flatnonzero(seen[spot(want)])
            want = want[maybe]
            at = np.minimum(np.searchsorted(codes, want), len(codes) - 1)
            ok = codes[at] == want
            maybe = maybe[ok]
            yield np.stack((i[maybe], j[maybe], by[at[ok]]))
            lo = hi

    def edges(self, sides: np.ndarray) -> tuple[np.ndarray, ...]:
        """Of triangles x, y, z the edges xy, yx, xz, zx, yz, zy."""
        return tuple(way[side] for side in sides for way in (self.forward, self.backward))


def turns(xy, yx, xz, zx, yz, zy) -> tuple[tuple, ...]:
    """The six edges of triangles, each in turn as st with its witness w: (st, tw, ws, sw, wt)."""
    return (xy, yz, zx, xz, zy), (yx, xz, zy, yz, zx), (xz, zy, yx, xy, yz), (zx, xy, yz, zy, yx), (yz, zx, xy, yx, xz), (zy, yx, xz, zx, xy)


class Graph:
    """Witnesses of a simple digraph: rows of (edge, cycle pattern, three flow patterns) as indices of edges.

    Index m, one beyond the last edge, is the missing edge.
    """

    def __init__(self, src: np.ndarray, dst: np.ndarray):
        m = self.m = len(src)
        vertices, ends = np.unique(np.concatenate((src, dst)), return_inverse=True)
        n, u, v = max(1, len(vertices)), ends[:m].astype(np.int64), ends[m:].astype(np.int64)
        pairs = Pairs(u, v, n)
        sides = np.concatenate([np.zeros((3, 0), dtype=np.int64), *pairs.triangles()], axis=1)
        self.triples = np.stack(pairs.edges(sides))
        rows = [np.stack([e, tw, ws, sw, wt, sw, tw, ws, wt])[:, e < m] for e, tw, ws, sw, wt in turns(*self.triples)]
        self.rows = np.concatenate(rows, axis=1)
        self.rows = self.rows[:, np.argsort(self.rows[0], kind="stable")]
        self.count = np.bincount(self.rows[0], minlength=m)
        self.start = np.concatenate(([0], np.cumsum(self.count)))[:-1]

    def patterns(self, value: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """What the cycle and the best flow pattern of every row carry."""
        v = np.append(value, ABSENT)[self.rows]
        cycle = np.minimum(v[1], v[2])
        return cycle, np.maximum(np.maximum(np.minimum(v[3], v[4]), np.minimum(v[5], v[6])), np.minimum(v[7], v[8]))

    def least_flow(self, value: np.ndarray) -> np.ndarray:
        """What the least of the flow patterns that exist carries, ABSENT where none does."""
        v = np.append(value, ABSENT)[self.rows]
        each = np.stack([np.minimum(v[i], v[i + 1]) for i in (3, 5, 7)])
        low = np.where(each == ABSENT, FOREVER, each).min(axis=0)
        return np.where(low == FOREVER, ABSENT, low)

    def supports(self) -> tuple[np.ndarray, np.ndarray]:
        cycle, flow = self.patterns(np.ones(self.m, dtype=np.int64))
        return tuple(np.bincount(self.rows[0], weights=x > 0, minlength=self.m).astype(np.int64) for x in (cycle, flow))

    def truss(self, kc: int, kf: int, live: np.ndarray | None = None) -> np.ndarray:
        """Which edges the maximal truss has, by rounds of counting among the live ones."""
        live = np.ones(self.m, dtype=bool) if live is None else live
        while True:
            on = np.append(live, False)[self.rows[1:]]
            cycle, flow = on[0] & on[1], on[2] & on[3] | on[4] & on[5] | on[6] & on[7]
            c, f = (np.bincount(self.rows[0], weights=x, minlength=self.m) for x in (cycle, flow))
            new = live & (c >= kc) & (f >= kf)
            if (new == live).all():
                return live
            live = new

    def _down(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Values by edge, greatest first, and the number of each edge's values that aren't ABSENT."""
        order = np.lexsort((np.negative(x.astype(np.float64)), self.rows[0]))
        return x[order], np.bincount(self.rows[0], weights=x != ABSENT, minlength=self.m).astype(np.int64)

    def h_index(self, x: np.ndarray) -> np.ndarray:
        down, _ = self._down(x)
        rank = np.arange(len(down)) - self.start[self.rows[0]]
        return np.bincount(self.rows[0], weights=down > rank, minlength=self.m).astype(np.int64)

    def kth(self, x: np.ndarray, k: np.ndarray, missing: int) -> np.ndarray:
        down, present = self._down(x)
        at = np.minimum(self.start + np.maximum(k, 1) - 1, max(0, len(down) - 1))
        got = down[at] if len(down) else np.full(self.m, ABSENT)
        return np.where(k <= 0, FOREVER, np.where(present >= k, got, missing))

    def apply(self, rule: str, value: np.ndarray, kc: np.ndarray, kf: np.ndarray) -> np.ndarray:
        cycle, flow = self.patterns(value)
        if rule == "layers":
            new = np.minimum(self.kth(cycle, kc, 0), self.kth(flow, kf, 0))
            new = np.where(new >= FOREVER, FOREVER, new + 1)
        elif rule == "cycle":
            new = self.h_index(cycle)
        elif rule == "flow":
            new = self.h_index(flow)
        elif rule == "trussness":
            new = np.minimum(self.h_index(cycle), self.kth(flow, kf, -1))
        else:
            raise ValueError(f"no rule {rule}")
        return np.minimum(new, value)

    def fixpoint(self, rule: str, value: np.ndarray, kc: np.ndarray, kf: np.ndarray) -> np.ndarray:
        while True:
            new = self.apply(rule, value, kc, kf)
            if (new == value).all():
                return value
            value = new
