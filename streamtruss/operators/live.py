"""Windows kept up to date slide by slide in one task each: work follows what a slide changes, not what the window holds.

The window is adjacency sets; supports are intersections of them, and no triangle is stored. What enters or expires is met
with its common neighbours, and every method repairs its own state from there:

    full      peels the whole window again
    bounds, region, lifetime (any of them)  thin what is peeled: h-indexes, what entered edges reach, predicted supports
    layered   lowers layers from what expired, raises those that an entered edge can lift, lets them sink to the local rule
    index     does the same with the largest kc of each edge for every kf

Long spans are cut into segments of slides, each of which begins with the window before it, so that segments run side by
side. The caller checks that a segment's arrivals fit in a task; beyond that community.Monitor keeps the state in tables.
"""

from __future__ import annotations

import heapq
import time
from bisect import bisect_right
from collections import defaultdict

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamtruss.operators.kernel import Graph
from streamtruss.schema import FOREVER

#: Arrivals of a segment (its slides and the window before them) that one task holds; some 400 bytes each.
SEGMENT_ROWS = 1_000_000
#: What every slide reports beside its community.
COUNTERS = ("arrivals", "snapshot", "entered", "expired", "touched", "peel_input", "moved", "community", "state_rows")

Edge = tuple[int, int]


class Window:
    """The edges of (at - tau, at] as adjacency sets, from arrivals sorted by time."""

    def __init__(self, src: np.ndarray, dst: np.ndarray, t: np.ndarray, tau: int, beta: int):
        self.arrays = src, dst
        self.src, self.dst, self.times = src.tolist(), dst.tolist(), t.tolist()
        self.tau, self.beta = tau, beta
        self.out: defaultdict[int, set] = defaultdict(set)
        self.into: defaultdict[int, set] = defaultdict(set)
        self.near: defaultdict[int, set] = defaultdict(set)
        self.t: dict[Edge, int] = {}
        self.last: dict[Edge, int] = {}
        self.head = self.tail = 0

    def advance(self, at: int) -> tuple[int, dict[Edge, int], list[Edge]]:
        """(arrivals of the stride, edges that arrive with their newest times, edges that expire); changes nothing yet."""
        head, end = bisect_right(self.times, at), bisect_right(self.times, at - self.tau)
        fresh = {(self.src[i], self.dst[i]): self.times[i] for i in range(max(self.head, end), head)}
        old = {(self.src[i], self.dst[i]) for i in range(self.tail, end)}
        gone = [e for e in old if e not in fresh and self.t.get(e, at) <= at - self.tau]
        n, self.head, self.tail = head - self.head, head, end
        return n, fresh, gone

    def drop(self, edges: list[Edge]) -> None:
        for u, v in edges:
            del self.t[u, v], self.last[u, v]
            self.out[u].discard(v)
            self.into[v].discard(u)
            if u not in self.out[v]:
                self.near[u].discard(v)
                self.near[v].discard(u)

    def add(self, fresh: dict[Edge, int]) -> None:
        for (u, v), t in fresh.items():
            self.t[u, v] = t
            self.last[u, v] = -(-(t + self.tau) // self.beta) - 1
            self.out[u].add(v)
            self.into[v].add(u)
            self.near[u].add(v)
            self.near[v].add(u)

    def around(self, e: Edge) -> list[Edge]:
        """The edges between the ends of an edge and the neighbours that both share."""
        u, v = e
        ou, iu, ov, iv = self.out[u], self.into[u], self.out[v], self.into[v]
        found = []
        for w in self.near[u] & self.near[v]:
            if w in ou:
                found.append((u, w))
            if w in iu:
                found.append((w, u))
            if w in ov:
                found.append((v, w))
            if w in iv:
                found.append((w, v))
        return found

    def supports(self, e: Edge) -> tuple[int, int]:
        u, v = e
        ou, iu, ov, iv = self.out[u], self.into[u], self.out[v], self.into[v]
        return len(ov & iu), len((ou & iv) | (ou & ov) | (iu & iv))

    def values(self, e: Edge, of: dict[Edge, int]) -> tuple[list[int], list[int]]:
        """What the cycle witnesses of an edge carry, and the best flow patterns of its flow witnesses."""
        u, v = e
        ou, iu, ov, iv = self.out[u], self.into[u], self.out[v], self.into[v]
        flows = []
        for w in (ou & iv) | (ou & ov) | (iu & iv):
            best = -FOREVER
            if w in ou:
                if w in iv:
                    best = max(best, min(of[u, w], of[w, v]))
                if w in ov:
                    best = max(best, min(of[u, w], of[v, w]))
            if w in iu and w in iv:
                best = max(best, min(of[w, u], of[w, v]))
            flows.append(best)
        return [min(of[v, w], of[w, u]) for w in ov & iu], flows


def _kth(values: list[int], k: int, missing: int) -> int:
    if k <= 0:
        return FOREVER
    return sorted(values)[-k] if len(values) >= k else missing


def _h(values: list[int]) -> int:
    values.sort(reverse=True)
    return sum(x > i for i, x in enumerate(values))


def _peel(edges, kc: int, kf: int, bounds: bool) -> tuple[set, int]:
    """The truss among some edges, and how many of them the peel had to look at."""
    pairs = np.array(edges if isinstance(edges, (list, np.ndarray)) else list(edges), dtype=np.int64).reshape(-1, 2)
    graph = Graph(pairs[:, 0], pairs[:, 1])
    live = np.ones(graph.m, dtype=bool)
    if bounds and graph.m:
        c, f = graph.supports()
        cycle, flow = graph.patterns(c)[0], graph.patterns(f)[1]
        live = (graph.h_index(cycle) >= kc) & (graph.h_index(flow) >= kf)
    kept = graph.truss(kc, kf, live)
    return set(map(tuple, pairs[kept].tolist())), int(live.sum())


class Peeled:
    """Full peels, with any of the three ways to peel less."""

    def __init__(self, window: Window, kc: int, kf: int, opts: tuple = ()):
        self.w, self.kc, self.kf, self.opts = window, kc, kf, set(opts)
        self.truss: set[Edge] = set()
        self.hit = self.started = False
        self.until: dict[Edge, int] = {}
        self.good: set[Edge] = set()
        self.due: defaultdict[int, list[Edge]] = defaultdict(list)
        self.now: int | None = None
        self.touched = self.peel_input = self.moved = 0

    def begin(self, slide_id: int) -> None:
        before = slide_id - 1 if self.now is None else self.now
        self.now = slide_id
        self.touched = self.peel_input = 0
        for i in range(before, slide_id):  # predicted supports end by themselves
            self.good.difference_update(e for e in self.due.pop(i, ()) if self.until.get(e) == i)

    def expired(self, gone: list[Edge]) -> None:
        for e in gone:
            self.until.pop(e, None)
        if "region" in self.opts:
            kept = self.truss.difference(gone)
            self.hit, self.truss = len(kept) < len(self.truss), kept

    def entered(self, fresh: dict[Edge, int], new: list[Edge]) -> None:
        if "lifetime" in self.opts:
            self._predict(fresh)
        todo = self.good if "lifetime" in self.opts else None
        if "region" in self.opts and self.started:
            reached = self._reached(new)
            if self.truss <= reached:  # the peel of what is reached has it all
                self.truss = self._peeled(reached)
            else:
                self.truss = (self._peeled(self.truss) if self.hit else self.truss) | self._peeled(reached)
        elif todo is not None:
            self.truss = self._peeled(todo)
        else:
            src, dst = (a[self.w.tail : self.w.head] for a in self.w.arrays)
            self.truss = self._peeled(np.unique(np.stack((src, dst), axis=1), axis=0))
        self.started = True

    def _peeled(self, edges) -> set[Edge]:
        if not len(edges):
            return set()
        found, n = _peel(edges, self.kc, self.kf, "bounds" in self.opts)
        self.peel_input += n
        return found

    def _predict(self, fresh: dict[Edge, int]) -> None:
        """For every edge that a new arrival touches, the last slide at which it meets both thresholds if nothing more arrives."""
        w, last = self.w, self.w.last
        hit = set(fresh)
        for e in fresh:
            hit.update(w.around(e))
        self.touched += len(hit)
        for e in hit:
            cycles, flows = w.values(e, last)
            until = min(last[e], _kth(cycles, self.kc, -1), _kth(flows, self.kf, -1))
            self.until[e] = until
            if until >= self.now:
                self.good.add(e)
                self.due[until].append(e)
            else:
                self.good.discard(e)

    def _reached(self, new: list[Edge]) -> set[Edge]:
        """What entered edges reach over triangles through edges that meet both thresholds."""
        known: dict[Edge, bool] = {}

        def fit(e: Edge) -> bool:
            if "lifetime" in self.opts:
                return e in self.good
            if e not in known:
                c, f = self.w.supports(e)
                known[e] = c >= self.kc and f >= self.kf
                self.touched += 1
            return known[e]

        seen = {e for e in new if fit(e)}
        queue = list(seen)
        while queue:
            for f in self.w.around(queue.pop()):
                if f not in seen and fit(f):
                    seen.add(f)
                    queue.append(f)
        return seen

    def community(self) -> set[Edge]:
        return self.truss

    def state_rows(self) -> int:
        return len(self.until) + (len(self.truss) if "region" in self.opts else 0)


class _Sinking:
    """Values that sink to a local rule, the least first, so that an edge settles before those above it ask for it."""

    def __init__(self, window: Window):
        self.w = window
        self.touched = self.peel_input = self.moved = 0

    def begin(self, slide_id: int) -> None:
        self.touched = self.moved = 0

    def rule(self, e: Edge, of: dict[Edge, int], kf: int) -> int:
        raise NotImplementedError

    def sink(self, start, of: dict[Edge, int], kf: int) -> None:
        heap = []

        def look(e: Edge) -> None:
            self.touched += 1
            x = self.rule(e, of, kf)
            if x < of[e]:
                of[e] = x
                heapq.heappush(heap, (x, e))

        for e in start:
            look(e)
        while heap:
            x, e = heapq.heappop(heap)
            if of[e] == x:
                for f in self.w.around(e):
                    if of[f] > x:
                        look(f)


class Layered(_Sinking):
    """Layers: the round of a full peel that drops each edge, FOREVER for the survivors."""

    def __init__(self, window: Window, kc: int, kf: int):
        super().__init__(window)
        self.kc, self.kf, self.layer = kc, kf, {}

    def rule(self, e: Edge, of: dict[Edge, int], kf: int) -> int:
        cycles, flows = self.w.values(e, of)
        low = min(_kth(cycles, self.kc, 0), _kth(flows, kf, 0))
        return low if low >= FOREVER else low + 1

    def expired(self, gone: list[Edge], hurt: set[Edge]) -> None:
        for e in gone:
            del self.layer[e]
        old = {e: self.layer[e] for e in hurt}
        self.sink(hurt, self.layer, self.kf)
        self.moved += sum(self.layer[e] != x for e, x in old.items())

    def entered(self, fresh: dict[Edge, int], new: list[Edge]) -> None:
        """An edge can rise only with a neighbour that came from a lower layer and may now reach its own; survivors can't.

        Raised edges are first put among the survivors; then all sink to the rule.
        """
        if not self.layer:
            pairs = np.array(list(self.w.t), dtype=np.int64).reshape(-1, 2)
            g = Graph(pairs[:, 0], pairs[:, 1])
            n = np.zeros(g.m, dtype=np.int64)
            self.layer = dict(zip(self.w.t, g.fixpoint("layers", n + FOREVER, n + self.kc, n + self.kf).tolist(), strict=True))
            return
        old: dict[Edge, int] = {}
        queue = [(0, e) for e in new]  # by old layers: what may lift an edge is settled before it is looked at
        waiting = set(new)
        while queue:
            x, e = heapq.heappop(queue)
            if x:
                self.touched += 1
                if self.rule(e, self.layer, self.kf) <= x:
                    continue  # still fails in its old round, even if all that may rise does
                most = FOREVER
            else:
                c, f = self.w.supports(e)
                most = FOREVER if c >= self.kc and f >= self.kf else 1
            old[e], self.layer[e] = x, most
            for g in self.w.around(e):
                y = self.layer.get(g, 0)
                if x < y <= most and y < FOREVER and g not in waiting:
                    waiting.add(g)
                    heapq.heappush(queue, (y, g))
        self.touched += len(new)
        self.sink(list(old), self.layer, self.kf)
        self.moved += sum(self.layer[e] != x for e, x in old.items())

    def community(self) -> set[Edge]:
        return {e for e, x in self.layer.items() if x >= FOREVER}

    def state_rows(self) -> int:
        return len(self.layer)


class Index(_Sinking):
    """For every kf the largest kc whose truss has the edge, -1 outside the (0, kf)-truss."""

    def __init__(self, window: Window, kc: int, kf: int):
        super().__init__(window)
        self.kc, self.kf, self.levels = kc, kf, []

    def rule(self, e: Edge, of: dict[Edge, int], kf: int) -> int:
        cycles, flows = self.w.values(e, of)
        return min(_h([x for x in cycles if x > 0]), _kth(flows, kf, -1))

    def _build(self, kf: int) -> dict[Edge, int]:
        pairs = np.array(list(self.w.t), dtype=np.int64).reshape(-1, 2)
        g = Graph(pairs[:, 0], pairs[:, 1])
        n = np.zeros(g.m, dtype=np.int64)
        self.touched += g.m
        return dict(zip(self.w.t, g.fixpoint("trussness", g.supports()[0], n, n + kf).tolist(), strict=True))

    def expired(self, gone: list[Edge], hurt: set[Edge]) -> None:
        for kf, of in enumerate(self.levels):
            for e in gone:
                del of[e]
            self.sink(hurt, of, kf)

    def entered(self, fresh: dict[Edge, int], new: list[Edge]) -> None:
        for kf, of in enumerate(self.levels):
            old = dict.fromkeys(new, -1)
            queue = list(new)
            while queue:
                e = queue.pop()
                for g in self.w.around(e):
                    if g not in old and old[e] <= of[g]:
                        old[g] = of[g]
                        queue.append(g)
            for e in old:
                c, f = self.w.supports(e)
                of[e] = c if f >= kf else -1
            self.touched += len(old)
            self.sink(list(old), of, kf)
            self.moved += sum(of[e] != x for e, x in old.items())
        while self.levels and max(self.levels[-1].values(), default=-1) < 0:
            self.levels.pop()
        # a level above the highest one: its truss has edges of the highest one's only, with one flow witness more
        while self.w.t:
            kf = len(self.levels)
            if self.levels and sum(x >= 0 and self.w.supports(e)[1] >= kf for e, x in self.levels[-1].items()) <= 2:
                break
            of = self._build(kf)
            if max(of.values()) < 0:
                break
            self.levels.append(of)

    def community(self) -> set[Edge]:
        return {e for e, x in self.levels[self.kf].items() if x >= self.kc} if self.kf < len(self.levels) else set()

    def state_rows(self) -> int:
        return sum(map(len, self.levels))


def _method(window: Window, kc: int, kf: int, method: str, opts: tuple):
    return Peeled(window, kc, kf, opts) if method == "full" else (Layered if method == "layered" else Index)(window, kc, kf)


def walk(src: np.ndarray, dst: np.ndarray, t: np.ndarray, tau: int, beta: int, queries: list[tuple[int, int, int]], lo: int, hi: int, method: str, opts: tuple = (), limit_s: float | None = None):
    """For every slide from lo to hi and every (qid, kc, kf): slide, qid, community, counters, seconds of the slide.

    Arrivals are sorted by time. The graph is kept once for all queries; slide lo builds the state. Past limit_s the walk
    ends with a slide of infinite time.
    """
    start = time.perf_counter()
    window = Window(src, dst, t, tau, beta)
    window.head = window.tail = bisect_right(window.times, lo * beta - tau)
    states = [(qid, _method(window, kc, kf, method, opts)) for qid, kc, kf in queries]
    index = [s for _, s in states] if method != "index" else [states[0][1]] if states else []
    for slide in range(lo, hi + 1):
        began = time.perf_counter()
        if limit_s is not None and began - start > limit_s:
            yield slide, -1, set(), dict.fromkeys(COUNTERS, 0), float("inf")
            return
        n, fresh, gone = window.advance(slide * beta)
        for s in index:
            s.begin(slide)
        hurt: set[Edge] = set()
        if method in ("layered", "index"):
            for e in gone:
                hurt.update(window.around(e))
            hurt.difference_update(gone)
        window.drop(gone)
        for s in index:
            s.expired(gone, hurt) if method in ("layered", "index") else s.expired(gone)
        new = [e for e in fresh if e not in window.t]
        window.add(fresh)
        for s in index:
            s.entered(fresh, new)
        shared = time.perf_counter() - began
        for qid, s in states:
            if method == "index":
                s.levels, s.touched, s.moved = index[0].levels, index[0].touched, index[0].moved
            found = s.community()
            counts = dict(zip(COUNTERS, (n, len(window.t), len(new), len(gone), s.touched, s.peel_input, s.moved, len(found), s.state_rows()), strict=True))
            yield slide, qid, found, counts, shared


def segment_slides(tau: int, beta: int) -> int:
    """Slides to a segment: long enough that the window before it is a fifth of its work at most."""
    return max(16, 4 * -(-tau // beta))


def segmented(arrivals: DataFrame, tau: int, beta: int, lo: int, hi: int, by: tuple = (), slides: int | None = None) -> DataFrame:
    """Arrivals (by, src, dst, t) with the segments of slides that need them: their own slides' and the window before."""
    slides = slides or segment_slides(tau, beta)
    first = F.greatest(F.ceil(F.col("t") / F.lit(beta)).cast("long"), F.lit(lo))
    last = F.least((F.ceil((F.col("t") + tau) / F.lit(beta)) - 1).cast("long"), F.lit(hi))
    rows = arrivals.select(*by, "src", "dst", "t", first.alias("_first"), last.alias("_last")).where("_first <= _last")
    return rows.select(*by, "src", "dst", "t", F.explode(F.sequence(F.floor((F.col("_first") - lo) / slides), F.floor((F.col("_last") - lo) / slides))).alias("segment"))


def fits(rows: DataFrame, by: tuple = (), most: int = SEGMENT_ROWS) -> bool:
    """Whether every segment's arrivals fit in a task; a combining count, of which the driver sees the maximum."""
    return (rows.groupBy(*by, "segment").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0) <= most


def over_slides(rows: DataFrame, tau: int, beta: int, queries: list[tuple[int, int, int]], lo: int, hi: int, method: str, opts: tuple = (), by: tuple = (), slides: int | None = None, what: str = "community", limit_s: float | None = None) -> DataFrame:
    """(by, slide_id, qid, src, dst) of segmented arrivals, or, as "work", (by, slide_id, qid, seconds, counters)."""
    import pandas as pd

    slides = slides or segment_slides(tau, beta)
    keys = [f"{n} {rows.schema[n].dataType.simpleString()}" for n in by]
    counters = [f"{c} long" for c in COUNTERS]
    schema = ", ".join([*keys, "slide_id long", "qid long", *(["src long", "dst long"] if what == "community" else ["seconds double", *counters])])

    def run(key: tuple, g: pd.DataFrame) -> pd.DataFrame:
        g = g.sort_values("t", kind="stable")
        start = lo + int(key[-1]) * slides
        out = []
        for slide, qid, found, counts, seconds in walk(g["src"].to_numpy(), g["dst"].to_numpy(), g["t"].to_numpy(), tau, beta, queries, start, min(hi, start + slides - 1), method, opts, limit_s):
            if what == "community":
                if found:
                    pairs = np.array(list(found), dtype=np.int64)
                    out.append(pd.DataFrame({"slide_id": slide, "qid": qid, "src": pairs[:, 0], "dst": pairs[:, 1]}))
            else:
                out.append(pd.DataFrame({"slide_id": [slide], "qid": [qid], "seconds": [seconds], **{c: [n] for c, n in counts.items()}}))
        names = [c.split()[0] for c in schema.split(", ")]
        done = pd.concat(out) if out else pd.DataFrame({n: [] for n in names})
        for n, k in zip(by, key, strict=False):
            done[n] = k
        return done[names]

    return rows.groupBy(*by, "segment").applyInPandas(run, schema)
