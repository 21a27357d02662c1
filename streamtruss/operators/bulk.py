"""Windows too large for adjacency sets, slide by slide in one task each as sorted arrays.

A slide finds the edges that lie in a triangle (wedges in blocks, no triangle is held), and the connected components of
these alone: no truss, layer or level with a threshold above 0 reaches beyond a component. Components that no entered or
expired edge touches keep what was found before; the others are peeled anew, a few at a time, so that the triangles held
are those of a few components. A component of very many triangles is peeled by listing them anew each round.

    full      counts witnesses round by round; region peels touched components alone, and bounds and lifetime first thin
              what is peeled by h-indexes and by supports
    layered   keeps the round in which each edge went
    index     keeps the largest kc of each edge for every kf that a query asks for; values above the largest kc asked for
              are not told apart, as no answer depends on them
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamtruss.operators import live
from streamtruss.operators.kernel import Pairs, distinct, turns
from streamtruss.schema import FOREVER

#: Arrivals of a segment that one task holds; some 100 bytes each.
BULK_ROWS = 4_000_000
#: Edges of small components that are peeled together.
PART_EDGES = 200_000
#: Triangles of a part that are held; beyond it they are listed anew each round. 24 bytes each.
PART_TRIANGLES = 2_000_000
#: Rows of a batch of results.
OUT_ROWS = 500_000
#: Tasks that segments are dealt over: many more than there are segments, so that few share one.
TASKS = 256


def components(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """The least vertex that each of n vertices reaches over the pairs (a, b)."""
    label = np.arange(n)
    while len(a):
        x, y = label[a], label[b]
        low = np.minimum(x, y)
        np.minimum.at(label, x, low)
        np.minimum.at(label, y, low)
        while not np.array_equal(up := label[label], label):
            label = up
        open_ = label[a] != label[b]
        a, b = a[open_], b[open_]
    return label


class Part:
    """Some components: the edges of sorted codes, peeled by rounds."""

    def __init__(self, code: np.ndarray, n: int, triangles: int):
        self.m = len(code)
        pairs = Pairs(code // n, code % n, n)
        self.blocks = lambda: map(pairs.edges, pairs.triangles())
        if triangles <= PART_TRIANGLES:
            held = list(self.blocks())
            self.blocks = lambda: held

    def witnesses(self, for_c: np.ndarray, for_f: np.ndarray, blocks) -> tuple[np.ndarray, np.ndarray]:
        """Cycle witnesses of each edge by edges of for_c alone, and flow witnesses by those of for_f."""
        on_c, on_f = np.append(for_c, False), np.append(for_f, False)
        c, f = np.zeros(self.m + 1, dtype=np.int64), np.zeros(self.m + 1, dtype=np.int64)
        for edges in blocks:
            ways = turns(*edges), turns(*(on_c[e] for e in edges)), turns(*(on_f[e] for e in edges))
            for (e, *_), (_, tw, ws, _, _), (_, fw, fs, sw, wt) in zip(*ways, strict=True):
                c += np.bincount(e[tw & ws], minlength=self.m + 1)
                f += np.bincount(e[sw & wt | sw & fw | fs & wt], minlength=self.m + 1)
        return c[:-1], f[:-1]

    def peel(self, kc: int, kf: int, alive: np.ndarray) -> np.ndarray:
        """The round in which each of the edges alive goes, FOREVER for those that stay; 0 for all others."""
        layer, alive, n = np.where(alive, FOREVER, 0), alive.copy(), 0
        blocks, before = self.blocks(), self.m
        while alive.any():
            n += 1
            if isinstance(blocks, list) and 2 * (left := int(alive.sum())) < before:  # triangles with a side gone witness nothing
                before, on = left, np.append(alive, False)
                blocks = [tuple(e[whole] for e in b) for b in blocks for whole in [(on[b[0]] | on[b[1]]) & (on[b[2]] | on[b[3]]) & (on[b[4]] | on[b[5]])]]
            c, f = self.witnesses(alive, alive, blocks if isinstance(blocks, list) else self.blocks())
            gone = alive & ((c < kc) | (f < kf))
            if not gone.any():
                break
            layer[gone] = n
            alive &= ~gone
        return layer

    def thinned(self, kc: int, kf: int, opts: set) -> np.ndarray:
        """Edges that a peel has to look at, by the options; an h-index reaches k where k witnesses come from supports of k or more."""
        alive = np.ones(self.m, dtype=bool)
        if opts & {"bounds", "lifetime"}:
            c, f = self.witnesses(alive, alive, self.blocks())
            alive = (c >= kc) & (f >= kf)
            if "bounds" in opts:
                hc, hf = self.witnesses(c >= kc, f >= kf, self.blocks())
                alive &= (hc >= kc) & (hf >= kf)
        return alive

    def level(self, kf: int, most: int) -> np.ndarray:
        """The largest kc up to most whose (kc, kf)-truss has each edge, -1 outside the (0, kf)-truss."""
        value, alive = np.full(self.m, -1), np.ones(self.m, dtype=bool)
        for kc in range(most + 1):
            alive = self.peel(kc, kf, alive) >= FOREVER
            if not alive.any():
                break
            value[alive] = kc
        return value


class State:
    """What the method keeps of the edges in triangles, by sorted codes; one column a query, or a level of the index."""

    def __init__(self, queries: list[tuple[int, int, int]], method: str, opts: tuple):
        self.method, self.opts = method, set(opts)
        self.columns = sorted({kf for _, _, kf in queries}) if method == "index" else sorted({(kc, kf) for _, kc, kf in queries})
        self.most = {kf: max(c for _, c, f in queries if f == kf) for _, _, kf in queries}
        self.code = np.zeros(0, dtype=np.int64)
        self.values = np.zeros((len(self.columns), 0), dtype=np.int64)

    def found(self, part: Part) -> np.ndarray:
        if self.method == "index":
            return np.stack([part.level(kf, self.most[kf]) for kf in self.columns])
        opts = self.opts if self.method == "full" else set()
        return np.stack([part.peel(kc, kf, part.thinned(kc, kf, opts)) for kc, kf in self.columns])

    def community(self, kc: int, kf: int) -> np.ndarray:
        if self.method == "index":
            return self.code[self.values[self.columns.index(kf)] >= kc]
        return self.code[self.values[self.columns.index((kc, kf))] >= FOREVER]


def _inside(code: np.ndarray, of: np.ndarray) -> np.ndarray:
    """Which codes are among sorted ones."""
    if not len(of):
        return np.zeros(len(code), dtype=bool)
    return of[np.minimum(np.searchsorted(of, code), len(of) - 1)] == code


def _advance(state: State, code: np.ndarray, before: np.ndarray, n: int, carry: bool) -> int:
    """Bring the state to the window's edges (code) from those of the slide before; the number of edges peeled."""
    pairs = Pairs(code // n, code % n, n)
    tied = np.zeros(len(pairs.p), dtype=bool)
    triangles = np.zeros(n, dtype=np.int64)
    for sides in pairs.triangles():
        tied[sides.ravel()] = True
        triangles += np.bincount(pairs.p[sides[0]], minlength=n)
    label = components(pairs.p[tied], pairs.q[tied], n)
    code = code[tied[pairs.of]]
    del pairs
    comp = label[code // n]
    keep = np.zeros(len(code), dtype=bool)
    if carry:  # an edge that came or went marks both its ends' components
        ends = np.concatenate((code[~_inside(code, before)], state.code[~_inside(state.code, code)]))
        dirty = np.zeros(n, dtype=bool)
        dirty[label[ends // n]] = dirty[label[ends % n]] = True
        keep = ~dirty[comp] & _inside(code, state.code)
    values = np.zeros((len(state.columns), len(code)), dtype=np.int64)
    values[:, keep] = state.values[:, np.searchsorted(state.code, code[keep])]
    todo = np.flatnonzero(~keep)
    order = todo[np.argsort(comp[todo], kind="stable")]
    triangles = np.bincount(label, weights=triangles, minlength=n)
    heads = np.flatnonzero(np.diff(comp[order], prepend=-1))
    sizes = np.diff(np.append(heads, len(order)))
    first = held = inside = 0
    for head, size, some in zip(heads.tolist(), sizes.tolist(), triangles[comp[order[heads]]].tolist(), strict=True):
        if held and (held + size > PART_EDGES or inside + some > PART_TRIANGLES):
            _peel(state, code, order[first:head], n, inside, values)
            first, held, inside = head, 0, 0
        held, inside = held + size, inside + some
    if held:
        _peel(state, code, order[first:], n, inside, values)
    state.code, state.values = code, values
    return len(todo)


def _peel(state: State, code: np.ndarray, at: np.ndarray, n: int, triangles: int, values: np.ndarray) -> None:
    at = np.sort(at)
    values[:, at] = state.found(Part(code[at], n, triangles))


def walk(src: np.ndarray, dst: np.ndarray, t: np.ndarray, tau: int, beta: int, queries: list[tuple[int, int, int]], lo: int, hi: int, method: str, opts: tuple = ()) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, int]]:
    """For every slide from lo to hi and every (qid, kc, kf): slide, qid, both ends of the community's edges, edges peeled.

    Arrivals are sorted by time.
    """
    vertices = distinct(np.concatenate((src, dst)))
    n = max(1, len(vertices))
    arrived = np.searchsorted(vertices, src) * n + np.searchsorted(vertices, dst)
    plain = [q for q in queries if not q[1] and not q[2]]  # thresholds of 0: the window itself
    state = State([q for q in queries if q[1] or q[2]], method, opts)
    carry = method != "full" or "region" in opts
    before = np.zeros(0, dtype=np.int64)
    for slide in range(lo, hi + 1):
        head, tail = np.searchsorted(t, slide * beta, side="right"), np.searchsorted(t, slide * beta - tau, side="right")
        code = distinct(arrived[tail:head])
        peeled = _advance(state, code, before, n, carry) if state.columns else 0
        before = code
        for q in queries:
            found = code if q in plain else state.community(*q[1:])
            yield slide, q[0], vertices[found // n], vertices[found % n], peeled


def segment_slides(tau: int, beta: int) -> list[int]:
    """Slides to a segment, by preference: as many as a window has strides, so that it is half of what a segment reads; else one."""
    return sorted({-(-tau // beta), 1}, reverse=True)


def over_slides(rows: DataFrame, tau: int, beta: int, queries: list[tuple[int, int, int]], lo: int, hi: int, method: str, opts: tuple, slides: int) -> DataFrame:
    """(slide_id, qid, src, dst) of segmented arrivals (segment, src, dst, t)."""

    def run(batches):
        for key, table in _groups(batches):
            start = lo + key * slides
            arrays = [table.column(c).to_numpy() for c in ("src", "dst", "t")]
            del table
            for slide, qid, u, v, _ in walk(*arrays, tau, beta, queries, start, min(hi, start + slides - 1), method, opts):
                for at in range(0, len(u), OUT_ROWS):
                    some = u[at : at + OUT_ROWS]
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), slide)), pa.array(np.full(len(some), qid)), pa.array(some), pa.array(v[at : at + OUT_ROWS])], names=["slide_id", "qid", "src", "dst"])

    dealt = rows.select("segment", *(F.col(c).cast("long").alias(c) for c in ("src", "dst", "t"))).repartition(TASKS, "segment").sortWithinPartitions("segment", "t")
    return dealt.mapInArrow(run, "slide_id long, qid long, src long, dst long")


def _groups(batches) -> Iterator[tuple[int, pa.Table]]:
    """Segments of a stream sorted by them, one at a time."""
    held: list[pa.RecordBatch] = []
    now = None
    for batch in batches:
        keys = batch.column(0).to_numpy()
        heads = np.flatnonzero(np.diff(keys, prepend=keys[0] - 1)) if len(keys) else []
        for lo, hi in zip(heads, [*heads[1:], len(keys)], strict=True):
            if held and keys[lo] != now:
                yield int(now), pa.Table.from_batches(held)
                held = []
            now = keys[lo]
            held.append(batch.slice(lo, hi - lo))
    if held:
        yield int(now), pa.Table.from_batches(held)


def segmented(arrivals: DataFrame, tau: int, beta: int, lo: int, hi: int) -> tuple[DataFrame, int] | None:
    """Arrivals in segments that fit in a task, and the slides to each; None if no segment does."""
    for slides in segment_slides(tau, beta):
        rows = live.segmented(arrivals, tau, beta, lo, hi, slides=slides)
        if live.fits(rows, most=BULK_ROWS):
            return rows, slides
    return None


def limit(src: np.ndarray, dst: np.ndarray, cycles: bool) -> int:
    """The largest threshold whose truss by cycle witnesses alone (else by flow witnesses alone) of a simple digraph is not empty.

    By halving: a threshold peels the edges whose supports reach it, among those that the largest one found so far left.
    """
    vertices = distinct(np.concatenate((src, dst)))
    n = max(1, len(vertices))
    code = distinct(np.searchsorted(vertices, src) * n + np.searchsorted(vertices, dst))
    support = _supports(_held(code, n), cycles)
    low, high = 0, int(support.max(initial=0))
    while low < high:
        k = (low + high + 1) // 2
        left = _left(code[support >= k], n, k, cycles)
        if len(left):
            low, code, support = k, left, _supports(_held(left, n), cycles)
            high = min(high, int(support.max()))
        else:
            high = k - 1
    return low


def _held(code: np.ndarray, n: int) -> Part:
    """The edges with their triangles held, if these are few enough."""
    part, held, triangles = Part(code, n, PART_TRIANGLES + 1), [], 0
    for block in part.blocks():
        held.append(block)
        triangles += len(block[0])
        if triangles > PART_TRIANGLES:
            return part
    part.blocks = lambda: held
    return part


def _supports(part: Part, cycles: bool) -> np.ndarray:
    every, none = np.ones(part.m, dtype=bool), np.zeros(part.m, dtype=bool)
    c, f = part.witnesses(every if cycles else none, none if cycles else every, part.blocks())
    return c if cycles else f


def _left(code: np.ndarray, n: int, k: int, cycles: bool) -> np.ndarray:
    """Edges of the truss with k witnesses of one kind. Triangles that can't be held are listed anew among what is left."""
    while len(code):
        part = _held(code, n)
        if isinstance(part.blocks(), list):
            return code[part.peel(k if cycles else 0, 0 if cycles else k, np.ones(part.m, dtype=bool)) >= FOREVER]
        keep = _supports(part, cycles) >= k
        if keep.all():
            break
        code = code[keep]
    return code
