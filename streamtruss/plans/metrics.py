"""Measures of runs: throughput, time of each slide, pruned shares, cost terms, sizes of state, agreement."""

from __future__ import annotations

import statistics
import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamtruss.operators import adjacency, bounds, layers, live
from streamtruss.operators.community import Monitor
from streamtruss.operators.triangles import raw_triples, supports
from streamtruss.plans.durable import cut


@dataclass
class Run:
    """What one method did over some slides. seconds is None for slides cut off by the time limit."""

    method: str
    arrivals: dict[int, int] = field(default_factory=dict)
    seconds: dict[int, float | None] = field(default_factory=dict)
    edges: dict[int, int] = field(default_factory=dict)
    snapshot: dict[int, int] = field(default_factory=dict)
    work: dict[int, dict[str, int]] = field(default_factory=dict)
    timed_out: bool = False

    @property
    def peel_input(self) -> dict[int, int]:
        return {i: w["peel_input"] for i, w in self.work.items() if "peel_input" in w}


def run(arrivals: DataFrame, tau: int, beta: int, kc: int, kf: int, lo: int, hi: int, method: str = "full", opts: tuple = (), limit_s: float | None = None, queries: list[tuple[int, int, int]] | None = None) -> Run:
    """Go from slide lo to hi; the first slide builds the state and isn't timed. Past limit_s the run counts as timed out.

    queries, where given, are concurrent (qid, kc, kf): work and communities are their sums, seconds those of the slide.
    """
    out, span = Run("+".join([method, *opts])), hi - lo + 1
    rows = live.segmented(arrivals, tau, beta, lo, hi, slides=span)
    if live.fits(rows):
        done = live.over_slides(rows, tau, beta, queries or [(0, kc, kf)], lo, hi, method, tuple(opts), slides=span, what="work", limit_s=limit_s)
        for r in done.orderBy("slide_id", "qid").collect():  # one row a slide and query
            i = r.slide_id
            if r.seconds == float("inf"):
                out.timed_out, out.seconds[i] = True, None
                continue
            out.edges[i], out.snapshot[i] = out.edges.get(i, 0) + r.community, r.snapshot
            if i > lo:
                out.seconds[i], out.arrivals[i] = r.seconds, r.arrivals
                before = out.work.get(i, {})
                out.work[i] = {c: r[c] + (before.get(c, 0) if c in ("touched", "peel_input", "moved", "community", "state_rows") else 0) for c in live.COUNTERS}
        return out
    m, began = Monitor(arrivals, tau, beta, kc, kf, method, opts), time.monotonic()
    for i in range(lo, hi + 1):
        if limit_s is not None and time.monotonic() - began > limit_s:
            out.timed_out, out.seconds[i] = True, None
            break
        t = time.monotonic()
        found = cut(m.step(i, count=True), "found")
        if i > lo:
            out.seconds[i] = time.monotonic() - t
            out.arrivals[i] = arrivals.where((F.col("t") > (i - 1) * beta) & (F.col("t") <= i * beta)).count()
            out.work[i] = m.work.get(i, {})
        out.edges[i], out.snapshot[i] = found.count(), m.edges.count()
    return out


def mean_throughput(arrivals: DataFrame, tau: int, beta: int, thresholds: list[tuple[int, int]], lo: int, hi: int, method: str = "full", opts: tuple = (), n: int = 100) -> float | None:
    """Mean arrivals a second over n queries, whose thresholds are taken in turn; one run for each distinct pair."""
    each = {k: throughput(run(arrivals, tau, beta, *k, lo, hi, method, opts)) for k in dict.fromkeys(thresholds)}
    got = [each[thresholds[i % len(thresholds)]] for i in range(n)]
    return None if any(x is None for x in got) else statistics.fmean(got)


def throughput(r: Run) -> float | None:
    """Arrivals a second of processing; None for a run that timed out (infinite time)."""
    if r.timed_out or not r.seconds:
        return None
    return sum(r.arrivals.values()) / sum(r.seconds.values())


def slide_times(r: Run) -> list[tuple[int, float]]:
    return [(i, s) for i, s in r.seconds.items() if s is not None]


def variation(r: Run) -> dict[str, float]:
    """Spread of the slides' times; spikes are slides over twice the median."""
    s = sorted(x for _, x in slide_times(r))
    if not s:
        return {}
    middle = statistics.median(s)
    return {"min": s[0], "median": middle, "p95": s[min(len(s) - 1, int(0.95 * len(s)))], "max": s[-1], "stdev": statistics.pstdev(s), "spikes": sum(x > 2 * middle for x in s)}


def speedup(a: Run, b: Run) -> float | None:
    x, y = throughput(a), throughput(b)
    return None if x is None or y is None else x / y


def crossover(runs: list[tuple[float, Run, Run]]) -> float | None:
    """Least stride share at which the first run of a pair is faster than the second; runs are (share, first, second)."""
    won = [share for share, a, b in runs if (speedup(a, b) or 0) > 1]
    return min(won) if won else None


def pruning(r: Run) -> dict[int, float]:
    """Share of each snapshot's edges that never entered the peel."""
    return {i: 1 - n / r.snapshot[i] for i, n in r.peel_input.items() if r.snapshot.get(i)}


def cost_terms(edges: DataFrame, kc: int, kf: int) -> dict[str, int]:
    """Terms of the published costs: m, undirected triangles, wedges after orientation, most support of an edge, rounds of the full peel."""
    o = adjacency.orient(adjacency.pairs(edges))
    wedges = o.groupBy("p").agg(F.count("*").alias("d")).agg(F.sum(F.col("d") * (F.col("d") - 1) / 2)).first()[0]
    rounds = layers.build(edges, kc, kf).agg(F.max("layer")).first()[0]
    top = supports(edges).agg(F.max(F.greatest("csup", "fsup"))).first()[0]
    return {"edges": edges.count(), "triangles": raw_triples(edges).count(), "wedges": int(wedges or 0), "max_support": int(top or 0), "rounds": int(rounds or 0)}


def changed_layers(old: DataFrame, new: DataFrame) -> int:
    """Edges whose layer a slide moved, those that came and went included."""
    return layer_changes(old, new).where("kind != 'stayed'").agg(F.coalesce(F.sum("edges"), F.lit(0))).first()[0]


def layer_changes(old: DataFrame, new: DataFrame) -> DataFrame:
    """(kind, edges): how many edges rose, sank, stayed, came and went between two tables of layers."""
    a, b = old.select("src", "dst", F.coalesce("layer", F.lit(2**62)).alias("a")), new.select("src", "dst", F.coalesce("layer", F.lit(2**62)).alias("b"))
    kind = F.when(F.col("a").isNull(), "came").when(F.col("b").isNull(), "went").when(F.col("b") > F.col("a"), "rose").when(F.col("b") < F.col("a"), "sank").otherwise("stayed")
    return a.join(b, ["src", "dst"], "full").groupBy(kind.alias("kind")).agg(F.count("*").alias("edges"))


def state_size(m: Monitor) -> dict[str, dict[str, int]]:
    """Rows, and bytes at 8 a column, of each table that a method carries to the next slide."""
    return {name: {"rows": (n := df.count()), "bytes": 8 * n * len(df.columns)} for name, df in m.tables().items()}


def dataset_stats(edges: DataFrame) -> dict:
    row, limits = adjacency.stats(edges).first(), bounds.kmax(edges).first()
    return row.asDict() | limits.asDict()


def agreement(a: DataFrame, b: DataFrame) -> float:
    """Jaccard similarity of two edge sets; 1.0 for equal ones, as all methods here are exact."""
    both, every = a.intersect(b).count(), a.union(b).distinct().count()
    return both / every if every else 1.0
