"""The published experiments on the given tables: python -m streamtruss.plans.workloads E1 [sf_dir].

Every run gives a long table (experiment, setting, method, measure, value). Throughput depends on the machine; the
deterministic counters beside it (edges that enter a peel, rounds, changes of layers) do not.
"""

from __future__ import annotations

import sys
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from streamtruss.operators import community, peel, windowing
from streamtruss.plans import metrics
from streamtruss.plans.durable import cut
from streamtruss.sources import streams

#: Methods of the comparisons: the index baseline, the full peel, with all options, and layered.
METHODS = {"index": ("index", ()), "full": ("full", ()), "optimized": ("full", ("bounds", "region", "lifetime")), "layered": ("layered", ())}
ABLATION = {"none": (), "bounds": ("bounds",), "region": ("region",), "lifetime": ("lifetime",), "all": ("bounds", "region", "lifetime")}
#: Streams by density; sparse ones first.
STREAMS = ("relay", "handoff", "copurchase", "knn", "trade")
COUNTS = ("touched", "peel_input", "moved", "state_rows")


def ordinal(arrivals: DataFrame) -> DataFrame:
    """Arrivals of a graph without times, in the order of their hash clock; positions by ranges, no global sort in one task."""
    clocked = arrivals.select("src", "dst", F.col("t").alias("clock"))
    return windowing.with_ordinal(clocked, ["clock", "src", "dst"], [F.floor(F.col("clock") / F.lit(2**21))]).select("src", "dst", F.col("ord").alias("t"), "ord")


def stream(spark: SparkSession, sf: str, name: str) -> tuple[DataFrame, int]:
    """A stream by position, and its last position."""
    a = getattr(streams, name)(spark, sf)
    a = cut((ordinal(a) if name in ("copurchase", "knn") else a).select("src", "dst", "t"), name)
    return a, a.agg(F.max("t")).first()[0] or 0


def _rows(setting: str, name: str, r: metrics.Run) -> list[tuple]:
    out = [(setting, name, "edges_per_second", metrics.throughput(r)), (setting, name, "community_edges", float(sum(r.edges.values())))]
    for c in COUNTS:
        per = [w.get(c, 0) for w in r.work.values()]
        out.append((setting, name, c, sum(per) / max(1, len(per))))
    return out


def _compare(arrivals: DataFrame, top: int, tau: int, beta: int, kc: int, kf: int, steps: int, names: tuple, setting: str) -> list[tuple]:
    """The last steps slides of the stream by each method."""
    hi = top // beta
    lo = max(1, hi - steps)
    return [row for n in names for row in _rows(setting, n, metrics.run(arrivals, tau, beta, kc, kf, lo, hi, *METHODS[n]))]


def e0(spark, sf):
    """Statistics of the streams: vertices, edges, degree, largest thresholds with a pure truss in a window of a fifth."""
    rows = []
    for name in (*STREAMS, "pagelinks"):
        edges = getattr(streams, name)(spark, sf).select("src", "dst").distinct()
        s = metrics.adjacency.stats(edges).first().asDict()
        rows += [(name, "-", k, float(v)) for k, v in s.items() if v is not None]
        if name != "pagelinks":
            a, top = stream(spark, sf, name)
            limits = metrics.bounds.kmax(windowing.snapshot(a, top, max(1, top // 5))).first()
            rows += [(name, "-", k, float(limits[k])) for k in ("kc_max", "kf_max")]
    return rows


def e1(spark, sf, names=("index", "optimized", "layered"), on=("relay", "handoff"), shares=(10, 5, 2)):
    """Window size: throughput falls as it grows."""
    rows = []
    for s in on:
        a, top = stream(spark, sf, s)
        for share in shares:
            tau = max(1, top // share)
            rows += _compare(a, top, tau, max(1, tau // 10), 1, 1, 5, names, f"{s},tau={tau}")
    return rows


def e2(spark, sf, names=("optimized", "layered"), on=("relay", "handoff"), shares=(0.05, 0.1, 0.2, 0.35, 0.5, 0.8, 1.0)):
    """Stride: throughput rises with it; the share at which the optimized peel overtakes layers."""
    rows = []
    for s in on:
        a, top = stream(spark, sf, s)
        tau, pairs = max(1, top // 5), []
        for share in shares:
            beta = max(1, int(tau * share))
            hi = top // beta
            runs = {n: metrics.run(a, tau, beta, 1, 1, max(1, hi - 3), hi, *METHODS[n]) for n in names}
            pairs.append((share, *(runs[n] for n in names)))
            rows += [row for n, r in runs.items() for row in _rows(f"{s},stride={share}", n, r)]
        rows.append((s, names[0], "crossover_share", metrics.crossover(pairs)))
    return rows


def e3(spark, sf, names=("index", "full", "optimized", "layered")):
    """Thresholds, one fixed and one varied."""
    a, top = stream(spark, sf, "relay")
    settings = [(k, 1) for k in range(4)] + [(1, k) for k in (0, 2, 3, 4, 5, 6, 7, 8)]
    return [row for kc, kf in settings for row in _compare(a, top, top // 2, max(1, top // 20), kc, kf, 2, names, f"kc={kc},kf={kf}")]


def e4(spark, sf, names=("index", "optimized", "layered")):
    """Number of query vertices by every method, and one vertex that is in no community."""
    a, top = stream(spark, sf, "relay")
    tau, beta = top // 5, max(1, top // 20)
    hi = top // beta
    inside = [r.v for r in community.members(peel.truss(windowing.snapshot(a, hi * beta, tau), 1, 1).withColumn("slide_id", F.lit(0))).select("v").orderBy("v").limit(8).collect()]
    rows = []
    for n in names:
        method, opts = METHODS[n]
        r = metrics.run(a, tau, beta, 1, 1, hi - 2, hi, method, opts)
        found = cut(community.monitor(a, tau, beta, 1, 1, hi, hi, method=method, opts=opts), "found")
        for label, q in [*((f"vertices={j}", inside[:j]) for j in range(1, len(inside) + 1)), ("absent", [*inside, -1])]:
            t = time.monotonic()
            edges = found.count() if community.covers(found, q) else 0
            asked = time.monotonic() - t
            busy = sum(x for x in r.seconds.values() if x)
            rows += [(label, n, "community_edges", float(edges)), (label, n, "edges_per_second", sum(r.arrivals.values()) / (busy + asked * len(r.seconds)))]
    return rows


def e5(spark, sf, on=STREAMS):
    """Options: none, each alone, all; the edges that enter the peel."""
    rows = []
    for s in on:
        a, top = stream(spark, sf, s)
        beta = max(1, top // 20)
        for kc, kf in ((1, 1), (2, 1), (1, 3)):
            runs = {name: metrics.run(a, max(1, top // 5), beta, kc, kf, max(1, top // beta - 3), top // beta, "full", opts) for name, opts in ABLATION.items()}
            for name, r in runs.items():
                shares = metrics.pruning(r)
                rows += [*_rows(f"{s},kc={kc},kf={kf}", name, r), (f"{s},kc={kc},kf={kf}", name, "pruned_share", sum(shares.values()) / max(1, len(shares))), (f"{s},kc={kc},kf={kf}", name, "speedup", metrics.speedup(r, runs["none"]))]
    return rows


def grid(n: int) -> list[tuple[int, int, int]]:
    """n queries (qid, kc, kf), all thresholds distinct, small ones first."""
    pairs = sorted(((c, f) for c in range(16) for f in range(16)), key=lambda p: (max(p), p))
    return [(i, c, f) for i, (c, f) in enumerate(pairs[:n])]


def e6(spark, sf, names=("index", "optimized", "layered"), counts=(8, 16, 32, 64, 128)):
    """Concurrent queries by every method: one graph, one state a query (the index serves all)."""
    a, top = stream(spark, sf, "handoff")
    tau, beta = top // 10, max(1, top // 100)
    hi = top // beta
    return [row for k in counts for n in names for row in _rows(f"queries={k}", n, metrics.run(a, tau, beta, 0, 0, hi - 2, hi, *METHODS[n], queries=grid(k)))]


def e7(spark, sf, on=("knn", "copurchase"), shares=(8, 4, 2, 1), names=("index", "full", "layered")):
    """Undirected trusses over window sizes: both directions of every edge, kc = kf = k."""
    rows = []
    for s in on:
        a, top = stream(spark, sf, s)
        both = cut(a.unionByName(a.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "t")), "both")
        for share in shares:
            tau = max(1, top // share)
            for k in (1, 2):
                edges = community.ktruss_undirected(windowing.snapshot(a, top, tau), k).count()
                rows.append((f"{s},tau={tau},k={k}", "undirected", "truss_edges", float(edges)))
                rows += _compare(both, top, tau, max(1, tau // 10), k, k, 1, names, f"{s},tau={tau},k={k}")
    return rows


def e8(spark, sf, names=("index", "optimized", "layered"), on=("relay", "handoff")):
    """Time of every slide and its spread."""
    rows = []
    for s in on:
        a, top = stream(spark, sf, s)
        beta = max(1, top // 50)
        for n in names:
            r = metrics.run(a, max(1, top // 10), beta, 1, 1, 5, top // beta, *METHODS[n])
            rows += [(f"{s},slide={i}", n, "seconds", x) for i, x in metrics.slide_times(r)] + [(s, n, k, float(v)) for k, v in metrics.variation(r).items()]
    return rows


def e9(spark, sf, settings=((5, 1, 1), (3, 2, 1))):
    """Case study: members that join and leave from slide to slide, against the static community of the whole stream."""
    a, top = stream(spark, sf, "relay")
    beta, rows = (top + 1) // 20, []
    for share, kc, kf in settings:
        found = cut(community.monitor(a, (top + 1) // share, beta, kc, kf, 1, top // beta, method="layered"), "found")
        change = community.evolution(found).groupBy("slide_id", "change").count().collect()
        rows += [(f"kc={kc},kf={kf},slide={r.slide_id}", "layered", r.change, float(r["count"])) for r in change]
        static = community.search(a.select("src", "dst").distinct(), [1], kc, kf)
        rows.append((f"kc={kc},kf={kf}", "static", "community_edges", float(static.count())))
    return rows


def e10(spark, sf):
    """Flow trusses with their hubs and authorities, and rings of cycles."""
    t, top = stream(spark, sf, "trade")
    snap = windowing.snapshot(t, top, 600)
    roles = community.roles(peel.truss(snap, 0, 3)).groupBy("role").count().collect()
    return [("trade", "flow", r.role, float(r["count"])) for r in roles] + [("trade", "cycle", "ring_edges", float(peel.truss(snap, 3, 0).count()))]


def e11(spark, sf):
    """Two neighbouring windows searched on their own, and by updates: the same communities."""
    t, top = stream(spark, sf, "trade")
    hi, rows = top // 16, []
    for i in (hi - 1, hi):
        rows.append((f"slide={i}", "search", "community_edges", float(community.search(windowing.snapshot(t, i * 16, 160), [], 1, 1).count())))
    for n in METHODS:
        r = metrics.run(t, 160, 16, 1, 1, hi - 1, hi, *METHODS[n])
        rows += [(f"slide={i}", n, "community_edges", float(e)) for i, e in r.edges.items()]
    return rows


WORKLOADS = {f.__name__.upper(): f for f in (e0, e1, e2, e3, e4, e5, e6, e7, e8, e9, e10, e11)}


def run(name: str, spark: SparkSession, sf_dir: str, **how) -> DataFrame:
    rows = [(name, *row) for row in WORKLOADS[name](spark, sf_dir, **how)]
    return spark.createDataFrame(rows, "experiment string, setting string, method string, measure string, value double")


if __name__ == "__main__":
    session = SparkSession.builder.config("spark.sql.shuffle.partitions", "8").getOrCreate()
    run(sys.argv[1], session, sys.argv[2] if len(sys.argv) > 2 else "/root/testdata/sf0.01").show(2000, False)
