"""Region updates: after a slide, re-peel only the old truss without its expired edges and what entered edges can reach."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamtruss.operators.fixpoint import ENDGAME, largest_group
from streamtruss.operators.peel import check_thresholds, truss
from streamtruss.operators.triangles import around, edges_of, raw_triples, supports
from streamtruss.plans.durable import cut


def qualified(edges: DataFrame, kc: int, kf: int, triples: DataFrame | None = None) -> DataFrame:
    """Edges whose supports in the whole graph meet both thresholds."""
    return supports(edges, triples=triples).where((F.col("csup") >= kc) & (F.col("fsup") >= kf)).select("src", "dst")


def seeds(snapshot: DataFrame, entered: DataFrame, kc: int, kf: int) -> DataFrame:
    """Entered edges that meet both thresholds in the new graph."""
    return entered.select("src", "dst").join(qualified(snapshot, kc, kf), ["src", "dst"], "left_semi")


def closure(snapshot: DataFrame, start: DataFrame, kc: int, kf: int, mode: str = "truss", endgame: int | None = None, triples: DataFrame | None = None, good: DataFrame | None = None) -> DataFrame:
    """(src, dst): what the start edges reach over shared triangles through edges that meet both thresholds. Runs jobs when called.

    mode "truss" begins with the start edges that meet them; "layers" also with all triangle neighbours of all start
    edges, as even an edge that fails lifts its neighbours' layers. A caller that keeps the graph's triangles, or the edges
    that meet the thresholds, gives them (triples with their six columns, good): then only what lies around the frontier
    is looked at.
    """
    check_thresholds(kc, kf)
    if mode not in ("truss", "layers"):
        raise ValueError("mode is truss or layers")
    snapshot, keys = snapshot.select("src", "dst"), ["src", "dst"]
    endgame = ENDGAME if endgame is None else endgame
    if triples is None and endgame and largest_group(snapshot) <= endgame:
        return _in_one_task(snapshot, start, kc, kf, mode)
    triples = cut(raw_triples(snapshot), "triples") if triples is None else triples
    good = cut(qualified(snapshot, kc, kf, triples) if good is None else good, "good")
    begin = start.select(*keys).join(snapshot, keys, "left_semi")
    if mode == "layers":
        begin = begin.unionByName(edges_of(around(triples, begin))).distinct()
    frontier = cut(begin.join(good, keys, "left_semi").distinct(), "frontier")
    reached = [frontier]
    while n := frontier.count():
        near = edges_of(around(triples, frontier, rows=n)).join(good, keys, "left_semi")
        for some in reached:
            near = near.join(some, keys, "left_anti")
        frontier = cut(near, "frontier")
        reached.append(frontier)
        if len(reached) > 8:
            reached = [cut(_all(reached), "reached")]
    return _all(reached)


def _all(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _in_one_task(snapshot: DataFrame, start: DataFrame, kc: int, kf: int, mode: str) -> DataFrame:
    import numpy as np
    import pandas as pd

    from streamtruss.operators.kernel import Graph

    def run(g: pd.DataFrame) -> pd.DataFrame:
        graph = Graph(g["src"].to_numpy(), g["dst"].to_numpy())
        c, f = graph.supports()
        good = np.append((c >= kc) & (f >= kf), False)
        begin = np.append(g["new"].to_numpy(dtype=bool), False)

        def neighbours(of: np.ndarray) -> np.ndarray:
            out = np.zeros(graph.m + 1, dtype=bool)
            out[graph.triples[:, of[graph.triples].any(axis=0)].ravel()] = True
            out[graph.m] = False
            return out

        seen = (begin | neighbours(begin) if mode == "layers" else begin) & good
        while True:
            more = neighbours(seen) & good | seen
            if (more == seen).all():
                return g.loc[seen[:-1], ["src", "dst"]]
            seen = more

    marked = snapshot.join(start.select("src", "dst").distinct().withColumn("new", F.lit(True)), ["src", "dst"], "left").withColumn("new", F.coalesce("new", F.lit(False)))
    return marked.groupBy().applyInPandas(run, "src long, dst long")


def after_delete(old_truss: DataFrame, expired: DataFrame, kc: int, kf: int, endgame: int | None = None) -> DataFrame:
    """The old truss without its expired edges, peeled again; untouched if none of them was in it."""
    hit = old_truss.join(expired.select("src", "dst"), ["src", "dst"], "left_semi").limit(1).count()
    if not hit:
        return old_truss.select("src", "dst")
    return truss(old_truss.join(expired.select("src", "dst"), ["src", "dst"], "left_anti").select("src", "dst"), kc, kf, endgame=endgame)


def update(old_truss: DataFrame, snapshot: DataFrame, expired: DataFrame, entered: DataFrame, kc: int, kf: int, endgame: int | None = None, triples: DataFrame | None = None) -> DataFrame:
    """(src, dst) of the new snapshot's maximal truss, from the old one and what the slide changed. Runs jobs when called."""
    left = after_delete(old_truss, expired, kc, kf, endgame)
    if entered.isEmpty():
        return left
    region = closure(snapshot, entered, kc, kf, endgame=endgame, triples=triples)
    return left.unionByName(truss(region, kc, kf, endgame=endgame)).distinct()
