"""Local rules on the edges of digraphs, applied until nothing changes.

Every edge has a value; a rule derives a new one from what the edge's witnesses carry, and the lesser of new and
old stays. All rules are monotone, so that from any upper bound the values sink to the greatest fixpoint below it:

    layers     1 + the lesser of the kc-th largest cycle and the kf-th largest flow witness: the round of a full peel
               that drops the edge, FOREVER for the survivors
    cycle      h-index of the cycle witnesses; from the supports down to the largest kc of a pure cycle truss
    flow       the same of the flow witnesses
    trussness  the lesser of the h-index of cycle witnesses and the kf-th largest flow witness: for this kf the largest
               kc whose truss has the edge, -1 outside the (0, kf)-truss
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from streamtruss.functions.order_statistics import h_index, kth_largest
from streamtruss.operators.adjacency import pairs
from streamtruss.operators.triangles import FEW, SIX, around, edges_of, raw_triples, witness_values
from streamtruss.plans.durable import cut, forget
from streamtruss.schema import ABSENT, FOREVER

#: Edges of a graph up to which one task finishes it. So many edges have at most 1.9 million triangles (a graph of m edges
#: has fewer than 0.48 * m ** 1.5), whose witness rows take some 400 MB.
ENDGAME = 25_000
RULES = ("layers", "cycle", "flow", "trussness")


def largest_group(edges: DataFrame, by: tuple = ()) -> int:
    """Most edges of one graph; a combining count, of which the driver sees the maximum."""
    return edges.groupBy(*by).agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0


def _new_value(rule: str, cycles: Column, flows: Column) -> Column:
    if rule == "layers":
        low = F.least(kth_largest(cycles, F.col("kc")), kth_largest(flows, F.col("kf")))
        return F.when(low >= FOREVER, F.lit(FOREVER)).otherwise(low + 1)
    if rule == "trussness":
        return F.least(h_index(cycles), kth_largest(flows, F.col("kf"), -1))
    return h_index(cycles if rule == "cycle" else flows)


def with_six(triples: DataFrame, state: DataFrame, by: tuple = ()) -> DataFrame:
    """triples (by, x, y, z) with what their six edges carry in state (by, src, dst, val)."""
    p = pairs(state, by, "val")
    for a, b in ("xy", "xz", "yz"):
        low = F.col(a) < F.col(b)
        near = p.toDF(*by, "_lo", "_hi", "_f", "_b")
        keyed = triples.withColumns({"_lo": F.least(a, b), "_hi": F.greatest(a, b)})
        triples = keyed.join(near, [*by, "_lo", "_hi"], "left").withColumns({a + b: F.coalesce(F.when(low, F.col("_f")).otherwise(F.col("_b")), F.lit(ABSENT)), b + a: F.coalesce(F.when(low, F.col("_b")).otherwise(F.col("_f")), F.lit(ABSENT))})
        triples = triples.drop("_lo", "_hi", "_f", "_b")
    return triples


def in_one_task(edges: DataFrame, by: tuple, rule: str) -> DataFrame:
    """relax() with each graph in a task of its own."""
    import pandas as pd

    from streamtruss.operators.kernel import Graph

    def run(g: pd.DataFrame) -> pd.DataFrame:
        graph = Graph(g["src"].to_numpy(), g["dst"].to_numpy())
        return g.assign(val=graph.fixpoint(rule, g["val"].to_numpy(), g["kc"].to_numpy(), g["kf"].to_numpy()))

    return edges.groupBy(*by).applyInPandas(run, edges.schema)


def relax(edges: DataFrame, rule: str, by: tuple = (), endgame: int | None = None, max_rounds: int | None = None, triples: DataFrame | None = None, frontier: DataFrame | None = None) -> DataFrame:
    """(by, src, dst, kc, kf, val) with val at the greatest fixpoint below the given one. Runs jobs when called.

    Graphs of at most endgame edges each are finished in one task each; else rounds of joins and aggregates, one
    durable cut a round, until no value changes. A round looks only at edges that share a triangle with one that the round
    before changed; the first at those of frontier (by, src, dst) where given, then no one task is tried. triples
    (by, x, y, z, six) are the graph's triangles where known. max_rounds raises if that isn't enough.
    """
    if rule not in RULES:
        raise ValueError(f"no rule {rule}")
    keys = [*by, "src", "dst"]
    edges = edges.select(*keys, *[F.col(c).cast("long").alias(c) for c in ("kc", "kf", "val")])
    endgame = ENDGAME if endgame is None else endgame
    state = cut(edges, "state")
    if frontier is None and endgame and largest_group(state, by) <= endgame:
        return in_one_task(state, by, rule)
    own = triples is None
    triples = cut(raw_triples(state, by) if own else triples.select(*by, "x", "y", "z", *SIX), "triples")
    rounds, todo, n = 0, frontier, None
    none = F.array().cast("array<long>")
    while True:
        near = triples if todo is None else around(triples, todo, by, n)
        found = witness_values(with_six(near.select(*by, "x", "y", "z"), state, by), by)
        lists = [F.collect_list(F.when(F.col(c) > ABSENT, F.col(c))).alias(x) for c, x in (("cyc", "_c"), ("flow", "_f"))]
        asked = state if todo is None else state.join(todo.select(*keys), keys, "left_semi")
        joined = asked.join(found.groupBy(*keys).agg(*lists), keys, "left")
        value = F.least(F.col("val"), _new_value(rule, F.coalesce("_c", none), F.coalesce("_f", none)))
        sunk = cut(joined.withColumn("new", value).where("new < val").select(*keys, "kc", "kf", F.col("new").alias("val")), "sunk")
        n_sunk = sunk.count()
        rounds += 1
        if not n_sunk:
            forget(sunk, triples)
            return state
        if max_rounds and rounds >= max_rounds:
            raise RuntimeError(f"not at the fixpoint after {rounds} rounds")
        few = F.broadcast(sunk.select(*keys)) if n_sunk <= FEW else sunk.select(*keys)
        old = state
        state = cut(state.join(few, keys, "left_anti").unionByName(sunk), "state")
        if todo is not None and todo is not frontier:
            forget(todo)
        todo = cut(edges_of(around(triples, sunk, by, n_sunk), by), "frontier")
        n = todo.count()
        forget(old, sunk)
