"""Maximal (kc, kf)-trusses: every edge keeps at least kc cycle and kf flow witnesses inside the truss."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from streamtruss.operators.fixpoint import ENDGAME, in_one_task, largest_group, relax
from streamtruss.operators.triangles import FEW, SIX, around, edges_of, raw_triples, supports, witness_values
from streamtruss.plans.durable import cut, forget
from streamtruss.schema import ABSENT, FOREVER


def check_thresholds(kc: int, kf: int) -> None:
    if kc < 0 or kf < 0:
        raise ValueError("kc and kf must not be negative")


def core(edges: DataFrame, least_degree: int, by: tuple = (), passes: int = 2) -> DataFrame:
    """Edges both of whose ends keep least_degree neighbours, after some passes; never drops an edge of a truss.

    An edge with k witnesses has ends with k + 1 neighbours, so that this thins a graph before its triangles are listed.
    """
    for _ in range(passes if least_degree > 1 else 0):
        ends = edges.select(*by, F.explode(F.array(F.struct(F.col("src").alias("v"), F.col("dst").alias("o")), F.struct(F.col("dst").alias("v"), F.col("src").alias("o")))).alias("e"))
        many = ends.select(*by, "e.v", "e.o").groupBy(*by, "v").agg(F.count_distinct("o").alias("n")).where(F.col("n") >= least_degree).drop("n")
        edges = edges.join(many.withColumnRenamed("v", "src"), [*by, "src"], "left_semi").join(many.withColumnRenamed("v", "dst"), [*by, "dst"], "left_semi")
    return edges


def truss(edges: DataFrame, kc: int | None = None, kf: int | None = None, by: tuple = (), endgame: int | None = None, max_rounds: int | None = None) -> DataFrame:
    """(by, src, dst) of the maximal truss of every graph. Runs jobs when called.

    Thresholds are numbers, or columns kc and kf of edges that are constant in each graph. A round drops all edges
    that fail and clears them in the triangles that they were part of; once no graph has more than endgame live edges, one task
    finishes each. max_rounds raises if rounds run out; a half-peeled set is never returned.
    """
    if kc is not None and kf is not None:
        check_thresholds(kc, kf)
        edges = edges.withColumns({"kc": F.lit(kc), "kf": F.lit(kf)})
        if kc == kf == 0:
            return edges.select(*by, "src", "dst")
    endgame = ENDGAME if endgame is None else endgame
    keys = [*by, "src", "dst"]
    live = cut(edges.select(*keys, F.col("kc").cast("long"), F.col("kf").cast("long")), "live")
    if kc is not None and kf is not None and largest_group(live, by) > endgame:
        thin = cut(core(live, max(kc, kf) + 1, by), "live")
        forget(live)
        live = thin
    triples = todo = None
    rounds = 0
    while True:
        if endgame and largest_group(live, by) <= endgame:
            done = in_one_task(live.withColumn("val", F.lit(FOREVER)), by, "layers")
            return done.where(F.col("val") == FOREVER).select(*keys)
        if triples is None:
            triples = cut(raw_triples(live, by), "triples")
        # only edges that lost a triangle in the round before can fail now
        near, asked = (triples, live) if todo is None else (around(triples, todo, by, n_todo), live.join(todo, keys, "left_semi"))
        found = witness_values(near, by).groupBy(*keys).agg(F.count_if(F.col("cyc") > ABSENT).alias("c"), F.count_if(F.col("flow") > ABSENT).alias("f"))
        fails = (F.coalesce("c", F.lit(0)) < F.col("kc")) | (F.coalesce("f", F.lit(0)) < F.col("kf"))
        failed = cut(asked.join(found, keys, "left").where(fails).select(*keys), "failed")
        n_failed = failed.count()
        if not n_failed:
            forget(triples, failed)
            return live.select(*keys)
        rounds += 1
        if max_rounds and rounds >= max_rounds:
            raise RuntimeError(f"edges still fail after {rounds} rounds")
        few = F.broadcast(failed) if n_failed <= FEW else failed
        hurt = cut(edges_of(around(triples, failed, by, n_failed), by).join(few, keys, "left_anti"), "hurt")
        left = cut(_cleared(triples, failed, n_failed, by), "triples")
        kept = cut(live.join(few, keys, "left_anti"), "live")
        forget(triples, live, failed, *([todo] if todo is not None else []))
        triples, live, todo, n_todo = left, kept, hurt, hurt.count()


def _cleared(triples: DataFrame, failed: DataFrame, n_failed: int, by: tuple) -> DataFrame:
    """Triples without the failed edges, and without those of which a side has no edge left."""
    for a, b in ("xy", "xz", "yz"):
        gone = failed.groupBy(*by, F.least("src", "dst").alias("_lo"), F.greatest("src", "dst").alias("_hi")).agg(F.bool_or(F.col("src") < F.col("dst")).alias("_up"), F.bool_or(F.col("src") > F.col("dst")).alias("_down"))
        gone = F.broadcast(gone) if n_failed <= FEW else gone
        up = F.col(a) < F.col(b)
        there, back = F.when(up, F.col("_up")).otherwise(F.col("_down")), F.when(up, F.col("_down")).otherwise(F.col("_up"))
        keyed = triples.withColumns({"_lo": F.least(a, b), "_hi": F.greatest(a, b)}).join(gone, [*by, "_lo", "_hi"], "left")
        triples = keyed.withColumns({a + b: F.when(there, F.lit(ABSENT)).otherwise(F.col(a + b)), b + a: F.when(back, F.lit(ABSENT)).otherwise(F.col(b + a))}).where(F.greatest(a + b, b + a) > ABSENT)
        triples = triples.drop("_lo", "_hi", "_up", "_down")
    return triples.select(*by, "x", "y", "z", *SIX)


def order(edges: DataFrame, kc: int, kf: int, by: tuple = (), endgame: int | None = None) -> DataFrame:
    """(by, src, dst, layer, rank): the round of the full peel that drops an edge, and its place in the whole order.

    Survivors have neither. Inside a round edges are ordered by their ends.
    """
    check_thresholds(kc, kf)
    start = edges.select(*by, "src", "dst", F.lit(kc).alias("kc"), F.lit(kf).alias("kf"), F.lit(FOREVER).alias("val"))
    layered = relax(start, "layers", by, endgame).select(*by, "src", "dst", F.when(F.col("val") < FOREVER, F.col("val")).alias("layer"))
    sizes = layered.where("layer IS NOT NULL").groupBy(*by, "layer").agg(F.count("*").alias("n"))  # one row a round
    before = sizes.withColumn("before", F.sum("n").over(Window.partitionBy(*by).orderBy("layer")) - F.col("n")).drop("n")
    inside = F.row_number().over(Window.partitionBy(*by, "layer").orderBy("src", "dst"))
    return layered.withColumn("i", inside).join(before, [*by, "layer"], "left").select(*by, "src", "dst", "layer", F.when(F.col("layer").isNotNull(), F.col("before") + F.col("i")).alias("rank"))


def truss_multi(edges: DataFrame, queries: DataFrame, endgame: int | None = None) -> DataFrame:
    """(qid, src, dst): the trusses of many (qid, kc, kf) of one graph in one keyed plan. queries is a table of literals."""
    keyed = edges.select("src", "dst").crossJoin(F.broadcast(queries.select("qid", "kc", "kf")))
    return truss(keyed, by=("qid",), endgame=endgame)


def is_truss(edges: DataFrame, kc: int, kf: int) -> bool:
    """Whether all edges meet both thresholds among themselves."""
    return supports(edges).where((F.col("csup") < kc) | (F.col("fsup") < kf)).isEmpty()


def is_maximal(found: DataFrame, snapshot: DataFrame, kc: int, kf: int) -> bool:
    """Whether found is the union of all trusses of the snapshot: peeling the snapshot again adds and drops nothing."""
    again = truss(snapshot, kc, kf)
    return again.exceptAll(found.select("src", "dst")).isEmpty() and found.select("src", "dst").exceptAll(again).isEmpty()
