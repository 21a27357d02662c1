"""The baseline of changing graphs: for every kf, the largest kc of each edge."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamtruss.operators.bounds import kmax
from streamtruss.operators.fixpoint import relax
from streamtruss.operators.region import closure
from streamtruss.operators.triangles import supports
from streamtruss.plans.durable import cut


def build(edges: DataFrame, kf_max: int | None = None, endgame: int | None = None) -> DataFrame:
    """(kf, src, dst, kc_max): one row for each kf and edge of its (0, kf)-truss. Runs jobs when called."""
    edges = cut(edges.select("src", "dst"), "edges")
    if kf_max is None:
        kf_max = kmax(edges, endgame=endgame).first()["kf_max"]
    start = supports(edges).select("src", "dst", F.explode(F.sequence(F.lit(0), F.lit(kf_max))).alias("level"), F.col("csup").alias("val"))
    keyed = start.select(F.col("level").cast("long").alias("kf"), F.lit(0).alias("kc"), "src", "dst", "val")
    return _relaxed(keyed, endgame)


def _relaxed(keyed: DataFrame, endgame: int | None, triples: DataFrame | None = None, frontier: DataFrame | None = None) -> DataFrame:
    by = keyed.select(F.col("kf").alias("level"), "kf", "kc", "src", "dst", "val")
    done = relax(by, "trussness", ("level",), endgame, triples=triples, frontier=frontier)
    return done.where("val >= 0").select("kf", "src", "dst", F.col("val").alias("kc_max"))


def query(index: DataFrame, kc: int, kf: int) -> DataFrame:
    """The (kc, kf)-truss: a filter on the index."""
    return index.where((F.col("kf") == kf) & (F.col("kc_max") >= kc)).select("src", "dst")


def update(index: DataFrame, snapshot: DataFrame, entered: DataFrame, endgame: int | None = None, triples: DataFrame | None = None, hurt: DataFrame | None = None) -> DataFrame:
    """The index of a new snapshot, from the old index and the edges that entered.

    Old values bound what is left from above; whatever entered edges reach over triangles starts anew from its support,
    at all old levels and one above; that level is kept if it has edges, and then tried again with the next. With the new snapshot's triangles
    and the edges that lost one, only edges that a change reaches are looked at.
    """
    snapshot = cut(snapshot.select("src", "dst"), "edges")
    lifted = cut(closure(snapshot, entered, 0, 0, mode="layers", endgame=endgame, triples=triples), "lifted")
    sup = cut(supports(snapshot, triples=triples), "supports")
    top = (index.agg(F.max("kf")).first()[0] or 0) + 1
    levels = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(top).cast("long"))).alias("kf")
    base = sup.join(lifted.withColumn("up", F.lit(True)), ["src", "dst"], "left").select("src", "dst", "csup", "up", levels)
    value = F.when(F.col("up").isNotNull() | (F.col("kf") == top), F.col("csup")).otherwise(F.least("csup", F.coalesce("kc_max", F.lit(-1))))
    keyed = base.join(index, ["kf", "src", "dst"], "left").select("kf", F.lit(0).alias("kc"), "src", "dst", value.alias("val"))
    if triples is None:
        done = cut(_relaxed(keyed, endgame), "index")
    else:
        every = triples.withColumn("level", levels)
        moved = lifted.unionByName(hurt.select("src", "dst")).unionByName(entered.select("src", "dst")).distinct().select("src", "dst", levels)
        moved = moved.unionByName(snapshot.withColumn("kf", F.lit(top).cast("long"))).distinct()
        done = cut(_relaxed(keyed, endgame, every, moved.withColumnRenamed("kf", "level")), "index")
    while not done.where(F.col("kf") == top).isEmpty():
        top += 1
        more = sup.where(F.col("fsup") >= top).select(F.lit(top).cast("long").alias("kf"), F.lit(0).alias("kc"), "src", "dst", F.col("csup").alias("val"))
        done = cut(done.unionByName(_relaxed(more, endgame)), "index")
    return done
