"""Layers: the round of a full peel that drops each edge, kept up to date as the window slides.

Remaining edges keep their old layer as an upper bound when edges expire. When edges enter, everything that they may lift
(they and their triangle neighbours, and from there through edges that meet both thresholds) is raised for good, and the
local rule lets all values sink to the layers of the new snapshot.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamtruss.operators.fixpoint import relax
from streamtruss.operators.peel import check_thresholds
from streamtruss.operators.region import closure, qualified
from streamtruss.plans.durable import cut
from streamtruss.schema import FOREVER


def build(edges: DataFrame, kc: int, kf: int, by: tuple = (), endgame: int | None = None) -> DataFrame:
    """(by, src, dst, layer), null for the survivors. Runs jobs when called."""
    check_thresholds(kc, kf)
    start = edges.select(*by, "src", "dst", F.lit(kc).alias("kc"), F.lit(kf).alias("kf"), F.lit(FOREVER).alias("val"))
    return _named(relax(start, "layers", by, endgame), by)


def _named(state: DataFrame, by: tuple) -> DataFrame:
    return state.select(*by, "src", "dst", F.when(F.col("val") < FOREVER, F.col("val")).alias("layer"))


def relax_from(upper: DataFrame, kc: int, kf: int, by: tuple = (), endgame: int | None = None, triples: DataFrame | None = None, frontier: DataFrame | None = None) -> DataFrame:
    """Layers from any upper bound of them (by, src, dst, layer; null is no bound); only edges near frontier can be too high."""
    start = upper.select(*by, "src", "dst", F.lit(kc).alias("kc"), F.lit(kf).alias("kf"), F.coalesce("layer", F.lit(FOREVER)).alias("val"))
    return _named(relax(start, "layers", by, endgame, triples=triples, frontier=frontier), by)


def slide(state: DataFrame, expired: DataFrame, entered: DataFrame, kc: int, kf: int, endgame: int | None = None, triples: DataFrame | None = None, hurt: DataFrame | None = None) -> DataFrame:
    """Layers after edges expired and others entered, in one pass. state is (src, dst, layer).

    A caller that keeps the new snapshot's triangles gives them (triples) and the edges that lost one (hurt): then only edges
    that a change reaches are looked at.
    """
    keys = ["src", "dst"]
    kept = state.join(expired.select(*keys), keys, "left_anti")
    fresh = entered.select(*keys).join(kept.select(*keys), keys, "left_anti")
    snapshot = kept.select(*keys).unionByName(fresh)
    if triples is None:
        raised = closure(snapshot, fresh, kc, kf, mode="layers", endgame=endgame).withColumn("up", F.lit(True))
        good = qualified(snapshot, kc, kf).withColumn("good", F.lit(True))
        bound = F.when(F.col("good").isNull(), F.lit(1)).when(F.col("up").isNull(), F.col("layer"))
        upper = snapshot.join(kept, keys, "left").join(raised, keys, "left").join(good, keys, "left")
        return relax_from(upper.select(*keys, bound.alias("layer")), kc, kf, endgame=endgame)
    raised = cut(closure(snapshot, fresh, kc, kf, mode="layers", endgame=0, triples=triples), "raised")
    moved = cut(raised.unionByName(fresh).unionByName(hurt.select(*keys)).distinct(), "moved")
    upper = kept.join(raised.unionByName(fresh), keys, "left_anti").unionByName(raised.unionByName(fresh).distinct().withColumn("layer", F.lit(None).cast("long")))
    return relax_from(upper, kc, kf, triples=triples, frontier=moved)


def delete(state: DataFrame, expired: DataFrame, kc: int, kf: int, endgame: int | None = None) -> DataFrame:
    """Layers after edges expired: old layers are upper bounds."""
    return relax_from(state.join(expired.select("src", "dst"), ["src", "dst"], "left_anti"), kc, kf, endgame=endgame)


def insert(state: DataFrame, entered: DataFrame, kc: int, kf: int, endgame: int | None = None) -> DataFrame:
    """Layers after edges entered."""
    return slide(state, state.select("src", "dst").limit(0), entered, kc, kf, endgame)


def remaining(state: DataFrame, round_: int) -> DataFrame:
    """Edges that are left before a round of the peel."""
    return state.where(F.col("layer").isNull() | (F.col("layer") >= round_)).select("src", "dst")


def community(state: DataFrame, by: tuple = ()) -> DataFrame:
    """The survivors: the maximal truss, empty if there is none."""
    return state.where("layer IS NULL").select(*by, "src", "dst")


def affected(old: int | None, new: int | None) -> tuple[int, int | None]:
    """Layers that an edge's move can touch, as (first, last); null stands for the survivors.

    Raised from o to n: o + 1 to n. Dropped from o to n: n to o + 1.
    """
    low, high = sorted((FOREVER if x is None else x) for x in (old, new))
    rose = (FOREVER if new is None else new) > (FOREVER if old is None else old)
    first, last = (low + 1, high) if rose else (low, high + 1)
    return first, None if last >= FOREVER else last
