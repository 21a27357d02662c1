"""Lifetime supports: what every edge's supports will be at each future slide if nothing new arrives.

A triangle lives until the earliest of its arrivals leaves the window; a witness of flow lives until its best pattern does.
So one number for each witness, the last slide that has it, says all about the future, and expiry needs no work.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from streamtruss.operators.triangles import FEW, around, delta_triples, edges_of, raw_triples, witness_values
from streamtruss.operators.windowing import check_window, last_slide
from streamtruss.plans.durable import cut
from streamtruss.schema import ABSENT


def span(snapshot: DataFrame, at: int, tau: int, beta: int) -> DataFrame:
    """(src, dst, t_last, now, last): the slides at which each edge is alive, from the position on."""
    check_window(tau, beta)
    return snapshot.select("src", "dst", "t_last", F.lit(-(-at // beta)).cast("long").alias("now"), last_slide(F.col("t_last"), tau, beta).alias("last"))


def witness_until(snapshot: DataFrame, tau: int, beta: int, triples: DataFrame | None = None) -> DataFrame:
    """(src, dst, w, last_c, last_f): last slide of each witness as a cycle and as a flow witness, null where it is none."""
    check_window(tau, beta)
    rows = witness_values(raw_triples(snapshot, carry="t_last") if triples is None else triples)

    def last(pattern: str):
        return F.when(F.col(pattern) > ABSENT, last_slide(F.least("own", pattern), tau, beta))

    return rows.select("src", "dst", "w", last("cyc").alias("last_c"), last("flow").alias("last_f"))


def predict(snapshot: DataFrame, at: int, tau: int, beta: int, form: str = "array", triples: DataFrame | None = None) -> DataFrame:
    """Supports at the position's slide and all later ones of each edge.

    form "long" gives (src, dst, slide_id, csup, fsup); "array" one row an edge with slots, sorted by slide. Histograms of
    last slides, summed from the end, one running sum an edge. triples, where known, are the triangles of these edges with
    arrivals. Runs a job when called.
    """
    if form not in ("array", "long"):
        raise ValueError("form is array or long")
    life = span(snapshot, at, tau, beta).where("now <= last")
    zero = life.select("src", "dst", F.explode(F.sequence("now", "last")).alias("slide_id"), F.lit(0).alias("c"), F.lit(0).alias("f"))
    ends = cut(witness_until(snapshot, tau, beta, triples), "until")
    both = [ends.where(f"{col} IS NOT NULL").select("src", "dst", F.col(col).alias("slide_id"), F.lit(c).alias("c"), F.lit(f).alias("f")) for col, c, f in (("last_c", 1, 0), ("last_f", 0, 1))]
    if triples is not None:
        both = [b.join(life, ["src", "dst"], "left_semi") for b in both]
    hist = zero.unionByName(both[0]).unionByName(both[1]).groupBy("src", "dst", "slide_id").agg(F.sum("c").alias("c"), F.sum("f").alias("f"))
    later = Window.partitionBy("src", "dst").orderBy(F.desc("slide_id")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    long = hist.select("src", "dst", "slide_id", F.sum("c").over(later).alias("csup"), F.sum("f").over(later).alias("fsup")).where(F.col("slide_id") >= -(-at // beta))
    return long if form == "long" else long.groupBy("src", "dst").agg(F.array_sort(F.collect_list(F.struct("slide_id", "csup", "fsup"))).alias("slots"))


def update(slots: DataFrame, snapshot: DataFrame, entered: DataFrame, at: int, tau: int, beta: int, triples: DataFrame | None = None, delta: DataFrame | None = None) -> DataFrame:
    """Long slots after edges entered (or were refreshed): only edges of triangles with such an edge are counted again.

    snapshot is the new one, slots the old long form; dead slots are left out on the way. delta are the triangles with a
    new arrival, triples all of the new snapshot, both with arrivals; a caller that keeps them saves their listing.
    """
    keys = ["src", "dst"]
    delta = cut(delta_triples(snapshot, entered, "t_last"), "delta") if delta is None else delta
    touched = cut(edges_of(delta).unionByName(entered.select(*keys)).distinct(), "touched")
    n = touched.count()
    near = delta_triples(snapshot, touched, "t_last") if triples is None else around(triples, touched, rows=n)
    few = F.broadcast(touched) if n <= FEW else touched
    fresh = predict(snapshot.join(few, keys, "left_semi"), at, tau, beta, "long", triples=near)
    old = slots.where(F.col("slide_id") >= -(-at // beta)).join(few, keys, "left_anti").select(*fresh.columns)
    return old.unionByName(fresh)


def candidates(slots: DataFrame, slide_id: int, kc: int, kf: int) -> DataFrame:
    """Edges whose predicted supports meet both thresholds at a slide; slots in the long form."""
    return slots.where((F.col("slide_id") == slide_id) & (F.col("csup") >= kc) & (F.col("fsup") >= kf)).select("src", "dst")


def at(slots: DataFrame, slide_id: int) -> DataFrame:
    """(src, dst, csup, fsup) of a slide, from the array form."""
    one = F.get(F.filter("slots", lambda s: s["slide_id"] == slide_id), F.lit(0))
    return slots.select("src", "dst", one.alias("s")).where("s IS NOT NULL").select("src", "dst", "s.csup", "s.fsup")
