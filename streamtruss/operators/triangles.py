"""Triangles of digraphs, their two kinds, and the supports that count witnesses of each kind.

An undirected triangle is listed once, from its vertex of lowest degree, with what its six possible edges carry. For an edge
u->v and a third vertex w, the cycle pattern is v->w, w->u; the flow patterns are u->w with w->v, u->w with v->w, and
w->u with w->v. A pattern carries the least of its two edges; a witness carries, for flow, the greatest of its
patterns. With a missing edge carrying ABSENT, least() and greatest() alone tell which patterns exist.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from streamtruss.operators.adjacency import orient, pairs
from streamtruss.schema import ABSENT

#: Columns of what the edges of a triangle carry, by their ends.
SIX = ("xy", "yx", "xz", "zx", "yz", "zy")
#: Pairs of ids that may be broadcast: 16 bytes each, some 50 MB as a hash table.
FEW = 500_000


def raw_triples(edges: DataFrame, by: tuple = (), carry: str | None = None) -> DataFrame:
    """(by, x, y, z, xy, yx, xz, zx, yz, zy): every undirected triangle once, vertices in order of (degree, id)."""
    o = orient(pairs(edges, by, carry), by)
    a = o.toDF(*by, "x", "y", "y_deg", "xy", "yx")
    b = o.toDF(*by, "x", "z", "z_deg", "xz", "zx")
    c = o.select(*by, "p", "q", "p_to_q", "q_to_p").toDF(*by, "y", "z", "yz", "zy")
    wedges = a.join(b, [*by, "x"]).where((F.col("y_deg") < F.col("z_deg")) | (F.col("y_deg") == F.col("z_deg")) & (F.col("y") < F.col("z")))
    return wedges.join(c, [*by, "y", "z"]).select(*by, "x", "y", "z", *SIX)


def by_id(triples: DataFrame, by: tuple = ()) -> DataFrame:
    """The same triangles with x < y < z."""
    a, b, c = (F.col(n) for n in "xyz")
    low, high = F.least(a, b, c), F.greatest(a, b, c)
    ids = {"x": low, "y": F.when((a != low) & (a != high), a).when((b != low) & (b != high), b).otherwise(c), "z": high}
    where = {n: F.when(ids[n] == a, F.lit("x")).when(ids[n] == b, F.lit("y")).otherwise(F.lit("z")) for n in "xyz"}
    of = F.create_map(*[x for n in SIX for x in (F.lit(n), F.col(n))])
    return triples.select(*by, *[ids[n].alias(n) for n in "xyz"], *[F.element_at(of, F.concat(where[n[0]], where[n[1]])).alias(n) for n in SIX])


def list_triples(edges: DataFrame, by: tuple = (), carry: str | None = None) -> DataFrame:
    """As raw_triples with x < y < z; without carry the six columns shrink to m6, bits 1 to 32 for xy, yx, xz, zx, yz, zy."""
    out = by_id(raw_triples(edges, by, carry), by)
    if carry:
        return out
    bits = [F.when(F.col(n) != ABSENT, F.lit(1 << i)).otherwise(F.lit(0)) for i, n in enumerate(SIX)]
    return out.select(*by, "x", "y", "z", sum(bits[1:], bits[0]).alias("m6"))


def delta_triples(edges: DataFrame, changed: DataFrame, carry: str | None = None) -> DataFrame:
    """(x, y, z, six) of the triangles with an edge between the ends of a changed one, each once, x < y < z.

    Starts from the changed pairs and meets the neighbours of their ends: work follows the change and its degrees.
    """
    p = pairs(edges, (), carry)
    near = p.unionByName(p.select(F.col("hi").alias("lo"), F.col("lo").alias("hi"), F.col("bwd").alias("fwd"), F.col("fwd").alias("bwd")))
    ends = changed.select(F.least("src", "dst").alias("lo"), F.greatest("src", "dst").alias("hi")).distinct()
    a = ends.join(p, ["lo", "hi"]).toDF("x", "y", "xy", "yx")
    b = a.join(near.toDF("x", "z", "xz", "zx"), "x").where("z != y")
    c = b.join(near.toDF("y", "z", "yz", "zy"), ["y", "z"])
    return by_id(c.select("x", "y", "z", *SIX)).dropDuplicates(["x", "y", "z"])


def alive(triples: DataFrame, after: int) -> DataFrame:
    """Triangles that carry arrivals, with those up to a time taken for missing; gone where a side has none left."""
    held = triples.withColumns({n: F.when(F.col(n) > after, F.col(n)).otherwise(F.lit(ABSENT)) for n in SIX})
    return held.where(" AND ".join(f"greatest({a}{b}, {b}{a}) > {ABSENT}" for a, b in ("xy", "xz", "yz")))


def around(triples: DataFrame, edges: DataFrame, by: tuple = (), rows: int | None = None) -> DataFrame:
    """Triangles with an edge between the ends of one of some edges; rows, where known, is how many edges there are."""
    ends = edges.select(*by, F.least("src", "dst").alias("_lo"), F.greatest("src", "dst").alias("_hi")).distinct()
    ends = F.broadcast(ends) if rows is not None and rows <= FEW else ends
    names = triples.columns
    for i, (a, b) in enumerate(("xy", "xz", "yz")):
        triples = triples.withColumns({"_lo": F.least(a, b), "_hi": F.greatest(a, b)}).join(ends.withColumn(f"_in{i}", F.lit(True)), [*by, "_lo", "_hi"], "left").drop("_lo", "_hi")
    return triples.where("_in0 OR _in1 OR _in2").select(*names)


def edges_of(triples: DataFrame, by: tuple = ()) -> DataFrame:
    """(by, src, dst): the edges that triangles have, each once."""
    sides = F.array(*[F.struct(F.col(n[0]).alias("src"), F.col(n[1]).alias("dst"), F.col(n).alias("v")) for n in SIX])
    return triples.select(*by, F.explode(F.filter(sides, lambda e: e["v"] > ABSENT)).alias("e")).select(*by, "e.src", "e.dst").distinct()


def _pattern(u: str, v: str, w: str) -> tuple[Column, Column]:
    def at(a: str, b: str) -> Column:
        return F.col(a + b)

    cycle = F.least(at(v, w), at(w, u))
    flow = F.greatest(F.least(at(u, w), at(w, v)), F.least(at(u, w), at(v, w)), F.least(at(w, u), at(w, v)))
    return cycle, flow


def witness_values(triples: DataFrame, by: tuple = ()) -> DataFrame:
    """(by, src, dst, w, own, cyc, flow): for every edge and third vertex what the edge, its cycle and its best flow pattern carry."""
    rows = []
    for u, v, w in (("x", "y", "z"), ("y", "x", "z"), ("x", "z", "y"), ("z", "x", "y"), ("y", "z", "x"), ("z", "y", "x")):
        cycle, flow = _pattern(u, v, w)
        rows.append(F.struct(F.col(u).alias("src"), F.col(v).alias("dst"), F.col(w).alias("w"), F.col(u + v).alias("own"), cycle.alias("cyc"), flow.alias("flow")))
    return triples.select(*by, F.inline(F.array(*rows))).where(f"own > {ABSENT} AND (cyc > {ABSENT} OR flow > {ABSENT})")


def witnesses(edges: DataFrame, by: tuple = ()) -> DataFrame:
    """(by, src, dst, w, cyc, flow): which third vertices close a triangle of which kind with an edge."""
    rows = witness_values(raw_triples(edges, by), by)
    return rows.select(*by, "src", "dst", "w", (F.col("cyc") > ABSENT).alias("cyc"), (F.col("flow") > ABSENT).alias("flow"))


def supports(edges: DataFrame, by: tuple = (), triples: DataFrame | None = None) -> DataFrame:
    """(by, src, dst, csup, fsup) of every edge, those without triangles included: vertices are counted, not triangles.

    With triples their triangles serve, and none are listed.
    """
    found = witness_values(raw_triples(edges, by) if triples is None else triples, by)
    sums = found.groupBy(*by, "src", "dst").agg(F.count_if(F.col("cyc") > ABSENT).alias("csup"), F.count_if(F.col("flow") > ABSENT).alias("fsup"))
    every = edges.select(*by, "src", "dst")
    return every.join(sums, [*by, "src", "dst"], "left").select(*by, "src", "dst", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("csup", "fsup")])


def census(edges: DataFrame, by: tuple = ()) -> DataFrame:
    """(by, cycles, flows): directed triangles of each kind; of the eight orientations of three pairs two are cycles."""

    def has(*names: str) -> Column:
        return F.least(*names) > ABSENT

    cycles = has("xy", "yz", "zx").cast("long") + has("xz", "zy", "yx").cast("long")
    every = [has(a, b, c).cast("long") for a in ("xy", "yx") for b in ("yz", "zy") for c in ("xz", "zx")]
    counted = raw_triples(edges, by).select(*by, cycles.alias("c"), sum(every[1:], every[0]).alias("all"))
    sums = [F.coalesce(F.sum("c"), F.lit(0)).alias("cycles"), F.coalesce(F.sum(F.col("all") - F.col("c")), F.lit(0)).alias("flows")]
    return counted.groupBy(*by).agg(*sums) if by else counted.agg(*sums)
