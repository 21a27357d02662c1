"""Upper bounds on the trusses that an edge can be in: supports, h-indexes of them, and the exact limits.

With several flow patterns by one vertex the best pattern counts ("max"); the least one ("min") is not a bound where
edges are reciprocal and is only reported, never used to prune.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamtruss.functions.order_statistics import h_index
from streamtruss.operators.fixpoint import ENDGAME, largest_group, relax, with_six
from streamtruss.operators.peel import check_thresholds
from streamtruss.operators.triangles import raw_triples, supports, witness_values
from streamtruss.plans.durable import cut, forget
from streamtruss.schema import ABSENT


def _least_flow(u: str, v: str, w: str):
    """Least of the flow patterns that exist: missing ones must not win."""
    patterns = [F.least(u + w, w + v), F.least(u + w, v + w), F.least(w + u, w + v)]
    return F.least(*[F.when(p > ABSENT, p) for p in patterns])


def _bound(edges: DataFrame, by: tuple, values: DataFrame, column: str, kind: str, multi: str) -> DataFrame:
    triples = raw_triples(edges, by).select(*by, "x", "y", "z")
    state = values.select(*by, "src", "dst", F.col(column).alias("val"))
    six = with_six(triples, state, by)
    if kind == "flow" and multi == "min":
        rows = [F.struct(F.col(u).alias("src"), F.col(v).alias("dst"), F.col(u + v).alias("own"), _least_flow(u, v, w).alias("flow")) for u, v, w in ("xyz", "yxz", "xzy", "zxy", "yzx", "zyx")]
        found = six.select(*by, F.inline(F.array(*rows))).where(f"own > {ABSENT}")
    else:
        found = witness_values(six, by)
    c = "cyc" if kind == "cycle" else "flow"
    return found.groupBy(*by, "src", "dst").agg(h_index(F.collect_list(F.when(F.col(c) > ABSENT, F.col(c)))).alias("h"))


def _in_one_task(edges: DataFrame, by: tuple, multi: str, rounds: int) -> DataFrame:
    import pandas as pd

    from streamtruss.operators.kernel import Graph

    def run(g: pd.DataFrame) -> pd.DataFrame:
        graph = Graph(g["src"].to_numpy(), g["dst"].to_numpy())
        c, f = graph.supports()
        for _ in range(rounds):
            least = graph.least_flow(f) if multi == "min" else graph.patterns(f)[1]
            c, f = graph.h_index(graph.patterns(c)[0]), graph.h_index(least)
        return g.assign(c_h=c, f_h=f)

    schema = ", ".join([f"{n} {edges.schema[n].dataType.simpleString()}" for n in edges.columns] + ["c_h long", "f_h long"])
    return edges.groupBy(*by).applyInPandas(run, schema)


def h_bounds(edges: DataFrame, by: tuple = (), multi: str = "max", rounds: int = 1, endgame: int | None = None) -> DataFrame:
    """(by, src, dst, c_h, f_h): h-indexes over witnesses of the lesser support of the pattern's two edges.

    rounds = 0 gives the supports, more rounds apply the rule to its own results and tighten the bounds.
    """
    if multi not in ("max", "min"):
        raise ValueError("multi is max or min")
    keys = [*by, "src", "dst"]
    endgame = ENDGAME if endgame is None else endgame
    if endgame and largest_group(edges, by) <= endgame:
        return _in_one_task(edges.select(*keys), by, multi, rounds)
    out = supports(edges, by).select(*keys, F.col("csup").alias("c_h"), F.col("fsup").alias("f_h"))
    for _ in range(rounds):
        out = cut(out, "bounds")
        c = _bound(edges, by, out, "c_h", "cycle", "max").withColumnRenamed("h", "c")
        f = _bound(edges, by, out, "f_h", "flow", multi).withColumnRenamed("h", "f")
        out = out.select(*keys).join(c, keys, "left").join(f, keys, "left").select(*keys, F.coalesce("c", F.lit(0)).cast("long").alias("c_h"), F.coalesce("f", F.lit(0)).cast("long").alias("f_h"))
    return out


def prune(edges: DataFrame, kc: int, kf: int, by: tuple = (), rounds: int = 1, endgame: int | None = None) -> DataFrame:
    """Edges whose bounds meet both thresholds; loses no edge of the truss."""
    check_thresholds(kc, kf)
    keys = [*by, "src", "dst"]
    return edges.join(h_bounds(edges, by, rounds=rounds, endgame=endgame).where((F.col("c_h") >= kc) & (F.col("f_h") >= kf)).select(*keys), keys, "left_semi")


def exact_bounds(edges: DataFrame, by: tuple = (), endgame: int | None = None) -> DataFrame:
    """(by, src, dst, cm, fm): the largest kc (kf) of a pure cycle (flow) truss with the edge. Runs jobs when called."""
    keys = [*by, "src", "dst"]
    s = cut(supports(edges, by), "supports")
    zero = {"kc": F.lit(0), "kf": F.lit(0)}
    c = relax(s.withColumns({**zero, "val": F.col("csup")}), "cycle", by, endgame).select(*keys, F.col("val").alias("cm"))
    f = relax(s.withColumns({**zero, "val": F.col("fsup")}), "flow", by, endgame).select(*keys, F.col("val").alias("fm"))
    return c.join(f, keys)


#: The largest thresholds, and the supports that they are sought by.
KINDS = {"kc_max": "csup", "kf_max": "fsup"}


def kmax(edges: DataFrame, by: tuple = (), endgame: int | None = None) -> DataFrame:
    """(by, kc_max, kf_max): largest thresholds with a non-empty pure truss. Runs jobs when called.

    Edges without a witness of a kind are left aside; one task halves the thresholds of each graph and kind that has no more than endgame
    edges then (as many as bulk.BULK_ROWS unless given), rounds of joins those of larger ones.
    """
    from streamtruss.operators.bulk import BULK_ROWS

    most = BULK_ROWS if endgame is None else endgame
    keys = [*by, "src", "dst"]
    s = cut(supports(edges, by).select(*keys, "csup", "fsup"), "supports")
    kinds = F.inline(F.array(*[F.struct(*[F.col(k) for k in keys], F.lit(kind).alias("kind"), F.col(c).alias("sup")) for kind, c in KINDS.items()]))
    seen = cut(s.select(kinds).where("sup > 0"), "seen")
    large = seen.groupBy(*by, "kind").agg(F.count("*").alias("n")).where(F.col("n") > most).drop("n").collect()
    found = s.select(*by, F.lit("").alias("kind"), F.lit(0).cast("long").alias("val")).distinct()
    few = seen
    for r in large:
        own = F.lit(True)
        for c in (*by, "kind"):
            own = own & F.col(c).eqNullSafe(F.lit(r[c]))
        few = few.where(~own)
        one = _limit_by_rounds(seen.where(own).select("src", "dst", "sup"), r["kind"], most)
        found = found.unionByName(edges.sparkSession.createDataFrame([(*r, one)], found.schema))
    schema = ", ".join([f"{n} {edges.schema[n].dataType.simpleString()}" for n in by] + ["kind string", "val long"])
    found = found.unionByName(few.groupBy(*by, "kind").applyInPandas(_limit, schema))
    return found.groupBy(*by).agg(*[F.coalesce(F.max(F.when(F.col("kind") == kind, F.col("val"))), F.lit(0)).alias(kind) for kind in KINDS])


def _limit(g):
    from streamtruss.operators.bulk import limit

    val = limit(g["src"].to_numpy(), g["dst"].to_numpy(), g["kind"].iloc[0] == "kc_max")
    return g.iloc[:1].drop(columns=["src", "dst", "sup"]).assign(val=val)


def _limit_by_rounds(s: DataFrame, kind: str, most: int) -> int:
    """The largest threshold of one graph (src, dst, sup), by halving; a threshold's rounds count the supports of what the round before left.

    Once at most so many edges are left, one task finds their largest threshold: it is the graph's where it reaches the one tried.
    """
    low, high = 0, s.agg(F.max("sup")).first()[0] or 0
    while low < high:
        k, tried = (low + high + 1) // 2, s
        while True:
            left = cut(tried.where(F.col("sup") >= k).select("src", "dst"), "left")
            if tried is not s:
                forget(tried)
            n = left.count()
            if n <= most:
                got = left.withColumns({"kind": F.lit(kind), "sup": F.lit(0)}).groupBy("kind").applyInPandas(_limit, "kind string, val long").first()["val"] if n else 0
                forget(left)
                if got >= k:
                    return got
                low, high = max(low, got), k - 1
                break
            tried = cut(supports(left).select("src", "dst", F.col(KINDS[kind]).alias("sup")), "tried")
            forget(left)
            if tried.where(F.col("sup") < k).isEmpty():
                low, high, s = k, tried.agg(F.max("sup")).first()[0], tried
                break
    return low
