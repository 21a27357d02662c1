"""Pairs, degrees and neighbours of directed edge tables; by names the columns that keep graphs apart (slide_id, qid)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamtruss.schema import ABSENT


def pairs(edges: DataFrame, by: tuple = (), carry: str | None = None) -> DataFrame:
    """(by, lo, hi, fwd, bwd): one row for each two vertices joined; what the edge each way carries, ABSENT where there is none.

    Without carry a present edge carries 1.
    """
    value = F.col(carry).cast("long") if carry else F.lit(1).cast("long")
    way = F.when(F.col("src") < F.col("dst"), value), F.when(F.col("src") > F.col("dst"), value)
    ends = F.least("src", "dst").alias("lo"), F.greatest("src", "dst").alias("hi")
    return edges.where("src != dst").groupBy(*by, *ends).agg(*[F.coalesce(F.max(w), F.lit(ABSENT)).alias(n) for w, n in zip(way, ("fwd", "bwd"), strict=True)])


def degrees(pairs_: DataFrame, by: tuple = ()) -> DataFrame:
    """(by, v, deg): number of distinct neighbours."""
    ends = F.explode(F.array("lo", "hi")).alias("v")
    return pairs_.select(*by, ends).groupBy(*by, "v").agg(F.count("*").alias("deg"))


def orient(pairs_: DataFrame, by: tuple = ()) -> DataFrame:
    """(by, p, q, q_deg, p_to_q, q_to_p): every pair from its end of lower (degree, id) to the other, with what each way carries."""
    d = degrees(pairs_, by)
    both = pairs_.join(d.withColumnRenamed("v", "lo").withColumnRenamed("deg", "lo_deg"), [*by, "lo"]).join(d.withColumnRenamed("v", "hi").withColumnRenamed("deg", "hi_deg"), [*by, "hi"])
    up = F.col("lo_deg") <= F.col("hi_deg")  # lo < hi settles ties

    def pick(a: str, b: str, name: str):
        return F.when(up, F.col(a)).otherwise(F.col(b)).alias(name)

    return both.select(*by, pick("lo", "hi", "p"), pick("hi", "lo", "q"), pick("hi_deg", "lo_deg", "q_deg"), pick("fwd", "bwd", "p_to_q"), pick("bwd", "fwd", "q_to_p"))


def neighbors(edges: DataFrame, by: tuple = ()) -> DataFrame:
    """(by, v, in_n, out_n): sorted arrays of in- and out-neighbours."""
    ends = F.explode(F.array(F.struct(F.col("src").alias("v"), F.col("dst").alias("o"), F.lit(None).cast("long").alias("i")), F.struct(F.col("dst").alias("v"), F.lit(None).cast("long").alias("o"), F.col("src").alias("i"))))
    sets = edges.select(*by, ends.alias("e")).groupBy(*by, F.col("e.v").alias("v"))
    return sets.agg(F.sort_array(F.collect_set("e.i")).alias("in_n"), F.sort_array(F.collect_set("e.o")).alias("out_n"))


def stats(edges: DataFrame, by: tuple = ()) -> DataFrame:
    """(by, n, m, avg_degree): vertices, edges, and twice the edges over the vertices."""
    n = edges.select(*by, F.explode(F.array("src", "dst")).alias("v")).groupBy(*by).agg(F.count_distinct("v").alias("n"))
    m = edges.groupBy(*by).agg(F.count("*").alias("m"))
    both = n.join(m, [*by]) if by else n.join(m, how="cross")  # one row a graph each
    return both.select(*by, "n", "m", F.round(F.try_divide(2.0 * F.col("m"), F.col("n")), 6).alias("avg_degree"))
