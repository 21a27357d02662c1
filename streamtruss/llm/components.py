"""Distributed union-find over an edge table, in DataFrame operations alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from streamtruss.llm.common import cut, forget, release


def connected_components(edges: DataFrame, u: str = "u", v: str = "v") -> DataFrame:
    """(node, component) for every node that has an edge to another; component is the smallest node reachable.

    Edges may repeat and point either way; loops and edges with a null end are left out; an empty table gives no rows.
    Large-star and small-star steps alternate until nothing changes. Each round is linear in the edges, a
    star's centre is found by a combining aggregate, and every round is written to the shared folder.
    """
    ends = F.greatest(u, v).alias("hi"), F.least(u, v).alias("lo")
    e = cut(edges.where(F.col(u).isNotNull() & F.col(v).isNotNull() & (F.col(u) != F.col(v))).select(*ends).distinct(), "edges")
    while not _stars(e):
        # large star: a node's larger neighbours go to the least of its neighbourhood
        both = e.unionByName(e.select(F.col("lo").alias("hi"), F.col("hi").alias("lo")))
        least = both.groupBy("hi").agg(F.least(F.min("lo"), F.col("hi")).alias("m"))
        large = e.select(F.col("lo").alias("at"), F.col("hi").alias("far")).join(least.withColumnRenamed("hi", "at"), "at").select(F.col("far").alias("hi"), F.col("m").alias("lo")).distinct()
        # small star: a node's smaller neighbours, and itself, go to the least of them
        centre = large.groupBy("hi").agg(F.min("lo").alias("m"))
        moved = F.array(F.struct(F.col("lo").alias("hi"), F.col("m").alias("lo")), F.struct(F.col("hi"), F.col("m").alias("lo")))
        small = large.join(centre, "hi").select(F.explode(moved).alias("s")).select("s.hi", "s.lo").where("hi != lo").distinct()
        new = cut(small, "edges")
        forget(e)
        e = new
        release(e.sparkSession)
    out = e.select(F.col("hi").alias("node"), F.col("lo").alias("component"))
    return out.unionByName(out.select(F.col("component").alias("node"), "component").distinct())


def _stars(e: DataFrame) -> bool:
    """Whether every node hangs directly on the least node of its component."""
    n, nodes = e.agg(F.count("*"), F.count_distinct("hi")).first()
    return n == nodes and e.join(e.select(F.col("lo").alias("hi")).distinct(), "hi", "left_semi").isEmpty()
