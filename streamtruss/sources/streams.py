"""Arrivals (src, dst, t, ord) from the given tables and from edge lists.

t is the axis of the windows: the position ord (clock "ordinal"), microseconds (clock "time"), or a hash order for graphs
that have no times (clock "hash").
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from streamtruss.operators.windowing import with_ordinal

#: Times of the hash clock are below it.
CLOCK = 2_147_483_647
LINE_KEY = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]


def _read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def micros(column: str):
    return F.unix_micros(F.col(column).cast("timestamp"))


def to_arrivals(df: DataFrame, src: str, dst: str, t: str, ord_: str | None = None) -> tuple[DataFrame, DataFrame]:
    """Arrivals, and apart from them the rows with a null end or time. Self loops are dropped."""
    ends = df.select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"), F.col(t).cast("long").alias("t"), F.col(ord_ or t).cast("long").alias("ord"))
    bad = F.col("src").isNull() | F.col("dst").isNull() | F.col("t").isNull()
    return ends.where(~bad & (F.col("src") != F.col("dst"))), ends.where(bad)


def undirected(arrivals: DataFrame) -> DataFrame:
    """Both directions of every arrival at its time."""
    return arrivals.unionByName(arrivals.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "t", "ord"))


def hash_clock(edges: DataFrame, seed: int = 1) -> DataFrame:
    """Edges without times, in an order fixed by arithmetic on their ends: t and ord are the mixed value, below CLOCK."""
    src, dst = (F.pmod(F.col(c), F.lit(CLOCK)) for c in ("src", "dst"))  # large ids would overflow
    mixed = F.pmod(src * 1_000_003 + dst * 998_244_353 + seed * 777_767_777, F.lit(CLOCK))
    return edges.select("src", "dst", mixed.alias("t"), mixed.alias("ord"))


def _clocked(df: DataFrame, clock: str) -> DataFrame:
    """df has src, dst, ord and time."""
    if clock == "hash":
        return hash_clock(df.select("src", "dst").distinct().where("src != dst"))
    if clock not in ("ordinal", "time"):
        raise ValueError(f"no clock {clock}")
    return to_arrivals(df.withColumn("t_", F.col("ord") if clock == "ordinal" else F.col("time")), "src", "dst", "t_", "ord")[0]


def relay(spark: SparkSession, sf_dir: str, clock: str = "ordinal") -> DataFrame:
    """User of one event -> user of the next one; event ids are dense, so that an equality join finds it."""
    e = _read(spark, sf_dir, "events").select("event_id", "user_id", micros("ts").alias("time"))
    before = e.select((F.col("event_id") + 1).alias("event_id"), F.col("user_id").alias("src"))
    return _clocked(e.join(before, "event_id").select("src", F.col("user_id").alias("dst"), F.col("event_id").alias("ord"), "time"), clock)


def trade(spark: SparkSession, sf_dir: str, clock: str = "ordinal") -> DataFrame:
    """Nation of the supplier -> nation of the customer, for each order line."""
    lines = _read(spark, sf_dir, "lineitem").select(*LINE_KEY)
    orders = _read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    customers = _read(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").alias("dst"))
    suppliers = _read(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("src"))
    joined = lines.join(orders, "l_orderkey").join(customers, "o_custkey").join(suppliers, "l_suppkey")
    return _clocked(_numbered(joined), clock)


def _numbered(df: DataFrame) -> DataFrame:
    day_and_range = [F.col("l_shipdate"), F.floor(F.col("l_orderkey") / 1_000_000)]
    return with_ordinal(df, LINE_KEY, day_and_range).withColumn("time", micros("l_shipdate"))


def handoff(spark: SparkSession, sf_dir: str, clock: str = "ordinal") -> DataFrame:
    """Supplier of a line -> supplier of the next line of its order; time and place are the earlier line's."""
    lines = _read(spark, sf_dir, "lineitem").select(*LINE_KEY)
    inside = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate")
    steps = lines.withColumn("dst", F.lead("l_suppkey").over(inside)).where("dst IS NOT NULL")
    return _clocked(_numbered(steps.withColumn("src", F.col("l_suppkey"))), clock)


def copurchase(spark: SparkSession, sf_dir: str, clock: str = "hash") -> DataFrame:
    """Part of a line -> parts of the next two lines of its order."""
    lines = _read(spark, sf_dir, "lineitem").select(*LINE_KEY)
    inside = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate")
    steps = lines.select("*", F.array(F.lead("l_partkey", 1).over(inside), F.lead("l_partkey", 2).over(inside)).alias("next"))
    steps = steps.select(*LINE_KEY, F.col("l_partkey").alias("src"), F.explode("next").alias("dst")).where("dst IS NOT NULL")
    if clock == "hash":
        return _clocked(steps, clock)
    return _clocked(with_ordinal(steps, [*LINE_KEY, "dst"], [F.col("l_shipdate"), F.floor(F.col("l_orderkey") / 1_000_000)]).withColumn("time", micros("l_shipdate")), clock)


def shoppers(spark: SparkSession, sf_dir: str, clock: str = "hash") -> DataFrame:
    """Customer of a part's order before -> customer of its next order."""
    orders = _read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey", "o_orderdate")
    lines = _read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(orders, "l_orderkey")
    inside = Window.partitionBy("l_partkey").orderBy("o_orderdate", "l_orderkey", "o_custkey")
    steps = lines.select("l_partkey", "l_orderkey", "o_orderdate", F.lag("o_custkey").over(inside).alias("src"), F.col("o_custkey").alias("dst")).where("src IS NOT NULL")
    if clock == "hash":
        return _clocked(steps, clock)
    return _clocked(with_ordinal(steps, ["o_orderdate", "l_orderkey", "l_partkey", "src"], [F.col("o_orderdate"), F.floor(F.col("l_orderkey") / 1_000_000)]).withColumn("time", micros("o_orderdate")), clock)


def knn(spark: SparkSession, sf_dir: str, k: int = 8, block: int = 4096) -> DataFrame:
    """Vector -> its k nearest by cosine (rounded to 6 decimals, ties to the smaller id), on the hash clock.

    Blocks of vectors meet blocks of vectors in matrix products; each block pair sends on the best k only.
    """
    import numpy as np
    import pandas as pd

    v = _read(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    n = max(1, -(-v.count() // block))
    part = F.pmod(F.xxhash64("vec_id"), F.lit(n)).alias("part")
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))

    def best(g: pd.DataFrame) -> pd.DataFrame:
        left, right = g[g["side"] == 0], g[g["side"] == 1].sort_values("vec_id")
        found = [pd.DataFrame({"src": [], "dst": [], "cos": []}).astype({"src": "int64", "dst": "int64", "cos": "float64"})]
        if not len(left) or not len(right):
            return found[0]
        a, b = (np.array(x["embedding"].tolist(), dtype=np.float64) for x in (left, right))
        a, b = (x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300) for x in (a, b))
        own, ids = left["vec_id"].to_numpy(), right["vec_id"].to_numpy()
        for at in range(0, len(a), 512):  # so that few rows of the product are held
            some = own[at : at + 512]
            cos = np.round(a[at : at + 512] @ b.T, 6)
            cos[(some[:, None] == ids[None, :]) | np.isnan(cos)] = -9
            few = min(k, cos.shape[1])
            least = -np.partition(-cos, few - 1, axis=1)[:, few - 1]
            row, column = np.nonzero(cos >= least[:, None])  # ties with the last of the best included
            value = cos[row, column]
            order = np.lexsort((column, -value, row))
            order = order[np.arange(len(row)) - np.searchsorted(row, row) < few]
            found.append(pd.DataFrame({"src": some[row[order]], "dst": ids[column[order]], "cos": value[order]}))
        done = pd.concat(found)
        return done[done["cos"] > -9]

    # both sides in one table, block numbers all of one type: as keys of unlike types they would hash apart
    one = v.select("vec_id", "embedding", part, every.alias("meets"), F.lit(0).alias("side"))
    two = v.select("vec_id", "embedding", every.alias("part"), part.alias("meets"), F.lit(1).alias("side"))
    met = one.unionByName(two).groupBy("part", "meets").applyInPandas(best, "src long, dst long, cos double")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("cos"), "dst"))
    return hash_clock(met.withColumn("r", rank).where(F.col("r") <= k).select("src", "dst"))


def hrefs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(page_id, href) of every link of a page."""
    return _read(spark, sf_dir, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))


def pagelinks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Page -> href token; ids of tokens lie apart from those of pages, so that the graph is bipartite."""
    links = hrefs(spark, sf_dir)
    token = F.lit(10**12) + F.pmod(F.xxhash64("href"), F.lit(10**12))
    return hash_clock(links.select(F.col("page_id").alias("src"), token.alias("dst")).distinct())


def buys(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer -> supplier of an order line; suppliers lie apart from customers, so that the graph is bipartite."""
    orders = _read(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    pairs = _read(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey").join(orders, "l_orderkey")
    return hash_clock(pairs.select(F.col("o_custkey").alias("src"), (F.col("l_suppkey") + 10**12).alias("dst")).distinct())
