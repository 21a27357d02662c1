"""Windows (at - tau, at] over arrivals, slides at multiples of beta, and snapshots: simple digraphs of what is alive."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def check_window(tau: int, beta: int = 1) -> None:
    if tau <= 0 or beta <= 0:
        raise ValueError("tau and beta must be positive")


def with_ordinal(df: DataFrame, order_by: list[str], bucket: list[Column]) -> DataFrame:
    """df with ord, its position from 1 in the total order of order_by.

    bucket is a monotone prefix of the order (a day, a day and a range of keys): rows are numbered inside their bucket and
    shifted by the sizes of the buckets before it, so that no task sorts the whole stream.
    """
    names = [f"_b{i}" for i in range(len(bucket))]
    parts = df.withColumns(dict(zip(names, bucket, strict=True)))
    sizes = parts.groupBy(*names).agg(F.count("*").alias("_n"))  # one row a bucket
    before = sizes.withColumn("_before", F.sum("_n").over(Window.orderBy(*names).rowsBetween(Window.unboundedPreceding, -1))).drop("_n")
    number = F.row_number().over(Window.partitionBy(*names).orderBy(*order_by))
    return parts.withColumn("_i", number).join(before, names).withColumn("ord", F.col("_i") + F.coalesce("_before", F.lit(0))).drop(*names, "_i", "_before")


def snapshot(arrivals: DataFrame, at: int, tau: int) -> DataFrame:
    """(src, dst, t_last) of the edges alive at the position: the newest arrival of a pair refreshes it."""
    check_window(tau)
    return arrivals.where((F.col("t") > at - tau) & (F.col("t") <= at)).groupBy("src", "dst").agg(F.max("t").alias("t_last"))


def slides(spark: SparkSession, lo: int, hi: int, beta: int) -> DataFrame:
    """(slide_id, at) of all positions with lo <= at <= hi."""
    check_window(1, beta)
    return spark.range(-(-lo // beta), hi // beta + 1).select(F.col("id").alias("slide_id"), (F.col("id") * beta).alias("at"))


def first_slide(t: Column, beta: int) -> Column:
    return F.ceil(t / F.lit(beta)).cast("long") if beta != 1 else t


def last_slide(t: Column, tau: int, beta: int) -> Column:
    """Last slide whose window still has an arrival at t: the greatest i with i * beta < t + tau."""
    return (F.ceil((t + tau) / F.lit(beta)) - 1).cast("long")


def assign(arrivals: DataFrame, tau: int, beta: int, lo: int | None = None, hi: int | None = None) -> DataFrame:
    """(slide_id, src, dst, t_last) of every slide at once, slides lo to hi where given."""
    check_window(tau, beta)
    first, last = first_slide(F.col("t"), beta), last_slide(F.col("t"), tau, beta)
    first = F.greatest(first, F.lit(lo)) if lo is not None else first
    last = F.least(last, F.lit(hi)) if hi is not None else last
    spans = arrivals.withColumns({"_first": first, "_last": last}).where("_first <= _last")  # beta > tau leaves gaps
    return spans.select(F.explode(F.sequence("_first", "_last")).alias("slide_id"), "src", "dst", "t").groupBy("slide_id", "src", "dst").agg(F.max("t").alias("t_last"))


def delta(arrivals: DataFrame, at: int, tau: int, beta: int) -> DataFrame:
    """(side, src, dst, t_last): edges that the slide at the position adds ("entered") and drops ("expired").

    An edge that a new arrival refreshes is neither.
    """
    check_window(tau, beta)
    old, new = snapshot(arrivals, at - beta, tau), snapshot(arrivals, at, tau)
    entered = new.join(old, ["src", "dst"], "left_anti").select(F.lit("entered").alias("side"), "src", "dst", "t_last")
    return entered.unionByName(old.join(new, ["src", "dst"], "left_anti").select(F.lit("expired").alias("side"), "src", "dst", "t_last"))
