"""URL rules by a sort-merge range join, in DataFrame operations alone.

A host's labels in reverse order, each closed by a dot, make a key under which a rule for a host and its subdomains is
an interval: from "com.example." up to "com.example/". Such intervals nest. In key order the rules' borders cut the keys
into stretches, each with one stack of active rules; the sweep carries the latest border's stack to every URL behind it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def split_url(url: str = "url") -> tuple:
    """Host and path columns: after the first "://" up to "/", "?", "#" or the end; then up to "?", "#" or the end."""
    text = F.coalesce(F.col(url), F.lit(""))
    host = F.translate(F.regexp_extract(text, r"(?s)^.*?://([^/?#]*)", 1), UPPER, LOWER)
    return host, F.regexp_extract(text, r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def _labels(host: str):
    return F.reverse(F.split(F.col(host), r"\."))


def _key(labels):
    return F.concat(F.concat_ws(".", labels), F.lit("."))


def borders(rules: DataFrame) -> DataFrame:
    """(bucket, key, stack): at each key where a rule's host begins or ends, the rules active behind it.

    bucket is the last label of the host, which no interval leaves. A stack holds a host's own rules and those of its
    parent domains, so it is no longer than the rules that nest.
    """
    own = rules.where("host IS NOT NULL AND host != ''").groupBy("host").agg(
        F.collect_set(F.struct((F.length("host") + F.length("path")).alias("long"), F.length("host").alias("host_long"), F.concat("host", "path").alias("rule"), "verdict", "path")).alias("own")
    )
    at = own.select("host", _labels("host").alias("labels")).select("host", "labels", F.explode(F.sequence(F.lit(1), F.size("labels"))).alias("n"))
    above = at.select("host", "labels", F.concat_ws(".", F.reverse(F.slice("labels", 1, F.col("n")))).alias("parent")).join(own.withColumnRenamed("host", "parent"), "parent")
    stacks = above.groupBy("host", "labels").agg(F.flatten(F.collect_list("own")).alias("inside"), F.flatten(F.collect_list(F.when(F.col("parent") != F.col("host"), F.col("own")))).alias("outside"))
    edge = F.explode(F.array(F.struct(_key(F.col("labels")).alias("key"), F.col("inside").alias("stack")), F.struct(F.concat(F.concat_ws(".", "labels"), F.lit("/")).alias("key"), F.col("outside").alias("stack"))))
    return stacks.select(F.element_at("labels", 1).alias("bucket"), edge.alias("e")).select("bucket", "e.key", "e.stack")


def judge(pages: DataFrame, rules: DataFrame, id_col: str = "page_id", url_col: str = "url", default: str = "allow") -> DataFrame:
    """(id, host, path, rule, verdict) of every row; rules has (verdict, host, path).

    A rule fits its host and all subdomains where the URL's path starts with the rule's; the longest host and path
    together wins, then the longer host, then block over allow. Null URLs and those without "://" have an empty host and
    path and get the default. Repeated rows and ids stay as they are; without rows or rules there is nothing to match.
    The rows of a bucket are salted over all partitions and every salt gets the bucket's borders, so that a host
    with most of the rows is spread evenly.
    """
    salts = int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    host, path = split_url(url_col)
    urls = pages.select(F.col(id_col).alias("id"), host.alias("host"), path.alias("path"), F.xxhash64(id_col, url_col).alias("h"))
    urls = urls.select("id", "host", "path", F.element_at(_labels("host"), 1).alias("bucket"), F.pmod("h", F.lit(salts)).cast("int").alias("salt"), _key(_labels("host")).alias("key"))
    at = borders(rules).select("bucket", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"), "key", "stack")
    swept = urls.withColumn("is_url", F.lit(1)).unionByName(at.withColumn("is_url", F.lit(0)), allowMissingColumns=True)
    order = Window.partitionBy("bucket", "salt").orderBy("key", "is_url").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    active = swept.withColumn("active", F.last("stack", ignorenulls=True).over(order)).where("is_url = 1")
    best = F.array_max(F.filter("active", lambda r: F.startswith(F.col("path"), r["path"])))
    return active.select(F.col("id").alias(id_col), "host", "path", best.alias("best")).select(id_col, "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.verdict", F.lit(default)).alias("verdict"))
