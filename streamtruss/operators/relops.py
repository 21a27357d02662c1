"""Relational operators that a user of the methods needs around them, each as a query with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from streamtruss.plans import oracles as O
from streamtruss.sources import streams


def _t(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def as_of_reverse(arrivals: DataFrame) -> DataFrame:
    """(src, dst, ord, before): for every arrival, the position of the latest arrival the other way before it; null if none.

    Both ways of a pair meet in one partition, and a running maximum finds the latest: no inequality join.
    """
    pair = Window.partitionBy("lo", "hi").orderBy("ord").rowsBetween(Window.unboundedPreceding, -1)
    up = F.col("src") < F.col("dst")
    both = arrivals.select("src", "dst", "ord", F.least("src", "dst").alias("lo"), F.greatest("src", "dst").alias("hi"))
    seen = F.when(up, F.max(F.when(~up, F.col("ord"))).over(pair)).otherwise(F.max(F.when(up, F.col("ord"))).over(pair))
    return both.select("src", "dst", "ord", seen.alias("before"))


def trade_enriched(spark: SparkSession, sf: str) -> DataFrame:
    """Value of trade between regions; the small sides are below Spark's own broadcast limit or are shuffled."""
    nation = _t(spark, sf, "nation").join(_t(spark, sf, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    seller, buyer = (nation.select(F.col("n_nationkey").alias(f"{x}_key"), F.col("r_name").alias(x)) for x in ("seller", "buyer"))
    lines = _t(spark, sf, "lineitem").select("l_orderkey", "l_suppkey", "l_quantity")
    j = lines.join(_t(spark, sf, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    j = j.join(_t(spark, sf, "customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").alias("buyer_key")), "o_custkey")
    j = j.join(_t(spark, sf, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("seller_key")), "l_suppkey")
    return j.join(F.broadcast(seller), "seller_key").join(F.broadcast(buyer), "buyer_key")  # 25 nations


_ENRICHED = "SELECT l_quantity, sr.r_name AS seller, br.r_name AS buyer FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey JOIN nation sn ON sn.n_nationkey = s_nationkey JOIN region sr ON sr.r_regionkey = sn.n_regionkey JOIN nation bn ON bn.n_nationkey = c_nationkey JOIN region br ON br.r_regionkey = bn.n_regionkey"


def _props(spark: SparkSession, sf: str) -> DataFrame:
    k = F.from_json("props", "k INT")["k"]
    return _t(spark, sf, "events").groupBy(k.alias("k")).agg(F.count("*").alias("n"), F.count_distinct("user_id").alias("users"))


def _gaps(spark: SparkSession, sf: str) -> DataFrame:
    mine = Window.partitionBy("src").orderBy("ord")
    return streams.relay(spark, sf).select("src", "ord", (F.col("ord") - F.lag("ord").over(mine)).alias("gap"), F.row_number().over(mine).cast("long").alias("i"), F.sum(F.lit(1)).over(mine.rowsBetween(-4, 0)).alias("last_five"))


def _rate(spark: SparkSession, sf: str) -> DataFrame:
    ts = F.col("ts").cast("timestamp")
    return _t(spark, sf, "events").groupBy(F.window(ts, "6 hours").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.unix_micros("w.start").alias("start"), "event_type", "n")


def _sessions(spark: SparkSession, sf: str) -> DataFrame:
    ts = F.col("ts").cast("timestamp")
    s = _t(spark, sf, "events").groupBy(F.session_window(ts, "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("n"))
    return s.select("user_id", F.unix_micros("w.start").alias("start"), "n")


def _pivoted(spark: SparkSession, sf: str) -> DataFrame:
    return trade_enriched(spark, sf).groupBy("seller").pivot("buyer", ["AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST"]).count().na.fill(0).toDF("seller", "africa", "america", "asia", "europe", "middle_east")


def _senders(spark: SparkSession, sf: str) -> DataFrame:
    """A correlated EXISTS and a scalar subquery, in SQL."""
    _t(spark, sf, "events").createOrReplaceTempView("_events")
    streams.relay(spark, sf).createOrReplaceTempView("_relay")
    return spark.sql("SELECT user_id, count(*) AS n FROM _events e WHERE EXISTS (SELECT 1 FROM _relay a WHERE a.src = e.user_id AND a.dst < a.src) GROUP BY user_id HAVING count(*) > (SELECT avg(n) FROM (SELECT count(*) AS n FROM _events GROUP BY user_id))")


def _h_of_users(spark: SparkSession, sf: str) -> DataFrame:
    """The h-index as a grouped pandas aggregate: how many partners a user wrote to at least as often."""
    import pandas as pd

    def h(n: pd.Series) -> int:
        return int((n.sort_values(ascending=False).to_numpy() >= range(1, len(n) + 1)).sum())

    h.__annotations__ = {"n": pd.Series, "return": int}
    counts = streams.relay(spark, sf).groupBy("src", "dst").agg(F.count("*").alias("n"))
    return counts.groupBy("src").agg(F.pandas_udf(h, "long")("n").alias("h"))


def table() -> dict:
    r, ev = O.RELAY, "events"
    return {
        "filter_arrivals": (lambda s, d: _t(s, d, "events").where(F.col("event_type").isin("click", "purchase") & F.col("value").between(1, 200) & F.col("props").rlike('"k"') & ~F.col("user_id").eqNullSafe(F.lit(0))).select("event_id", "user_id", F.col("value").cast("long").alias("value")), f"SELECT event_id, user_id, trunc(value)::BIGINT AS value FROM {ev} WHERE event_type IN ('click', 'purchase') AND value BETWEEN 1 AND 200 AND props LIKE '%\"k\"%' AND user_id IS DISTINCT FROM 0"),
        "trade_rollup": (lambda s, d: trade_enriched(s, d).rollup("seller", "buyer").agg(F.count("*").alias("lines"), F.round(F.sum("l_quantity"), 2).alias("quantity")), f"SELECT seller, buyer, count(*) AS lines, round(sum(l_quantity), 2) AS quantity FROM ({_ENRICHED}) GROUP BY ROLLUP (seller, buyer)"),
        "trade_cube": (lambda s, d: trade_enriched(s, d).cube("seller", "buyer").agg(F.count("*").alias("lines")), f"SELECT seller, buyer, count(*) AS lines FROM ({_ENRICHED}) GROUP BY CUBE (seller, buyer)"),
        "trade_pivot": (lambda s, d: trade_enriched(s, d).groupBy("seller").pivot("buyer", ["AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST"]).count().na.fill(0).toDF("seller", "africa", "america", "asia", "europe", "middle_east"), f"SELECT seller, count(*) FILTER (buyer = 'AFRICA') AS africa, count(*) FILTER (buyer = 'AMERICA') AS america, count(*) FILTER (buyer = 'ASIA') AS asia, count(*) FILTER (buyer = 'EUROPE') AS europe, count(*) FILTER (buyer = 'MIDDLE EAST') AS middle_east FROM ({_ENRICHED}) GROUP BY seller"),
        "relay_gaps": (_gaps, f"SELECT src, ord, ord - lag(ord) OVER w AS gap, row_number() OVER w AS i, count(*) OVER (PARTITION BY src ORDER BY ord ROWS BETWEEN 4 PRECEDING AND CURRENT ROW) AS last_five FROM ({r}) WINDOW w AS (PARTITION BY src ORDER BY ord)"),
        "arrival_stats_by_type": (lambda s, d: _t(s, d, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.count_distinct("user_id").alias("users"), F.round(F.avg("value"), 6).alias("mean"), F.min("value").alias("low"), F.max("value").alias("high"), F.max_by("event_id", "event_id").alias("last"), F.bool_or(F.col("value") > 100).alias("any_high")), f"SELECT event_type, count(*) AS n, count(DISTINCT user_id) AS users, round(avg(value), 6) AS mean, min(value) AS low, max(value) AS high, max(event_id) AS last, bool_or(value > 100) AS any_high FROM {ev} GROUP BY event_type"),
        "events_by_prop": (_props, f"SELECT (props->>'k')::INT AS k, count(*) AS n, count(DISTINCT user_id) AS users FROM {ev} GROUP BY 1"),
        "arrival_rate": (_rate, f"SELECT epoch_us(time_bucket(INTERVAL 6 HOURS, ts, TIMESTAMP '1970-01-01')) AS start, event_type, count(*) AS n FROM {ev} GROUP BY ALL"),
        "user_sessions": (_sessions, f"SELECT user_id, epoch_us(min(ts)) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS session FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS fresh FROM {ev})) GROUP BY user_id, session"),
        "trade_by_month": (lambda s, d: _t(s, d, "lineitem").groupBy(F.date_format("l_shipdate", "yyyy-MM").alias("month")).agg(F.count("*").alias("lines")), "SELECT strftime(l_shipdate, '%Y-%m') AS month, count(*) AS lines FROM lineitem GROUP BY 1"),
        "busiest_users": (lambda s, d: _t(s, d, "events").groupBy("user_id").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "user_id").limit(10), f"SELECT user_id, count(*) AS n FROM {ev} GROUP BY user_id ORDER BY n DESC, user_id LIMIT 10"),
        "top_per_type": (lambda s, d: _t(s, d, "events").groupBy("event_type", "user_id").agg(F.count("*").alias("n")).withColumn("r", F.row_number().over(Window.partitionBy("event_type").orderBy(F.desc("n"), "user_id"))).where("r <= 3"), f"SELECT event_type, user_id, n, r::INTEGER AS r FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY n DESC, user_id) AS r FROM (SELECT event_type, user_id, count(*) AS n FROM {ev} GROUP BY ALL)) WHERE r <= 3"),
        "reciprocation_lag": (lambda s, d: as_of_reverse(streams.relay(s, d)), f"SELECT src, dst, ord, CASE WHEN src < dst THEN max(CASE WHEN src > dst THEN ord END) OVER w ELSE max(CASE WHEN src < dst THEN ord END) OVER w END AS before FROM ({r}) WINDOW w AS (PARTITION BY least(src, dst), greatest(src, dst) ORDER BY ord ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)"),
        "arrivals_in_slides": (_in_slides, f"WITH b AS (SELECT greatest(1, ({O.N_EVENTS} + 1) // 20) AS beta) SELECT i AS slide_id, count(*) AS n FROM b, (SELECT unnest(range(1, ({O.N_EVENTS} + beta - 1) // beta + 1)) AS i FROM b) JOIN ({r}) ON true WHERE ord > (i - 2) * beta AND ord <= i * beta GROUP BY i"),
        "edges_kept": (lambda s, d: _half(s, d, True).intersect(_half(s, d, False)), f"SELECT src, dst FROM ({r}) WHERE ord <= {O.N_EVENTS} // 2 INTERSECT SELECT src, dst FROM ({r}) WHERE ord > {O.N_EVENTS} // 2"),
        "edges_lost": (lambda s, d: _half(s, d, True).subtract(_half(s, d, False)), f"SELECT src, dst FROM ({r}) WHERE ord <= {O.N_EVENTS} // 2 EXCEPT SELECT src, dst FROM ({r}) WHERE ord > {O.N_EVENTS} // 2"),
        "edge_refresh": (lambda s, d: streams.trade(s, d).groupBy("src", "dst").agg(F.count("*").alias("arrivals"), F.max("t").alias("t_last")).where("arrivals > 1"), f"SELECT src, dst, count(*) AS arrivals, max(ord) AS t_last FROM ({O.TRADE}) GROUP BY src, dst HAVING count(*) > 1"),
        "edge_sample": (lambda s, d: streams.relay(s, d).where("(src * 31 + dst * 17 + ord) % 10 = 0").select("src", "dst", "ord"), f"SELECT src, dst, ord FROM ({r}) WHERE (src * 31 + dst * 17 + ord) % 10 = 0"),
        "layer_unpivot": (lambda s, d: _pivoted(s, d).unpivot("seller", ["africa", "america", "asia", "europe", "middle_east"], "buyer", "lines"), f"SELECT seller, lower(replace(buyer, ' ', '_')) AS buyer, count(*) AS lines FROM ({_ENRICHED}) GROUP BY ALL"),
        "active_senders": (_senders, f"SELECT user_id, count(*) AS n FROM {ev} e WHERE EXISTS (SELECT 1 FROM ({r}) a WHERE a.src = e.user_id AND a.dst < a.src) GROUP BY user_id HAVING count(*) > (SELECT avg(n) FROM (SELECT count(*) AS n FROM {ev} GROUP BY user_id))"),
        "h_index_udaf": (_h_of_users, f"SELECT src, coalesce(max(CASE WHEN n >= r THEN r END), 0)::BIGINT AS h FROM (SELECT src, n, row_number() OVER (PARTITION BY src ORDER BY n DESC) AS r FROM (SELECT src, dst, count(*) AS n FROM ({r}) GROUP BY ALL)) GROUP BY src"),
        "quiet_customers": (lambda s, d: _t(s, d, "customer").join(_t(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"), "SELECT c_custkey FROM customer ANTI JOIN orders ON o_custkey = c_custkey"),
    }


def _last(spark: SparkSession, sf: str) -> int:
    return _t(spark, sf, "events").agg(F.max("event_id")).first()[0] or 0


def _half(spark: SparkSession, sf: str, early: bool) -> DataFrame:
    middle = _last(spark, sf) // 2
    return streams.relay(spark, sf).where(F.col("ord") <= middle if early else F.col("ord") > middle).select("src", "dst")


def _in_slides(spark: SparkSession, sf: str) -> DataFrame:
    """Arrivals in every slide of the whole stream; slides are a twentieth of it, windows two slides: an arrival is in two."""
    n = _last(spark, sf)
    beta = max(1, (n + 1) // 20)
    own = F.expr(f"(ord + {beta - 1}) div {beta}")
    each = streams.relay(spark, sf).select(F.explode(F.array(own, own + 1)).alias("slide_id"))
    return each.where((F.col("slide_id") >= 1) & (F.col("slide_id") <= (n + beta - 1) // beta)).groupBy("slide_id").agg(F.count("*").alias("n"))
