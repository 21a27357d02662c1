"""Every method, variant, baseline and workload as a query over the given tables, with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from streamtruss.operators import adjacency, bounds, community, layers, lifetime, live, peel, region, relops, triangles, trussness, windowing
from streamtruss.plans import metrics, workloads
from streamtruss.plans import oracles as O
from streamtruss.plans.durable import cut, release, scratch
from streamtruss.sources import streams
from streamtruss.streaming import replay

Query = Callable[[SparkSession, str], DataFrame]


def _events(spark: SparkSession, sf: str) -> int:
    return spark.read.parquet(f"{sf}/events.parquet").agg(F.max("event_id")).first()[0]


def _lines(spark: SparkSession, sf: str) -> int:
    return spark.read.parquet(f"{sf}/lineitem.parquet").count()


def relay_window(spark: SparkSession, sf: str, share: int = 5) -> DataFrame:
    """Snapshot of the last 1/share of the relay stream."""
    n = _events(spark, sf)
    return windowing.snapshot(streams.relay(spark, sf), n, (n + 1) // share)


def trade_window(spark: SparkSession, sf: str, tau: int = 200) -> DataFrame:
    return windowing.snapshot(streams.trade(spark, sf), _lines(spark, sf), tau)


def handoff_window(spark: SparkSession, sf: str, tau: int = 2000) -> DataFrame:
    arrivals = streams.handoff(spark, sf)
    return windowing.snapshot(arrivals, arrivals.agg(F.max("ord")).first()[0], tau)


def relay_slides(spark: SparkSession, sf: str, tau_share: int = 5, beta_share: int = 20) -> dict:
    """Every slide of the whole stream; window and stride are shares of it."""
    n = _events(spark, sf) + 1
    beta = max(1, n // beta_share)
    return {"tau": max(1, n // tau_share), "beta": beta, "lo": 1, "hi": (n - 1) // beta}


_N = f"({O.N_EVENTS} + 1)"
RELAY_SQL = O.window(O.RELAY, O.N_EVENTS, f"({_N} // 5)")
TRADE_SQL = O.window(O.TRADE, O.N_LINES, "200")
TRADE6_SQL = O.window(O.TRADE, O.N_LINES, "600")
BETA = f"({_N} // 20)"
LAST = f"({O.N_EVENTS} // {BETA})"
SLIDES_SQL = O.slides(O.RELAY, f"({_N} // 5)", BETA, "1", LAST, 1, 1)
#: The snapshots before and after the last slide.
OLD_SQL, NEW_SQL = (O.window(O.RELAY, f"(({LAST} - {i}) * {BETA})", f"({_N} // 5)") for i in (1, 0))


def _step(spark: SparkSession, sf: str) -> dict:
    w = relay_slides(spark, sf)
    at, tau, beta = w["hi"] * w["beta"], w["tau"], w["beta"]
    arrivals = cut(streams.relay(spark, sf).where(F.col("t") > at - tau - beta), "arrivals")
    d = windowing.delta(arrivals, at, tau, beta)
    return {"old": windowing.snapshot(arrivals, at - beta, tau), "new": windowing.snapshot(arrivals, at, tau), "entered": d.where("side = 'entered'"), "expired": d.where("side = 'expired'")}


def _region_update(spark: SparkSession, sf: str) -> DataFrame:
    s = _step(spark, sf)
    return region.update(peel.truss(s["old"], 1, 1), s["new"], s["expired"], s["entered"], 1, 1)


def _layers_after(spark: SparkSession, sf: str) -> DataFrame:
    s = _step(spark, sf)
    return layers.slide(layers.build(s["old"], 1, 1), s["expired"], s["entered"], 1, 1)


def _layers_by_steps(spark: SparkSession, sf: str) -> DataFrame:
    """Deletions and insertions as two passes of their own."""
    s = _step(spark, sf)
    return layers.insert(layers.delete(layers.build(s["old"], 1, 1), s["expired"], 1, 1), s["entered"], 1, 1)


def _index_after(spark: SparkSession, sf: str) -> DataFrame:
    s = _step(spark, sf)
    return trussness.update(trussness.build(s["old"].select("src", "dst")), s["new"].select("src", "dst"), s["entered"])


def _monitor(method: str, *opts: str) -> Query:
    return lambda spark, sf: community.monitor(streams.relay(spark, sf), kc=1, kf=1, method=method, opts=opts, **relay_slides(spark, sf))


#: Thresholds of the concurrent queries.
GRID = [(100 * c + f, c, f) for c in range(3) for f in range(3)]


def _monitor_many(method: str, *opts: str) -> Query:
    return lambda spark, sf: community.monitor_many(streams.relay(spark, sf), queries=GRID, method=method, opts=opts, **relay_slides(spark, sf))


def _slide_measures(spark: SparkSession, sf: str) -> DataFrame:
    """What every slide takes in, drops and holds, and the size of its community, by the layered method."""
    return _work(spark, sf, ("layered", ())).select("slide_id", "arrivals", "snapshot", "entered", "expired", "community")


def _work(spark: SparkSession, sf: str, how: tuple) -> DataFrame:
    w = relay_slides(spark, sf)
    rows = live.segmented(streams.relay(spark, sf), w["tau"], w["beta"], w["lo"], w["hi"], slides=w["hi"])
    return live.over_slides(rows, w["tau"], w["beta"], [(0, 1, 1)], w["lo"], w["hi"], *how, slides=w["hi"], what="work")


def _work_per_slide(spark: SparkSession, sf: str) -> DataFrame:
    """Deterministic counters of every method and slide: edges looked at, edges that enter a peel, layers moved, rows of state."""
    out = None
    for name, how in workloads.METHODS.items():
        one = _work(spark, sf, how).drop("seconds", "qid").withColumn("method", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


def _swept(spark: SparkSession, sf: str, settings: list[tuple[int, int, int, int, int]], method: str = "layered", opts: tuple = ()) -> DataFrame:
    """(setting, slide_id, edges) of the relay stream under (setting, tau share, stride as a percentage of tau, kc, kf), all slides."""
    n, arrivals, out = _events(spark, sf) + 1, cut(streams.relay(spark, sf), "arrivals"), None
    windows: dict[tuple, list[tuple[int, int, int]]] = {}
    for code, share, percent, kc, kf in settings:  # one index, or one large graph, serves all thresholds of a window; else settings run side by side
        windows.setdefault((share, percent, None if method == "index" or n > live.SEGMENT_ROWS else code), []).append((code, kc, kf))
    for (share, percent, _), queries in windows.items():
        tau = max(1, n // share)
        beta = max(1, tau * percent // 100)
        found = community.monitor_many(arrivals, tau, beta, queries, 1, (n - 1) // beta, method=method, opts=opts)
        one = found.groupBy("qid", "slide_id").agg(F.count("*").alias("edges")).select(F.col("qid").alias("setting"), "slide_id", "edges")
        out = one if out is None else out.unionByName(one)
    return out


def _swept_sql(settings: list[tuple[int, int, int, int, int]]) -> str:
    parts = []
    for code, share, percent, kc, kf in settings:
        tau = f"({_N} // {share})"
        beta = f"({tau} * {percent} // 100)"
        parts.append(f"SELECT {code} * 100000 + g AS g, src, dst, kc, kf FROM ({O.slides(O.RELAY, tau, beta, '1', f'({O.N_EVENTS} // {beta})', kc, kf)})")
    return O.with_peel(" UNION ALL ".join(parts), "SELECT (g // 100000)::BIGINT AS setting, (g % 100000)::BIGINT AS slide_id, count(*) AS edges FROM layers WHERE layer IS NULL GROUP BY ALL")


#: (setting, window as 1 / share of the stream, stride as a percentage of it, kc, kf)
SWEEPS = {
    "exp_window_sizes": [(i, share, 50, 1, 1) for i, share in enumerate((10, 5, 2))],
    "exp_strides": [(p, 5, p, 1, 1) for p in (20, 35, 50, 80, 100)],
    "exp_thresholds": [(100 * c + f, 3, 50, c, f) for c, f in ((0, 1), (1, 1), (2, 1), (1, 0), (1, 2), (1, 3))],
}
BY = {"index": ("index", ()), "optimized": ("full", ("bounds", "region", "lifetime")), "layered": ("layered", ())}


def _query_vertices(spark: SparkSession, sf: str) -> DataFrame:
    """(vertices, slide_id, edges): communities that cover the first 1 to 8 vertices of the last slide's, and one that is absent (9)."""
    w = relay_slides(spark, sf)
    found = cut(community.monitor(streams.relay(spark, sf), kc=1, kf=1, method="layered", **w), "found")
    inside = [r.v for r in community.members(found.where(F.col("slide_id") == w["hi"])).select("v").orderBy("v").limit(8).collect()]
    out = None
    for j in range(1, 10):
        q = inside[:j] if j < 9 else [*inside, -1]
        one = community.covering(found, q).groupBy("slide_id").agg(F.count("*").alias("edges")).select(F.lit(j).cast("long").alias("vertices"), "slide_id", "edges")
        out = one if out is None else out.unionByName(one)
    return out


QUERY_VERTICES_SQL = O.with_peel(
    SLIDES_SQL,
    f", c AS (SELECT g, src, dst FROM layers WHERE layer IS NULL), m AS (SELECT DISTINCT g, unnest([src, dst]) AS v FROM c), first AS (SELECT v, row_number() OVER (ORDER BY v) AS r FROM m WHERE g = {LAST} QUALIFY row_number() OVER (ORDER BY v) <= 8), n AS (SELECT g, count(*) AS edges FROM c GROUP BY g), j AS (SELECT unnest(range(1, 9)) AS j) SELECT j::BIGINT AS vertices, n.g::BIGINT AS slide_id, edges FROM n, j WHERE (SELECT count(*) FROM first JOIN m ON m.v = first.v AND m.g = n.g WHERE r <= j) = (SELECT count(*) FROM first WHERE r <= j)",
)


def _undirected_windows(spark: SparkSession, sf: str) -> DataFrame:
    """(share, k, edges) of undirected trusses over windows of the hash-clocked neighbour graph."""
    knn, out = cut(streams.knn(spark, sf), "knn"), None
    for share in (4, 2, 1):
        window = knn.where(F.col("t") > 2_147_483_647 - 2_147_483_647 // share)
        for k in (1, 2):
            one = community.ktruss_undirected(window, k).agg(F.count("*").alias("edges")).select(F.lit(share).cast("long").alias("share"), F.lit(k).cast("long").alias("k"), "edges")
            out = one if out is None else out.unionByName(one)
    return out


def _clocked_sql(share: int) -> str:
    """Both directions of the edges of a window of the hash clock, keyed for peeling with kc = kf = k."""
    t = "(src * 1000003 + dst * 998244353 + 777767777) % 2147483647"
    window = f"SELECT src, dst FROM ({O.KNN}) WHERE {t} > 2147483647 - 2147483647 // {share}"
    return f"SELECT DISTINCT {share} * 10 + k AS g, a AS src, b AS dst, k AS kc, k AS kf FROM (SELECT src AS a, dst AS b FROM ({window}) UNION SELECT dst, src FROM ({window})), (SELECT unnest([1, 2]) AS k)"


UNDIRECTED_SQL = O.with_peel(" UNION ALL ".join(_clocked_sql(s) for s in (4, 2, 1)), "SELECT (a.g // 10)::BIGINT AS share, (a.g % 10)::BIGINT AS k, (SELECT count(*) FROM layers l WHERE l.g = a.g AND l.layer IS NULL AND l.src < l.dst) AS edges FROM (SELECT unnest([41, 42, 21, 22, 11, 12]) AS g) a")


def _cost_terms(spark: SparkSession, sf: str) -> DataFrame:
    terms = metrics.cost_terms(relay_window(spark, sf).select("src", "dst"), 1, 1)
    return spark.createDataFrame([(k, v) for k, v in terms.items() if k != "wedges"], "term string, value long")


COST_SQL = O.with_peel(
    O.keyed(RELAY_SQL, 1, 1),
    f", s AS ({O.supports('e0')}), p AS (SELECT DISTINCT least(src, dst) AS a, greatest(src, dst) AS b FROM e0) SELECT 'edges' AS term, count(*) AS value FROM e0 UNION ALL SELECT 'max_support', max(greatest(csup, fsup)) FROM s UNION ALL SELECT 'rounds', coalesce(max(layer), 0) FROM layers UNION ALL SELECT 'triangles', (SELECT count(*) FROM p x JOIN p y ON y.a = x.a AND y.b > x.b JOIN p z ON z.a = x.b AND z.b = y.b)",
)


def _layer_changes(spark: SparkSession, sf: str) -> DataFrame:
    s = _step(spark, sf)
    old = cut(layers.build(s["old"], 1, 1), "layers")
    return metrics.layer_changes(old, layers.slide(old, s["expired"], s["entered"], 1, 1))


LAYER_CHANGES_SQL = O.with_peel(
    f"SELECT 0 AS g, src, dst, 1 AS kc, 1 AS kf FROM ({OLD_SQL}) UNION ALL SELECT 1, src, dst, 1, 1 FROM ({NEW_SQL})",
    ", o AS (SELECT * FROM layers WHERE g = 0), n AS (SELECT * FROM layers WHERE g = 1) SELECT CASE WHEN o.src IS NULL THEN 'came' WHEN n.src IS NULL THEN 'went' WHEN coalesce(n.layer, 1000000) > coalesce(o.layer, 1000000) THEN 'rose' WHEN coalesce(n.layer, 1000000) < coalesce(o.layer, 1000000) THEN 'sank' ELSE 'stayed' END AS kind, count(*) AS edges FROM o FULL JOIN n ON n.src = o.src AND n.dst = o.dst GROUP BY ALL",
)


def _kmax_streams(spark: SparkSession, sf: str) -> DataFrame:
    """Largest thresholds of pure trusses in a fifth of the relay stream and 600 arrivals of trade."""
    out = None
    for name, edges in (("relay", relay_window(spark, sf)), ("trade", trade_window(spark, sf, 600))):
        one = bounds.kmax(edges).select(F.lit(name).alias("dataset"), "kc_max", "kf_max")
        out = one if out is None else out.unionByName(one)
    return out


def _kmax_sql(edges: str, kc: int, kf: int) -> str:
    c, f = (O.with_peel(O.grid(edges, *r), "SELECT g FROM layers WHERE layer IS NULL") for r in ((range(kc), range(1)), (range(1), range(kf))))
    return f"(SELECT max(g // 100) FROM ({c}))::BIGINT AS kc_max, (SELECT max(g) FROM ({f}))::BIGINT AS kf_max"


def _replayed_bad(spark: SparkSession, sf: str) -> DataFrame:
    """Arrivals with a null, kept apart from the stream: lines that came back have no time here."""
    lines = spark.read.parquet(f"{sf}/lineitem.parquet")
    t = F.when(F.col("l_returnflag") != "R", F.datediff("l_shipdate", F.lit("1970-01-01")))
    good, bad = streams.to_arrivals(lines.withColumn("t_", t), "l_partkey", "l_suppkey", "t_")
    return good.agg(F.count("*").alias("n")).withColumn("kind", F.lit("good")).unionByName(bad.agg(F.count("*").alias("n")).withColumn("kind", F.lit("bad")))


def _life(spark: SparkSession, sf: str) -> tuple[DataFrame, dict]:
    w = relay_slides(spark, sf)
    return cut(windowing.snapshot(streams.relay(spark, sf), w["hi"] * w["beta"], w["tau"]), "snapshot"), w


def _life_supports(spark: SparkSession, sf: str) -> DataFrame:
    snapshot, w = _life(spark, sf)
    return lifetime.predict(snapshot, w["hi"] * w["beta"], w["tau"], w["beta"], "long")


def _life_candidates(spark: SparkSession, sf: str) -> DataFrame:
    snapshot, w = _life(spark, sf)
    return lifetime.candidates(lifetime.predict(snapshot, w["hi"] * w["beta"], w["tau"], w["beta"], "long"), w["hi"] + 2, 1, 1)


def _life_read(spark: SparkSession, sf: str) -> DataFrame:
    snapshot, w = _life(spark, sf)
    return lifetime.at(lifetime.predict(snapshot, w["hi"] * w["beta"], w["tau"], w["beta"]), w["hi"] + 2)


#: Streams by position, with their SQL, and those on the hash clock.
ORDINAL = {"relay": O.RELAY, "trade": O.TRADE, "handoff": O.HANDOFF}
CLOCKED = {"copurchase": O.COPURCHASE, "shoppers": O.SHOPPERS, "knn": O.KNN, "pagelinks": O.PAGELINKS, "buys": O.BUYS}


def _dataset_stats(spark: SparkSession, sf: str) -> DataFrame:
    """Vertices, edges and average degree of the whole of every stream, largest thresholds with a pure truss in a window of its last fifth.

    The fifth is one of positions, or of the hash clock for graphs without times. Links are counted by their texts.
    """
    names = [*ORDINAL, *CLOCKED]
    graphs = windows = None
    with scratch("stats"):
        for name in names:
            arrivals = cut(getattr(streams, name)(spark, sf).select("src", "dst", "t"), "arrivals")
            release(spark)
            edges = arrivals.select(F.lit(name).alias("dataset"), "src", "dst")
            edges = edges.distinct() if name in (*ORDINAL, "knn") else edges  # the others are so already
            at = streams.CLOCK if name in CLOCKED else arrivals.agg(F.max("t")).first()[0] or 0
            last = windowing.snapshot(arrivals, at, max(1, at // 5)).select(F.lit(name).alias("dataset"), "src", "dst")
            graphs = graphs if name == "pagelinks" else edges if graphs is None else graphs.unionByName(edges)
            windows = last if windows is None else windows.unionByName(last)
        links = streams.hrefs(spark, sf).select(F.concat(F.lit("page "), "page_id").alias("src"), F.concat(F.lit("href "), "href").alias("dst")).distinct()
        stats = adjacency.stats(graphs, ("dataset",)).unionByName(adjacency.stats(links).withColumn("dataset", F.lit("pagelinks")))
        limits = bounds.kmax(cut(windows, "windows"), ("dataset",))
        found = spark.createDataFrame([(n,) for n in names], "dataset string").join(stats, "dataset", "left").join(limits, "dataset", "left")
        return cut(found.fillna(0, ["n", "m", "kc_max", "kf_max"]).coalesce(1), "stats")


def _census_sql(edges: str) -> str:
    cycles = "SELECT count(*) // 3 AS n FROM e a JOIN e b ON b.src = a.dst JOIN e c ON c.src = b.dst AND c.dst = a.src"
    flows = "SELECT count(*) AS n FROM e a JOIN e b ON b.src = a.dst JOIN e c ON c.src = a.src AND c.dst = b.dst"
    return f"WITH e AS ({edges}) SELECT (SELECT n FROM ({cycles}))::BIGINT AS cycles, (SELECT n FROM ({flows}))::BIGINT AS flows"


def _multi(spark: SparkSession, sf: str) -> DataFrame:
    table = spark.createDataFrame([(100 * c + f, c, f) for c in range(4) for f in range(4)], "qid long, kc long, kf long")
    return peel.truss_multi(trade_window(spark, sf, 600), table)


def _evolution(spark: SparkSession, sf: str) -> DataFrame:
    return community.evolution(cut(community.monitor(streams.relay(spark, sf), kc=1, kf=1, method="layered", **relay_slides(spark, sf)), "found"))


EVOLUTION_SQL = O.with_peel(
    SLIDES_SQL,
    ", m AS (SELECT DISTINCT g, unnest([src, dst]) AS v FROM layers WHERE layer IS NULL) SELECT coalesce(a.g, b.g + 1)::BIGINT AS slide_id, coalesce(a.v, b.v) AS vertex, CASE WHEN b.v IS NULL THEN 'join' WHEN a.v IS NULL THEN 'leave' ELSE 'stay' END AS change FROM m a FULL JOIN m b ON b.g + 1 = a.g AND b.v = a.v WHERE coalesce(a.g, b.g + 1) <= (SELECT max(g) FROM m)",
)


def _last_fifth_sql(name: str) -> str:
    """Edges of the window; of links the whole, as tokens differ here: no window of a bipartite graph has a triangle either."""
    if name in ORDINAL:
        at = f"(SELECT max(ord) FROM ({ORDINAL[name]}))"
        return O.window(ORDINAL[name], at, f"greatest(1, {at} // 5)")
    t = "(src % 2147483647 * 1000003 + dst % 2147483647 * 998244353 + 777767777) % 2147483647"
    return f"SELECT src, dst FROM ({CLOCKED[name]})" + ("" if name == "pagelinks" else f" WHERE {t} > 2147483647 - 2147483647 // 5")


_STATS = " UNION ALL ".join(
    f"SELECT {g} AS g, '{name}' AS dataset, n, m, round(2.0 * m / n, 6)::DOUBLE AS avg_degree FROM (SELECT count(*) AS m FROM (SELECT DISTINCT src, dst FROM ({sql}))), (SELECT count(DISTINCT v) AS n FROM (SELECT unnest([src, dst]) AS v FROM ({sql})))"
    for g, (name, sql) in enumerate((ORDINAL | CLOCKED).items())
)
STATS_SQL = O.limits(
    " UNION ALL ".join(f"SELECT {g} AS g, src, dst FROM ({_last_fifth_sql(name)})" for g, name in enumerate(ORDINAL | CLOCKED)),
    f"SELECT dataset, n, m, avg_degree, coalesce(kc_max, 0) AS kc_max, coalesce(kf_max, 0) AS kf_max FROM ({_STATS}) LEFT JOIN limits USING (g)",
)

_PAIRS = "SELECT least(src, dst) AS lo, greatest(src, dst) AS hi, max((src < dst)::INT)::BIGINT AS fwd, max((src > dst)::INT)::BIGINT AS bwd FROM ({}) GROUP BY 1, 2"
_LAYERED = "SELECT src, dst, layer FROM layers"
_UNDIRECTED = f"SELECT DISTINCT a AS src, b AS dst FROM (SELECT src AS a, dst AS b FROM ({O.KNN}) UNION SELECT dst, src FROM ({O.KNN}))"


def table() -> dict[str, tuple[Query, str]]:
    """Name -> (query, SQL)."""
    relay, trade = O.keyed(RELAY_SQL), O.keyed(TRADE_SQL)
    out: dict[str, tuple[Query, str]] = {
        # windows
        "snapshot_ordinal": (relay_window, RELAY_SQL),
        "snapshot_time": (lambda s, d: windowing.snapshot(streams.relay(s, d, "time"), 1_706_400_000_000_000, 86_400_000_000), O.window("SELECT a.user_id AS src, b.user_id AS dst, epoch_us(b.ts) AS ord FROM events a JOIN events b ON b.event_id = a.event_id + 1 WHERE a.user_id != b.user_id", "1706400000000000", "86400000000")),
        "slides_assigned": (lambda s, d: windowing.assign(streams.relay(s, d), **relay_slides(s, d)), f"SELECT g AS slide_id, src, dst, t_last FROM ({SLIDES_SQL})"),
        "slide_delta": (lambda s, d: (lambda w: windowing.delta(streams.relay(s, d), w["hi"] * w["beta"], w["tau"], w["beta"]))(relay_slides(s, d)), f"WITH o AS ({OLD_SQL}), n AS ({NEW_SQL}) SELECT 'entered' AS side, * FROM n ANTI JOIN o USING (src, dst) UNION ALL SELECT 'expired', * FROM o ANTI JOIN n USING (src, dst)"),
        "tumbling_snapshot": (lambda s, d: windowing.assign(streams.trade(s, d), 500, 500), f"SELECT (ord + 499) // 500 AS slide_id, src, dst, max(ord) AS t_last FROM ({O.TRADE}) GROUP BY ALL"),
        "gapped_snapshot": (lambda s, d: windowing.assign(streams.trade(s, d), 300, 500), f"SELECT (ord + 499) // 500 AS slide_id, src, dst, max(ord) AS t_last FROM ({O.TRADE}) WHERE (ord + 499) // 500 * 500 - 300 < ord GROUP BY ALL"),
        "slide_grid": (lambda s, d: (lambda w: windowing.slides(s, 1, w["hi"] * w["beta"], w["beta"]).withColumnRenamed("at", "position"))(relay_slides(s, d)), f"SELECT i AS slide_id, i * {BETA} AS position FROM (SELECT unnest(range(1, {LAST} + 1)) AS i)"),
        "bad_arrivals": (_replayed_bad, "SELECT 'bad' AS kind, count(*) FILTER (l_returnflag = 'R' OR l_returnflag IS NULL) AS n FROM lineitem UNION ALL SELECT 'good', count(*) FILTER (l_returnflag != 'R' AND l_partkey != l_suppkey) FROM lineitem"),
        # graphs
        "neighbors_in_out": (lambda s, d: adjacency.neighbors(trade_window(s, d)).select("v", F.concat_ws(",", "in_n").alias("in_n"), F.concat_ws(",", "out_n").alias("out_n")), f"WITH e AS ({TRADE_SQL}) SELECT v, coalesce((SELECT string_agg(src::VARCHAR, ',' ORDER BY src) FROM e WHERE dst = v), '') AS in_n, coalesce((SELECT string_agg(dst::VARCHAR, ',' ORDER BY dst) FROM e WHERE src = v), '') AS out_n FROM (SELECT DISTINCT unnest([src, dst]) AS v FROM e)"),
        "degree_stats": (lambda s, d: adjacency.stats(relay_window(s, d)), f"WITH e AS ({RELAY_SQL}) SELECT n, m, round(2.0 * m / n, 6)::DOUBLE AS avg_degree FROM (SELECT count(*) AS m FROM e), (SELECT count(DISTINCT v) AS n FROM (SELECT unnest([src, dst]) AS v FROM e))"),
        "pairs": (lambda s, d: adjacency.pairs(trade_window(s, d)).select("lo", "hi", *[F.greatest(F.lit(0), F.col(c)).alias(c) for c in ("fwd", "bwd")]), _PAIRS.format(TRADE_SQL)),
        "triples": (lambda s, d: triangles.list_triples(trade_window(s, d)).withColumn("m6", F.col("m6").cast("long")), f"WITH p AS ({_PAIRS.format(TRADE_SQL)}) SELECT a.lo AS x, a.hi AS y, b.hi AS z, a.fwd + 2 * a.bwd + 4 * b.fwd + 8 * b.bwd + 16 * c.fwd + 32 * c.bwd AS m6 FROM p a JOIN p b ON b.lo = a.lo AND b.hi > a.hi JOIN p c ON c.lo = a.hi AND c.hi = b.hi"),
        "triangle_census": (lambda s, d: triangles.census(relay_window(s, d)), _census_sql(RELAY_SQL)),
        "dataset_stats": (_dataset_stats, STATS_SQL),
        # supports
        "supports_relay": (lambda s, d: triangles.supports(relay_window(s, d)), O.with_supports(relay, "SELECT src, dst, csup, fsup FROM sup")),
        "supports_trade": (lambda s, d: triangles.supports(trade_window(s, d)), O.with_supports(trade, "SELECT src, dst, csup, fsup FROM sup")),
        "supports_all_slides": (lambda s, d: triangles.supports(windowing.assign(streams.relay(s, d), **relay_slides(s, d)), ("slide_id",)), O.with_supports(SLIDES_SQL, "SELECT g AS slide_id, src, dst, csup, fsup FROM sup")),
        "witness_lists": (lambda s, d: triangles.witnesses(trade_window(s, d)), f"WITH e0 AS ({trade}), c AS ({O._cycle_rows('e0')}), f AS (SELECT DISTINCT src, dst, w FROM ({O._flow_rows('e0')})) SELECT coalesce(c.src, f.src) AS src, coalesce(c.dst, f.dst) AS dst, coalesce(c.w, f.w) AS w, c.w IS NOT NULL AS cyc, f.w IS NOT NULL AS flow FROM c FULL JOIN f ON c.src = f.src AND c.dst = f.dst AND c.w = f.w"),
        # peels; the first goes through distributed rounds to the end
        "truss_trade_1_1": (lambda s, d: peel.truss(trade_window(s, d), 1, 1, endgame=0), O.truss(O.keyed(TRADE_SQL, 1, 1))),
        "truss_trade_3_3": (lambda s, d: peel.truss(trade_window(s, d, 600), 3, 3), O.truss(O.keyed(TRADE6_SQL, 3, 3))),
        "truss_relay_1_1": (lambda s, d: peel.truss(relay_window(s, d), 1, 1), O.truss(O.keyed(RELAY_SQL, 1, 1))),
        "truss_relay_2_1": (lambda s, d: peel.truss(relay_window(s, d, 2), 2, 1), O.truss(O.keyed(O.window(O.RELAY, O.N_EVENTS, f"({_N} // 2)"), 2, 1))),
        "truss_cycle_only": (lambda s, d: peel.truss(relay_window(s, d), 1, 0), O.truss(O.keyed(RELAY_SQL, 1, 0))),
        "truss_flow_only": (lambda s, d: peel.truss(relay_window(s, d), 0, 1), O.truss(O.keyed(RELAY_SQL, 0, 1))),
        "truss_all_slides": (lambda s, d: community.all_slides(streams.relay(s, d), kc=1, kf=1, **relay_slides(s, d)), O.with_peel(SLIDES_SQL, "SELECT g AS slide_id, src, dst FROM layers WHERE layer IS NULL")),
        "truss_multi_query": (_multi, O.with_peel(O.grid(TRADE6_SQL, range(4), range(4)), "SELECT g::BIGINT AS qid, src, dst FROM layers WHERE layer IS NULL")),
        "truss_handoff_2_1": (lambda s, d: peel.truss(handoff_window(s, d), 2, 1), O.truss(O.keyed(O.window(O.HANDOFF, f"(SELECT max(ord) FROM ({O.HANDOFF}))", "2000"), 2, 1))),
        "truss_knn_1_1": (lambda s, d: peel.truss(streams.knn(s, d), 1, 1), O.truss(O.keyed(O.KNN, 1, 1))),
        "peel_order": (lambda s, d: peel.order(trade_window(s, d), 1, 1), O.with_peel(O.keyed(TRADE_SQL, 1, 1), "SELECT src, dst, layer, CASE WHEN layer IS NOT NULL THEN row_number() OVER (ORDER BY layer NULLS LAST, src, dst) END AS rank FROM layers")),
        "community_q": (lambda s, d: community.search(relay_window(s, d), [1], 1, 1), O.with_peel(O.keyed(RELAY_SQL, 1, 1), ", c AS (SELECT src, dst FROM layers WHERE layer IS NULL) SELECT * FROM c WHERE (SELECT count(*) FROM c WHERE src = 1 OR dst = 1) > 0")),
        "community_q_absent": (lambda s, d: community.search(relay_window(s, d), [1, -7], 1, 1), "SELECT 0::BIGINT AS src, 0::BIGINT AS dst WHERE false"),
        "buys_control": (lambda s, d: peel.truss(streams.buys(s, d), 0, 1), "SELECT 0::BIGINT AS src, 0::BIGINT AS dst WHERE false"),
        "pagelinks_control": (lambda s, d: peel.truss(streams.pagelinks(s, d), 0, 1), "SELECT 0::BIGINT AS src, 0::BIGINT AS dst WHERE false"),
        # bounds
        "h_index_cycle": (lambda s, d: bounds.h_bounds(relay_window(s, d)).select("src", "dst", F.col("c_h").alias("h")), O.h_bound(relay, "cycle")),
        "h_index_flow_max": (lambda s, d: bounds.h_bounds(relay_window(s, d)).select("src", "dst", F.col("f_h").alias("h")), O.h_bound(relay, "flow")),
        "h_index_flow_min": (lambda s, d: bounds.h_bounds(relay_window(s, d), multi="min").select("src", "dst", F.col("f_h").alias("h")), O.h_bound(relay, "flow", "min")),
        "pruned_by_bounds": (lambda s, d: bounds.prune(relay_window(s, d), 1, 3).select("src", "dst"), f"SELECT c.src, c.dst FROM ({O.h_bound(relay, 'cycle')}) c JOIN ({O.h_bound(relay, 'flow')}) f ON f.src = c.src AND f.dst = c.dst WHERE c.h >= 1 AND f.h >= 3"),
        "exact_cm": (lambda s, d: bounds.exact_bounds(trade_window(s, d, 600)).select("src", "dst", "cm"), O.with_peel(O.grid(TRADE6_SQL, range(1, 9), range(1)), "SELECT e.src, e.dst, coalesce(max(l.g // 100), 0)::BIGINT AS cm FROM (SELECT DISTINCT src, dst FROM e0) e LEFT JOIN layers l ON l.src = e.src AND l.dst = e.dst AND l.layer IS NULL GROUP BY ALL")),
        "exact_fm": (lambda s, d: bounds.exact_bounds(trade_window(s, d, 600)).select("src", "dst", "fm"), O.with_peel(O.grid(TRADE6_SQL, range(1), range(1, 15)), "SELECT e.src, e.dst, coalesce(max(l.g), 0)::BIGINT AS fm FROM (SELECT DISTINCT src, dst FROM e0) e LEFT JOIN layers l ON l.src = e.src AND l.dst = e.dst AND l.layer IS NULL GROUP BY ALL")),
        "kmax": (lambda s, d: bounds.kmax(trade_window(s, d, 600)), f"SELECT (SELECT max(g // 100) FROM ({O.with_peel(O.grid(TRADE6_SQL, range(9), range(1)), 'SELECT g FROM layers WHERE layer IS NULL')}))::BIGINT AS kc_max, (SELECT max(g) FROM ({O.with_peel(O.grid(TRADE6_SQL, range(1), range(15)), 'SELECT g FROM layers WHERE layer IS NULL')}))::BIGINT AS kf_max"),
        # regions
        "region_seeds": (lambda s, d: (lambda x: region.seeds(x["new"], x["entered"], 1, 1))(_step(s, d)), O.with_supports(O.keyed(NEW_SQL), f"SELECT s.src, s.dst FROM sup s ANTI JOIN ({OLD_SQL}) o USING (src, dst) WHERE csup >= 1 AND fsup >= 1")),
        "region_closure": (lambda s, d: (lambda x: region.closure(x["new"], x["entered"], 1, 1))(_step(s, d)), O.closure(O.keyed(NEW_SQL), f"SELECT src, dst FROM ({NEW_SQL}) ANTI JOIN ({OLD_SQL}) o USING (src, dst)", 1, 1)),
        "region_update": (_region_update, O.truss(O.keyed(NEW_SQL, 1, 1))),
        # lifetimes
        "lifetime_supports": (_life_supports, O.with_supports(f"SELECT i AS g, src, dst, 0 AS kc, 0 AS kf FROM ({NEW_SQL}) JOIN (SELECT unnest(range({LAST}, {LAST} + 8)) AS i) ON t_last > i * {BETA} - ({_N} // 5)", "SELECT src, dst, g AS slide_id, csup, fsup FROM sup")),
        "lifetime_candidates": (_life_candidates, O.with_supports(f"SELECT 0 AS g, src, dst, 0 AS kc, 0 AS kf FROM ({NEW_SQL}) WHERE t_last > ({LAST} + 2) * {BETA} - ({_N} // 5)", "SELECT src, dst FROM sup WHERE csup >= 1 AND fsup >= 1")),
        "lifetime_truss": (lambda s, d: peel.truss(_life_candidates(s, d), 1, 1), O.truss(f"SELECT 0 AS g, src, dst, 1 AS kc, 1 AS kf FROM ({NEW_SQL}) WHERE t_last > ({LAST} + 2) * {BETA} - ({_N} // 5)")),
        "lifetime_read": (_life_read, O.with_supports(f"SELECT 0 AS g, src, dst, 0 AS kc, 0 AS kf FROM ({NEW_SQL}) WHERE t_last > ({LAST} + 2) * {BETA} - ({_N} // 5)", "SELECT src, dst, csup, fsup FROM sup")),
        # layers
        "layers_trade": (lambda s, d: layers.build(trade_window(s, d), 1, 1), O.with_peel(O.keyed(TRADE_SQL, 1, 1), _LAYERED)),
        "layers_relay": (lambda s, d: layers.build(relay_window(s, d), 1, 1), O.with_peel(O.keyed(RELAY_SQL, 1, 1), _LAYERED)),
        "layers_after_slide": (_layers_after, O.with_peel(O.keyed(NEW_SQL, 1, 1), _LAYERED)),
        "layers_by_steps": (_layers_by_steps, O.with_peel(O.keyed(NEW_SQL, 1, 1), _LAYERED)),
        "layers_remaining": (lambda s, d: layers.remaining(layers.build(relay_window(s, d), 1, 1), 3), O.with_peel(O.keyed(RELAY_SQL, 1, 1), "SELECT src, dst FROM layers WHERE layer IS NULL OR layer >= 3")),
        "layer_changes": (_layer_changes, LAYER_CHANGES_SQL),
        "layer_histogram": (lambda s, d: layers.build(relay_window(s, d), 1, 1).groupBy("layer").agg(F.count("*").alias("edges")), O.with_peel(O.keyed(RELAY_SQL, 1, 1), "SELECT layer, count(*) AS edges FROM layers GROUP BY layer")),
        "layered_community": (lambda s, d: layers.community(_layers_after(s, d)), O.truss(O.keyed(NEW_SQL, 1, 1))),
        # baselines
        "trussness_index": (lambda s, d: trussness.build(trade_window(s, d).select("src", "dst")), O.with_peel(O.grid(TRADE_SQL, range(6), range(8)), "SELECT (g % 100)::BIGINT AS kf, src, dst, max(g // 100)::BIGINT AS kc_max FROM layers WHERE layer IS NULL GROUP BY ALL")),
        "trussness_updated": (_index_after, O.with_peel(O.grid(NEW_SQL, range(6), range(8)), "SELECT (g % 100)::BIGINT AS kf, src, dst, max(g // 100)::BIGINT AS kc_max FROM layers WHERE layer IS NULL GROUP BY ALL")),
        "trussness_query": (lambda s, d: trussness.query(trussness.build(trade_window(s, d).select("src", "dst")), 1, 1), O.truss(O.keyed(TRADE_SQL, 1, 1))),
        "static_community": (lambda s, d: community.search(streams.trade(s, d).select("src", "dst").distinct(), [1], 3, 3), O.truss(O.keyed(f"SELECT DISTINCT src, dst FROM ({O.TRADE})", 3, 3))),
        "ktruss_undirected": (lambda s, d: community.ktruss_undirected(streams.knn(s, d), 2), f"""WITH RECURSIVE u AS (SELECT DISTINCT least(src, dst) AS lo, greatest(src, dst) AS hi FROM ({O.KNN})), p AS (SELECT 0 AS k, lo, hi FROM u UNION ALL (
 WITH c AS (SELECT * FROM p), b AS (SELECT lo AS a, hi AS z FROM c UNION ALL SELECT hi, lo FROM c), n AS (SELECT c.lo, c.hi, count(y.a) AS t FROM c LEFT JOIN b x ON x.a = c.lo LEFT JOIN b y ON y.a = c.hi AND y.z = x.z GROUP BY ALL)
 SELECT (SELECT max(k) FROM c) + 1, lo, hi FROM n WHERE t >= 2 AND (SELECT count(*) FROM n WHERE t < 2) > 0)), f AS (SELECT lo, hi FROM p WHERE k = (SELECT max(k) FROM p)), g AS (SELECT lo AS a, hi AS z FROM f UNION ALL SELECT hi, lo FROM f)
SELECT lo, hi FROM f WHERE (SELECT count(*) FROM g x JOIN g y ON y.z = x.z WHERE x.a = f.lo AND y.a = f.hi) >= 2"""),
        # all methods, slide by slide
        **{f"monitor_{name}": (_monitor(*how), O.with_peel(SLIDES_SQL, "SELECT g AS slide_id, src, dst FROM layers WHERE layer IS NULL")) for name, how in (("full", ("full",)), ("bounds", ("full", "bounds")), ("region", ("full", "region")), ("lifetime", ("full", "lifetime")), ("all_options", ("full", "bounds", "region", "lifetime")), ("layered", ("layered",)), ("index", ("index",)))},
        **{f"monitor_multi_{name}": (_monitor_many(*how), O.with_peel(" UNION ALL ".join(f"SELECT {q} * 100000 + g AS g, src, dst, {c} AS kc, {f} AS kf FROM ({SLIDES_SQL})" for q, c, f in GRID), "SELECT (g % 100000)::BIGINT AS slide_id, (g // 100000)::BIGINT AS qid, src, dst FROM layers WHERE layer IS NULL")) for name, how in (("layered", ("layered",)), ("index", ("index",)), ("all_options", ("full", "bounds", "region", "lifetime")))},
        # measures and experiments
        "slide_measures": (_slide_measures, O.with_peel(SLIDES_SQL, f", b AS (SELECT unnest(range(1, {LAST} + 1)) AS i), h AS (SELECT g, src, dst FROM e0) SELECT i AS slide_id, (SELECT count(*) FROM ({O.RELAY}) WHERE ord > (i - 1) * {BETA} AND ord <= i * {BETA}) AS arrivals, (SELECT count(*) FROM h WHERE g = i) AS snapshot, (SELECT count(*) FROM h a ANTI JOIN (SELECT g + 1 AS g, src, dst FROM h) c USING (g, src, dst) WHERE g = i) AS entered, (SELECT count(*) FROM (SELECT g + 1 AS g, src, dst FROM h) a ANTI JOIN h c USING (g, src, dst) WHERE g = i) AS expired, (SELECT count(*) FROM layers l WHERE l.g = i AND layer IS NULL) AS community FROM b")),
        "work_per_slide": (_work_per_slide, None),
        "cost_terms": (_cost_terms, COST_SQL),
        "dataset_limits": (_kmax_streams, f"SELECT 'relay' AS dataset, {_kmax_sql(RELAY_SQL, 6, 8)} UNION ALL SELECT 'trade', {_kmax_sql(TRADE6_SQL, 9, 15)}"),
        **{f"{name}_{by}": (lambda s, d, n=name, h=how: _swept(s, d, SWEEPS[n], *h), _swept_sql(SWEEPS[name])) for name in SWEEPS for by, how in BY.items()},
        "exp_query_vertices": (_query_vertices, QUERY_VERTICES_SQL),
        "exp_undirected_windows": (_undirected_windows, UNDIRECTED_SQL),
        "h_index_twice": (lambda s, d: bounds.h_bounds(trade_window(s, d), rounds=2).select("src", "dst", F.col("c_h").alias("h")), O.h_twice(O.keyed(TRADE_SQL))),
        "truss_validity": (lambda s, d: _validity(s, d), "SELECT 'truss' AS what, true AS holds UNION ALL SELECT 'maximal', true UNION ALL SELECT 'smaller', false"),
        # the case study
        "community_evolution": (lambda s, d: _evolution(s, d), EVOLUTION_SQL),
        "static_members": (lambda s, d: community.search(streams.relay(s, d).select("src", "dst").distinct(), [1], 2, 1), O.with_peel(O.keyed(f"SELECT DISTINCT src, dst FROM ({O.RELAY})", 2, 1), ", c AS (SELECT src, dst FROM layers WHERE layer IS NULL) SELECT * FROM c WHERE (SELECT count(*) FROM c WHERE src = 1 OR dst = 1) > 0")),
        "evolution_2_1": (lambda s, d: _case_study(s, d), O.with_peel(O.slides(O.RELAY, f"({_N} // 3)", BETA, "1", LAST, 2, 1), "SELECT g AS slide_id, count(DISTINCT src) AS senders, count(*) AS edges FROM layers WHERE layer IS NULL GROUP BY g")),
        "community_joins_leaves": (lambda s, d: _evolution(s, d).groupBy("slide_id", "change").agg(F.count("*").alias("vertices")), f"SELECT slide_id, change, count(*) AS vertices FROM ({EVOLUTION_SQL}) GROUP BY ALL"),
        "role_profile": (lambda s, d: community.roles(peel.truss(trade_window(s, d), 0, 2)), O.with_peel(O.keyed(TRADE_SQL, 0, 2), ", c AS (SELECT src, dst FROM layers WHERE layer IS NULL) SELECT v, o AS out_deg, i AS in_deg, CASE WHEN o > i THEN 'hub' WHEN o < i THEN 'authority' ELSE 'balanced' END AS role FROM (SELECT v, sum(o)::BIGINT AS o, sum(i)::BIGINT AS i FROM (SELECT src AS v, 1 AS o, 0 AS i FROM c UNION ALL SELECT dst, 0, 1 FROM c) GROUP BY v)")),
        # streaming replays: every slide that a later arrival has completed
        **{f"stream_{name}_replay": (lambda s, d, h=how: replay.truss_replay(s, d, *h), O.with_peel(O.slides(O.RELAY, f"({_N} // 5)", BETA, "1", f"(({O.N_EVENTS} - 1) // {BETA})", 1, 1), "SELECT g AS slide_id, src, dst FROM layers WHERE layer IS NULL")) for name, how in (("truss", ("full",)), ("layers", ("layered",)), ("options", ("full", ("region", "lifetime"))))},
    }
    return out | relops.table()


def _validity(spark: SparkSession, sf: str) -> DataFrame:
    snapshot = cut(relay_window(spark, sf).select("src", "dst"), "snapshot")
    found = cut(peel.truss(snapshot, 1, 1), "truss")
    one = found.orderBy("src", "dst").limit(1)
    rows = [("truss", peel.is_truss(found, 1, 1)), ("maximal", peel.is_maximal(found, snapshot, 1, 1)), ("smaller", peel.is_maximal(found.exceptAll(one), snapshot, 1, 1) if not found.isEmpty() else False)]
    return spark.createDataFrame(rows, "what string, holds boolean")


def _case_study(spark: SparkSession, sf: str) -> DataFrame:
    w = relay_slides(spark, sf, tau_share=3)
    found = community.monitor(streams.relay(spark, sf), kc=2, kf=1, method="full", opts=("bounds", "region", "lifetime"), **w)
    return found.groupBy("slide_id").agg(F.count_distinct("src").alias("senders"), F.count("*").alias("edges"))


def queries() -> dict[str, Query]:
    return {name: q for name, (q, _) in table().items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in table().items() if sql}
