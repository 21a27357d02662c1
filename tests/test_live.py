"""Slide by slide in one task and in tables, streams with late arrivals, measures, workloads, sources, SQL surface."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from streamtruss.functions import sqlapi
from streamtruss.operators import bounds, bulk, community, layers, live, peel, region
from streamtruss.plans import metrics, workloads
from streamtruss.schema import FOREVER
from streamtruss.sources import edge_lists
from streamtruss.streaming import driver
from tests import brute

METHODS = [("full", ()), ("full", ("bounds",)), ("full", ("region",)), ("full", ("lifetime",)), ("full", ("bounds", "region", "lifetime")), ("layered", ()), ("index", ())]


def stream(seed, n=80, vertices=8):
    r = random.Random(seed)
    rows = [(r.randrange(vertices), r.randrange(vertices), i + 1) for i in range(n)]
    return [x for x in rows if x[0] != x[1]]


def window(rows, at, tau):
    return {(u, v) for u, v, t in rows if at - tau < t <= at}


@pytest.mark.parametrize("method, opts", METHODS)
def test_every_method_on_every_slide(method, opts):
    for seed in range(12):
        rows = stream(seed, vertices=6 + seed % 4)
        src, dst, t = (np.array(x, dtype=np.int64) for x in zip(*rows, strict=True))
        tau, beta = [(25, 5), (20, 7), (30, 30), (15, 20)][seed % 4]
        queries = [(0, 1, 1), (1, 0, 2), (2, 2, 1)]
        for slide, qid, found, counts, _ in live.walk(src, dst, t, tau, beta, queries, 1, 80 // beta, method, opts):
            edges = window(rows, slide * beta, tau)
            assert found == brute.truss(edges, *queries[qid][1:]) and counts["snapshot"] == len(edges)


@pytest.mark.parametrize("method, opts", METHODS)
def test_every_method_on_sorted_arrays(method, opts, monkeypatch):
    queries = {0: (1, 1), 1: (0, 2), 2: (2, 1), 5: (0, 0), 6: (1, 0)}
    for seed in range(16):
        monkeypatch.setattr(bulk, "PART_TRIANGLES", (2_000_000, 0)[seed % 2])  # held, or listed anew each round
        monkeypatch.setattr(bulk, "PART_EDGES", (1, 200_000)[seed // 2 % 2])
        rows = stream(seed, vertices=6 + seed % 4)
        if seed % 3 == 0:  # components that come and go
            rows = [(u + 100 * (t // 27), v + 100 * (t // 27), t) for u, v, t in rows]
        src, dst, t = (np.array(x, dtype=np.int64) for x in zip(*rows, strict=True))
        tau, beta = [(25, 5), (20, 7), (30, 30), (15, 20)][seed // 4]
        for slide, qid, u, v, _ in bulk.walk(src, dst, t, tau, beta, [(q, *k) for q, k in queries.items()], 1, 80 // beta, method, opts):
            assert set(zip(u.tolist(), v.tolist(), strict=True)) == brute.truss(window(rows, slide * beta, tau), *queries[qid])


def test_untouched_components_are_not_peeled_again():
    ring = [(0, 1), (1, 2), (2, 0)]
    rows = [(u, v, 10 + i) for i, (u, v) in enumerate(ring)] + [(u + 10, v + 10, 20 + i) for i, (u, v) in enumerate(ring)]
    got = [(len(u), peeled) for *_, u, _, peeled in bulk.walk(*(np.array(x) for x in zip(*rows, strict=True)), 100, 15, [(0, 1, 0)], 1, 2, "layered")]
    assert got == [(3, 3), (6, 3)]


@pytest.mark.parametrize("method", ["index", "layered", "full"])
def test_windows_beyond_adjacency_sets_need_no_tables(spark, monkeypatch, method):
    monkeypatch.setattr(community, "Monitor", None)
    fits = live.fits
    monkeypatch.setattr(live, "fits", lambda rows, by=(), most=live.SEGMENT_ROWS: most != live.SEGMENT_ROWS and fits(rows, by, most))
    rows = stream(7, 60, 7)
    df = spark.createDataFrame(rows, "src long, dst long, t long")
    queries = {0: (0, 0), 3: (1, 1), 7: (0, 2)}
    got = [tuple(r) for r in community.monitor_many(df, 28, 7, [(q, *k) for q, k in queries.items()], 1, 8, method=method).collect()]
    assert len(got) == len(set(got)) and set(got) == {(i, q, *e) for i in range(1, 9) for q, k in queries.items() for e in brute.truss(window(rows, i * 7, 28), *k)}


def test_layers_of_every_edge(monkeypatch):
    kept = []
    make = live._method
    monkeypatch.setattr(live, "_method", lambda *a: kept.append(make(*a)) or kept[-1])
    for seed in range(30, 50):
        rows = stream(seed)
        kc, kf = ((1, 1), (0, 2), (2, 1), (1, 0))[seed % 4]
        for slide, *_ in live.walk(*(np.array(x, dtype=np.int64) for x in zip(*rows, strict=True)), 30, 6, [(0, kc, kf)], 1, 13, "layered"):
            got = {e: None if x >= FOREVER else x for e, x in kept[-1].layer.items()}
            assert got == brute.layers(window(rows, slide * 6, 30), kc, kf)


def test_one_index_in_tables_serves_all_queries(spark, monkeypatch):
    made, init = [], community.Monitor.__init__
    monkeypatch.setattr(community.Monitor, "__init__", lambda self, *a, **k: made.append(self) or init(self, *a, **k))
    rows = stream(5, 50)
    df = spark.createDataFrame(rows, "src long, dst long, t long")
    queries = [(0, 0, 0), (3, 1, 1), (7, 0, 2)]
    got = {tuple(r) for r in community.monitor_many(df, 28, 7, queries, 5, 6, method="index", endgame=0).collect()}
    assert got == {(i, q, *e) for i in (5, 6) for q, kc, kf in queries for e in brute.truss(window(rows, i * 7, 28), kc, kf)}
    assert len(made) == 1


@pytest.mark.parametrize("method, opts", [("layered", ()), ("full", ("bounds", "region", "lifetime"))])
def test_state_in_tables(spark, method, opts):
    rows = stream(5, 50)
    df = spark.createDataFrame(rows, "src long, dst long, t long")
    got = {tuple(r) for r in community.monitor(df, 28, 7, 1, 1, 5, 6, method=method, opts=opts, endgame=0).collect()}
    assert got == {(i, *e) for i in (5, 6) for e in brute.truss(window(rows, i * 7, 28), 1, 1)}


def test_segments_and_edge_at_a_time(spark):
    rows = stream(9, 200)
    df = spark.createDataFrame(rows, "src long, dst long, t long")
    assert live.segmented(df, 20, 1, 1, 200).select("segment").distinct().count() > 1
    got = {}
    for r in community.monitor(df, 20, 1, 1, 1, 1, 200, method="layered").collect():
        got.setdefault(r.slide_id, set()).add((r.src, r.dst))
    assert all(got.get(i, set()) == brute.truss(window(rows, i, 20), 1, 1) for i in range(1, 201))


def test_distributed_closure_and_bounds(spark):
    g = brute.random_graph(3, 8, 0.4)
    df = spark.createDataFrame(sorted(g), "src long, dst long")
    start = df.orderBy("src", "dst").limit(2)
    for mode in ("truss", "layers"):
        a, b = ({tuple(r) for r in region.closure(df, start, 1, 1, mode, endgame=e).collect()} for e in (0, None))
        assert a == b
    for multi, rounds in (("max", 2), ("min", 1)):
        a, b = ({tuple(r) for r in bounds.h_bounds(df, multi=multi, rounds=rounds, endgame=e).collect()} for e in (0, None))
        assert a == b
    found = peel.truss(df, 1, 1)
    assert peel.is_truss(found, 1, 1) and peel.is_maximal(found, df, 1, 1) and not peel.is_maximal(df, df, 9, 9)
    got = layers.delete(layers.build(df, 1, 1), start, 1, 1)
    left = g - {tuple(r) for r in start.collect()}
    assert {(r.src, r.dst): r.layer for r in got.collect()} == brute.layers(left, 1, 1)


def test_late_and_bad_arrivals(spark, tmp_path):
    state, sink, cfg = str(tmp_path / "state"), str(tmp_path / "out"), driver.Config(tau=10, beta=5, kc=1, kf=0)
    batches = [[(1, 2, 1), (2, 3, 4), (None, 1, 2), (7, 7, 3)], [(5, 6, 12)], [(3, 1, 9), (8, 9, 1), (5, 6, 16)]]
    for i, rows in enumerate(batches):
        driver.process(spark.createDataFrame(rows, "src long, dst long, t long"), i, cfg, state, sink)
    read = lambda name: {tuple(r)[:3] for r in spark.read.parquet(f"{sink}/{name}").collect()}
    assert read("bad_arrivals") == {(None, 1, 2)} and read("late_applied") == {(3, 1, 9)} and read("late_arrivals") == {(8, 9, 1)}
    # 3 -> 1 came late: the ring closes in no window that has fired, and 1 -> 2 is gone from the next
    assert spark.read.parquet(f"{state}/meta/v=2").first().fired == 3


def test_measures(spark):
    rows = stream(11, 120)
    df = spark.createDataFrame(rows, "src long, dst long, t long")
    runs = {m: metrics.run(df, 30, 6, 1, 1, 5, 20, *m) for m in METHODS[-3:]}
    full = metrics.run(df, 30, 6, 1, 1, 5, 20)
    assert all(r.edges == full.edges for r in runs.values()) and metrics.throughput(full) > 0
    assert set(metrics.variation(full)) == {"min", "median", "p95", "max", "stdev", "spikes"} and metrics.speedup(full, full) == 1
    assert all(x >= 0 for x in metrics.pruning(metrics.run(df, 30, 6, 1, 1, 5, 20, "full", ("lifetime",))).values()) and metrics.crossover([(0.1, full, full)]) is None
    assert metrics.run(df, 30, 6, 1, 1, 5, 20, limit_s=0).timed_out
    assert metrics.mean_throughput(df, 30, 6, [(1, 1), (1, 0)], 18, 20, "layered", n=4) > 0
    m = community.Monitor(df, 30, 6, 1, 1)
    found = m.step(10)
    assert metrics.agreement(found, found) == 1.0 and metrics.agreement(found, found.limit(0)) == (0.0 if full.edges[10] else 1.0) and metrics.state_size(m)["edges"]["rows"] == full.snapshot[10]


def test_workloads(spark):
    sf = "/root/testdata/sf0.001"
    for name, how in (("E4", {"names": ("layered",)}), ("E6", {"counts": (8,), "names": ("layered", "index")}), ("E9", {"settings": ((5, 1, 1),)}), ("E11", {}), ("E7", {"on": ("knn",), "shares": (1,), "names": ("layered",)})):
        rows = workloads.run(name, spark, sf, **how).collect()
        assert rows and {r.experiment for r in rows} == {name}
        if name == "E11":
            assert all(len({r.value for r in rows if r.setting == s}) == 1 for s in {r.setting for r in rows})


def test_sources_and_sql(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# edges\n1 2 5\n2 3\n")
    got = {(r.src, r.dst): r.t for r in edge_lists.read_csv(spark, str(tmp_path / "e.txt")).collect()}
    assert got[1, 2] == 5 and got[2, 3] is not None
    (tmp_path / "e.json").write_text('{"src": 1, "dst": 2, "t": 3, "ord": 3}')
    assert edge_lists.read_json(spark, str(tmp_path / "e.json")).first().dst == 2
    found = spark.createDataFrame([(1, 1, 2), (2, 2, 3)], "slide_id long, src long, dst long")
    edge_lists.write_communities(found, str(tmp_path / "c"))
    edge_lists.write_communities(found.where("slide_id = 2"), str(tmp_path / "c"))
    assert spark.read.parquet(str(tmp_path / "c")).count() == 2
    spark.dataSource.register(edge_lists.SyntheticEdges)
    assert spark.read.format("synthetic_edges").option("rows", 50).load().count() == 50
    sqlapi.register(spark)
    assert spark.sql("SELECT h_index(array(2, 3, 4, 4, 5, 6)) AS h, kth_largest(array(5, 1, 3), 2) AS k").first()[:] == (4, 3)
    ring = [(1, 2), (2, 3), (3, 1), (3, 4)]
    spark.createDataFrame(ring, "src long, dst long").createOrReplaceTempView("ring")
    assert {tuple(r) for r in sqlapi.sql_truss(spark, "ring", 1, 0).collect()} == set(ring[:3])
    assert spark.sql("SELECT * FROM truss_of(array(1, 2, 3, 3), array(2, 3, 1, 4), 1, 0)").count() == 3


def test_stream_joins(spark, tmp_path):
    path = str(tmp_path / "in")
    spark.createDataFrame([(1, 2, 100_000), (2, 3, 100_060), (2, 4, 107_200)], "src long, dst long, s long").select("src", "dst", F.timestamp_seconds("s").alias("ts")).coalesce(1).write.parquet(path)
    s = spark.readStream.schema("src long, dst long, ts timestamp").parquet(path)
    names = spark.createDataFrame([(1, "one")], "v long, name string")
    for df, want in ((driver.wedges_within(s, s, "ts", "10 minutes", "1 hour"), 1), (driver.enriched(s, names), 3)):
        q = df.writeStream.format("memory").queryName(f"q{want}").trigger(availableNow=True).start()
        q.awaitTermination()
        assert spark.table(f"q{want}").count() == want
