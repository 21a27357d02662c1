"""Statistics of the streams, and largest thresholds of graphs of any size."""

import duckdb
import numpy as np
import pytest

from streamtruss.operators import bounds, bulk
from streamtruss.plans import queries
from streamtruss.sources import streams
from tests import brute

SF = "/root/testdata/sf0.001"


def largest(edges, cycles):
    k = 0
    while brute.truss(edges, *((k + 1, 0) if cycles else (0, k + 1))):
        k += 1
    return k


def test_every_stream_has_all_statistics(spark):
    query, sql = queries.table()["dataset_stats"]
    df = query(spark, SF)
    assert df.columns == ["dataset", "n", "m", "avg_degree", "kc_max", "kf_max"]
    got = sorted(map(tuple, df.collect()))
    assert [r[0] for r in got] == sorted(["relay", "trade", "handoff", "copurchase", "shoppers", "knn", "pagelinks", "buys"])
    con = duckdb.connect()
    for t in "customer supplier orders lineitem events embeddings pages".split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    assert got == sorted(con.sql(f"SELECT {', '.join(df.columns)} FROM ({sql})").fetchall())
    relay = streams.relay(spark, SF)
    at = relay.agg({"t": "max"}).first()[0]
    edges = {(r.src, r.dst) for r in relay.where(f"t > {at} - {at} div 5").collect()}
    assert next(r for r in got if r[0] == "relay")[4:] == (largest(edges, True), largest(edges, False))


@pytest.mark.parametrize("held", [bulk.PART_TRIANGLES, 1])
def test_limits_in_one_task(held, monkeypatch):
    monkeypatch.setattr(bulk, "PART_TRIANGLES", held)
    for seed in range(30):
        edges = brute.random_graph(seed, 4 + seed % 6, 0.3 + 0.1 * (seed % 6))
        src, dst = np.array(sorted(edges), dtype=np.int64).reshape(-1, 2).T
        assert [bulk.limit(src, dst, cycles) for cycles in (True, False)] == [largest(edges, cycles) for cycles in (True, False)]


@pytest.mark.parametrize("endgame", [None, 12, 0])
def test_limits_of_keyed_graphs(spark, endgame):
    graphs = [brute.random_graph(3, 7, 0.7), brute.random_graph(4, 5, 0.5), {(1, 2), (2, 3), (3, 1)}, {(1, 2), (2, 3)}]
    df = spark.createDataFrame([(f"g{i}", *e) for i, g in enumerate(graphs) for e in sorted(g)], "g string, src long, dst long")
    want = {(f"g{i}", largest(g, True), largest(g, False)) for i, g in enumerate(graphs)}
    assert {tuple(r) for r in bounds.kmax(df, ("g",), endgame).collect()} == want
    assert bounds.kmax(df.where("g = 'none'").drop("g"), endgame=endgame).first()[:] == (0, 0)


def test_clock_of_large_ids(spark):
    ends = [(5, 7), (3, 10**12 + 4), (10**18, 2**62)]
    got = streams.hash_clock(spark.createDataFrame(ends, "src long, dst long")).collect()
    assert [r.t for r in got] == [(u * 1_000_003 + v * 998_244_353 + 777_767_777) % streams.CLOCK for u, v in ends]
