"""The DataFrame forms (no end game in one task) against the definitions."""

import pytest
from pyspark.sql import functions as F

from streamtruss.functions.order_statistics import h_index, kth_largest
from streamtruss.operators import bounds, community, layers, lifetime, peel, region, triangles, trussness, windowing
from streamtruss.schema import FOREVER
from tests import brute

GRAPHS = [brute.random_graph(s, 7, 0.45) for s in range(4)]


def frame(spark, graphs):
    return spark.createDataFrame([(i, u, v) for i, g in enumerate(graphs) for u, v in sorted(g)], "g long, src long, dst long")


def one(spark, g):
    return frame(spark, [g]).drop("g")


def test_supports_of_keyed_graphs(spark):
    got = {(r.g, r.src, r.dst): (r.csup, r.fsup) for r in triangles.supports(frame(spark, GRAPHS), ("g",)).collect()}
    assert got == {(i, *e): s for i, g in enumerate(GRAPHS) for e, s in brute.supports(g).items()}


def test_masks_follow_the_sorted_vertices(spark):
    g = GRAPHS[0]
    for r in triangles.list_triples(one(spark, g)).collect():
        assert r.x < r.y < r.z
        ends = [(r.x, r.y), (r.y, r.x), (r.x, r.z), (r.z, r.x), (r.y, r.z), (r.z, r.y)]
        assert r.m6 == sum((e in g) << i for i, e in enumerate(ends))


@pytest.mark.parametrize("kc, kf", [(1, 1), (2, 1)])
def test_truss_by_rounds(spark, kc, kf):
    df = frame(spark, GRAPHS).withColumns({"kc": F.lit(kc), "kf": F.lit(kf)})
    want = {(i, *e) for i, g in enumerate(GRAPHS) for e in brute.truss(g, kc, kf)}
    assert {tuple(r) for r in peel.truss(df, by=("g",), endgame=0).collect()} == want
    assert {tuple(r) for r in peel.truss(df, by=("g",)).collect()} == want


def test_layers_by_rounds(spark):
    g = GRAPHS[1]
    got = {(r.src, r.dst): r.layer for r in layers.build(one(spark, g), 1, 2, endgame=0).collect()}
    assert got == brute.layers(g, 1, 2)
    ranks = sorted(r["rank"] for r in peel.order(one(spark, g), 1, 2).collect() if r["rank"] is not None)
    assert ranks == list(range(1, sum(n is not None for n in got.values()) + 1))


def test_slides_keep_layers_regions_and_index(spark):
    old, new = GRAPHS[2], set(list(sorted(GRAPHS[2]))[3:]) | {(0, 5), (5, 1), (6, 0), (2, 6)}
    a, b = one(spark, old), one(spark, new)
    expired, entered = one(spark, old - new), one(spark, new - old)
    got = layers.slide(layers.build(a, 1, 1), expired, entered, 1, 1)
    assert {(r.src, r.dst): r.layer for r in got.collect()} == brute.layers(new, 1, 1)
    done = region.update(peel.truss(a, 1, 1), b, expired, entered, 1, 1)
    assert {tuple(r) for r in done.collect()} == brute.truss(new, 1, 1)
    index = trussness.update(trussness.build(a), b, entered)
    for kc, kf in ((0, 1), (1, 1), (2, 2)):
        assert {tuple(r) for r in trussness.query(index, kc, kf).collect()} == brute.truss(new, kc, kf)


def test_a_failing_new_edge_lifts_its_neighbours(spark):
    old, new = {(1, 2), (2, 3)}, {(1, 2), (2, 3), (3, 1)}
    state = layers.build(one(spark, old), 1, 0)
    got = layers.insert(state, one(spark, new - old), 1, 0)
    assert {(r.src, r.dst): r.layer for r in got.collect()} == dict.fromkeys(new)
    assert layers.affected(1, 3) == (2, 3) and layers.affected(3, 1) == (1, 4) and layers.affected(2, None) == (3, None)


def test_bounds_lose_no_edge(spark):
    g = GRAPHS[3]
    for kc, kf in ((2, 0), (1, 2)):
        kept = {(r.src, r.dst) for r in bounds.prune(one(spark, g), kc, kf).collect()}
        assert kept >= brute.truss(g, kc, kf)
    chain = {(1, 2), (2, 3), (3, 1)}
    assert bounds.prune(one(spark, chain), 2, 0).isEmpty()


def test_order_statistics(spark):
    row = spark.range(1).select(h_index(F.array(*map(F.lit, (2, 3, 4, 4, 5, 6)))).alias("h"), kth_largest(F.array(*map(F.lit, (5, 1, 3))), 2).alias("k"), kth_largest(F.array(F.lit(1)), 2).alias("m"), kth_largest(F.array(F.lit(1)), 0).alias("z")).first()
    assert tuple(row) == (4, 3, 0, FOREVER)


def test_windows_are_open_on_the_left(spark):
    df = spark.createDataFrame([(1, 2, 4), (1, 2, 9), (2, 3, 5), (3, 4, 10), (4, 5, 6)], "src long, dst long, t long")
    got = {tuple(r) for r in windowing.snapshot(df, 9, 4).collect()}
    assert got == {(1, 2, 9), (4, 5, 6)}
    assigned = {tuple(r) for r in windowing.assign(df, 4, 3).collect()}
    want = {(i, *e, max(t for s, d, t in map(tuple, df.collect()) if (s, d) == e and i * 3 - 4 < t <= i * 3)) for i in range(1, 6) for e in {(r.src, r.dst) for r in df.collect() if i * 3 - 4 < r.t <= i * 3}}
    assert assigned == want
    changes = {(r.side, r.src, r.dst) for r in windowing.delta(df, 9, 4, 2).collect()}
    assert changes == {("entered", 1, 2), ("expired", 1, 2)} - {("entered", 1, 2), ("expired", 1, 2)} | {("expired", 2, 3)}
    for bad in ((0, 1), (1, 0)):
        with pytest.raises(ValueError):
            windowing.assign(df, *bad)


def test_lifetime_slots_are_later_supports(spark):
    edges = [(1, 2, 10), (2, 3, 12), (3, 1, 15), (1, 3, 16), (2, 1, 11), (3, 4, 16), (4, 1, 14)]
    df = spark.createDataFrame(edges, "src long, dst long, t_last long")
    got = {(r.src, r.dst, r.slide_id): (r.csup, r.fsup) for r in lifetime.predict(df, 16, 8, 3, "long").collect()}
    want = {}
    for i in range(-(-16 // 3), 9):
        alive = {(s, d) for s, d, t in edges if t > i * 3 - 8}
        want |= {(*e, i): x for e, x in brute.supports(alive).items()}
    assert got == want
    old = spark.createDataFrame([e for e in edges if e[2] <= 15], "src long, dst long, t_last long")
    slots = lifetime.update(lifetime.predict(old, 15, 8, 3, "long"), df, df.where("t_last > 15"), 16, 8, 3)
    assert {(r.src, r.dst, r.slide_id): (r.csup, r.fsup) for r in slots.collect()} == want
    array = lifetime.at(lifetime.predict(df, 16, 8, 3), 7)
    assert {(r.src, r.dst): (r.csup, r.fsup) for r in array.collect()} == {k[:2]: v for k, v in want.items() if k[2] == 7}


def test_query_vertices(spark):
    g = GRAPHS[0]
    inside = {v for e in brute.truss(g, 1, 1) for v in e}
    assert {tuple(r) for r in community.search(one(spark, g), sorted(inside), 1, 1).collect()} == brute.truss(g, 1, 1)
    assert community.search(one(spark, g), [*inside, 99], 1, 1).isEmpty()
    assert {tuple(r) for r in community.search(one(spark, g), [], 1, 1).collect()} == brute.truss(g, 1, 1)


def test_wrong_arguments(spark):
    df = one(spark, GRAPHS[0])
    with pytest.raises(ValueError):
        peel.truss(df, -1, 0)
    arrivals = df.withColumn("t", F.lit(1))
    with pytest.raises(ValueError):
        community.monitor(arrivals, 2, 1, 1, 1, 1, 2, method="layered", opts=("bounds",))
    with pytest.raises(ValueError):
        community.monitor(arrivals, 2, 1, 1, 1, 1, 2, method="other")


def test_plans_stay_in_the_jvm(spark):
    plan = triangles.supports(one(spark, GRAPHS[0]))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Cartesian" not in plan and "NestedLoop" not in plan
