"""Fast queries against their SQL on the smallest tables."""

import duckdb
import pytest

from streamtruss.plans import queries

SF = "/root/testdata/sf0.001"
KEYS = ["snapshot_ordinal", "slide_delta", "gapped_snapshot", "bad_arrivals", "triples", "supports_trade", "truss_trade_1_1", "layers_after_slide", "layers_by_steps", "region_closure", "trussness_updated", "lifetime_read", "monitor_layered", "monitor_all_options", "monitor_multi_index", "slide_measures", "cost_terms", "layer_changes", "exp_strides_layered", "exp_query_vertices", "community_evolution", "trade_rollup", "reciprocation_lag", "arrivals_in_slides", "edge_refresh", "h_index_udaf", "active_senders", "stream_truss_replay", "stream_options_replay"]


@pytest.mark.parametrize("name", KEYS)
def test_query_equals_sql(spark, name):
    query, sql = queries.table()[name]
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events embeddings".split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    df = query(spark, SF)
    columns = sorted(df.columns)
    assert columns == sorted(con.sql(sql).columns)
    order = lambda rows: sorted(map(repr, map(tuple, rows)))
    assert order(df.select(*columns).collect()) == order(con.sql(f"SELECT {', '.join(columns)} FROM ({sql})").fetchall())


def test_every_arrival_is_answered(spark):
    from streamtruss.sources import streams

    arrivals = streams.relay(spark, SF).count()
    table = queries.table()
    assert table["reciprocation_lag"][0](spark, SF).count() == arrivals
    slides = {r.slide_id: r.n for r in table["arrivals_in_slides"][0](spark, SF).collect()}
    own = streams.relay(spark, SF).agg({"ord": "max"}).first()[0]
    assert max(slides) * max(1, (own + 1) // 20) >= own and sum(slides.values()) > arrivals


def test_work_follows_the_slide(spark):
    """Edges that incremental methods look at and peel, against a full peel of every window."""
    by = {}
    for r in queries.table()["work_per_slide"][0](spark, SF).where("slide_id > 6").collect():
        n = by.setdefault(r.method, {"peel_input": 0, "community": 0, "snapshot": 0})
        for c in n:
            n[c] += r[c]
    assert len({n["community"] for n in by.values()}) == 1 and by["full"]["peel_input"] == by["full"]["snapshot"]
    assert by["optimized"]["peel_input"] <= by["full"]["peel_input"]
