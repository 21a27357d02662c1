"""Vector operators and the pipeline against brute force."""

import numpy as np
from pyspark.sql import functions as F

from streamtruss.llm import cover_tree, topk

SCHEMA = "vec_id long, embedding array<float>, label int"


def vectors(spark, seed=1):
    r = np.random.default_rng(seed)
    x = r.normal(size=(60, 8)).astype(np.float32)
    x = np.concatenate((x, x[:20] + r.normal(size=(20, 8)).astype(np.float32) * 0.2, x[:3], 2 * x[3:5]))
    rows = [(i, [float(c) for c in v], 0) for i, v in enumerate(x)]
    odd = [(200, None, 0), (201, [0.0] * 8, 0), (202, [float("nan")] + [1.0] * 7, 0), (203, [None] + [1.0] * 7, 0), (204, [float("inf")] * 8, 0)]
    return x.astype(np.float64), spark.createDataFrame(rows + odd, SCHEMA)


def test_cosine_links(spark, monkeypatch):
    monkeypatch.setattr(cover_tree, "BLOCK_ROWS", 20)
    x, df = vectors(spark)
    c = (x @ x.T) / np.outer(*[np.linalg.norm(x, axis=1)] * 2)
    np.fill_diagonal(c, 0)
    links = c >= 0.9
    label = np.arange(len(x))
    for _ in range(len(x)):
        label = np.minimum(label, np.where(links, label[None, :], 10**6).min(axis=1))
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in cover_tree.near_duplicates(df).collect()}
    want = {i: (int(links[i].sum()), int(label[i]), bool(label[i] == i)) for i in range(len(x))}
    assert got == want | {i: (0, i, True) for i in range(200, 205)}
    assert cover_tree.near_duplicates(df.limit(0)).count() == 0


def test_best_inner_products(spark, monkeypatch):
    monkeypatch.setattr(topk, "BLOCK_ROWS", 25)
    monkeypatch.setattr(topk, "QUERY_ROWS", 3)
    x, df = vectors(spark)
    q = np.floor(1024 * x)
    want = set()
    for i in list(range(0, len(x), 10)):
        score = q @ q[i]
        best = [j for j in np.lexsort((np.arange(len(x)), -score)) if j != i][:10]
        want |= {(i, r + 1, int(j), int(score[j])) for r, j in enumerate(best) if True}
    usable = {*range(len(x)), 201}
    got = {tuple(r) for r in topk.top_k(df, F.col("vec_id") % 10 == 0).where("query_id < 200").collect()}
    assert {g for g in got} == {w for w in want if w[2] in usable}
    few = topk.top_k(df.where("vec_id < 3"), F.col("vec_id") % 10 == 0).collect()
    assert len(few) == 2
    assert topk.top_k(df.limit(0), F.col("vec_id") % 10 == 0).count() == 0
    twice = spark.createDataFrame([(0, [1.0, 2.0]), (0, [2.0, 1.0]), (3, [0.0, 0.0]), (4, [1.0]), (5, [])], "vec_id long, embedding array<double>").withColumn("rank", F.lit("clash"))
    got = topk.top_k(twice, F.col("vec_id") == 0).collect()
    s = 1024 * 1024
    assert sorted((r["rank"], r.vec_id, r.score) for r in got) == sorted([(1, 0, 4 * s), (2, 4, s), (3, 3, 0), (4, 5, 0), (1, 0, 4 * s), (2, 4, 2 * s), (3, 3, 0), (4, 5, 0)])


def test_index_is_small_and_queries_go_in_chunks(spark, monkeypatch):
    """The index takes few bytes a component, and chunks of queries give what all at once give."""
    _, df = vectors(spark)
    want = {tuple(r) for r in topk.top_k(df, F.col("vec_id") % 10 == 0).collect()}
    monkeypatch.setattr(topk, "ASKED_VALUES", 40)
    assert want == {tuple(r) for r in topk.top_k(df, F.col("vec_id") % 10 == 0).collect()}
    x = np.floor(np.random.default_rng(3).normal(size=(3000, 64)) * 128)
    rows = spark.createDataFrame([(i, i, v.tolist()) for i, v in enumerate(x)], "row long, id long, x array<double>")
    size = topk.build_index(rows, 2).select(F.sum(F.length("rows") + F.length("ids") + F.length("places") + F.length("values"))).first()[0]
    assert size <= 5 * x.size


def test_postings_stop_on_proof():
    r = np.random.default_rng(2)
    x = np.floor(r.normal(size=(4000, 8)) * 40)
    x[::200] *= 50  # few large impacts
    block = topk.Block(np.arange(4000), np.arange(4000), x)
    assert sum(len(s[2]) for s in block.segments) == int((x != 0).sum())
    found, met = block.best(np.array([0, 200]), x[[0, 200]], 3)
    for j, (members, score) in zip((0, 200), found, strict=True):
        want = x @ x[j]
        order = [i for i in np.lexsort((np.arange(4000), -want)) if i != j][:3]
        assert members.tolist() == order and score.tolist() == want[order].tolist()
    assert met < 0.2 * 2 * x.size


def test_pipeline_stage_by_stage(spark):
    import corpus_pipeline
    from streamtruss.llm import mixing, signature_tree
    from streamtruss.llm.common import cut

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality classifier", "line dedup", "n-gram Jaccard join", "mixing", "byte-level BPE"]
    at = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before, docs = docs, cut(stage(spark, docs, sf), "stage")
        assert docs.columns == columns
        at[name] = docs
        assert {r.doc_id for r in docs.select("doc_id").collect()} <= {r.doc_id for r in before.select("doc_id").collect()}
    deduped = at["n-gram Jaccard join"]
    assert signature_tree.near_duplicates(deduped).where("doc_id != component_id").count() == 0
    sizes = mixing.report(deduped).agg(F.sum("taken")).first()[0]
    assert at["mixing"].agg(F.sum(mixing.word_count())).first()[0] == sizes
    last = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert last.count() == docs.count() and {"doc_id", "n_tokens", "ids_sha256", "decoded_sha256"} == set(last.columns)
