"""Nulls, empty tables, clashing columns, repeated rows and ids of other types, through every operator and stage."""

from streamtruss import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from streamtruss.llm import bpe, cover_tree, langid, licenses, line_dedup, mixing, quality_crf, signature_tree, topk, url_filter

RANKS = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
CLASHES = ["id", "_id", "h", "g", "n", "u", "v", "x", "size", "_size", "copies", "_copies", "_i", "_source", "_gone", "drop", "_lines", "_dropped", "component", "node", "rows", "target", "score", "word", "line", "path", "rank", "row", "block", "kind", "label", "_label", "best", "host_", "k", "p"]


def labels(spark):
    return spark.createDataFrame([(i, i % 2) for i in range(1, 9)], "doc_id long, quality int").withColumn("text", F.lit("clash"))


OPERATORS = {
    "op1": lambda s, d: bpe.round_trip(d, RANKS),
    "op2": lambda s, d: licenses.scan(d),
    "op3": lambda s, d: langid.identify(d),
    "op4": lambda s, d: mixing.report(d),
    "op5": lambda s, d: cover_tree.near_duplicates(d),
    "op6": lambda s, d: signature_tree.near_duplicates(d),
    "op7": lambda s, d: quality_crf.classify(d, labels(s)),
    "op8": lambda s, d: url_filter.judge(d, s.createDataFrame([("block", "com", "/")], "verdict string, host string, path string")),
    "op9": lambda s, d: line_dedup.drop_repeated(d),
    "op10": lambda s, d: topk.top_k(d, F.col("vec_id") % 2 == 0),
    "keep_good": lambda s, d: quality_crf.keep_good(d, labels(s)),
    "keep_one": lambda s, d: signature_tree.keep_one(d),
    "mix": lambda s, d: mixing.mix(d),
}


def table(spark):
    long = "many words of one long line " * 3000 + "\nand a second line of it"
    rows = [(1, "a text of some words here", "en", "a"), (1, "a text of some words here", "en", "a"), (2, None, None, None), (3, "", "", ""), (None, "no id at all here", "en", "b"), (4, long, "en", "a"), (5, long, "fr", "b"), (6, " \n\t", "en", "a")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    df = df.withColumns({"vec_id": F.col("doc_id"), "page_id": F.col("doc_id"), "url": F.when(F.col("doc_id") == 1, F.lit("http://a.com/x")), "embedding": F.when(F.col("doc_id") != 3, F.array(F.lit(1.0), F.lit(2.0)))})
    return df.withColumns({c: F.lit("clash") for c in CLASHES if c != "path"}).withColumn("path", F.when(F.col("doc_id") > 1, F.concat(F.lit("a/"), F.col("doc_id").cast("string"))))


@pytest.mark.parametrize("name", OPERATORS)
def test_odd_rows(spark, name):
    df = table(spark)
    got = OPERATORS[name](spark, df)
    n = got.count()
    if name not in ("op10", "keep_good", "keep_one", "mix"):
        assert n == df.count()
    if name in ("keep_good", "keep_one", "mix"):
        assert got.columns == df.columns
    assert len(set(got.columns)) == len(got.columns)
    assert OPERATORS[name](spark, df.limit(0)).count() == 0


def test_ids_of_other_types(spark):
    rows = [("b", "one two three four five six"), ("a", "one two three four five six"), ("c", "other words"), (None, "one two three four five six")]
    df = spark.createDataFrame(rows, "doc_id string, text string")
    got = {r.doc_id: r.component_id for r in signature_tree.near_duplicates(df).collect()}
    assert got == {"a": "a", "b": "a", "c": "c", None: None}
    assert {r.doc_id for r in signature_tree.keep_one(df).collect()} == {"a", "c", None}
    done = {r.doc_id: r.text for r in line_dedup.drop_repeated(df).collect()}
    assert done["a"] and done["b"] == "" and done[None] == rows[3][1]
