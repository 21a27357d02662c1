"""A corpus through five stages: quality, repeated lines, near duplicates, mixing, tokens."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from streamtruss.llm import bpe, line_dedup, mixing, quality_crf, signature_tree
from streamtruss.llm.common import cut, small_batches
from streamtruss.llm.queries import _rank_file
from streamtruss.plans.durable import relieve, scratch


def _lean(spark: SparkSession) -> None:
    """Before a stage: executors keep no heap of the stages before it, and whole texts go to Python in small batches."""
    small_batches(spark)
    relieve(spark)


def good_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier does not reject."""
    _lean(spark)
    return quality_crf.keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def without_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the lines that repeat an earlier one; a document all of whose lines do so goes."""
    _lean(spark)
    done = line_dedup.drop_repeated(docs)
    lines, dropped = (done[c] for c in done.columns[-2:])
    return done.where((dropped == 0) | (dropped < lines)).select(*docs.columns)


def without_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: five-word shingles, Jaccard similarity 0.8 or more."""
    _lean(spark)
    return signature_tree.keep_one(docs, width=5, num=8, den=10)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix of sources takes them."""
    _lean(spark)
    return mixing.mix(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Per row of the mix: doc_id, n_tokens, and the hashes of its ids and of what they decode to."""
    _lean(spark)
    return bpe.round_trip(docs, _rank_file())


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality classifier", good_documents),
    ("line dedup", without_repeated_lines),
    ("n-gram Jaccard join", without_near_duplicates),
    ("mixing", mixed),
    ("byte-level BPE", tokens),
]

#: Trained and sampled stages have no SQL; tests/llm compares them with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        with scratch(keep=name.replace(" ", "-")):
            docs = cut(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
