"""Filter, deduplicate and pack a document table: a chain of stages over Parquet.

Each stage takes what its predecessor kept.  Toxicity drops documents its model rejects; the n-gram
join keeps the least id of each near-duplicate group (five words, Jaccard 0.8); substring
deduplication cuts repeated passages out of the texts; packing cuts what is left into sequences.
"""

from __future__ import annotations

import threading
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearkeys import scratch
from nearkeys.llm import jaccard_join, packing, substrings, toxicity

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
_done = threading.local()


def _stage(work: Callable[[SparkSession, DataFrame, str], DataFrame]) -> Callable[[SparkSession, DataFrame, str], DataFrame]:
    """A stage begins when its predecessor's rows are written, so that one's scratch tables can go.

    Chains in several threads do not touch each other's tables; a thread runs one chain at a time.
    """

    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        scratch.drop(*getattr(_done, "paths", []))
        with scratch.scope() as made:
            out = work(spark, docs, sf_dir)
        _done.paths = made
        return out

    run.__name__, run.__doc__ = work.__name__, work.__doc__
    return run


@_stage
def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score under 0.5, by a model fitted on the labelled documents outside the held-out fold.

    Null and empty texts score 0 and stay, as do rows with a null id; repeated rows are judged alike; an empty
    table, or one without labels of both kinds, loses nothing.  Only the columns of documents are read.
    """
    model = toxicity.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return toxicity.score(docs, model, carry=COLUMNS).filter("toxicity < 0.5").select(*COLUMNS)


@_stage
def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of similar texts, that with the least id.

    Rows are judged by their texts: of equal rows one stays, and different texts that share an id all stay.
    Null and empty texts and rows with a null id are similar to nothing and stay; an empty table gives an empty one.
    """
    return jaccard_join.keep_first(docs.select(*COLUMNS), width=5, num=80)


@_stage
def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without passages that start in a document with a smaller id; untouched texts stay as they are.

    A cut text is its words joined by one blank, with its new length; no row is lost, though a text may end
    empty.  Rows that share an id do not cut each other; null ids and null texts are left alone.
    """
    cut = substrings.remove_repeats(docs, carry=COLUMNS)
    text = F.when(F.col("n_removed") > 0, F.col("kept")).otherwise(F.col("text"))
    return cut.withColumn("text", text).withColumn("n_chars", F.when(F.col("n_removed") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*COLUMNS)


@_stage
def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of 2048 tokens; a null or empty text is its end token alone, an empty table gives no pieces."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("ngram_jaccard_join", drop_near_duplicates),
    ("substring_dedup", cut_repeats),
    ("packing", pack),
]
#: The first stage is a fitted model, which SQL cannot express; tests/llm/test_pipeline.py holds the other stages
#: to brute force on planted documents, and the whole chain to its stages.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``; each reads what its predecessor wrote."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = scratch.table(docs, name)
    return docs
