"""Corpus pipeline: quality filter, near-duplicate removal, source mixing, tokens. Each stage reads what the one before wrote.

A stage takes (spark, docs, sf_dir) and gives a DataFrame; all but the last keep the columns of documents. `run` writes every
intermediate result to the shared folder as Parquet.

Defined cases: null and empty texts pass through every stage that does not reject them by its own rule; rows with equal ids share a
decision of the join and mixing stages; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from cmpjoin.llm import bpe_backtrack, mixing, neighbour_vote, parity_join
from cmpjoin.llm.queries import vocabulary_path
from cmpjoin.llm.shared import BATCH, stage, table


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier does not reject. The labels are the only other table."""
    model = neighbour_vote.fit(*neighbour_vote.labelled_sample(docs, table(spark, sf_dir, "labels")))
    return neighbour_vote.accepted(docs, model)


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest id of each group of near copies; documents without words are no group."""
    groups = parity_join.jaccard_components(docs)
    gone = groups.where("component_id <> doc_id").select("doc_id").distinct()
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)


def to_weights(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it."""
    return mixing.mixed(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Ids of each copy, and what they decode to, as digests."""
    return bpe_backtrack.encode_decode(docs, vocabulary_path("word_bpe_49k.json"))


STAGES = [
    ("quality classifier", keep_good),
    ("n-gram Jaccard join", one_of_each),
    ("mixing sources to target weights", to_weights),
    ("BPE encoding and decoding", tokens),
]
#: SQL can express neither the classifier nor the encoder; tests/llm/test_cases.py runs every stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, step) in enumerate(STAGES):
        docs = step(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = stage(docs.select(*docs.columns), f"pipeline-{k}", BATCH)
    return docs


__all__ = ["ORACLE_SQL", "STAGES", "run"]
