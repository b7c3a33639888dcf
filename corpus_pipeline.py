"""The corpus pipeline: toxicity, exact dedup, near dedup, mixing to target weights, encoding.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read again as the next one's docs. All
but the last return the columns of documents. Mixing drops nothing: it returns all rows in the order of its schedule, and the encoding
stage, which reads the files so ordered, gives every document its position in the mixture.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from conceptsim.llm import cuckoo, dartminhash, mixing, pieces, toxicity
from conceptsim.llm.common import table, written
from conceptsim.llm.queries import tokenizer_path


def toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity score is below the threshold (learned from the labelled rows of documents)."""
    model = toxicity.train(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return toxicity.drop_toxic(docs, model)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The row with the largest doc_id of each text (A-Z lower-cased)."""
    return cuckoo.drop_exact_duplicates(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest doc_id of each near-duplicate class."""
    return dartminhash.drop_near_duplicates(docs)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents in the order of the mixture: sorted files, each block of a source in its slot."""
    return mixing.mixed_order(docs)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, digests of ids and decoded text, and position in the mixture (the order of the files read) of every document."""
    placed = mixing.placed(docs)
    place = placed.columns[-1]
    return pieces.encode_digests(placed, tokenizer_path("piece_bpe_32k.model"), (place,)).withColumnRenamed(place, "position")


STAGES = [("toxicity", toxic), ("exact_dedup", exact), ("near_dedup", near), ("mixing", mixed), ("encoding", encoded)]

#: Boosted trees, hashing darts and piece encoding have no SQL form; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
