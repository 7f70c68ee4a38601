"""The corpus pipeline: quality classifier, near and substring dedup, mixing, packing; each stage is written and read again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapfold.llm import dartminhash, mixing, packing, quality_bayes, suffixes
from snapfold.llm.common import discard, materialize, table
from snapfold.llm.queries import tokenizer_path


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier rejects go."""
    return quality_bayes.keep_good(docs, table(spark, sf_dir, "labels"), F.col("source"), F.col("lang"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays."""
    return dartminhash.drop_near_duplicates(docs)


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Strings of 100 bytes that occur earlier go; n_chars follows."""
    return suffixes.remove_repeats(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as their source's target asks for."""
    return mixing.mix(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of at most 2048 tokens."""
    return packing.pack_documents(docs, tokenizer_path())


STAGES = [("quality classifier", keep_good), ("minhash near-dedup", drop_near_duplicates), ("suffix-array dedup", cut_repeats), ("mixing to targets", mix_sources), ("packing", pack_sequences)]

#: Model fitting, tokenizing and heuristic packing are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, written = table(spark, sf_dir, "documents"), []
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"pipeline-{name.replace(' ', '-')}")
        discard(*written)  # what the stage before has left is read no more
        written = [docs]
    return STAGES[-1][1](spark, docs, sf_dir)
