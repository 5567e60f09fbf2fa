"""Pipeline over documents: what is toxic, repeated or over its share goes, and the rest is encoded.

STAGES lists (name, function); each function takes (spark, docs, sf_dir) and returns a DataFrame, which run() writes to the
session's shared folder and reads again as the next stage's docs. All stages but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gridjoin.llm._common import discard, stored
from gridjoin.llm.line_dedup import without_repeated_lines
from gridjoin.llm.mixing import sampled
from gridjoin.llm.ngram_join import without_near_duplicates
from gridjoin.llm.sentencepiece_codec import encoded
from gridjoin.llm.toxicity import learned, without_toxic


def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier chain, trained on labelled documents, rejects go."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return without_toxic(docs, learned(spark.read.parquet(f"{sf_dir}/documents.parquet"), labels))


def line_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Long lines that at least five documents hold stay in the document of the largest id only."""
    return without_repeated_lines(docs)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of documents linked by shingle sets, the one of the smallest id stays; rows are told apart by id and text."""
    return without_near_duplicates(docs)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents sampled so that sources, languages and topics have their target shares of tokens, as many as that allows."""
    return sampled(docs)


def encoding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each document, with checks of the decoding."""
    return encoded(docs)


STAGES = [
    ("toxicity", toxicity_stage),
    ("line_dedup", line_dedup_stage),
    ("ngram_jaccard_join", near_duplicate_stage),
    ("mixing", mixing_stage),
    ("sentencepiece", encoding_stage),
]

#: The stages train models, walk components and run a tokenizer, which SQL cannot express; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        after = stored(stage(spark, docs, sf_dir))
        discard(docs)
        docs = after
    return STAGES[-1][1](spark, docs, sf_dir)
