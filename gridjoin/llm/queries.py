"""The queries of the training-data operators and the SQL that checks them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gridjoin.llm import line_dedup, mixing
from gridjoin.llm.language import predicted_languages
from gridjoin.llm.licenses import license_scan
from gridjoin.llm.media import media_columns
from gridjoin.llm.ngram_join import ngram_jaccard_components
from gridjoin.llm.pii import personal_data
from gridjoin.llm.sentencepiece_codec import encoded
from gridjoin.llm.topk import exact_topk
from gridjoin.llm.toxicity import learned, toxicity


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan(table(spark, sf_dir, "documents"))


def op2_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return predicted_languages(table(spark, sf_dir, "documents"))


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.dropped_lines(table(spark, sf_dir, "documents"))


def op4_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return personal_data(table(spark, sf_dir, "documents"), redact=False)


def op5_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media_columns(table(spark, sf_dir, "documents"), full=False)


def op6_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mixed(table(spark, sf_dir, "documents"))


def op7_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encoded(table(spark, sf_dir, "documents"), ids=False)


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return toxicity(docs, learned(docs, table(spark, sf_dir, "labels")))


def op9_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    return exact_topk(vectors, vectors.where("vec_id % 50 = 0"))


def op10_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_jaccard_components(table(spark, sf_dir, "documents"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    return {
        "op1_license_scan": op1_license_scan,
        "op2_language": op2_language,
        "op3_line_dedup": op3_line_dedup,
        "op4_personal_data": op4_personal_data,
        "op5_media_columns": op5_media_columns,
        "op6_mixing": op6_mixing,
        "op7_sentencepiece": op7_sentencepiece,
        "op8_toxicity": op8_toxicity,
        "op9_exact_topk": op9_exact_topk,
        "op10_ngram_jaccard": op10_ngram_jaccard,
        "pipeline": pipeline,
    }


def oracle_sql() -> dict[str, str]:
    return {"op3_line_dedup": line_dedup.ORACLE, "op6_mixing": mixing.oracle()}
