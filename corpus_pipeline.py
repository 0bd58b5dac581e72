"""The corpus pipeline: five stages, each a training-data operator, over the documents table.

Cases: null and empty texts are scored like any other; rows that repeat an id and a text are one after
the near-dedup stage; rows without an id stay, one per text; extra columns pass through, but one of the
name ``pieces`` gives way to the last stage's; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from chunkwise.llm import mixing, pieces, quality, secrets, simhash
from chunkwise.llm.common import remove, scratch, table
from chunkwise.llm.queries import trained_model


def quality_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.keep_good(docs, table(spark, sf_dir, "labels"))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.keep_one_per_group(docs, shingle=5, similarity=0.8)


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secrets.redact(docs, trained_model(spark, docs))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mix(docs).select(*docs.columns)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    encoded = pieces.encode_column(docs, pieces.build_model(), column="pieces")
    return encoded.drop("text")


STAGES = [("quality_classifier", quality_filter), ("simhash_near_dedup", near_dedup), ("secret_scan", mask_secrets), ("temperature_mixing", mix_sources), ("sentencepiece_encoding", encode_pieces)]

#: The fitted classifier and forest cannot be expressed in SQL; tests hold each stage's operator against brute force, and the whole against its input.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every stage's result is written in the shared folder and read by the next; it goes once that has been written."""
    docs, before = table(spark, sf_dir, "documents"), None
    for name, stage in STAGES:
        out = scratch(spark, name)
        stage(spark, docs, sf_dir).write.parquet(out)
        if before is not None:
            remove(spark, before)
        docs, before = spark.read.parquet(out), out
    return docs
