"""The cleaning pipeline: each stage takes all that its predecessor kept.

Stages hand on the columns of documents; the last one gives the ids' digests of every document left.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from celldex.llm import bpe, decontaminate, langid, line_dedup, near_dup
from celldex.llm.common import shared_dir, table
from celldex.llm.queries import vocabulary_path


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose text has no language (null, or no letter) go; all others stay as they are."""
    model = langid.fit(docs.select("doc_id", "text", "lang").where(~langid.held_out(F.col("doc_id"))))
    return langid.keep_identified(docs, model)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that an earlier line equals or nearly equals go; every document stays."""
    return line_dedup.drop_lines(docs, exact_chars=line_dedup.ANY_LENGTH)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates stays, the one with the least doc_id."""
    return near_dup.keep_one(docs)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in whose text a benchmark item occurs go."""
    return decontaminate.keep_clean(docs, table(spark, sf_dir, "benchmark"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of every document left."""
    return bpe.encode_decode(docs, vocabulary_path(), outputs=("n_tokens", "ids_sha256", "decoded_sha256"))


STAGES = [
    ("language", identify_language),
    ("lines", drop_repeated_lines),
    ("near duplicates", drop_near_duplicates),
    ("decontamination", drop_leaks),
    ("tokens", encode),
]

#: Hashing, sampling and alignment are outside SQL; tests hold each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply the stages to documents, each written as Parquet in the shared folder and read again."""
    base = f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        done = stage(spark, docs, sf_dir)
        if i == len(STAGES) - 1:
            return done
        done.write.parquet(f"{base}/{i}")
        docs = spark.read.parquet(f"{base}/{i}")
    return docs
