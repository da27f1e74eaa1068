"""A cleaning pipeline over `documents`: five stages, each with one operator of flexseg.llm.

Every stage gets all rows that its predecessor kept, as a table read again from Parquet. All but
the last return the columns of `documents`; the last returns the encoded texts.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from flexseg.llm import dart_minhash, language_id, pareto_mix, secret_battery, sentencepiece_stream
from flexseg.llm.common import removed, shared_folder, table
from flexseg.llm.queries import TOKENIZERS


def languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a language that the labelled documents teach; the rest goes."""
    return language_id.accept(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates."""
    return dart_minhash.deduplicated(docs)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, their secrets masked."""
    return secret_battery.redact(docs)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The sources at their target weights: documents left out, once or repeated."""
    return pareto_mix.repeated(docs)


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, source and token ids of every document of the mixture."""
    model = sentencepiece_stream.read_model(f"{TOKENIZERS}/piece_bpe_32k.model")
    return sentencepiece_stream.encode(docs, model, keep=("doc_id", "source"))


STAGES = [
    ("language_id", languages),
    ("near_duplicates", near_duplicates),
    ("secrets", secrets),
    ("mixture", mixture),
    ("pieces", pieces),
]

#: SQL can express neither the network of hashes behind the signatures nor the piece search; the
#: stages are tested one by one against brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in order, each written to the shared folder and read again for the next.

    A stage's rows are deleted once the next one's are written; those of the last but one stay, as
    the result reads them.
    """
    docs = table(spark, sf_dir, "documents")
    folder = f"{shared_folder(spark)}/corpus-pipeline-{uuid.uuid4().hex}"
    before = None
    for name, stage in STAGES[:-1]:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
        if before:
            removed(spark, f"{folder}/{before}")
        before = name
    name, stage = STAGES[-1]
    return stage(spark, docs, sf_dir)
