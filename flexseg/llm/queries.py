"""The registry of this subpackage's queries and of the SQL that some of them can be checked by."""

from __future__ import annotations

import os
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flexseg.llm import chat_quotes, dart_minhash, language_id, pareto_mix, pii_bilstm, rptree_forest, scaled_sketch, secret_battery, sentencepiece_stream, url_gbt
from flexseg.llm.common import table

#: Where the vocabulary files of public tokenizers lie.
TOKENIZERS = os.environ.get("FLEXSEG_TOKENIZERS", "/opt/tokenizers")


def op1_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    model = sentencepiece_stream.read_model(f"{TOKENIZERS}/piece_bpe_32k.model")
    coded = sentencepiece_stream.encode(table(spark, sf_dir, "documents"), model, check=True)
    return coded.select("doc_id", F.size("ids").cast("long").alias("n_ids"), "ids", "round_trip")


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.identify(table(spark, sf_dir, "documents"))


def op9_pareto_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pareto_mix.amounts(table(spark, sf_dir, "documents"))


def op3_chat_quotes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat_quotes.linked(table(spark, sf_dir, "conversations"))


def op4_url_gbt(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_gbt.judge(table(spark, sf_dir, "pages"))


def op5_scaled_sketch(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scaled_sketch.fingerprints(table(spark, sf_dir, "documents"))


def op6_pii_bilstm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii_bilstm.scan(table(spark, sf_dir, "documents"))


def op7_rptree_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rptree_forest.near_duplicates(table(spark, sf_dir, "embeddings"))


def op8_secret_battery(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_battery.scan(table(spark, sf_dir, "documents"))


def op10_dart_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dart_minhash.classes(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_sentencepiece": op1_sentencepiece,
    "op2_language_id": op2_language_id,
    "op3_chat_quotes": op3_chat_quotes,
    "op4_url_gbt": op4_url_gbt,
    "op5_scaled_sketch": op5_scaled_sketch,
    "op6_pii_bilstm": op6_pii_bilstm,
    "op7_rptree_forest": op7_rptree_forest,
    "op8_secret_battery": op8_secret_battery,
    "op9_pareto_mix": op9_pareto_mix,
    "op10_dart_minhash": op10_dart_minhash,
}

ORACLES: dict[str, str] = {
    "op9_pareto_mix": pareto_mix.SQL,
}
