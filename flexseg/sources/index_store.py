"""Stored indexes: Parquet clustered by attribute, with a manifest of how they were built."""

from __future__ import annotations

import json
from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flexseg.functions.params import CodecParams


def write_index(index: DataFrame, path: str, params: CodecParams, n_rows: int, mode: str = "errorifexists", order: str = "gray") -> None:
    """Writes the index so that scans read only the attributes, bins and chunks they need.

    A directory per attribute prunes attributes; rows in order of bin and chunk give row groups
    narrow ranges. The words are compressed already.
    """
    placed = index.repartition("attr", F.floor(F.col("chunk") / 64)).sortWithinPartitions("attr", "bin", "chunk")
    placed.write.mode(mode).partitionBy("attr").option("compression", "zstd").parquet(f"{path}/cells")
    manifest = json.dumps({"params": asdict(params), "n_rows": n_rows, "order": order, "version": 1})
    spark = index.sparkSession
    spark.createDataFrame([(manifest,)], "value string").coalesce(1).write.mode(mode).text(f"{path}/manifest")


def read_index(spark: SparkSession, path: str) -> tuple[DataFrame, CodecParams, int]:
    """The stored cells, their parameters and the number of indexed rows."""
    manifest = json.loads(spark.read.text(f"{path}/manifest").first()[0])
    return spark.read.parquet(f"{path}/cells"), CodecParams(**manifest["params"]), manifest["n_rows"]


def scan(index: DataFrame, attr: str, bins: list[int] | None = None) -> DataFrame:
    """The cells of one attribute, or of some of its bins; both prune the stored files."""
    rows = index.where(F.col("attr") == attr)
    return rows.where(F.col("bin").isin(bins)) if bins is not None else rows
