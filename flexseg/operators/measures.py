"""Size, cost and gain measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flexseg.functions.params import blocks_per_word


def compression_ratio(sizes: DataFrame, n_rows: int, by: list[str]) -> DataFrame:
    """Compressed bits over verbatim bits of the vectors in each group."""
    grouped = sizes.groupBy(*by).agg(F.sum("bits").alias("bits"), F.count("*").alias("vectors"))
    return grouped.withColumn("ratio", F.round(F.col("bits") / (F.col("vectors") * F.lit(float(n_rows))), 6))


def gain(query_ratio, compression_ratio):
    """The inverse of the harmonic mean of both ratios; 1 for verbatim, larger is better."""
    return (query_ratio + compression_ratio) / (2 * query_ratio * compression_ratio)


def query_time_ratio(compressed: float, verbatim: float) -> float:
    return compressed / verbatim


def relative_size(a: float, b: float) -> float:
    return a / b


def time_workload(run: Callable[[], object], reps: int = 6, drop: int = 1) -> float:
    """Mean seconds of the repetitions after the dropped first ones."""
    times = []
    for _ in range(reps):
        began = time.perf_counter()
        run()
        times.append(time.perf_counter() - began)
    return sum(times[drop:]) / (reps - drop)


def bits_per_iteration(n_bits: Column, iterations: Column) -> Column:
    return n_bits / iterations


def padding_bits(blocks: Column, w: int, b: int, s: int) -> Column:
    """Bits that hold nothing: unused header bits of every word and empty blocks of the last."""
    each = blocks_per_word(w, b, s)
    words = F.floor((blocks + (each - 1)) / each)
    return (words * (w // b - each) + (words * each - blocks) * (s + 1)).cast("long")
