"""Selectors: the segment length of a vector from its sizes, and its codec from its profile."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def allowance(lam: float, i: int) -> float:
    """How much larger than the smallest a vector may be at the i-th longer length."""
    return (1 + lam) ** (1 + i + lam) / (i + 1)


def select_length(
    sizes: DataFrame, lam: float, prefer: str = "longest", threshold: Callable[[float, int], float] = allowance
) -> DataFrame:
    """attr, bin, s_c, s and bits: the length chosen for every vector.

    `sizes` has attr, bin, s and bits for all legal lengths. s_c has the fewest bits (of equal
    ones the longest: fewer decodes for the same bytes). A longer length passes if its bits are
    within the allowance of its distance from s_c; the longest passing one is taken, or the
    shortest by choice; s_c if none passes.
    """
    best = sizes.groupBy("attr", "bin").agg(F.min(F.struct("bits", -F.col("s"))).alias("m"))
    best = best.select("attr", "bin", F.col("m.bits").alias("bits_c"), (-F.col("m.col2")).cast("int").alias("s_c"))
    lengths = sizes.join(best, ["attr", "bin"]).where("s >= s_c")
    lengths = lengths.withColumn("i", F.row_number().over(Window.partitionBy("attr", "bin").orderBy("s")) - 1)
    factor: Column = F.lit(1.0)
    for i in range(1, 8):
        factor = F.when(F.col("i") == i, threshold(lam, i)).otherwise(factor)
    passing = lengths.where((F.col("i") == 0) | (F.col("bits_c") * factor >= F.col("bits")))
    longer = F.when(F.col("i") > 0, F.col("s")).otherwise(None)
    pick = F.max(longer) if prefer == "longest" else F.min(longer)
    chosen = passing.groupBy("attr", "bin", "s_c").agg(F.coalesce(pick, F.first("s_c")).cast("int").alias("s"))
    return chosen.join(sizes.select("attr", "bin", "s", "bits"), ["attr", "bin", "s"]).select("attr", "bin", "s_c", "s", "bits")


def length_histogram(selection: DataFrame) -> DataFrame:
    """Vectors at each length."""
    return selection.groupBy("s").agg(F.count("*").alias("vectors"))


@dataclass(frozen=True)
class MethodRules:
    """Thresholds of the rules: density of a sparse vector; literal share and longest fill (in
    segments) of a noisy one."""

    sparse: float = 0.01
    noisy_literals: float = 0.6
    short_fill: int = 8


def select_method(profile: DataFrame, n_rows: int, s: int, rules: MethodRules = MethodRules()) -> DataFrame:
    """attr, bin, density, literal share, longest run and method of every vector.

    Very sparse vectors take PLWAH, noisy ones with mostly literals and short fills EWAH, the
    rest WAH. `profile` is a run profile at length s.
    """
    rows = profile.groupBy("attr", "bin").agg(F.sum("n_set").alias("n_set"), F.sum("literals").alias("literals"), F.max("max_run").alias("max_run"))
    rows = rows.withColumns({"density": F.col("n_set") / n_rows, "literal_share": F.col("literals") / float(-(-n_rows // s))})
    method = (
        F.when(F.col("density") < rules.sparse, "plwah")
        .when((F.col("literal_share") >= rules.noisy_literals) & (F.col("max_run") <= rules.short_fill), "ewah")
        .otherwise("wah")
    )
    return rows.select("attr", "bin", "n_set", "literals", "max_run", method.alias("method"))


def cheapest_method(sizes: DataFrame) -> DataFrame:
    """attr, bin, scheme and bits of the smallest of all offered codecs and lengths."""
    best = sizes.groupBy("attr", "bin").agg(F.min(F.struct("bits", -F.col("s"), "scheme")).alias("m"))
    return best.select("attr", "bin", F.col("m.scheme").alias("scheme"), F.col("m.bits").alias("bits"))


def weighted_method(sizes: DataFrame, lam: float) -> DataFrame:
    """attr, bin, scheme, bits and blocks of the codec and length of least cost for every vector.

    The cost weighs bits and blocks (steps of decoding), each relative to the least that any offer
    takes, by 1 - lam and lam. Of equal ones the longest segment wins.
    """
    low = sizes.groupBy("attr", "bin").agg(F.min("bits").alias("low_bits"), F.min("blocks").alias("low_blocks"))
    cost = F.round(F.lit(1 - lam) * F.col("bits") / F.col("low_bits") + F.lit(lam) * F.col("blocks") / F.col("low_blocks"), 9)
    rows = sizes.join(low, ["attr", "bin"]).select("attr", "bin", F.struct(cost.alias("cost"), (-F.col("s")).alias("longest"), "scheme", "bits", "blocks").alias("m"))
    best = rows.groupBy("attr", "bin").agg(F.min("m").alias("m"))
    return best.select("attr", "bin", "m.scheme", "m.bits", "m.blocks")
