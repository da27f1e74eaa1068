"""Row order and dense row ids.

Gray order of one-hot bitmap rows needs no bit matrix: an attribute has exactly one set bit, so the
parity on entering attribute k is k - 1, and reflected ranks run down and up in turn. The Gray
order is the sort by a1 descending, a2 ascending, a3 descending, and so on.
"""

from __future__ import annotations

from collections.abc import Callable
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flexseg.sources.lineage import cut


def gray_order(attrs: list[str]) -> list[Column]:
    return [F.col(a).desc() if i % 2 == 0 else F.col(a).asc() for i, a in enumerate(attrs)]


def attribute_order(df: DataFrame, attrs: list[str], how: str = "given") -> list[str]:
    """Attributes as given, or by ascending or descending number of bins."""
    if how == "given":
        return attrs
    counts = df.agg(*[F.approx_count_distinct(a).alias(a) for a in attrs]).first().asDict()
    return sorted(attrs, key=lambda a: (counts[a], a), reverse=how == "descending")


def gray_key(bits: Column) -> Column:
    """Rank bits of a bit array in Gray order: bit j is the parity of bits 1 to j."""
    step = lambda acc, b: F.concat(acc, F.array((F.element_at(acc, -1) + b) % 2))
    return F.slice(F.aggregate(bits, F.array(F.lit(0)), step), F.lit(2), F.size(bits))


#: Bits of a word of `gray_words`: words are never negative, so they sort as their bits do.
WORD = 63


def one_hot_words(bins: list[str], size: int) -> list[Column]:
    """The bit row of attributes with `size` bins each, WORD bits a word; a bin below 0 sets no bit."""
    out = []
    for low in range(0, len(bins) * size, WORD):
        bits = F.lit(0).cast("long")
        for i, a in enumerate(bins):
            first, last = max(0, low - i * size), min(size, low + WORD - i * size)
            if first < last:
                at = (F.lit(low + WORD - 1 - i * size) - F.col(a)).cast("int")
                bit = F.call_function("shiftleft", F.lit(1).cast("long"), at)
                bits = bits.bitwiseOR(F.when((F.col(a) >= first) & (F.col(a) < last), bit).otherwise(F.lit(0).cast("long")))
        out.append(bits)
    return out


def gray_words(df: DataFrame, words: list[str]) -> DataFrame:
    """`df` whose columns of WORD bits, together one bit row, hold its rank bits (see `gray_key`).

    Six steps of shift and XOR make every bit of a word the parity of the bits up to it; a word
    behind an odd number of bits is flipped.
    """
    for k in (1, 2, 4, 8, 16, 32):
        df = df.withColumns({x: F.col(x).bitwiseXOR(F.shiftright(x, k)) for x in words})
    odd = F.lit(0).cast("long")
    flipped = {}
    for x in words:
        flipped[x] = F.when(odd == 1, F.col(x).bitwiseXOR(F.lit((1 << WORD) - 1))).otherwise(F.col(x))
        odd = odd.bitwiseXOR(F.col(x).bitwiseAND(F.lit(1).cast("long")))
    return df.withColumns(flipped)


def gray_words_of(df: DataFrame, attrs: list[str]) -> tuple[list[Column], dict[str, Column]]:
    """Words (`k0`, `k1`, ...) that hold the bins of all attributes in few bits and sort as the Gray order does, and the bins from the words.

    A null counts as the lowest bin of its attribute, which is where a sort puts it.
    """
    ends = df.agg(*[f(a).alias(f"{n}_{a}") for a in attrs for n, f in (("low", F.min), ("high", F.max))]).first().asDict()
    words, used, places = [], WORD, []
    for i, a in enumerate(attrs):
        low, high = ends[f"low_{a}"] or 0, ends[f"high_{a}"] or 0
        most = high - low + 1
        code = F.coalesce(F.col(a).cast("long") - F.lit(low - 1), F.lit(0).cast("long"))
        code, bits = F.lit(most) - code if i % 2 == 0 else code, most.bit_length()
        if used + bits > WORD:
            words.append(F.lit(0).cast("long"))
            used = 0
        words[-1] = F.call_function("shiftleft", words[-1], F.lit(bits)).bitwiseOR(code)
        used += bits
        places.append((a, len(words) - 1, used, bits, low, most))
    ends_at = {w: used for _, w, used, *_ in places}
    bins = {}
    for i, (a, w, at, bits, low, most) in enumerate(places):
        code = F.shiftright(F.col(f"k{w}"), ends_at[w] - at).bitwiseAND(F.lit((1 << bits) - 1).cast("long"))
        code = F.lit(most) - code if i % 2 == 0 else code
        bins[a] = F.when(code > 0, code + F.lit(low - 1)).cast("int")
    return [x.alias(f"k{w}") for w, x in enumerate(words)], bins


def gray_runs(df: DataFrame, attrs: list[str], write: Callable[[DataFrame], DataFrame], partitions: int | None = None) -> DataFrame:
    """attrs, `rid` and `n`: for all rows with the same bins, their number and the id of the first in Gray order.

    Rows with the same bins are alike whatever else tells them apart, so nothing but the bins is
    sorted, in one range-partitioned sort of packed words. A column `n` of `df` counts rows.
    """
    words, bins = gray_words_of(df, attrs)
    names = [f"k{w}" for w in range(len(words))]
    count = F.col("n") if "n" in df.columns else F.lit(1).cast("long").alias("n")
    rows = df.select(*words, count).repartitionByRange(partitions or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), *names)
    rows = rows.groupBy(*names).agg(F.sum("n").alias("n")).sortWithinPartitions(*names)

    def run(batches):
        part, ahead = TaskContext.get().partitionId(), 0
        for batch in batches:
            n = batch.column("n").to_numpy()
            upto = ahead + np.cumsum(n)
            ahead = int(upto[-1]) if len(upto) else ahead
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(upto - n), pa.array(np.full(len(n), part, np.int32))], [*names, "n", "ahead", "part"])

    placed = write(rows.mapInArrow(run, ", ".join(f"{x} long" for x in [*names, "n", "ahead"]) + ", part int"))
    counts = {r["part"]: r["n"] for r in placed.groupBy("part").agg(F.sum("n").alias("n")).collect()}
    starts = [0, *accumulate(counts.get(p, 0) for p in range(max(counts, default=0)))]
    base = F.get(F.array(*[F.lit(x).cast("long") for x in starts]), F.col("part"))
    return placed.select(*[x.alias(a) for a, x in bins.items()], (base + F.col("ahead")).alias("rid"), "n")


#: Rows that runs are spread to at a time.
SPREAD = 1 << 20


def spread(runs: pa.RecordBatch):
    """The rows of a batch of runs, a bounded number at a time: the place of each one's run, and their row ids."""
    rid, n = runs.column("rid").to_numpy(), runs.column("n").to_numpy()
    upto = np.cumsum(n)
    for low in range(0, int(upto[-1]) if len(upto) else 0, SPREAD):
        at = np.arange(low, min(low + SPREAD, int(upto[-1])))
        own = np.searchsorted(upto, at, "right")
        yield own, rid[own] + at - (upto[own] - n[own])


def each_row(runs: DataFrame, attrs: list[str]) -> DataFrame:
    """rid and attrs of every row of `gray_runs`."""

    def run(batches):
        for batch in batches:
            for own, rid in spread(batch):
                yield pa.RecordBatch.from_arrays([pa.array(rid), *[batch.column(a).take(pa.array(own)) for a in attrs]], ["rid", *attrs])

    return runs.mapInArrow(run, "rid long, " + ", ".join(f"{a} int" for a in attrs))


def assign_rid(df: DataFrame, order: list, partitions: int | None = None, keep: list[str] | None = None, write: Callable[[DataFrame], DataFrame] = cut) -> DataFrame:
    """`df` (or its columns `keep`) with dense row ids `rid` from 0 in the given order, which must be unique.

    One range-partitioned sort; the sorted rows are written before they are numbered, so a retried
    task sees the same rows. The driver only adds up one count per partition; the offsets go back
    as a literal array indexed by partition.
    """
    n = partitions or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ordered = [F.col(c).asc() if isinstance(c, str) else c for c in order]
    numbered = df.repartitionByRange(n, *ordered).sortWithinPartitions(*ordered).withColumn("__at", F.monotonically_increasing_id())
    placed = write(numbered.select(*(keep or df.columns), "__at"))
    part, within = F.shiftright("__at", 33), F.col("__at").bitwiseAND(F.lit((1 << 33) - 1))
    counts = {r["p"]: r["n"] for r in placed.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect()}
    starts, total = [], 0
    for p in range(max(counts, default=-1) + 1):
        starts.append(total)
        total += counts.get(p, 0)
    base = F.get(F.array(*[F.lit(x).cast("long") for x in starts or [0]]), part.cast("int"))
    return placed.withColumn("rid", base + within).drop("__at")
