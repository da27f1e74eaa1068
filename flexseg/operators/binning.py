"""Discretisation: from attribute values to bin numbers.

Fitting gives cut points or a code table; applying them is a narrow expression (cuts) or a join
with a table of distinct values. NULL has its own bin, -1.
"""

from __future__ import annotations

from bisect import bisect_right
from itertools import accumulate

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from flexseg.operators.ordering import assign_rid
from flexseg.sources.lineage import cut

NULL_BIN = -1


def zipf_thresholds(n: int, f: float, scale: int) -> list[int]:
    """Upper ends, in [0, scale], of n bins whose shares fall as rank^-f."""
    sums = list(accumulate(k**-f for k in range(1, n + 1)))
    return [round(scale * x / sums[-1]) for x in sums[:-1]] + [scale]


def bin_uniform(u: Column, n: int, scale: int) -> Column:
    """Bin of a uniform integer in [0, scale), all bins alike."""
    return F.floor(u * n / F.lit(scale)).cast("int")


def bin_zipf(u: Column, n: int, f: float, scale: int) -> Column:
    """Bin of a uniform integer in [0, scale), bins of zipf shares."""
    return bin_cuts(u, zipf_thresholds(n, f, scale)[:-1])


def bin_cuts(value: Column, cuts: list) -> Column:
    """How many cut points lie at or below the value.

    Long cut lists are searched in two levels, so a value meets about twice the square root of
    their number. The value is bound to a variable: it is worked out once, not for every cut.
    """
    return F.get(F.transform(F.array(value), lambda v: _place(v, cuts)), F.lit(0)) if cuts else F.lit(0)


def _place(value: Column, cuts: list) -> Column:
    if len(cuts) <= 64:
        # A tree of comparisons: a value meets about log2 of the cuts.
        def between(low: int, high: int) -> Column:
            if low == high:
                return F.lit(low)
            middle = (low + high) // 2
            return F.when(F.lit(cuts[middle]) <= value, between(middle + 1, high)).otherwise(between(low, middle))

        return between(0, len(cuts))
    step = int(len(cuts) ** 0.5)
    parts = [cuts[i : i + step] for i in range(0, len(cuts), step)]
    # Written as text, which the optimiser folds once: a literal column each would be a call to the JVM.
    listed = lambda xs: f"array({', '.join(f'{c}L' if isinstance(c, int) else f'double({c!r})' for c in xs)})"
    coarse = F.expr(listed([p[0] for p in parts]))
    fine = F.expr(f"array({', '.join(listed(p) for p in parts)})")
    part = F.size(F.filter(coarse, lambda c: c <= value))
    within = F.size(F.filter(F.get(fine, part - 1), lambda c: c <= value))
    return F.when(part == 0, 0).otherwise((part - 1) * step + within)


def categories(df: DataFrame, column: str) -> DataFrame:
    """value and bin of every distinct non-null value, in order of values.

    The distinct values come from one combined aggregation; a range-partitioned sort numbers them.
    """
    values = df.where(F.col(column).isNotNull()).groupBy(F.col(column).alias("value")).agg(F.count("*").alias("rows"))
    return assign_rid(values, ["value"]).select("value", F.col("rid").cast("int").alias("bin"), "rows")


def bin_categorical(df: DataFrame, column: str, out: str) -> DataFrame:
    """`df` with the code of its value; the code table is joined as large as it is."""
    codes = categories(df, column).select(F.col("value").alias(column), F.col("bin").alias(out))
    return df.join(codes, column, "left").withColumn(out, F.coalesce(out, F.lit(NULL_BIN)))


def equi_width_cuts(low: float, high: float, k: int) -> list[float]:
    return [low + (high - low) * i / k for i in range(1, k)]


def bin_equi_width(df: DataFrame, column: str, k: int, out: str) -> DataFrame:
    """k bins of equal width between the least and greatest value (one scan for both)."""
    low, high = df.agg(F.min(column), F.max(column)).first()
    value = F.col(column).cast("double")
    if low is None or low == high:
        return df.withColumn(out, F.when(value.isNull(), NULL_BIN).otherwise(0))
    at = F.floor((value - float(low)) / (float(high) - float(low)) * k).cast("int")
    return df.withColumn(out, F.when(value.isNull(), NULL_BIN).otherwise(F.least(at, F.lit(k - 1))))


def equi_depth_cuts(df: DataFrame, column: str, k: int, exact: bool = False) -> list[float]:
    """Cut points with equal numbers of rows between them, by sketch or exactly.

    The exact ones interpolate between the two rows around each share, which are found by their
    number in a range-partitioned sort of the distinct values.
    """
    shares = [i / k for i in range(1, k)]
    if not exact:
        return sorted(set(df.agg(F.percentile_approx(column, shares, 100_000).alias("q")).first()["q"] or []))
    value = F.col(column).cast("double")
    values = df.where(value.isNotNull()).groupBy(value.alias("v")).agg(F.count("*").alias("n"))
    # Rows before each partition come from one count per partition; within one, from a window.
    part = F.shiftright("at", 33)
    placed = cut(values.repartitionByRange(F.col("v")).sortWithinPartitions("v").withColumn("at", F.monotonically_increasing_id())).withColumn("part", part)
    sums = sorted((r["part"], r["n"]) for r in placed.groupBy("part").agg(F.sum("n").alias("n")).collect())
    if not sums:
        return []
    total, before, ahead = sum(n for _, n in sums), {}, 0
    for p, n in sums:
        before[p] = ahead
        ahead += n
    base = F.create_map(*[F.lit(x) for p, n in before.items() for x in (p, n)])[F.col("part")]
    upto = Window.partitionBy("part").orderBy("at").rowsBetween(Window.unboundedPreceding, 0)
    ranked = placed.withColumn("last", base + F.sum("n").over(upto)).withColumn("first", F.col("last") - F.col("n"))
    places = [(total - 1) * x for x in shares]
    wanted = sorted({y for x in places for y in (int(x), min(int(x) + 1, total - 1))})
    hit = F.exists(F.array(*[F.lit(x).cast("long") for x in wanted]), lambda r: (r >= F.col("first")) & (r < F.col("last")))
    rows = sorted((r["first"], r["v"]) for r in ranked.where(hit).select("first", "v").collect())
    firsts = [r[0] for r in rows]
    at = lambda rank: rows[bisect_right(firsts, rank) - 1][1]
    found = []
    for x in places:
        low, high = at(int(x)), at(min(int(x) + 1, total - 1))
        found.append(low if low == high else (int(x) + 1 - x) * low + (x - int(x)) * high)
    return sorted(set(found))


def bin_equi_depth(df: DataFrame, column: str, k: int, out: str, exact: bool = False) -> DataFrame:
    cuts = equi_depth_cuts(df, column, k, exact)
    value = F.col(column)
    return df.withColumn(out, F.when(value.isNull(), NULL_BIN).otherwise(bin_cuts(value, cuts)))


def histograms(df: DataFrame, columns: list[str], sketch: int) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """Means and counts of at most `sketch` cells of equal width per column, in order: two scans for all columns."""
    value = {c: F.col(c).cast("double") for c in columns}
    ends = df.agg(*[f(value[c]).alias(f"{n}_{i}") for i, c in enumerate(columns) for n, f in (("low", F.min), ("high", F.max))]).first()
    wide = [i for i in range(len(columns)) if ends[f"low_{i}"] is not None]
    if not wide:
        return {c: (np.empty(0), np.empty(0)) for c in columns}

    def cell(i: int) -> Column:
        low, high = float(ends[f"low_{i}"]), float(ends[f"high_{i}"])
        at = F.floor((value[columns[i]] - low) / (high - low) * sketch) if high > low else F.lit(0)
        return F.struct(F.lit(i).alias("i"), value[columns[i]].alias("v"), F.least(at, F.lit(sketch - 1)).cast("int").alias("c"))

    rows = df.select(F.explode(F.array(*[cell(i) for i in wide])).alias("x")).select("x.*").where("v IS NOT NULL")
    found: dict[int, list] = {i: [] for i in range(len(columns))}
    for r in rows.groupBy("i", "c").agg(F.count("*").alias("n"), F.avg("v").alias("x")).collect():
        found[r["i"]].append((r["x"], r["n"]))
    return {c: tuple(np.array(sorted(found[i]), float).reshape(-1, 2).T) for i, c in enumerate(columns)}


def lloyd(x: np.ndarray, n: np.ndarray, k: int, iters: int) -> tuple[list[float], list[float]]:
    """Cut points of least-squares quantisation of weighted points in order, and each iteration's error.

    Centres start at the points that hold the middles of k equal shares. A centre without points
    stays where it is. Cuts lie midway between neighbouring centres.
    """
    k = min(k, len(x))
    if k < 2:
        return [], [0.0]
    total = np.cumsum(n)
    centres = x[[int((total * (2 * k) >= (2 * j + 1) * total[-1]).argmax()) for j in range(k)]]
    errors: list[float] = []
    for _ in range(iters):
        own = np.searchsorted((centres[1:] + centres[:-1]) / 2, x, "right")
        errors.append(float((n * (x - centres[own]) ** 2).sum()))
        weight = np.bincount(own, n, k)
        moved = np.sort(np.where(weight > 0, np.bincount(own, n * x, k) / np.maximum(weight, 1), centres))
        if np.array_equal(moved, centres):
            break
        centres = moved
    return ((centres[1:] + centres[:-1]) / 2).tolist(), errors


def least_squares(df: DataFrame, column: str, k: int = 25, iters: int = 50, sketch: int = 10_000) -> tuple[list[float], list[float]]:
    """Cut points of one-dimensional least-squares quantisation, and the error of each iteration.

    One pass folds the column into a histogram of at most `sketch` cells with counts and means;
    the iterations run on that.
    """
    return lloyd(*histograms(df, [column], sketch)[column], k, iters)


def bin_least_squares(df: DataFrame, column: str, out: str, k: int = 25, iters: int = 50) -> DataFrame:
    return bin_fitted(df, {out: (column, "squares")}, k, iters)


#: Values of an attribute that has a code for each.
MOST_VALUES = 10_000


def bin_fitted(df: DataFrame, columns: dict[str, tuple[str, str]], k: int = 25, iters: int = 50, sketch: int = 10_000) -> DataFrame:
    """`df` with bins `out` of columns: {out: (column, how)}, fitted for all together.

    `squares` are k least-squares bins, `values` one bin per value in order of values (an error if
    there are more than MOST_VALUES). A null has the bin NULL_BIN.
    """
    numbers = sorted({c for c, how in columns.values() if how == "squares"})
    names = sorted({c for c, how in columns.values() if how == "values"})
    cuts = {c: lloyd(x, n, k, iters)[0] for c, (x, n) in histograms(df, numbers, sketch).items()} if numbers else {}
    lists: dict[str, list] = {}
    if names:
        pairs = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.col(c).cast("string").alias("v")) for i, c in enumerate(names)]))
        values = df.select(pairs.alias("x")).select("x.*").where("v IS NOT NULL").distinct().limit(MOST_VALUES * len(names) + 1).collect()
        lists = {c: sorted(r["v"] for r in values if r["i"] == i) for i, c in enumerate(names)}
        if max(map(len, lists.values())) > MOST_VALUES:
            raise ValueError(f"more than {MOST_VALUES} values to code; use bin_categorical")

    def bin_of(column: str, how: str) -> Column:
        if how == "squares":
            at = bin_cuts(F.col(column).cast("double"), cuts[column])
        else:
            at = F.array_position(F.array(*[F.lit(v) for v in lists[column]]), F.col(column).cast("string")).cast("int") - 1 if lists[column] else F.lit(0)
        return F.when(F.col(column).isNull(), NULL_BIN).otherwise(at).cast("int")

    return df.withColumns({out: bin_of(*how) for out, how in columns.items()})


def to_long(binned: DataFrame, attrs: list[str]) -> DataFrame:
    """attr, bin, rid: one row per row and attribute, each the one bit that the row sets."""
    wide = binned.select("rid", *[F.col(a).cast("int").alias(a) for a in attrs])
    return wide.unpivot("rid", attrs, "attr", "bin").select("attr", F.coalesce("bin", F.lit(NULL_BIN)).alias("bin"), "rid")
