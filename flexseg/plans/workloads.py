"""The experiments' relations and workloads on the given tables.

Binned relations and indexes are kept for as long as one query is put together, as many of its
parts share them; every query reads the tables anew.
"""

from __future__ import annotations

from functools import reduce, wraps
from math import prod

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flexseg.functions.params import BASELINES, CodecParams, Scheme
from flexseg.operators import index as ix
from flexseg.operators import measures, ordering, profile, query
from flexseg.operators.binning import bin_fitted, to_long
from flexseg.operators.select import length_histogram, select_length
from flexseg.sources.lineage import cut, dropped, stored
from flexseg.sources.tables import attribute_sets

PARAMS = CodecParams()
FLEX = profile.framework_schemes(PARAMS)
#: Iterations of least-squares binning in the experiments.
LLOYD = 20
VERBATIM = Scheme("verbatim", "verbatim", 60, 64, 64)
_kept: dict[tuple, object] = {}


def kept(spark: SparkSession, *key, make, write=cut):
    """A DataFrame, written (by `make` itself, if `write` is None), or a number, made once for a query and key."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _kept:
        found = make()
        _kept[key] = write(found) if write and isinstance(found, DataFrame) else found
    return _kept[key]


def afresh(f):
    """A query that shares nothing with those before it: what they kept may stem from another state of the tables."""

    @wraps(f)
    def run(spark, sf_dir):
        _kept.clear()
        return f(spark, sf_dir)

    return run


#: Combinations of bins up to which rows are counted by their bins before they are ordered.
MOST_COMBINATIONS = 1_000_000


def placed(spark: SparkSession, sf_dir: str, name: str, order: str = "gray") -> DataFrame:
    """The bins of an attribute set with rid: runs of rows in Gray order, or rows in natural order."""

    def make():
        own = attribute_sets()[name]
        if order == "gray":
            few = not own.fitted and prod(map(own.count, own.attrs)) <= MOST_COMBINATIONS
            rows = stored(value_rows(spark, sf_dir, name, ())[0].groupBy(*own.attrs).agg(F.count("*").alias("n"))) if few else binned_rows(spark, sf_dir, name, ())
            found = ordering.gray_runs(rows, list(own.attrs), stored)
        else:
            rows = binned_rows(spark, sf_dir, name, own.key)
            found = ordering.assign_rid(rows, list(own.key), keep=list(own.attrs), write=stored).select("rid", *own.attrs)
        dropped(rows)
        return found

    return kept(spark, sf_dir, name, order, make=make, write=None)


def binned(spark: SparkSession, sf_dir: str, name: str, order: str = "gray") -> DataFrame:
    """rid and the bins of an attribute set, rows in Gray or natural order."""
    found = placed(spark, sf_dir, name, order)
    return ordering.each_row(found, list(attribute_sets()[name].attrs)) if "n" in found.columns else found


def value_rows(spark: SparkSession, sf_dir: str, name: str, key: tuple[str, ...]) -> list[DataFrame]:
    """Key columns, and bins or values yet to be binned, of an attribute set, in slices."""
    own = attribute_sets()[name]
    slices = own.slices(spark, sf_dir) if own.slices else [own.rows(spark, sf_dir)]
    return [x.select(*key, *[expr().alias(a) for a, expr in own.attrs.items()]) for x in slices]


def binned_rows(spark: SparkSession, sf_dir: str, name: str, key: tuple[str, ...] | None = None) -> DataFrame:
    """The key (or the given part of it) and bins of an attribute set, in no order, stored for the caller to drop: ordering reads them twice."""
    own = attribute_sets()[name]
    # Values and their joins are written once: fitting reads them three times.
    values = stored(*value_rows(spark, sf_dir, name, own.key if key is None else key))
    if not own.fitted:
        return values
    bins = stored(bin_fitted(values, {a: (a, how) for a, how in own.fitted.items()}, iters=LLOYD))
    dropped(values)
    return bins


def rows_of(spark, sf_dir, name, order="gray") -> int:
    return kept(spark, sf_dir, name, order, "n", make=lambda: _row_count(placed(spark, sf_dir, name, order)))


def _row_count(found: DataFrame) -> int:
    return found.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0] if "n" in found.columns else found.count()


def long(spark, sf_dir, name, order="gray") -> DataFrame:
    return to_long(binned(spark, sf_dir, name, order), list(attribute_sets()[name].attrs))


def cells(spark, sf_dir, name, order="gray", attrs: tuple[str, ...] = ()) -> DataFrame:
    """The packed cells of all attributes, or of some: what profiles and indexes are made of."""
    own = attrs or tuple(attribute_sets()[name].attrs)
    make = lambda: profile.cells_of(placed(spark, sf_dir, name, order), list(own), rows_of(spark, sf_dir, name, order), PARAMS.chunk_rows)
    return kept(spark, sf_dir, name, order, "cells", own, make=make, write=stored)


def released(spark, sf_dir, name: str, order: str = "gray") -> None:
    """Deletes the stored rows and cells of a set of which nothing more is asked."""
    for key in [k for k in _kept if k[1:4] == (sf_dir, name, order)]:
        found = _kept.pop(key)
        if isinstance(found, DataFrame):
            dropped(found)


def sizes(spark, sf_dir, name, order, schemes: list[Scheme]) -> DataFrame:
    names = ",".join(x.name for x in schemes)
    make = lambda: profile.sizes(cells(spark, sf_dir, name, order), schemes, rows_of(spark, sf_dir, name, order), PARAMS.chunk_rows)
    return kept(spark, sf_dir, name, order, names, make=make)


def index(spark, sf_dir, name, order="gray", scheme: Scheme | None = None, lam: float | None = None, attrs: tuple[str, ...] = ()) -> DataFrame:
    """An index (of all attributes, or of some) under one scheme, or with lengths selected at `lam`."""
    rows, n = cells(spark, sf_dir, name, order, attrs), rows_of(spark, sf_dir, name, order)
    params = CodecParams(lam=PARAMS.lam if lam is None else lam, chunk_rows=PARAMS.chunk_rows)
    make = lambda: ix.build(rows, scheme, n, PARAMS.chunk_rows) if scheme else ix.build_selected(rows, params, n)
    return kept(spark, sf_dir, name, order, scheme or params, attrs, make=make)


def mixed_index(spark, sf_dir, name="z2", codecs: tuple[str, ...] = ("wah",)) -> DataFrame:
    """Vectors with lengths and codecs that differ from bin to bin."""
    rows, n = cells(spark, sf_dir, name), rows_of(spark, sf_dir, name)
    at = lambda xs: F.element_at(F.array(*[F.lit(x) for x in xs]), (F.col("bin") % len(xs) + 1).cast("int"))
    choice = rows.select("attr", "bin").distinct().withColumns({"s": at([15, 30, 60, 30]), "codec": at(codecs)})
    return kept(spark, sf_dir, name, "mixed", codecs, make=lambda: ix.build_chosen(rows, choice, PARAMS, n))


def whole(spark, sf_dir, name: str, own: DataFrame, order: str = "gray") -> DataFrame:
    """An index of a set with every vector in one piece."""
    return ix.whole(own, rows_of(spark, sf_dir, name, order), PARAMS.chunk_rows)


def costs(spark, sf_dir, name: str, own: DataFrame, work: DataFrame, align: str = "down") -> DataFrame:
    """What ANDs of a set's whole vectors take."""
    return query.whole_costs(own, work, rows_of(spark, sf_dir, name), PARAMS.chunk_rows, "and", align)


def pairs(spark: SparkSession, attrs: tuple[str, ...] = ("a1", "a2", "a3", "a4"), bins: tuple[int, ...] | None = None) -> DataFrame:
    """500 pairs of vectors of different attributes, drawn by integer arithmetic."""
    q, a = F.col("id"), len(attrs)
    first = (q * 7919 + 13) % a
    second = (first + 1 + (q * 104729) % (a - 1)) % a
    pick = lambda values, at: F.get(F.array(*[F.lit(x) for x in values]), at.cast("int"))
    counts = bins or (25,) * a
    return spark.range(500).select(
        q.cast("int").alias("qid"), pick(attrs, first).alias("a_attr"), ((q * 15485863 + 7) % pick(counts, first)).cast("int").alias("a_bin"),
        pick(attrs, second).alias("b_attr"), ((q * 32452843 + 11) % pick(counts, second)).cast("int").alias("b_bin"),
    )


def set_pairs(spark: SparkSession, name: str) -> DataFrame:
    own = attribute_sets()[name]
    return pairs(spark, tuple(own.attrs), tuple(own.count(a) for a in own.attrs))


def union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def ratios(spark, sf_dir, name, order, schemes: list[Scheme], lams: tuple[float, ...] = ()) -> DataFrame:
    """codec, bits and ratio of a set: fixed schemes, the best VLC length, and the trade-offs."""
    rows = sizes(spark, sf_dir, name, order, schemes + FLEX)
    n = rows_of(spark, sf_dir, name, order)
    fixed = rows.where(F.col("scheme").isin([x.name for x in schemes if x.codec != "vlc"])).select("attr", "bin", F.col("scheme").alias("codec"), "bits")
    parts = [fixed]
    if any(x.codec == "vlc" for x in schemes):
        parts.append(rows.where("scheme LIKE 'vlc%'").groupBy("attr", "bin").agg(F.min("bits").alias("bits")).select("attr", "bin", F.lit("vlc").alias("codec"), "bits"))
    for lam in lams:
        picked = select_length(rows.where("scheme LIKE 'flex%'"), lam)
        parts.append(picked.select("attr", "bin", F.lit(f"flex_l{round(lam * 10):02}").alias("codec"), "bits"))
    return measures.compression_ratio(union(parts), n, ["codec"]).select(
        F.lit(name).alias("data"), F.lit(order).alias("rows"), "codec", F.col("bits").cast("long").alias("bits"), "ratio"
    )


def lambda_sweep(spark, sf_dir, name="z2", lams=(0.0, 0.2, 0.4, 0.6, 0.8, 1.0)) -> DataFrame:
    """Ratio and vectors at each length as the trade-off moves."""
    rows, n = sizes(spark, sf_dir, name, "gray", FLEX), rows_of(spark, sf_dir, name)
    out = []
    for lam in lams:
        picked = select_length(rows, lam)
        count = lambda s: F.sum((F.col("s") == s).cast("int")).cast("long").alias(f"s{s}")
        out.append(picked.agg(F.sum("bits").cast("long").alias("bits"), F.round(F.sum("bits") / (F.count("*") * F.lit(float(n))), 6).alias("ratio"), count(15), count(30), count(60)).withColumn("lam", F.lit(lam)))
    return union(out)


def model_gain(spark, sf_dir, name: str, order: str, schemes: list[Scheme], lam: float = 0.2) -> DataFrame:
    """Gain of a set's codecs with iterations in the place of time."""
    n, size = rows_of(spark, sf_dir, name, order), sizes(spark, sf_dir, name, order, [*schemes, *FLEX])
    # All codecs in one batch: each is a lane with vectors and queries of its own.
    own = select_length(size.where("scheme LIKE 'flex%'"), lam).select(F.lit("flex").alias("lane"), "attr", "bin", "bits", F.lit("wah").alias("codec"), "s", F.lit(PARAMS.w).alias("w"), F.lit(PARAMS.b).alias("b"))
    fixed = [size.where(F.col("scheme") == x.name).select(F.lit(x.name).alias("lane"), "attr", "bin", "bits", F.lit(x.codec).alias("codec"), "s", F.lit(x.w).alias("w"), F.lit(x.b).alias("b")) for x in schemes]
    choice, within = cut(union([own, *fixed])), lambda c: F.concat("lane", F.lit("/"), c)
    planned = cells(spark, sf_dir, name, order).join(F.broadcast(choice.drop("bits")), ["attr", "bin"]).withColumn("attr", within("attr"))
    lanes = ["flex", *(x.name for x in schemes)]
    lane = F.element_at(F.array(*[F.lit(x) for x in lanes]), (F.floor(F.col("qid") / 500) + 1).cast("int")).alias("lane")
    base = set_pairs(spark, name)
    work = union([base.withColumn("qid", F.col("qid") + 500 * i) for i in range(len(lanes))]).withColumn("lane", lane)
    work = work.select("qid", within("a_attr").alias("a_attr"), "a_bin", within("b_attr").alias("b_attr"), "b_bin")
    steps = query.whole_costs(planned, work, n, PARAMS.chunk_rows).groupBy(lane).agg(F.sum("iterations").alias("iterations"))
    total = choice.groupBy("lane").agg(F.sum("bits").alias("bits"), F.count("*").alias("vectors")).join(steps, "lane", "left")
    rows = cut(with_gain(total.withColumns({"codec": F.col("lane"), "iterations": F.coalesce("iterations", F.lit(0))}), n))
    released(spark, sf_dir, name, order)
    return rows.select(F.lit(name).alias("data"), F.lit(order).alias("rows"), "codec", "iterations", "bits", "gain")


def with_gain(rows: DataFrame, n: int) -> DataFrame:
    """codec, iterations, bits and gain, from the iterations of 500 ANDs, bits and vectors."""
    q, c = F.col("iterations") / F.lit(500.0 * -(-n // 64)), F.col("bits") / (F.col("vectors") * F.lit(float(n)))
    return rows.select("codec", F.col("iterations").cast("long").alias("iterations"), F.col("bits").cast("long").alias("bits"), F.round(measures.gain(q, c), 4).alias("gain"))


def gain_of(own: DataFrame, work: DataFrame, n: int, codec: str) -> DataFrame:
    """codec, iterations, bits and gain of 500 ANDs on an index: verbatim takes a step per word and query."""
    cost = query.whole_costs(own, work, n, PARAMS.chunk_rows).agg(F.coalesce(F.sum("iterations"), F.lit(0)).alias("iterations"))
    size = ix.whole(own, n, PARAMS.chunk_rows).agg(F.sum(F.col("n_words") * F.col("w")).alias("bits"), F.countDistinct("attr", "bin").alias("vectors"))
    return with_gain(cost.crossJoin(size).withColumn("codec", F.lit(codec)), n)


__all__ = ["BASELINES", "FLEX", "PARAMS", "binned", "cut", "index", "kept", "lambda_sweep", "length_histogram", "long", "mixed_index", "model_gain", "gain_of", "pairs", "set_pairs", "ratios", "rows_of", "sizes", "union"]
