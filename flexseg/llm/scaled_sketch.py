"""Threshold-scaled sketches of documents, with DataFrame functions only.

A document's shingles are its runs of five words (one of all words if it has fewer). Of their
64-bit hashes, every one below a fixed fraction of the range is retained. The sketch of a union
is the union of sketches, and the share of one sketch that another holds estimates containment
whatever the two sizes are.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from flexseg.llm.common import cut

WORDS = 5
#: Share of the hashes that a sketch retains.
FRACTION = 1 / 8
#: Documents of one bucket of the id order, and the most buckets.
PER_BUCKET, MOST_BUCKETS = 256, 65_536


def _bound(value: Column, then) -> Column:
    """`then(value)`, with `value` computed once however often `then` refers to it."""
    return F.get(F.transform(F.array(value), then), 0)


def shingle_hashes(text: Column, words: int = WORDS) -> Column:
    """Hashes of a text's shingles, an empty array for a text without words."""

    def runs(own: Column) -> Column:
        starts = F.sequence(F.lit(0), F.greatest(F.size(own) - words, F.lit(0)))
        hashes = F.transform(starts, lambda i: F.xxhash64(*[F.get(own, i + k) for k in range(words)]))
        return F.when(F.size(own) > 0, hashes).otherwise(F.array().cast("array<bigint>"))

    return _bound(F.filter(F.split(text, r"\s+"), lambda w: w != ""), runs)


def sketch(text: Column, fraction: float = FRACTION) -> Column:
    """The retained hashes of a text, distinct and in order."""
    limit = int(-(2**63) + fraction * 2**64)
    return F.array_sort(F.array_distinct(F.filter(shingle_hashes(text), lambda h: h < F.lit(limit))))


def merged(a: Column, b: Column) -> Column:
    """The sketch of two documents together."""
    return F.array_sort(F.array_union(a, b))


def containment(a: Column, b: Column) -> Column:
    """The estimated share of `a`'s shingles that `b` has; 0 for an empty sketch."""
    return F.when(F.size(a) > 0, F.size(F.array_intersect(a, b)) / F.greatest(F.size(a), F.lit(1))).otherwise(0.0)


def likeness(a: Column, b: Column, same: Column) -> Column:
    """The larger containment of the two; 1 for equal texts, also those with empty sketches."""
    return F.when(same, 1.0).otherwise(F.greatest(containment(a, b), containment(b, a)))


def as_text(a: Column) -> Column:
    """A sketch written as 16 hexadecimal digits per hash."""
    return F.concat_ws("", F.transform(a, lambda h: F.lpad(F.hex(h), 16, "0")))


def _bucket(docs: DataFrame) -> Column:
    """A bucket of the id order for every row, from quantiles of the ids.

    A two-level search: the bound of each group of 256 buckets first, then those within it. The
    bounds are at most MOST_BUCKETS numbers, whatever the table's size.
    """
    n = docs.count()
    buckets = max(1, min(MOST_BUCKETS, n // PER_BUCKET))
    shares = [i / buckets for i in range(1, buckets)]
    bounds = docs.agg(F.percentile_approx("__id", shares, 100_000).alias("b")).first()["b"] if shares else []
    bounds = sorted(set(bounds or []))
    if not bounds:
        return F.lit(0)
    # Written as text, which the optimiser folds: a literal column each would be a call to the JVM.
    listed = lambda xs: f"array({', '.join(f'{x}L' if x > -(2**63) else str(x) for x in xs)})"
    groups = [bounds[i : i + 256] for i in range(0, len(bounds), 256)]
    coarse = F.expr(listed([g[0] for g in groups]))
    fine = F.expr(f"array({', '.join(map(listed, groups))})")
    group = F.size(F.filter(coarse, lambda x: x <= F.col("__id")))
    within = F.size(F.filter(F.get(fine, group - 1), lambda x: x <= F.col("__id")))
    return F.when(group == 0, 0).otherwise((group - 1) * 256 + within)


def fingerprints(docs: DataFrame) -> DataFrame:
    """Fingerprints of every whole text and of its edited text, and their likeness.

    The edited text has the last floor(n_chars / 2) characters replaced by the first as many (or
    all) of the next document, descending doc_id, the first following the last. A null text is
    empty; a null doc_id comes last; rows that share a doc_id are ordered by their text's hash.
    A table of one row is its own successor.
    """
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("__text"), F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63))).alias("__id"))
    # Buckets only set how rows are dealt out: the order within and across them is exact.
    rows = rows.withColumn("__bucket", _bucket(rows.select("__id")))
    tie = F.xxhash64("__text")

    # The first document of every bucket: at most MOST_BUCKETS ids are broadcast to find them.
    tops = rows.groupBy("__bucket").agg(F.max("__id").alias("__id"))
    by_tie = Window.partitionBy("__bucket").orderBy(tie)
    heads = rows.join(F.broadcast(tops), ["__bucket", "__id"]).withColumn("__n", F.row_number().over(by_tie)).where("__n = 1")
    heads = cut(heads.select("__bucket", F.struct(F.col("__text").alias("text"), sketch(F.col("__text")).alias("sketch")).alias("__head")))
    ring = Window.orderBy(F.desc("__b"))
    whole = ring.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    links = heads.select(F.col("__bucket").alias("__b"))
    links = links.select("__b", F.coalesce(F.lead("__b").over(ring), F.first("__b").over(whole)).alias("__bucket"))
    heads = links.join(heads, "__bucket").select("__b", "__head")

    within = Window.partitionBy("__bucket").orderBy(F.col("__id").desc(), tie)
    following = F.struct(F.col("__text").alias("text"), F.col("__sketch").alias("sketch"))
    rows = rows.withColumn("__sketch", sketch(F.col("__text"))).withColumn("__next", F.lead(following).over(within))
    rows = rows.join(heads, (rows["__bucket"] == heads["__b"]) & rows["__next"].isNull(), "left")
    rows = rows.withColumn("__next", F.coalesce("__next", "__head")).drop("__head", "__b")

    n = F.length("__text")
    half = F.floor(n / 2).cast("int")
    edited = F.concat(F.substring(F.col("__text"), F.lit(1), n - half), F.substring(F.col("__next.text"), F.lit(1), half))
    rows = rows.withColumn("__edited", edited)
    rows = rows.withColumn("__edited_sketch", sketch(F.col("__edited")))
    return rows.select(
        "doc_id",
        n.cast("long").alias("n_chars"),
        F.sha2("__edited", 256).alias("edited_sha256"),
        as_text(F.col("__sketch")).alias("fingerprint"),
        as_text(F.col("__edited_sketch")).alias("edited_fingerprint"),
        likeness(F.col("__sketch"), F.col("__edited_sketch"), F.col("__text") == F.col("__edited")).alias("near_edited"),
        likeness(F.col("__sketch"), F.col("__next.sketch"), F.col("__text") == F.col("__next.text")).alias("near_next"),
    )
