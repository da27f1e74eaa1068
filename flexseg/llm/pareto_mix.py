"""Mixing sources to target weights by Pareto order sampling.

1. Every source gets a target number of words: its share by weight of `total_share` times all
   words, at most `most_copies` times its own words; what a source cannot take is shared anew.
2. Within a source, short documents are expected to be repeated more often than long ones: the
   expected copies of a document are proportional to `20 - floor(log2(words))` (at least 2), at
   most `most_copies`, and scaled so that the expected words are the source's target.
3. The whole part of the expected copies is certain. The rest is the inclusion probability p of
   one more copy. Documents are ranked by (u / (1 - u)) / (p / (1 - p)), u being uniform and
   fixed by the document's id, and the front of that order whose words come nearest to the
   remaining target is taken.

Only DataFrame functions are used. The order is never sorted as a whole: sums over buckets of the
rank find the bucket in which each source's cut lies, and only that bucket is sorted.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from flexseg.llm.common import cut, small

#: Weights of the sources in order, repeating.
WEIGHTS = (3, 1, 2)
#: Words of the mix as a share of all words, and the most copies of a source or document.
TOTAL_SHARE, MOST_COPIES = 1.5, 2
#: A word: what lies between ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
#: Buckets of the rank in which the cut is looked for.
BUCKETS = 16_384


def word_count(text: str = "text") -> Column:
    return F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long")


def uniform(doc_id: str = "doc_id") -> Column:
    """A number in (0, 1) that the id fixes: 52 bits of its MD5 sum."""
    bits = F.conv(F.substring(F.md5(F.coalesce(F.col(doc_id).cast("string"), F.lit(""))), 1, 13), 16, 10)
    return (bits.cast("double") + 0.5) / F.lit(float(1 << 52))


def filled(items: DataFrame, group: list[str], order: list[str], weight: str, most: str, total: str, out: str) -> DataFrame:
    """Shares `total` of each group among its items by weight, none above its `most`.

    Items are taken in the order in which they would be full; the first one that is not full,
    and all after it, share what is left.
    """
    by_ratio = Window.partitionBy(*group).orderBy(F.col(most) / F.col(weight), *order)
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy(*group)
    used, left = F.coalesce(F.sum(most).over(before), F.lit(0)), F.coalesce(F.sum(weight).over(before), F.lit(0))
    full = used + F.col(most) / F.col(weight) * (F.sum(weight).over(whole) - left) <= F.col(total)
    items = items.withColumn("__full", full)
    rest = F.col(total) - F.sum(F.when(F.col("__full"), F.col(most)).otherwise(0)).over(whole)
    open_ = F.sum(F.when(F.col("__full"), 0).otherwise(F.col(weight))).over(whole)
    level = F.when(open_ > 0, rest / open_).otherwise(0.0)
    return items.withColumn(out, F.when(F.col("__full"), F.col(most).cast("double")).otherwise(F.col(weight) * level)).drop("__full")


def mix(
    docs: DataFrame,
    weights: tuple[int, ...] = WEIGHTS,
    total_share: float = TOTAL_SHARE,
    most_copies: int = MOST_COPIES,
) -> DataFrame:
    """`docs` with `__size`, `__source_size`, `__target` (words) and `__copies` of each row.

    Sources are ordered by code point, a null source last. Null and empty texts have size 0 and
    no copies. Rows that repeat a doc_id, source and size are taken or left together. Reruns
    agree, as everything follows from the rows' own values.
    """
    key = ["__no_source", "__source"]
    sized = docs.withColumns({
        "__no_source": F.col("source").isNull(),
        "__source": F.coalesce("source", F.lit("")),
        "__size": word_count(),
    })
    klass = F.floor(F.log2(F.greatest(F.col("__size"), F.lit(1)))).cast("int")
    slim = cut(sized.select(*key, "doc_id", "__size", klass.alias("__class")))

    classes = cut(slim.groupBy(*key, "__class").agg(F.sum("__size").alias("__words")))
    place = F.row_number().over(Window.orderBy(*key)) - 1
    weight = F.element_at(F.array(*[F.lit(w) for w in weights]), (place % len(weights) + 1).cast("int"))
    sources = classes.groupBy(*key).agg(F.sum("__words").alias("__source_size"))
    sources = sources.withColumns({
        "__all": F.lit(0),
        "__weight": weight,
        "__most": most_copies * F.col("__source_size"),
        "__total": total_share * F.sum("__source_size").over(Window.partitionBy()),
    })
    sources = filled(sources, ["__all"], key, "__weight", "__most", "__total", "__target")
    sources = sources.select(*key, "__source_size", "__target")

    classes = classes.where("__words > 0").join(sources, key).withColumns({
        "__weight": F.greatest(20 - F.col("__class"), F.lit(2)) * F.col("__words"),
        "__most": most_copies * F.col("__words"),
    })
    classes = filled(classes, key, ["__class"], "__weight", "__most", "__target", "__due")
    expected = F.col("__due") / F.col("__words")
    classes = classes.withColumns({"__sure": F.floor(expected), "__p": expected - F.floor(expected)})
    classes = cut(classes.select(*key, "__class", "__words", "__source_size", "__target", "__sure", "__p"))
    wanted = classes.groupBy(*key).agg(F.sum(F.col("__p") * F.col("__words")).alias("__wanted"))

    u, p = uniform(), F.col("__p")
    ranked = slim.where("__size > 0").join(small(classes), [*key, "__class"]).where("__p > 0")
    ranked = ranked.withColumn("__rank", F.when(p > 0, (u / (1 - u)) / (p / (1 - p))))
    bucket = F.floor(F.col("__rank") / (1 + F.col("__rank")) * BUCKETS).cast("int")
    ranked = ranked.withColumn("__bucket", bucket).select(*key, "doc_id", "__size", "__rank", "__bucket")

    sums = ranked.groupBy(*key, "__bucket").agg(F.sum("__size").alias("__n"))
    running = Window.partitionBy(*key).orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("__before", F.coalesce(F.sum("__n").over(running), F.lit(0)))
    cuts = (
        sums.join(wanted, key).where("__before <= __wanted")
        .groupBy(*key, "__wanted").agg(F.max(F.struct("__bucket", "__before")).alias("__at"))
        .select(*key, "__wanted", F.col("__at.__bucket").alias("__cut"), F.col("__at.__before").alias("__before"))
    )
    cuts = cut(cuts)
    order = Window.partitionBy(*key).orderBy("__rank", "doc_id", "__size").rowsBetween(Window.unboundedPreceding, -1)
    edge = (
        ranked.join(small(cuts), key).where("__bucket = __cut")
        .groupBy(*key, "doc_id", "__size", "__rank", "__before", "__wanted").agg(F.count("*").alias("__n"))
    )
    words = F.col("__size") * F.col("__n")
    edge = edge.withColumn("__sum", F.col("__before") + F.coalesce(F.sum(words).over(order), F.lit(0)))
    edge = edge.where(F.col("__sum") + words / 2 <= F.col("__wanted"))
    edge = cut(edge.select(*key, "doc_id", "__size", F.lit(1).alias("__edge")))

    per_class = small(classes.drop("__words", "__source_size", "__target"))
    out = sized.withColumn("__class", klass).join(per_class, [*key, "__class"], "left")
    out = out.join(small(sources), key, "left").join(small(cuts.select(*key, "__cut")), key, "left")
    out = out.withColumn("__rank", F.when(p > 0, (u / (1 - u)) / (p / (1 - p)))).withColumn("__bucket", bucket)
    keys = [*key, "__size"]
    edge = edge.select(*keys, F.coalesce("doc_id", F.lit(0)).alias("__id"), F.col("doc_id").isNull().alias("__no_id"), "__edge")
    out = out.withColumns({"__id": F.coalesce("doc_id", F.lit(0)), "__no_id": F.col("doc_id").isNull()})
    out = out.join(small(edge), [*keys, "__id", "__no_id"], "left")
    more = F.when((F.col("__p") > 0) & ((F.col("__bucket") < F.col("__cut")) | F.col("__edge").isNotNull()), 1).otherwise(0)
    copies = F.when(F.col("__size") > 0, F.coalesce(F.col("__sure"), F.lit(0)) + more).otherwise(0)
    own = [F.col(f"`{c}`") for c in docs.columns]
    return out.select(*own, "__size", "__source_size", "__target", copies.cast("long").alias("__copies"))


def amounts(docs: DataFrame) -> DataFrame:
    """doc_id, size, source_size, target and taken of every document."""
    return mix(docs.select("doc_id", "source", "text")).select(
        "doc_id",
        F.col("__size").alias("size"),
        F.col("__source_size").alias("source_size"),
        F.col("__target").alias("target"),
        (F.col("__size") * F.col("__copies")).alias("taken"),
    )


def repeated(docs: DataFrame) -> DataFrame:
    """The mix itself: every document as often as it is taken, with the columns of `docs`."""
    rows = mix(docs).where("__copies > 0")
    rows = rows.withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__copies").cast("int"))))
    return rows.select(*[f"`{c}`" for c in docs.columns])


#: DuckDB SQL for `amounts`, with the order sorted as a whole.
SQL = r"""
WITH sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size FROM documents
), classed AS (
  SELECT *, floor(log2(greatest(size, 1)))::INT AS class FROM sized
), by_class AS (
  SELECT source, class, sum(size)::BIGINT AS words FROM classed GROUP BY ALL
), by_source AS (
  SELECT source, sum(words)::BIGINT AS source_size FROM by_class GROUP BY ALL
), weighed AS (
  SELECT *, [3, 1, 2][1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3] AS weight,
         2 * source_size AS most, 1.5::DOUBLE * (sum(source_size) OVER ()) AS total FROM by_source
), stepped AS (
  SELECT *, coalesce(sum(most) OVER before, 0) + most::DOUBLE / weight * (sum(weight) OVER () - coalesce(sum(weight) OVER before, 0)) <= total AS filled
  FROM weighed WINDOW before AS (ORDER BY most::DOUBLE / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), targets AS (
  SELECT source, source_size, CASE WHEN filled THEN most::DOUBLE ELSE weight *
    ((total - sum(CASE WHEN filled THEN most ELSE 0 END) OVER ())::DOUBLE / (sum(CASE WHEN filled THEN 0 ELSE weight END) OVER ())) END AS target
  FROM stepped
), items AS (
  SELECT b.*, t.source_size, t.target, greatest(20 - b.class, 2) * b.words AS weight, 2 * b.words AS most
  FROM by_class b JOIN targets t ON b.source IS NOT DISTINCT FROM t.source WHERE b.words > 0
), item_steps AS (
  SELECT *, coalesce(sum(most) OVER before, 0)::DOUBLE + most::DOUBLE / weight * (sum(weight) OVER (PARTITION BY source) - coalesce(sum(weight) OVER before, 0))::DOUBLE <= target AS filled
  FROM items WINDOW before AS (PARTITION BY source ORDER BY most::DOUBLE / weight, class ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), dues AS (
  SELECT source, class, words, CASE WHEN filled THEN most::DOUBLE ELSE weight *
    ((target - (sum(CASE WHEN filled THEN most ELSE 0 END) OVER (PARTITION BY source))::DOUBLE) / (sum(CASE WHEN filled THEN 0 ELSE weight END) OVER (PARTITION BY source))::DOUBLE) END / words AS expected
  FROM item_steps
), drawn AS (
  SELECT c.doc_id, c.source, c.size, t.source_size, t.target, floor(d.expected) AS sure, d.expected - floor(d.expected) AS p,
         (CAST('0x' || substr(md5(coalesce(c.doc_id::VARCHAR, '')), 1, 13) AS BIGINT)::DOUBLE + 0.5) / 4503599627370496.0::DOUBLE AS u
  FROM classed c JOIN targets t ON c.source IS NOT DISTINCT FROM t.source
  LEFT JOIN dues d ON c.source IS NOT DISTINCT FROM d.source AND c.class = d.class
), wanted AS (
  SELECT source, sum((expected - floor(expected)) * words) AS wanted FROM dues GROUP BY ALL
), ordered AS (
  SELECT d.*, w.wanted, coalesce(sum(CASE WHEN d.p > 0 THEN d.size ELSE 0 END) OVER (PARTITION BY d.source
    ORDER BY CASE WHEN d.p > 0 AND d.size > 0 THEN (d.u / (1 - d.u)) / (d.p / (1 - d.p)) END NULLS LAST, d.doc_id, d.size
    ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before
  FROM drawn d LEFT JOIN wanted w ON d.source IS NOT DISTINCT FROM w.source
)
SELECT doc_id, size, source_size, target,
       (CASE WHEN size > 0 THEN size * (coalesce(sure, 0) + CASE WHEN p > 0 AND before::DOUBLE + size::DOUBLE / 2 <= wanted THEN 1 ELSE 0 END) ELSE 0 END)::BIGINT AS taken
FROM ordered
"""
