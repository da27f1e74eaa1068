"""Near duplicates by DartMinHash signatures, banded joining and exact verification.

A document is a weighted set of its five-word shingles. Hashes throw darts at the area
(element, weight, rank); a document sees those darts that lie below its elements' weights and
below a rank bound that shrinks with its total weight, so that it sees about the same number of
darts whatever its size. Every dart names one coordinate of the signature, and the dart with the
lowest rank of a coordinate is kept: two documents agree in a coordinate with the probability of
their weighted Jaccard likeness. The production weights are 1 for every distinct shingle, which
makes that the plain Jaccard likeness that the threshold means; counts can be chosen instead.

Candidates agree in a whole band of coordinates. Equal texts are folded into one first. In a
first pass, every document is compared with the smallest id that any of its buckets holds; pairs
that verify are links, and their components are found. In a second pass, buckets that still hold
more than one component get their members compared across components, block against block, so no
link between classes is lost however large a bucket is; buckets of one class need no pairs.
"""

from __future__ import annotations

import math
import re

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType

from flexseg.llm.common import components, cut, small, tidy
from flexseg.operators.ordering import assign_rid

WORDS, THRESHOLD = 5, 0.8
#: Rows of a band and bands: a pair at 0.8 is missed with probability (1 - 0.8^6)^30 = 1.1e-4.
ROWS, BANDS = 6, 30
#: Darts thrown per coordinate beyond the logarithm of their number.
SPARE = 5.0
#: Least share of equal signature bytes of a pair in the second pass; at likeness 0.8 and 180
#: coordinates fewer than 117 agree with probability below 1e-6.
LEAST_AGREEING = 117 / 180
#: Members of a block of a bucket in the second pass, and of the small buckets of one task.
BLOCK, PACK = 1024, 8192
#: Copies of a text that is joined by broadcast, and the most such texts.
HOT, MOST_HOT = 1_000, 50_000
#: Words whose hashes a worker remembers, and texts in one vector step.
REMEMBERED, STEP = 200_000, 128

WORD = re.compile(r"\S+")
#: Columns that together name a text.
KEY = ["__h", "__g", "__n"]
_GOLD = np.uint64(0x9E3779B97F4A7C15)


def _mixed(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser of hashes, as in the splitmix generator."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class _WordHashes(dict):
    def __missing__(self, word: str) -> int:
        if len(self) >= REMEMBERED:
            self.clear()
        self[word] = value = xxhash.xxh64_intdigest(word)
        return value


def shingles(text: str, hashes: dict[str, int], words: int = WORDS) -> np.ndarray:
    """Hashes of a text's runs of `words` words, in order; one of all words if it has fewer."""
    own = np.fromiter(map(hashes.__getitem__, text.split()), np.uint64)
    if not len(own):
        return own
    n = max(1, len(own) - words + 1)
    out = np.zeros(n, np.uint64)
    for k in range(min(words, len(own))):
        out = _mixed(out * np.uint64(31) + own[k : k + n] + _GOLD)
    return out


def _poisson_steps(mean: float) -> np.ndarray:
    """Upper ends of the uniform for 0, 1, 2, ... darts in an area."""
    term, total, ends = math.exp(-mean), 0.0, []
    for k in range(14):
        total += term
        ends.append(total)
        term *= mean / (k + 1)
    return np.array(ends)


#: Strips of the rank below 1; above, every strip is one high.
_LOW_STRIPS = [(0.0, 1 / 256), (1 / 256, 1 / 64), (1 / 64, 1 / 16), (1 / 16, 1 / 4), (1 / 4, 1.0)]


def signatures(elements: np.ndarray, weights: np.ndarray, owner: np.ndarray, n: int, coordinates: int) -> np.ndarray:
    """Signature tokens (n x coordinates, uint64) of n weighted sets of hashed elements.

    `owner` says which set an element belongs to. Weights are positive; an area of one element is
    cut into cells of weight 1, of which the last may be seen in part. A set without elements has
    tokens of all ones. Sets some of whose coordinates no dart hit get a higher rank bound.
    """
    none = np.uint64(0xFFFFFFFFFFFFFFFF)
    out = np.full(n * coordinates, none)
    if not len(elements):
        return out.reshape(n, coordinates)
    totals = np.bincount(owner, weights, n)
    cells = np.ceil(weights).astype(np.int64)
    if (cells > 1).any():
        at = np.repeat(np.arange(len(elements)), cells)
        level = np.arange(len(at)) - np.repeat(np.cumsum(cells) - cells, cells)
        top = np.minimum(1.0, weights[at] - level)
        cell = _mixed(elements[at] + level.astype(np.uint64) * _GOLD)
        owner = owner[at]
    else:
        cell, top = _mixed(elements), weights
    todo, darts = totals > 0, coordinates * (math.log(coordinates) + SPARE)
    while todo.any():
        bound = np.where(todo, darts / np.maximum(totals, 1e-9), 0.0)
        mine = bound[owner]
        for strip, (low, high) in enumerate(_LOW_STRIPS):
            seen = np.flatnonzero(mine > low)
            _throw(out, cell[seen], top[seen], owner[seen], mine[seen], np.full(len(seen), strip), np.full(len(seen), low), high - low, coordinates)
        tall = np.flatnonzero(mine > 1)
        if len(tall):
            strips = np.ceil(mine[tall]).astype(np.int64) - 1
            at = np.repeat(tall, strips)
            low = 1 + np.arange(len(at)) - np.repeat(np.cumsum(strips) - strips, strips)
            _throw(out, cell[at], top[at], owner[at], mine[at], low + 8, low.astype(float), 1.0, coordinates)
        missing = (out.reshape(n, coordinates) == none).any(1)
        todo &= missing
        darts *= 2
    return out.reshape(n, coordinates)


def _throw(out, cell, top, owner, bound, strip, low, height, coordinates) -> None:
    """Throws the darts of the given cells and strips and keeps each coordinate's lowest."""
    seed = _mixed(cell + (strip.astype(np.uint64) + np.uint64(1)) * _GOLD)
    u = (seed >> np.uint64(11)).astype(np.float64) / (1 << 53)
    steps = _poisson_steps(height)
    hit = np.flatnonzero(u >= steps[0])
    if not len(hit):
        return
    counts = np.searchsorted(steps, u[hit], "right")
    at = np.repeat(hit, counts)
    index = np.arange(len(at)) - np.repeat(np.cumsum(counts) - counts, counts)
    dart = _mixed(seed[at] ^ _mixed((index + 1).astype(np.uint64) * _GOLD))
    rank = low[at] + height * ((dart >> np.uint64(32)).astype(np.float64) / (1 << 32))
    more = _mixed(dart + _GOLD)
    kept = rank <= bound[at]
    if (top < 1).any():
        kept &= (more >> np.uint64(32)).astype(np.float64) / (1 << 32) <= top[at]
    at, rank, dart, more = at[kept], rank[kept], dart[kept], more[kept]
    coordinate = ((dart & np.uint64(0xFFFFFFFF)) * np.uint64(coordinates)) >> np.uint64(32)
    # The rank as an ordered 32-bit number, and a token of the dart below it.
    packed = (rank.astype(np.float32).view(np.uint32).astype(np.uint64) << np.uint64(32)) | (more & np.uint64(0xFFFFFFFF))
    np.minimum.at(out, owner[at] * coordinates + coordinate.astype(np.int64), packed)


def _prepared(docs: DataFrame, weighting: str) -> DataFrame:
    """id, size, bands (hashes), agreeing (a byte per coordinate) and set (sorted 32-bit hashes)."""
    coordinates = ROWS * BANDS

    def run(batches):
        hashes = _WordHashes()
        for batch in batches:
            for start in range(0, batch.num_rows, STEP):
                part = batch.slice(start, STEP)
                ids, texts = part.column(0), part.column(1).to_pylist()
                sets = [np.unique(shingles(t, hashes), return_counts=True) for t in texts]
                owner = np.repeat(np.arange(len(sets)), [len(s[0]) for s in sets])
                held = [_elements(*s, weighting) for s in sets]
                elements = np.concatenate([s[0] for s in sets])
                counts = np.concatenate([s[1] for s in sets]).astype(float)
                weights = counts if weighting == "count" else np.ones(len(elements))
                tokens = _mixed(signatures(elements, weights, owner, len(sets), coordinates))
                bands = np.zeros((len(sets), BANDS), np.uint64)
                for r in range(ROWS):
                    bands = _mixed(bands * np.uint64(31) + tokens[:, r::ROWS] + np.arange(1, BANDS + 1, dtype=np.uint64) * _GOLD)
                short = (tokens & np.uint64(255)).astype(np.uint8)
                offsets = pa.array(np.arange(0, (len(sets) + 1) * BANDS, BANDS), pa.int32())
                yield pa.RecordBatch.from_arrays(
                    [
                        ids,
                        pa.array([len(x) for x in held], pa.int32()),
                        pa.ListArray.from_arrays(offsets, pa.array(bands.ravel().view(np.int64))),
                        pa.array([x.tobytes() for x in short], pa.binary()),
                        pa.array([x.tobytes() for x in held], pa.binary()),
                    ],
                    ["id", "size", "bands", "agreeing", "elements"],
                )

    return docs.mapInArrow(tidy(run), "id long, size int, bands array<long>, agreeing binary, elements binary")


def _elements(hashes: np.ndarray, counts: np.ndarray, weighting: str) -> np.ndarray:
    """What a text is verified by: 32-bit hashes of its shingles, in order.

    With counts as weights, a shingle that occurs m times is m elements, one for each occurrence:
    the likeness of such sets is the sum of the smaller over the sum of the larger counts.
    """
    if weighting == "count":
        at = np.repeat(np.arange(len(hashes)), counts)
        level = np.arange(len(at)) - np.repeat(np.cumsum(counts) - counts, counts)
        hashes = np.where(level > 0, _mixed(hashes[at] + level.astype(np.uint64) * _GOLD), hashes[at])
    return np.unique((hashes & np.uint64(0xFFFFFFFF)).astype(np.uint32))


def _set_alike(x: np.ndarray, y: np.ndarray) -> bool:
    """Whether two sorted sets' Jaccard likeness reaches the threshold."""
    if min(len(x), len(y)) < THRESHOLD * max(len(x), len(y)):
        return False
    both = np.concatenate((x, y))
    both.sort(kind="stable")
    common = int((both[1:] == both[:-1]).sum())
    return common >= THRESHOLD * (len(both) - common) - 1e-9


@F.pandas_udf(BooleanType())
def _alike(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([_set_alike(np.frombuffer(x, np.uint32), np.frombuffer(y, np.uint32)) for x, y in zip(a, b)], dtype=bool)


def _verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs a, b whose shingle sets are alike enough."""
    ends = pairs.select(F.col("a").alias("id")).unionByName(pairs.select(F.col("b").alias("id"))).distinct()
    own = sets.select("id", "elements").join(small(cut(ends)), "id", "left_semi")
    rows = pairs.join(own.select(F.col("id").alias("b"), F.col("elements").alias("y")), "b")
    rows = rows.join(own.select(F.col("id").alias("a"), F.col("elements").alias("x")), "a")
    return rows.where(_alike("x", "y")).select("a", "b")


def _across(rows: DataFrame) -> DataFrame:
    """The members of buckets with more than one component, dealt into cells to be compared.

    Of buckets with the same members (as a pair of texts shares many bands) one is kept, told by
    their number and two hashes of them all. A bucket of at most BLOCK members is compared whole,
    many in a task (kind 2). Of a larger one, the members of the most frequent component make blocks
    of about BLOCK, and so do all others. Every block of the one kind meets every block of the other
    in a cell (kind 0), and every two blocks of others do (kind 1): each pair of members of different
    components shares a cell, and no cell holds more than two blocks.
    """
    mixed = lambda salt: F.bit_xor(F.xxhash64("id", F.lit(salt)))
    per = rows.groupBy("key", "component_id").agg(F.count("*").alias("c"), mixed(1).alias("h1"), mixed(2).alias("h2"))
    open_ = per.groupBy("key").agg(
        F.sum("c").alias("n"), F.max("c").alias("most"), F.count("*").alias("parts"), F.max_by("component_id", F.struct("c", -F.col("component_id"))).alias("main"),
        F.bit_xor("h1").alias("h1"), F.bit_xor("h2").alias("h2"),
    ).where("parts > 1")
    open_ = cut(open_.groupBy("n", "h1", "h2").agg(F.min(F.struct("key", "most", "main")).alias("x")).select("x.*", "n"))
    packs = max(1, math.ceil((open_.where(F.col("n") <= BLOCK).agg(F.sum("n")).first()[0] or 0) / PACK))
    rows = rows.join(open_, "key")
    whole = F.col("n") <= BLOCK
    blocks = lambda n: F.ceil(n / BLOCK).cast("int")
    mains, others = blocks(F.col("most")), blocks(F.col("n") - F.col("most"))
    is_main = F.col("component_id") == F.col("main")
    own = F.when(whole, 0).otherwise(F.pmod(F.xxhash64("id"), F.when(is_main, mains).otherwise(others))).cast("int")
    rows = rows.withColumns({"own": own, "mains": mains, "others": others})
    cell = lambda kind, x, y: F.struct(F.lit(kind).alias("kind"), x.alias("x"), y.alias("y"))
    upto = lambda n, f: F.transform(F.sequence(F.lit(0), F.col(n) - 1), f)
    of_main = upto("others", lambda j: cell(0, F.col("own"), j))
    of_other = F.concat(
        upto("mains", lambda i: cell(0, i, F.col("own"))),
        upto("others", lambda j: cell(1, F.least("own", j), F.greatest("own", j))),
    )
    zero = F.lit(0)
    cells = F.explode(F.when(whole, F.array(cell(2, zero, zero))).when(is_main, of_main).otherwise(of_other))
    pack = F.when(whole, F.pmod(F.xxhash64("key"), F.lit(packs))).otherwise(F.col("key"))
    return rows.select("key", "id", "component_id", "main", "own", pack.alias("pack"), cells.alias("cell")).select("key", "id", "component_id", "main", "own", "pack", "cell.*")


def _compared(group: pd.DataFrame) -> pd.DataFrame:
    """Links of one cell, or of the buckets that share a task; at most as many as joins of components."""
    codes = np.frombuffer(b"".join(group["agreeing"]), np.uint8).reshape(len(group), -1)
    columns = [group[c].to_numpy() for c in ("id", "component_id", "size", "own", "elements")]
    main, kind, x, y = (group[c].to_numpy() for c in ("main", "kind", "x", "y"))
    key, links = group["key"].to_numpy(), []
    order = np.argsort(key, kind="stable")
    for rows in np.split(order, np.flatnonzero(np.diff(key[order])) + 1):
        at = rows[0]
        links += _cell_links(*(c[rows] for c in columns), codes[rows], main[at], int(kind[at]), x[at], y[at])
    return pd.DataFrame(links, columns=["a", "b"], dtype="int64").drop_duplicates()


def _cell_links(ids, comp, size, own, sets, codes, main, kind, x, y) -> list[tuple[int, int]]:
    """Pairs that are alike, tried by signature bytes first and verified by shingle sets; of those
    between two components that are joined already none is returned."""
    least = math.ceil(LEAST_AGREEING * codes.shape[1])
    parent = {c: c for c in set(comp.tolist())}

    def root(c):
        while parent[c] != c:
            parent[c] = parent[parent[c]]
            c = parent[c]
        return c

    links = []
    place = np.arange(len(ids))
    left = place if kind == 2 else np.flatnonzero(comp != main if kind == 0 else own == x)
    right = place if kind == 2 else np.flatnonzero(comp == main if kind == 0 else own == y)
    once = kind == 2 or (kind == 1 and x == y)
    for i in left:
        rest = right[(comp[right] != comp[i]) & (np.minimum(size[right], size[i]) >= THRESHOLD * np.maximum(size[right], size[i]))]
        if once:
            rest = rest[rest > i]
        if not len(rest):
            continue
        agreeing = (codes[rest] == codes[i]).sum(1)
        for j in rest[np.argsort(-agreeing, kind="stable")][: int((agreeing >= least).sum())]:
            a, b = root(comp[i]), root(comp[j])
            if a != b and _set_alike(np.frombuffer(sets[i], np.uint32), np.frombuffer(sets[j], np.uint32)):
                parent[max(a, b)] = min(a, b)
                links.append((min(ids[i], ids[j]), max(ids[i], ids[j])))
    return links


def _keyed(docs: DataFrame) -> DataFrame:
    """Each row of `docs` as one struct `row`, so that its columns may have any names, with its text,
    __doc (doc_id), __h, __g and __n (together naming the text) and __wordless."""
    text = F.col("text")
    return docs.select(
        F.struct("*").alias("row"), "text", F.col("doc_id").cast("long").alias("__doc"),
        F.xxhash64(text).alias("__h"), F.crc32(text).alias("__g"), F.length(text).alias("__n"), F.coalesce(~text.rlike(r"\S"), F.lit(True)).alias("__wordless"),
    )


def _numbered(keyed: DataFrame) -> DataFrame:
    """One row of each text with a word: its key, `first`, `repeated`, `copies` and an `id` of its own.

    `first` is the smallest doc_id of the text's rows, null if all are null; `repeated` says
    whether any doc_id has the text twice, `copies` how many rows have it. Ids are dense and in the order of `first`, nulls last,
    and then of the key, so they do not rest on doc_ids being there or being unique.
    """
    rows = keyed.where("NOT __wordless").groupBy(*KEY, "__doc").agg(F.count("*").alias("m"))
    texts = rows.groupBy(*KEY).agg(F.min("__doc").alias("first"), (F.max("m") > 1).alias("repeated"), F.sum("m").alias("copies"))
    return assign_rid(texts, [F.col("first").asc_nulls_last(), *KEY]).withColumnRenamed("rid", "id")


def _one_each(keyed: DataFrame, texts: DataFrame, columns: list[str]) -> DataFrame:
    """`id` and `columns` of one row of each of `texts`: one with the text and its `first` doc_id.

    Of several such rows, it is the one with the lowest hash of its columns.
    """
    def found(some: DataFrame) -> DataFrame:
        some = some.select(*[F.col(k).alias(f"{k}2") for k in KEY], F.col("first").alias("__first"), F.col("id").alias("__id"))
        same = [F.col(k) == F.col(f"{k}2") for k in KEY] + [F.col("__doc").eqNullSafe(F.col("__first"))]
        return keyed.where("NOT __wordless").join(some, same).select("__id", *columns)

    single, several = found(texts.where("NOT repeated")), texts.where("repeated")
    if several.isEmpty():
        return single
    row = F.struct(*columns)
    several = found(small(several)).groupBy("__id").agg(F.min_by(row, F.xxhash64(*columns)).alias("__row"))
    return single.unionByName(several.select("__id", "__row.*"))


def _linked(keyed: DataFrame, texts: DataFrame, weighting: str) -> DataFrame:
    """id, component_id and n_links of the `texts` that have a link; see `classes`."""
    sets = cut(_prepared(_one_each(keyed, texts, ["text"]).withColumnRenamed("__id", "id"), weighting))

    buckets = sets.select("id", F.explode("bands").alias("key"))
    shared = buckets.groupBy("key").agg(F.min("id").alias("a"), F.count("*").alias("n")).where("n > 1").drop("n")
    rows = cut(buckets.join(shared, "key"))
    pairs = cut(rows.groupBy(F.col("id").alias("b")).agg(F.min("a").alias("a")).where("a <> b"))
    links = cut(_verified(pairs, sets))
    known = components(links)

    rows = rows.join(known, "id", "left").withColumn("component_id", F.coalesce("component_id", "id"))
    rows = _across(rows.select("key", "id", "component_id"))
    rows = rows.join(sets.select("id", "size", "agreeing", "elements"), "id")
    more = rows.groupBy("pack", "kind", "x", "y").applyInPandas(_compared, "a long, b long")
    links = cut(links.unionByName(more).distinct())

    found = components(links)
    ends = links.select(F.col("a").alias("id")).unionByName(links.select(F.col("b").alias("id")))
    counts = ends.groupBy("id").agg(F.count("*").alias("n_links"))
    return found.join(counts, "id")


def classes(docs: DataFrame, weighting: str = "set") -> DataFrame:
    """doc_id, representative, class_id and n_links of every document.

    Equal texts share a representative, the smallest doc_id. `class_id` is the smallest doc_id
    reachable over pairs of texts with likeness of at least THRESHOLD. `n_links` counts
    the verified links that were needed for the text's class; those that join what
    others already join are not counted. Texts of fewer than five words count as one shingle; null texts and
    texts without a word are alone in their class. Rows that repeat a doc_id are kept, and each
    has the representative and class of its own text. Null doc_ids come after all others: they
    name a text or a class, as null, only if it has no other.
    """
    keyed = _keyed(docs)
    texts = _numbered(keyed)
    found = cut(texts.select("id", "first").join(_linked(keyed, texts, weighting), "id"))
    named = found.groupBy("component_id").agg(F.min("first").alias("class"))
    found = found.join(named, "component_id").select("id", "class", "n_links")
    named = F.when(F.col("n_links").isNull(), F.col("first")).otherwise(F.col("class")).alias("class")
    texts = cut(texts.join(found, "id", "left").select(*KEY, "copies", "first", named, "n_links"))
    own = lambda c: F.when(F.col("__wordless"), F.col("__doc")).otherwise(F.col(c))
    return _with_texts(keyed.select("__doc", *KEY, "__wordless"), texts).select(
        F.col("__doc").alias("doc_id"),
        own("first").alias("representative"),
        own("class").alias("class_id"),
        F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
    )


def _with_texts(rows: DataFrame, texts: DataFrame) -> DataFrame:
    """Every row with the columns of its text (null without a word).

    The rows of one text need not meet in one task: texts of at least HOT copies (or the share of
    all rows that leaves at most MOST_HOT of them) are broadcast. For the shuffled join of the
    rest, rows that need no partner get a key that spreads them.
    """
    total = texts.agg(F.sum("copies")).first()[0] or 0
    hot = cut(texts.where(F.col("copies") >= max(HOT, total // MOST_HOT)).drop("copies"))
    values = [c for c in hot.columns if c not in KEY]
    rows = rows.join(F.broadcast(hot.withColumnsRenamed({c: f"__hot_{c}" for c in values}).withColumn("__is_hot", F.lit(True))), KEY, "left")
    done = F.coalesce("__is_hot", F.col("__wordless"))
    rows = rows.withColumns({"__h": F.when(done, F.xxhash64("__doc", "__h")).otherwise(F.col("__h")), "__n": F.when(done, -1).otherwise(F.col("__n"))})
    rest = texts.drop("copies").join(F.broadcast(hot.select(*KEY)), KEY, "left_anti")
    rows = rows.join(rest, KEY, "left")
    return rows.select("__doc", "__wordless", *[F.coalesce(f"__hot_{c}", c).alias(c) for c in values])


def deduplicated(docs: DataFrame) -> DataFrame:
    """`docs` with one document of each class: one with the doc_id that names the class.

    Classes are those of the texts, whatever their doc_ids: a text of its own stays also if its
    doc_id is null or is that of another text, and of rows that repeat doc_id and text one stays.
    Null texts and texts without a word all stay.
    """
    keyed = _keyed(docs)
    texts = _numbered(keyed)
    found = _linked(keyed, texts, "set")
    # Ids are in the order of the doc_ids, so a component is named by its first text.
    kept = cut(texts.join(found.where("id <> component_id").select("id"), "id", "left_anti"))
    found = _one_each(keyed, kept, ["row"]).select("row").unionByName(keyed.where("__wordless").select("row"))
    return found.select("row.*")
