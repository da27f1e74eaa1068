"""Near-duplicate embeddings by a forest of random-projection trees with spill overlap.

Each of several trees splits a node's vectors by a random direction at the middle of their
projections; the tenth of the vectors around the cut goes to both sides. A node of at most
LEAF vectors is a leaf. Vectors are compared within leaves, by cosine in double precision; the
links of all trees give components. Then every vector is compared with all members of its
component, in blocks, which counts its links.

A dense group must be cut down to leaves, and its members lie at random on both sides of the cuts,
so the leaves hold only a part of its links. They join it all the same, and the comparison within
components finds the rest: a link is missed only if no chain of links within leaves joins its
ends. What crosses the shuffle is linear in the vectors but for components of more than BLOCK
members, whose vectors go to one cell per block of their component.

The split points of all nodes of a level come from one aggregation over all vectors, so trees
grow with the data and leaves do not. Equal vectors of one label are folded into one first; their
links to each other need no comparison.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flexseg.llm.common import components, cut, small, tidy
from flexseg.operators.ordering import assign_rid

THRESHOLD = 0.93
#: Trees, vectors of a leaf, share of a node that both sides get, seed of the directions.
TREES, LEAF, SPILL, SEED = 10, 256, 0.10, 29
#: Rows that one step of a comparison multiplies with the rest.
STEP = 1024
#: Members of a block of a component, and of the small components that are compared in one task.
BLOCK = 4096
#: Equal rows of a vector that is joined by broadcast, and the most such vectors.
HOT, MOST_HOT = 256, 10_000


def scaled(block: np.ndarray) -> np.ndarray:
    """Rows in double precision, scaled to length 1: first by their largest component, whose square
    might be too large or too small for a double."""
    block = block.astype(np.float64)
    block /= np.abs(block).max(axis=1, keepdims=True)
    return block / np.linalg.norm(block, axis=1, keepdims=True)


def directions(dims: int, trees: int, levels: int) -> np.ndarray:
    """One random direction for each tree and level: dims x (trees * levels)."""
    return np.random.default_rng((SEED, dims)).normal(size=(trees * levels, dims)).T


def _projected(vectors: DataFrame, trees: int, levels: int) -> DataFrame:
    """For each vector: id, label, size of its class, its bytes, and its projections by tree."""
    wide = "double" in vectors.schema["embedding"].dataType.simpleString()
    kind = np.float64 if wide else np.float32

    def run(batches):
        known: dict[int, np.ndarray] = {}
        for batch in batches:
            for at in range(0, batch.num_rows, 2048):
                part = batch.slice(at, 2048)
                lists = part.column(3)
                flat = lists.flatten().to_numpy(zero_copy_only=False).astype(kind)
                dims = np.diff(lists.offsets.to_numpy())
                ends = np.cumsum(dims)
                out, raw = np.zeros((len(dims), trees * levels)), []
                for size in np.unique(dims):
                    if size not in known:
                        known[size] = directions(int(size), trees, levels)
                    rows = np.flatnonzero(dims == size)
                    out[rows] = scaled(np.stack([flat[ends[r] - size : ends[r]] for r in rows])) @ known[size]
                for r, size in enumerate(dims):
                    raw.append(flat[ends[r] - size : ends[r]].tobytes())
                offsets = pa.array(np.arange(len(dims) + 1) * trees * levels, pa.int32())
                values = pa.ListArray.from_arrays(offsets, pa.array(out.ravel()))
                yield pa.RecordBatch.from_arrays([*part.columns[:3], pa.array(dims, pa.int32()), pa.array(raw, pa.binary()), values], ["id", "label", "n", "dims", "raw", "p"])

    label = vectors.schema["label"].dataType.simpleString()
    return vectors.select("id", "label", "n", "embedding").mapInArrow(tidy(run), f"id long, label {label}, n long, dims int, raw binary, p array<double>")


def leaves(vectors: DataFrame, trees: int, levels: int, leaf: int = LEAF) -> DataFrame:
    """label, dims, tree, node and id of every vector in every leaf that it is in."""
    half = SPILL / 2
    key = ["label", "dims", "tree", "node"]
    rows = vectors.select("id", "label", "dims", F.explode(F.sequence(F.lit(0), F.lit(trees - 1))).alias("tree"), "p")
    rows = rows.withColumn("p", F.slice("p", F.col("tree") * levels + 1, levels)).withColumn("node", F.lit(1).cast("long"))
    done = None
    for level in range(levels):
        rows = cut(rows)
        at = F.get("p", F.lit(level))
        stats = rows.groupBy(*key).agg(F.count("*").alias("__n"), F.percentile_approx(at, [0.5 - half, 0.5 + half], 10_000).alias("__cut"))
        stats = cut(stats.select(*key, "__n", F.col("__cut")[0].alias("__low"), F.col("__cut")[1].alias("__high")))
        rows = rows.join(small(stats), key)
        full = rows.where(F.col("__n") <= leaf).select(*key, "id")
        done = full if done is None else done.unionByName(full)
        sides = F.array_compact(F.array(F.when(at <= F.col("__high"), 2 * F.col("node")), F.when(at >= F.col("__low"), 2 * F.col("node") + 1)))
        rows = rows.where(F.col("__n") > leaf).withColumn("node", F.explode(sides)).drop("__n", "__low", "__high")
        if stats.where(F.col("__n") > leaf).isEmpty():
            return done
    rows = rows.select(*key, "id")
    return rows if done is None else done.unionByName(rows)


def _unit(raw: pd.Series, wide: bool) -> np.ndarray:
    """Vectors of equal length from their bytes, in double precision and scaled to length 1."""
    return scaled(np.frombuffer(b"".join(raw), np.float64 if wide else np.float32).reshape(len(raw), -1))


def _smallest(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """For each of n places the smallest one that the edges a, b connect it with."""
    low = np.arange(n)
    while True:
        before = low.copy()
        np.minimum.at(low, a, low[b])
        np.minimum.at(low, b, low[a])
        low = low[low]
        if (low == before).all():
            return low


def joins(vectors: DataFrame, levels: int, wide: bool, trees: int = TREES, threshold: float = THRESHOLD) -> DataFrame:
    """Pairs a, b of ids that links within a leaf connect: every vector of a leaf with one of them.

    A link is a cosine of `threshold` or more. There are fewer pairs than vectors in a leaf.
    """
    placed = leaves(vectors, trees, levels).join(vectors.select("id", "raw"), "id")

    def compare(group: pd.DataFrame) -> pd.DataFrame:
        ids, block = group["id"].to_numpy(), _unit(group["raw"], wide)
        low = np.arange(len(ids))
        for at in range(0, len(ids), STEP):
            x, y = np.nonzero(block[at : at + STEP] @ block[at:].T >= threshold)
            known = np.flatnonzero(low != np.arange(len(ids)))
            low = _smallest(np.concatenate((at + x, known)), np.concatenate((at + y, low[known])), len(ids))
        return pd.DataFrame({"a": ids[low], "b": ids})

    found = placed.groupBy("label", "dims", "tree", "node").applyInPandas(compare, "a long, b long")
    return found.where("a <> b").distinct()


def linked(members: DataFrame, wide: bool, threshold: float = THRESHOLD) -> DataFrame:
    """id and `linked` of vectors: the sum of n over the others of its component that it links with.

    `members` has id, n, component_id and raw. Components of at most BLOCK members are compared
    whole, many in a task. The members of a larger one are dealt into blocks, and every two of its
    blocks meet in one cell, so each pair of members is compared exactly once.
    """
    sizes = cut(members.groupBy("component_id").agg(F.count("*").alias("__size")))
    packs = max(1, math.ceil((sizes.agg(F.sum("__size")).first()[0] or 0) / BLOCK))
    blocks = F.ceil(F.col("__size") / BLOCK).cast("int")
    rows = members.join(small(sizes), "component_id").withColumn("__blocks", blocks)
    rows = rows.withColumn("own", F.pmod(F.xxhash64("id"), F.col("__blocks")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("__blocks") - 1)))
    whole = F.col("__blocks") == 1
    rows = rows.select(
        "id", "n", "component_id", "raw", "own",
        whole.alias("whole"), F.when(whole, F.pmod(F.xxhash64("component_id"), F.lit(packs))).otherwise(F.col("component_id")).alias("pack"),
        F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"),
    )

    def compare(group: pd.DataFrame) -> pd.DataFrame:
        ids, n, comp, own = (group[c].to_numpy() for c in ("id", "n", "component_id", "own"))
        same = group["x"].iloc[0] == group["y"].iloc[0]
        weight, out = n.astype(np.float64), np.zeros(len(ids), np.int64)
        order = np.argsort(comp, kind="stable")
        for rows in np.split(order, np.flatnonzero(np.diff(comp[order])) + 1):
            block = _unit(group["raw"].iloc[rows], wide)
            left = np.arange(len(rows)) if same else np.flatnonzero(own[rows] == group["x"].iloc[0])
            right = left if same else np.flatnonzero(own[rows] == group["y"].iloc[0])
            for at in range(0, len(left), STEP):
                part = left[at : at + STEP]
                near = (block[part] @ block[right].T >= threshold).astype(np.float64)
                if same:
                    near[np.arange(len(part)), at + np.arange(len(part))] = 0
                else:
                    out[rows[right]] += (weight[rows[part]] @ near).astype(np.int64)
                out[rows[part]] += (near @ weight[rows[right]]).astype(np.int64)
        return pd.DataFrame({"id": ids, "linked": out})

    found = rows.groupBy("whole", "pack", "x", "y").applyInPandas(compare, "id long, linked long")
    return found.groupBy("id").agg(F.sum("linked").alias("linked"))


def near_duplicates(embeddings: DataFrame) -> DataFrame:
    """vec_id, n_links, component_id and kept of every row.

    `n_links` counts the other rows with a cosine of THRESHOLD or more, of the row's component.
    Only vectors of equal label and length are compared. A null label, and a vector that is null,
    empty, zero or has null or non-finite components, links with nothing. Rows that repeat a
    vec_id are vectors of their own; `component_id` is the smallest vec_id reachable, null vec_ids
    coming last. An empty table gives no rows. Other columns are not read.
    """
    x = F.col("embedding")
    broken = F.exists(x, lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")))
    some = F.exists(x, lambda v: v != 0)
    sound = F.coalesce(F.col("label").isNotNull() & ~broken & some, F.lit(False))
    rows = embeddings.select(F.col("vec_id").cast("long").alias("vec_id"), "label", "embedding", sound.alias("__sound"))
    # Different vectors have ids of their own, in the order of their smallest vec_id.
    folded = rows.where("__sound").groupBy("label", "embedding").agg(F.min("vec_id").alias("first"), F.count("*").alias("n"))
    folded = cut(assign_rid(folded, [F.col("first").asc_nulls_last(), F.xxhash64("label", "embedding"), "label", "embedding"]).withColumnRenamed("rid", "id"))
    largest = folded.groupBy("label").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
    levels = max(1, math.ceil(math.log(max(1.0, largest / LEAF)) / -math.log(0.5 + SPILL / 2)) + 3)
    wide = "double" in folded.schema["embedding"].dataType.simpleString()
    vectors = cut(_projected(folded, TREES, levels))
    found = cut(components(joins(vectors, levels, wide)))
    others = linked(vectors.select("id", "n", "raw").join(found, "id"), wide)
    # Components are named by their smallest id, whose vec_id is the smallest.
    names = folded.select(F.col("id").alias("component_id"), F.col("first").alias("name"))
    per_class = folded.join(others, "id", "left").join(found, "id", "left").withColumn("component_id", F.coalesce("component_id", "id"))
    per_class = per_class.join(names, "component_id").select("label", "embedding", F.col("name").alias("component_id"), (F.col("n") - 1 + F.coalesce("linked", F.lit(0))).alias("n_links"))
    good = _of_rows(rows.where("__sound"), per_class, folded)
    rest = rows.where("NOT __sound").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return good.unionByName(rest).withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))


def _of_rows(rows: DataFrame, per_class: DataFrame, folded: DataFrame) -> DataFrame:
    """vec_id, n_links and component_id of every row, from its vector's.

    The rows of one vector need not meet in one task: vectors of at least HOT rows (or the share of
    all rows that leaves at most MOST_HOT of them) are broadcast, and only the others shuffled.
    """
    total = folded.agg(F.sum("n")).first()[0] or 0
    hot = folded.where(F.col("n") >= max(HOT, total // MOST_HOT)).select("label", "embedding")
    key = ["label", "embedding"]
    columns = ["vec_id", "n_links", "component_id"]
    if hot.isEmpty():
        return rows.join(per_class, key).select(*columns)
    hot = cut(hot.join(per_class, key))
    few = rows.join(F.broadcast(hot), key).select(*columns)
    return few.unionByName(rows.join(F.broadcast(hot.select(*key)), key, "left_anti").join(per_class, key).select(*columns))
