"""Helpers the operators of this subpackage share: tables, lineage cuts, components."""

from __future__ import annotations

import atexit
import ctypes
import shutil
import tempfile
from collections.abc import Callable, Iterator
from functools import wraps

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


#: Bytes of an Arrow batch, and the setting that limits them.
BATCH_BYTES, LIMIT = 4 << 20, "spark.sql.execution.arrow.maxBytesPerBatch"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One input table, a single Parquet file or a folder of them."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share, set as the checkpoint folder.

    It is the session's `spark.checkpoint.dir`. Where that is unset, a temporary folder is made if
    everything runs in one process (tests); on a cluster that is an error.
    """
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None) or context.getConf().get("spark.checkpoint.dir")
        if named is None:
            if not context.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
            named = tempfile.mkdtemp(prefix="flexseg-checkpoint-")
            atexit.register(shutil.rmtree, named, True)
        context.setCheckpointDir(named)
    return context.getCheckpointDir()


def tidy(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """A task's function that gives the memory it freed back to the system when it ends.

    Workers serve task after task of all stages; what their allocators keep would add up. For the
    same reason the session's Arrow batches are limited to BATCH_BYTES (or one row) from then on:
    10,000 rows of long texts are large buffers on both sides, of which the JVM keeps some for good.
    """
    spark = SparkSession.getActiveSession()
    if spark is not None and int(spark.conf.get(LIMIT).rstrip("b")) > BATCH_BYTES:
        spark.conf.set(LIMIT, str(BATCH_BYTES))

    @wraps(run)
    def whole(batches):
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
            if trim is not None:
                trim(0)

    return whole


def removed(spark: SparkSession, path: str) -> None:
    """Deletes a folder that an earlier step wrote and nothing reads any more, on any file system."""
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)


def cut(df: DataFrame) -> DataFrame:
    """`df` written reliably to the shared folder, with its lineage dropped."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """Connected components of an undirected edge list: rows `id`, `component_id`.

    Only ids that have a link are returned; `component_id` is the smallest id reachable. Each
    round maps every id to its smallest neighbour (or itself), follows these pointers to their
    ends by doubling, contracts the edges to the ends and drops loops. An end has taken in at
    least one other id, so rounds are logarithmic in the ids and doublings in a chain's length;
    the maps are composed at the end. Sums over a hot id are combined before the shuffle and the joins have one row per id on one side,
    which adaptive execution splits when the other is skewed. An empty edge list gives no rows.
    """
    edges = links.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a <> b")
    edges = cut(edges.distinct())
    maps: list[DataFrame] = []
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        low = cut(low.select(F.col("a").alias("v"), "m"))
        while True:
            further = low.select(F.col("v").alias("m"), F.col("m").alias("end"))
            jumped = cut(low.join(further, "m").select("v", F.col("end").alias("m"), (F.col("end") < F.col("m")).alias("moved")))
            low = jumped.select("v", "m")
            if jumped.where("moved").isEmpty():
                break
        maps.append(low)
        edges = (
            edges.join(low.select(F.col("v").alias("a"), F.col("m").alias("x")), "a")
            .join(low.select(F.col("v").alias("b"), F.col("m").alias("y")), "b")
            .where("x <> y")
            .select(F.col("x").alias("a"), F.col("y").alias("b"))
            .distinct()
        )
        edges = cut(edges)
        if edges.isEmpty():
            break
    whole = maps.pop()
    while maps:
        step = maps.pop()
        top = whole.select(F.col("v").alias("m"), F.col("m").alias("t"))
        whole = step.join(top, "m", "left").select("v", F.coalesce("t", "m").alias("m"))
    return whole.select(F.col("v").alias("id"), F.col("m").alias("component_id"))


def small(df: DataFrame, most_rows: int = 100_000) -> DataFrame:
    """`df` (already cut or cheap) marked for broadcast if it has at most `most_rows` rows.

    A larger one is returned as it is and joins by shuffle.
    """
    return F.broadcast(df) if df.limit(most_rows + 1).count() <= most_rows else df
