"""Reliable lineage cuts in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared(spark: SparkSession) -> str:
    """The folder `spark.checkpoint.dir`.

    Where that is unset, a temporary folder serves if everything runs in one process; on a cluster
    it is an error.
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


def cut(df: DataFrame) -> DataFrame:
    """`df` checkpointed under `spark.checkpoint.dir`."""
    shared(df.sparkSession)
    return df.checkpoint(eager=True)


#: Lets Spark delete the shuffles of a query at its end.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def stored(*slices: DataFrame) -> DataFrame:
    """The rows of all slices written there as Parquet, which takes a fraction of a checkpoint's disk, and read again.

    Slices are written one by one, and the shuffles of each are deleted once it is written.
    """
    first = slices[0]
    spark = first.sparkSession
    path = f"{shared(spark)}/stored-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        for df in slices:
            df.write.mode("append").option("compression", "zstd").parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
    spark._jvm.System.gc()
    return spark.read.schema(first.schema).parquet(path)


def dropped(df: DataFrame) -> None:
    """Deletes what `stored` wrote, once nothing reads it any more."""
    spark = df.sparkSession
    for folder in {x.rsplit("/", 1)[0] for x in df.inputFiles()}:
        place = spark._jvm.org.apache.hadoop.fs.Path(folder)
        place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)
