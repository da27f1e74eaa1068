"""Appending to an index from a stream: every micro-batch becomes chunks of its own.

Chunks that exist never change. A batch writes its cells under its batch id, overwriting what an
earlier attempt at the same batch left, so a replayed batch leaves the same files.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flexseg.functions import runs
from flexseg.functions.params import CodecParams, Scheme
from flexseg.operators import index as ix
from flexseg.operators.binning import to_long
from flexseg.operators.ordering import assign_rid


def batch_cells(rows: DataFrame, batch_id: int, attrs: list[str], key: list[str], scheme: Scheme, params: CodecParams) -> DataFrame:
    """Index cells of one batch, its rows ordered and numbered by themselves."""
    placed = assign_rid(rows, key)
    n = placed.count()
    cells = ix.build(to_long(placed, attrs), scheme, n, params.chunk_rows)
    return cells.withColumn("batch_id", F.lit(batch_id).cast("long"))


def on_time(batch: DataFrame, batch_id: int, path: str, column: str, allowed: str) -> DataFrame:
    """The rows of a batch that are not late; the others go to `path`/late.

    The newest time of each batch is written beside the cells, so a replayed batch meets the same
    limit: that of the batches before it.
    """
    spark, file = batch.sparkSession, f"{path}/newest"
    newest = batch.agg(F.max(column).alias("newest"))
    before = None
    if batch_id:
        before = spark.read.parquet(file).where(F.col("batch_id") < batch_id).agg(F.max("newest")).first()[0]
    newest.write.mode("overwrite").parquet(f"{file}/batch_id={batch_id}")
    if before is None:
        return batch
    limit = F.lit(before) - F.expr(f"INTERVAL {allowed}")
    batch.where(F.col(column) < limit).write.mode("overwrite").parquet(f"{path}/late/batch_id={batch_id}")
    return batch.where(F.col(column).isNull() | (F.col(column) >= limit))


def append(
    stream: DataFrame, path: str, checkpoint: str, attrs: list[str], key: list[str], scheme: Scheme, params: CodecParams,
    prepare: Callable[[DataFrame], DataFrame] = lambda df: df, late: tuple[str, str] | None = None,
):
    """Starts the stream; `prepare` bins a batch's rows. Runs until what is available is read.

    `late` is an event-time column and an interval: rows older than the newest row of earlier
    batches by more than that are written to `path`/late, with their batch, instead of being indexed.
    """

    def write(batch: DataFrame, batch_id: int) -> None:
        if batch.isEmpty():
            return
        if late:
            batch = on_time(batch, batch_id, path, *late)
        cells = batch_cells(prepare(batch), batch_id, attrs, key, scheme, params)
        cells.drop("batch_id").write.mode("overwrite").parquet(f"{path}/cells/batch_id={batch_id}")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def compacted(cells: DataFrame, sizes: DataFrame, params: CodecParams, scheme: Scheme | None = None) -> DataFrame:
    """Cells of all batches as one index: batches follow each other, and chunks are cut anew.

    `sizes` has batch_id and n_rows, one row per batch. Without a scheme every vector's codec and
    length are chosen anew, from its profile over all batches.
    """
    batches = [(r["batch_id"], r["n_rows"]) for r in sizes.orderBy("batch_id").collect()]
    starts, total = {}, 0
    for b, n in batches:
        starts[b] = total
        total += n
    spark = cells.sparkSession
    base = F.broadcast(spark.createDataFrame(sorted(starts.items()), "batch_id long, start long"))
    schema = "attr string, bin int, rid long"

    def run(batches):
        for batch in batches:
            for r in batch.to_pylist():
                at = runs.positions(ix.decoded(r)) + r["chunk"] * params.chunk_rows + r["start"]
                yield pa.RecordBatch.from_arrays([pa.array([r["attr"]] * len(at), pa.string()), pa.array(np.full(len(at), r["bin"]), pa.int32()), pa.array(at, pa.int64())], ["attr", "bin", "rid"])

    rows = cells.join(base, "batch_id").mapInArrow(run, schema)
    return ix.build_auto(rows, params, total) if scheme is None else ix.build(rows, scheme, total, params.chunk_rows)


def numbered(stream: DataFrame, key: str) -> DataFrame:
    """Every row of a stream with `rid`, the next free number of its `key`, kept as state across batches.

    Rows of one batch and key are numbered in the order of all their columns, so a replayed batch
    numbers them alike.
    """
    columns = stream.columns
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in stream.schema.fields)

    def step(names, frames, state):
        free = state.get[0] if state.exists else 0
        rows = pd.concat(list(frames)).sort_values(columns, kind="stable").reset_index(drop=True)
        rows["rid"] = np.arange(free, free + len(rows))
        state.update((free + len(rows),))
        yield rows[[*columns, "rid"]]

    return stream.groupBy(key).applyInPandasWithState(step, f"{fields}, rid long", "free long", "append", "NoTimeout")
