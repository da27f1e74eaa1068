"""SQL surface: functions on index cells, aggregates that build and fold them, table functions, views.

A cell in SQL is `struct<n_rows, codec, s, w, b, words>`, as `cell` makes it of an index row.
"""

from __future__ import annotations

import struct

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf
from pyspark.sql.types import BinaryType, IntegerType, LongType, StructType

from flexseg.functions import codecs, runs
from flexseg.functions.params import Scheme

CELL = "struct<n_rows: bigint, codec: string, s: int, w: int, b: int, words: binary>"


def cell() -> Column:
    return F.struct("n_rows", "codec", "s", "w", "b", "words")


def _rows(cells: pd.DataFrame) -> list[dict]:
    return cells.to_dict("records")


def _decoded(c: dict) -> runs.Runs:
    return codecs.decode(codecs.from_bytes(c["words"], int(c["w"])), Scheme("", c["codec"], int(c["s"]), int(c["w"]), int(c["b"])), int(c["n_rows"]))


def _encoded(x: runs.Runs, n_rows: int) -> dict:
    """A result as WAH words of its own length."""
    words, _ = codecs.encode(x, Scheme("", "wah", x.s, 64, 16), n_rows)
    return {"n_rows": n_rows, "codec": "wah", "s": x.s, "w": 64, "b": 16, "words": codecs.to_bytes(words, 64)}


def register(spark: SparkSession, index: DataFrame | None = None, view: str = "flexseg_index") -> None:
    """Registers fs_count, fs_size, fs_len, fs_and, fs_or, fs_xor, fs_andnot, fs_not, fs_rids; the
    aggregates fs_build, fs_or_agg and fs_and_agg and the table functions fs_blocks and fs_bits on
    packed cells; and a view of the index with its cells, plain and packed. Results of operations
    need operands at lengths of the 64-bit framework."""

    @F.pandas_udf("bigint")
    def fs_count(c: pd.DataFrame) -> pd.Series:
        return pd.Series([runs.cardinality(_decoded(x)) for x in _rows(c)])

    @F.pandas_udf("bigint")
    def fs_size(c: pd.DataFrame) -> pd.Series:
        return pd.Series([8 * len(x["words"]) for x in _rows(c)])

    @F.pandas_udf("bigint")
    def fs_len(c: pd.DataFrame) -> pd.Series:
        return c["n_rows"]

    @F.pandas_udf(CELL)
    def fs_not(c: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame([_encoded(runs.negate(_decoded(x), int(x["n_rows"])), int(x["n_rows"])) for x in _rows(c)])

    @F.pandas_udf("array<bigint>")
    def fs_rids(c: pd.DataFrame) -> pd.Series:
        return pd.Series([runs.positions(_decoded(x)).tolist() for x in _rows(c)])

    def binary(op: str):
        @F.pandas_udf(CELL)
        def f(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
            out = []
            for x, y in zip(_rows(a), _rows(b)):
                n = int(x["n_rows"])
                out.append(_encoded(runs.combine(_decoded(x), _decoded(y), op, n)[0], n))
            return pd.DataFrame(out)

        return f

    for name, f in {"fs_count": fs_count, "fs_size": fs_size, "fs_len": fs_len, "fs_not": fs_not, "fs_rids": fs_rids}.items():
        spark.udf.register(name, f)
    for op in ("and", "or", "xor", "andnot"):
        spark.udf.register(f"fs_{op}", binary(op))
    spark.udf.register("fs_build", fs_build)
    spark.udf.register("fs_or_agg", fs_or_agg)
    spark.udf.register("fs_and_agg", fs_and_agg)
    spark.udtf.register("fs_blocks", fs_blocks)
    spark.udtf.register("fs_bits", fs_bits)
    if index is not None:
        index.withColumns({"cell": cell(), "packed": packed()}).createOrReplaceTempView(view)


def _folded(cells: pd.Series | pd.DataFrame, op: str) -> bytes:
    """One cell of all of a group's, as the bytes of `pack_cell`."""
    own = [unpack_cell(x) for x in cells]
    n = max(int(c["n_rows"]) for c in own)
    return pack_cell(_encoded(runs.fold([_decoded(c) for c in own], op, n)[0], n))


_HEAD = struct.Struct("<qBBBB")


def pack_cell(c: dict) -> bytes:
    """A cell as bytes: rows, method, segment length, word size, alignment factor, words."""
    return _HEAD.pack(int(c["n_rows"]), _METHODS.index(c["codec"]), int(c["s"]), int(c["w"]), int(c["b"])) + bytes(c["words"])


def unpack_cell(raw: bytes) -> dict:
    n, codec, s, w, b = _HEAD.unpack_from(raw)
    return {"n_rows": n, "codec": _METHODS[codec], "s": s, "w": w, "b": b, "words": raw[_HEAD.size :]}


_METHODS = ("verbatim", "wah", "plwah", "ewah", "concise", "compax", "vlc", "ewah_full")


def packed() -> Column:
    """A cell of the current index row as bytes, which aggregates and table functions take."""
    return _packed(cell())


@F.pandas_udf(BinaryType())
def _packed(c: pd.DataFrame) -> pd.Series:
    return pd.Series([pack_cell(x) for x in _rows(c)])


@F.pandas_udf(BinaryType())
def fs_build(rid: pd.Series, n_rows: pd.Series) -> bytes:
    """The rows of a group (at most a chunk: numbers within it) as one cell of 15-bit WAH segments."""
    n = int(n_rows.iloc[0]) if len(n_rows) else 0
    return pack_cell(_encoded(runs.from_positions(np.unique(rid.dropna().to_numpy(np.int64)), n, 15), n))


@F.pandas_udf(BinaryType())
def fs_or_agg(cells: pd.Series) -> bytes:
    """The cells of a group (bins of one chunk) put together by OR."""
    return _folded(cells.dropna(), "or")


@F.pandas_udf(BinaryType())
def fs_and_agg(cells: pd.Series) -> bytes:
    """The rows that all cells of a group have."""
    return _folded(cells.dropna(), "and")


@udtf(returnType=StructType().add("pos", IntegerType()).add("kind", IntegerType()).add("value", LongType()).add("n_segs", LongType()))
class fs_blocks:
    """The run stream of a packed cell, one row per block."""

    def eval(self, raw: bytes):
        if raw is not None:
            x = _decoded(unpack_cell(raw))
            value = np.where(x.kind == runs.LITERAL, x.value, np.uint64(0)).view(np.int64)
            yield from zip(range(len(x.n)), x.kind.tolist(), value.tolist(), x.n.tolist())


@udtf(returnType=StructType().add("at", LongType()))
class fs_bits:
    """The set rows of a packed cell, numbered within its chunk."""

    def eval(self, raw: bytes):
        if raw is not None:
            for at in runs.positions(_decoded(unpack_cell(raw))).tolist():
                yield (at,)
