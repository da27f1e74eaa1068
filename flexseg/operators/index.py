"""Building, reading and decoding an index: one row per attribute, bin and chunk with set bits.

Segments are folded with DataFrame aggregations; only whole cells, at most one chunk of one
vector, cross into the Arrow kernels that pack and unpack words.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flexseg.functions import codecs, runs
from flexseg.functions.params import CodecParams, Scheme, pack_header
from flexseg.operators.profile import cells, framework_schemes, run_profile, sizes
from flexseg.operators.select import select_length, select_method, weighted_method
from flexseg.sources.lineage import cut

#: Columns of an index row; words are little-endian words of w bits.
SCHEMA = (
    "attr string, bin int, chunk long, n_rows long, codec string, s int, w int, b int, "
    "n_set long, n_blocks long, n_words long, hdr int, words binary"
)
NAMES = [x.split()[0] for x in SCHEMA.split(", ")]


def header(scheme: Scheme) -> int:
    """The header byte; baselines whose length is no small multiple of b - 1 have multiplier 0."""
    m = scheme.s // (scheme.b - 1) if scheme.s % (scheme.b - 1) == 0 else 0
    return pack_header(m if m < 16 else 0, scheme.codec.removesuffix("_full"))


#: Bytes of words in a batch of an index.
MOST_BYTES = 1 << 22


def _encode(rows: DataFrame) -> DataFrame:
    """Encodes cells that carry codec, s, w and b."""

    def run(batches):
        out: list[tuple] = []
        held = 0
        for batch in batches:
            for i in range(batch.num_rows):
                r = batch.slice(i, 1).to_pylist()[0]
                scheme = Scheme("", r["codec"], r["s"], r["w"], r["b"])
                stream = runs.from_positions(codecs.unpack_positions(r["parts"]), r["n_rows"], scheme.s)
                words, blocks = codecs.encode(stream, scheme, r["n_rows"])
                out.append((
                    r["attr"], r["bin"], r["chunk"], r["n_rows"], scheme.codec, scheme.s, scheme.w, scheme.b,
                    runs.cardinality(stream), blocks, len(words), header(scheme), codecs.to_bytes(words, scheme.w),
                ))
                held += len(out[-1][-1])
                if held >= MOST_BYTES:
                    yield batch_of(out, SCHEMA)
                    out, held = [], 0
        if out:
            yield batch_of(out, SCHEMA)

    return rows.mapInArrow(run, SCHEMA)


_ARROW = {"string": pa.string(), "int": pa.int32(), "long": pa.int64(), "double": pa.float64(), "binary": pa.binary()}


def batch_of(rows: list[tuple], schema: str) -> pa.RecordBatch:
    fields = [x.split() for x in schema.split(", ")]
    columns = list(zip(*rows)) if rows else [()] * len(fields)
    return pa.RecordBatch.from_arrays([pa.array(c, _ARROW[t]) for c, (_, t) in zip(columns, fields)], [f for f, _ in fields])


def build(long: DataFrame, scheme: Scheme, n_rows: int, chunk_rows: int) -> DataFrame:
    """An index of all vectors under one scheme."""
    s0 = 60 if scheme.codec == "verbatim" else scheme.s
    if chunk_rows % s0:
        raise ValueError(f"a chunk of {chunk_rows} rows does not hold whole segments of {s0}")
    rows = cells(long, n_rows, chunk_rows)
    return _encode(rows.withColumns({"codec": F.lit(scheme.codec), "s": F.lit(s0), "w": F.lit(scheme.w), "b": F.lit(scheme.b)}))


def build_selected(long: DataFrame, params: CodecParams, n_rows: int, codec: str = "wah", prefer: str = "longest") -> DataFrame:
    """An index whose vectors have the segment lengths that the trade-off selects."""
    selection = select_length(sizes(long, framework_schemes(params, codec), n_rows, params.chunk_rows), params.lam, prefer)
    return build_chosen(long, selection.select("attr", "bin", "s", F.lit(codec).alias("codec")), params, n_rows)


def build_auto(long: DataFrame, params: CodecParams, n_rows: int, policy: str = "rules", prefer: str = "longest") -> DataFrame:
    """The whole encoder: profile, codec, segment length, words with their header byte.

    By `rules`, a vector's profile at the shortest length names its codec and the trade-off its
    length among that codec's sizes. By `cost`, codec and length are those of the least weighted
    sum of bits and blocks. Vectors differ in both; what is shared is the base length.
    """
    codecs_ = ("wah", "plwah", "ewah")
    schemes = [Scheme(f"{c}{s}", c, s, params.w, params.b) for c in codecs_ for s in params.lengths]
    offered = sizes(long, schemes, n_rows, params.chunk_rows).withColumn("codec", F.regexp_extract("scheme", "^[a-z]+", 0))
    if policy == "cost":
        best = weighted_method(offered, params.lam)
        choice = best.select("attr", "bin", F.regexp_extract("scheme", "[0-9]+$", 0).cast("int").alias("s"), F.regexp_extract("scheme", "^[a-z]+", 0).alias("codec"))
    else:
        s0 = params.lengths[0]
        runs_ = run_profile(cells(long, n_rows, params.chunk_rows), s0, n_rows, params.chunk_rows)
        method = select_method(runs_, n_rows, s0).select("attr", "bin", F.col("method").alias("codec"))
        choice = select_length(cut(offered.join(method, ["attr", "bin", "codec"])), params.lam, prefer).join(method, ["attr", "bin"]).select("attr", "bin", "s", "codec")
    return build_chosen(long, choice, params, n_rows)


def build_chosen(long: DataFrame, choice: DataFrame, params: CodecParams, n_rows: int, b: int | None = None) -> DataFrame:
    """An index with a codec and length for every vector (`attr, bin, s, codec`), each length a
    multiple of the shortest legal one; `b` is another alignment factor for the words."""
    rows = cells(long, n_rows, params.chunk_rows).join(choice, ["attr", "bin"])
    return _encode(rows.withColumns({"w": F.lit(params.w), "b": F.lit(b or params.b)}))


def decoded(row: dict) -> runs.Runs:
    """The run stream of one index row; a cell that is not encoded yet is so first."""
    scheme = Scheme("", row["codec"], row["s"], row["w"], row["b"])
    if "words" not in row:
        stream = runs.from_positions(codecs.unpack_positions(row["parts"]), row["n_rows"], scheme.s)
        return codecs.decode(codecs.encode(stream, scheme, row["n_rows"])[0], scheme, row["n_rows"])
    return codecs.decode(codecs.from_bytes(row["words"], scheme.w), scheme, row["n_rows"])


def _vectors(batches, n_rows: int, chunk_rows: int):
    """The last row and the run stream of every vector, from rows in order of vector and chunk."""

    def joined():
        s = own["s"] if own["codec"] != "verbatim" else parts[0].s
        rest = -(-n_rows // s) - sum(x.n_segs for x in parts)
        streams = [*parts, runs.make([0], [0], [rest], s)]
        return own, runs.canonical(*(np.concatenate([getattr(x, f) for x in streams]) for f in ("kind", "value", "n")), s)

    own, parts, ahead = None, [], 0
    for batch in batches:
        for at in range(batch.num_rows):
            r = batch.slice(at, 1).to_pylist()[0]
            if own and (own["attr"], own["bin"]) != (r["attr"], r["bin"]):
                yield joined()
                parts, ahead = [], 0
            x = decoded(r)
            parts += [runs.make([0], [0], [(r["chunk"] - ahead) * (chunk_rows // x.s)], x.s), x]
            own, ahead = {k: v for k, v in r.items() if k != "words"}, r["chunk"] + 1
    if own:
        yield joined()


def _by_vector(index: DataFrame) -> DataFrame:
    return index.select(*NAMES).repartition("attr", "bin").sortWithinPartitions("attr", "bin", "chunk")


def whole(index: DataFrame, n_rows: int, chunk_rows: int) -> DataFrame:
    """The index with one row a vector: its chunks' streams joined, so that runs go on over their ends, and encoded.

    A task holds the runs of one vector at a time.
    """

    def run(batches):
        for r, stream in _vectors(batches, n_rows, chunk_rows):
            scheme = Scheme("", r["codec"], r["s"], r["w"], r["b"])
            words, blocks_ = codecs.encode(stream, scheme, n_rows)
            yield batch_of([(
                r["attr"], r["bin"], 0, n_rows, scheme.codec, scheme.s, scheme.w, scheme.b,
                runs.cardinality(stream), blocks_, len(words), r["hdr"], codecs.to_bytes(words, scheme.w),
            )], SCHEMA)

    return _by_vector(index).mapInArrow(run, SCHEMA)


#: Entries of a run stream in one batch.
STEP = 1 << 16


def blocks(index: DataFrame, n_rows: int, chunk_rows: int, s: int | None = None) -> DataFrame:
    """attr, bin, chunk, pos, kind, value and n_segs of the run stream of every vector (converted to length s).

    The streams are those of whole vectors, so the chunk is 0.
    """
    schema = "attr string, bin int, chunk long, pos int, kind int, value long, n_segs long"
    names = [x.split()[0] for x in schema.split(", ")]

    def run(batches):
        for r, stream in _vectors(batches, n_rows, chunk_rows):
            stream = stream if s is None else runs.convert(stream, s)
            value = np.where(stream.kind == runs.LITERAL, stream.value, np.uint64(0)).view(np.int64)
            for at in range(0, len(stream.n), STEP):
                part, k = slice(at, at + STEP), len(stream.n[at : at + STEP])
                same = (pa.array([r["attr"]] * k, pa.string()), pa.array(np.full(k, r["bin"], np.int32)), pa.array(np.zeros(k, np.int64)))
                own = (np.arange(at, at + k, dtype=np.int32), stream.kind[part].astype(np.int32), value[part], stream.n[part])
                yield pa.RecordBatch.from_arrays([*same, *map(pa.array, own)], names)

    return _by_vector(index).mapInArrow(run, schema)


def rids(index: DataFrame, chunk_rows: int) -> DataFrame:
    """attr, bin and rid of every set bit."""
    schema = "attr string, bin int, rid long"

    def run(batches):
        for batch in batches:
            for r in batch.to_pylist():
                at = runs.positions(decoded(r)) + r["chunk"] * chunk_rows
                yield pa.RecordBatch.from_arrays([pa.array([r["attr"]] * len(at), pa.string()), pa.array(np.full(len(at), r["bin"]), pa.int32()), pa.array(at, pa.int64())], ["attr", "bin", "rid"])

    return index.mapInArrow(run, schema)
