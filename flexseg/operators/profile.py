"""Profiles: what every vector would take under every codec and length, without encoding it.

Set bits are counted per segment. Gaps and islands over the
non-zero segments then give every codec's blocks. Cells, the packed set rows of a vector in a
chunk, are counted by array steps; segments that are rows already, by windows.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from flexseg.functions.codecs import pack_positions, unpack_positions
from flexseg.functions.params import BASELINES, CodecParams, Scheme, blocks_per_word, fill_capacity
from flexseg.operators.binning import NULL_BIN
from flexseg.operators.ordering import spread

KEY = ["attr", "bin", "chunk"]


def chunk_sizes(n_rows: int, chunk_rows: int) -> Column:
    """Rows of the chunk of the current row."""
    return F.least(F.lit(chunk_rows).cast("long"), F.lit(n_rows).cast("long") - F.col("chunk") * chunk_rows)


#: Rows that a task packs at a time.
GATHERED = 1 << 20


def cells(long: DataFrame, n_rows: int, chunk_rows: int) -> DataFrame:
    """attr, bin, chunk, n_rows and `parts`: the set rows of every cell as packed positions within its chunk.

    Tasks pack the rows that they read by cell, so one shuffle moves a few bytes a row; cells serve
    any segment length. What is cells already stays as it is.
    """
    if "parts" in long.columns:
        return long

    def run(batches):
        gathered, n = [], 0
        for batch in batches:
            gathered.append(batch)
            n += batch.num_rows
            if n >= GATHERED:
                yield from _packed(gathered, chunk_rows)
                gathered, n = [], 0
        if n:
            yield from _packed(gathered, chunk_rows)

    parts = long.select("attr", F.col("bin").cast("int").alias("bin"), F.col("rid").cast("long").alias("rid")).mapInArrow(run, "attr string, bin int, chunk long, part binary")
    return parts.groupBy(*KEY).agg(F.collect_list("part").alias("parts")).select(*KEY, chunk_sizes(n_rows, chunk_rows).alias("n_rows"), "parts")


def cells_of(binned: DataFrame, attrs: list[str], n_rows: int, chunk_rows: int) -> DataFrame:
    """The same of rows with rid and a column of bins for each attribute; where there is a column `n`, of runs of so many rows from rid on."""
    runs = "n" in binned.columns

    def rows(batches):
        for batch in batches:
            if not runs:
                yield batch
                continue
            for own, rid in spread(batch):
                yield pa.RecordBatch.from_arrays([pa.array(rid), *[batch.column(a).take(pa.array(own)) for a in attrs]], ["rid", *attrs])

    def run(batches):
        gathered, n = [], 0
        for batch in rows(batches):
            gathered.append(batch)
            n += batch.num_rows
            if n >= GATHERED:
                yield from _packed_wide(gathered, chunk_rows)
                gathered, n = [], 0
        if n:
            yield from _packed_wide(gathered, chunk_rows)

    bins = [F.coalesce(F.col(a).cast("int"), F.lit(NULL_BIN)).alias(a) for a in attrs]
    parts = binned.select(F.col("rid").cast("long").alias("rid"), *bins, *["n"] * runs).mapInArrow(run, "attr string, bin int, chunk long, part binary")
    return parts.groupBy(*KEY).agg(F.collect_list("part").alias("parts")).select(*KEY, chunk_sizes(n_rows, chunk_rows).alias("n_rows"), "parts")


def _packed_wide(batches: list[pa.RecordBatch], chunk_rows: int):
    rows = pa.Table.from_batches(batches).combine_chunks()
    for a in rows.column_names[1:] if rows.num_rows else ():
        yield _packed_rows(pa.DictionaryArray.from_arrays(pa.array(np.zeros(rows.num_rows, np.int32)), pa.array([a])), rows.column(a).chunk(0), rows.column("rid").chunk(0), chunk_rows)


def _packed(batches: list[pa.RecordBatch], chunk_rows: int):
    rows = pa.Table.from_batches(batches).combine_chunks()
    if rows.num_rows:
        yield _packed_rows(rows.column("attr").chunk(0).dictionary_encode(), rows.column("bin").chunk(0), rows.column("rid").chunk(0), chunk_rows)


def _packed_rows(attr: pa.DictionaryArray, bin_: pa.Array, rid: pa.Array, chunk_rows: int) -> pa.RecordBatch:
    code, bin_, rid = (np.asarray(x.to_numpy(zero_copy_only=False)).astype(np.int64) for x in (attr.indices, bin_, rid))
    low, span = bin_.min(), bin_.max() - bin_.min() + 1
    vector = code * span + bin_ - low
    if vector.max() < 1 << 16:
        vector = vector.astype(np.uint16)
    if (rid[1:] < rid[:-1]).any():
        by_rid = np.argsort(rid, kind="stable")
        vector, rid = vector[by_rid], rid[by_rid]
    order = np.argsort(vector, kind="stable")
    vector, rid = vector[order].astype(np.int64), rid[order]
    chunk = rid // chunk_rows
    same = (vector[1:] == vector[:-1]) & (rid[1:] == rid[:-1])
    starts = np.flatnonzero(np.concatenate(([True], (vector[1:] != vector[:-1]) | (chunk[1:] != chunk[:-1]))))
    names, at, out = attr.dictionary, rid - chunk * chunk_rows, []
    for a, z in zip(starts, [*starts[1:], len(rid)]):
        own = at[a:z]
        out.append(pack_positions(np.unique(own) if same[a : z - 1].any() else own))
    vector = vector[starts]
    return pa.RecordBatch.from_arrays([
        names.take(pa.array(vector // span)), pa.array((vector % span + low).astype(np.int32)), pa.array(chunk[starts]), pa.array(out, pa.binary()),
    ], ["attr", "bin", "chunk", "part"])


def segments(long: DataFrame, s: int, chunk_rows: int, bits: bool = False) -> DataFrame:
    """attr, bin, chunk, seg, cnt (and lit: the bits) of every non-zero segment.

    One shuffle with map-side combining: rows in order of rid fold many bits into one row.
    """
    if chunk_rows % s:
        raise ValueError(f"a chunk of {chunk_rows} rows does not hold whole segments of {s}")
    at = F.col("rid") % chunk_rows
    rows = long.select(
        "attr", "bin",
        F.floor(F.col("rid") / chunk_rows).cast("long").alias("chunk"),
        F.floor(at / s).cast("long").alias("seg"),
        F.call_function("shiftleft", F.lit(1).cast("long"), (s - 1 - at % s).cast("int")).alias("bit"),
    )
    aggs = [F.count("*").alias("cnt")] + [F.bit_or("bit").alias("lit")] * bits
    return rows.groupBy(*KEY, "seg").agg(*aggs)


def rolled_up(segs: DataFrame, m: int) -> DataFrame:
    """Counts of segments m times as long."""
    return segs.groupBy(*KEY, F.floor(F.col("seg") / m).cast("long").alias("seg")).agg(F.sum("cnt").alias("cnt"))


def _up(x: Column, cap: int) -> Column:
    """x / cap rounded up; counts never reach capacities that a double could not divide by."""
    if cap >= 1 << 40:
        return (x > 0).cast("long")
    return F.ceil(x / cap).cast("long")


_EDGE = {
    "full": "boolean", "len": "long", "cnt": "long", "first": "boolean", "end": "boolean", "start": "long", "last": "long", "low": "long", "high": "long",
    "gap": "long", "full_before": "boolean", "after": "long", "full_after": "boolean",
}


def _ups(x: np.ndarray, cap: int) -> np.ndarray:
    return -(-x // cap)


def _chunk_runs(at: np.ndarray, s: int, n_segs: int, ahead: int | None) -> tuple[list[dict], dict, int]:
    """First and last run of a cell, sums over the others, and the segments behind the last.

    `ahead` is the number of segments in the chunks before; if None, the sums are over all runs.
    """
    seg = at // s
    first = np.flatnonzero(np.concatenate(([True], seg[1:] != seg[:-1])))
    seg, cnt = seg[first], np.diff(np.append(first, len(at)))
    full = cnt == s
    before, after = np.diff(seg, prepend=-1) - 1, np.diff(seg, append=n_segs) - 1
    full_before, full_after = np.concatenate(([False], full[:-1])), np.concatenate((full[1:], [False]))
    a = np.flatnonzero(np.concatenate(([True], (before[1:] > 0) | (full[1:] != full[:-1]))))
    z = np.append(a[1:], len(seg)) - 1
    place = ahead or 0
    x = {
        "full": full[a], "len": z - a + 1, "cnt": np.add.reduceat(cnt, a), "start": seg[a] + place, "last": seg[z] + place, "low": cnt[a], "high": cnt[z],
        "gap": before[a], "full_before": full_before[a], "after": after[z], "full_after": full_after[z],
    }
    ends = sorted({0, len(a) - 1}) if ahead is not None else []
    edges = [{n: v[i].item() for n, v in x.items()} | {"first": i == 0, "end": i == len(a) - 1} for i in ends]
    inner = {n: v[1:-1] if ahead is not None else v for n, v in x.items()}
    full, gap = inner["full"], inner["gap"]
    ones, literal = np.where(full, inner["len"], 0), np.where(full, 0, inner["len"])
    joins = lambda away, fill, n: ~full & (((inner[away] > 0) & (inner[n] == 1)) | ((inner[away] == 0) & inner[fill] & (inner[n] == s - 1)))
    sums = {
        "n_set": inner["cnt"].sum(), "literals": literal.sum(), "islands": len(full), "gaps": (gap > 0).sum(),
        **{f"fills_{c}": (_ups(gap, fill_capacity(c, s)) + _ups(ones, fill_capacity(c, s))).sum() for c in _CAPPED},
        "more_markers": np.where(full, 0, _ups(inner["len"], (1 << s // 2) - 1) - (inner["start"] > 0)).sum(),
        "joins_after": joins("gap", "full_before", "low").sum(), "joins_before": joins("after", "full_after", "high").sum(),
        "max_run": max(ones.max(initial=0), gap.max(initial=0)),
    }
    return edges, {n: int(v) for n, v in sums.items()}, int(n_segs - 1 - seg[-1])


def _cell_runs(own: DataFrame, s: int, chunk_rows: int, whole: bool) -> DataFrame:
    """The first and last run of every cell, the first with the sums over those between; or every cell's sums."""
    inner = [f"inner_{n}" for n in _HOW] if whole else list(_HOW)
    types = {"attr": "string", "bin": "int"} | ({**_EDGE} if whole else {"chunk": "long", "tail": "long"}) | dict.fromkeys(inner, "long")
    arrow = {"string": pa.string(), "int": pa.int32(), "long": pa.int64(), "boolean": pa.bool_()}

    def run(batches):
        for batch in batches:
            out = []
            for i in range(batch.num_rows):
                r = batch.slice(i, 1).to_pylist()[0]
                edges, sums, tail = _chunk_runs(unpack_positions(r["parts"]), s, -(-r["n_rows"] // s), r["chunk"] * (chunk_rows // s) if whole else None)
                sums = dict(zip(inner, (sums[n] for n in _HOW)))
                same = {"attr": r["attr"], "bin": r["bin"]}
                out += [same | e | (sums if e["first"] else {}) for e in edges] if whole else [same | sums | {"chunk": r["chunk"], "tail": tail}]
            yield pa.RecordBatch.from_arrays([pa.array([x.get(n) for x in out], arrow[t]) for n, t in types.items()], list(types))

    return own.select(*KEY, "n_rows", "parts").mapInArrow(run, ", ".join(f"{n} {t}" for n, t in types.items()))


def run_profile(segs: DataFrame, s: int, n_rows: int, chunk_rows: int, whole: bool = True) -> DataFrame:
    """Per attr and bin: set bits, literals, runs, and blocks of every codec at length s, from cells or segments.

    Runs are found by chunk. A chunk then keeps sums over the runs that lie inside of it, and its
    first and last run, which are joined with those of the chunks beside it: at most two rows a
    cell. If not `whole`, every chunk is a vector by itself, with the column `chunk`.
    """
    if "parts" in segs.columns:
        if chunk_rows % s:
            raise ValueError(f"a chunk of {chunk_rows} rows does not hold whole segments of {s}")
        found = _cell_runs(segs, s, chunk_rows, whole)
        return _merged(found, s, n_rows) if whole else _totals(found, KEY, s)
    n_segs = _up(chunk_sizes(n_rows, chunk_rows), s)
    by_seg = Window.partitionBy(*KEY).orderBy("seg")
    rows = segs.withColumn("n_segs", n_segs).withColumn("full", F.col("cnt") == s)
    rows = rows.withColumns({
        "before": F.col("seg") - F.coalesce(F.lag("seg").over(by_seg), F.lit(-1)) - 1,
        "after": F.coalesce(F.lead("seg").over(by_seg), F.col("n_segs")) - F.col("seg") - 1,
        "full_before": F.coalesce(F.lag("full").over(by_seg), F.lit(False)),
        "full_after": F.coalesce(F.lead("full").over(by_seg), F.lit(False)),
        "first": F.lag("seg").over(by_seg).isNull(),
        "end": F.lead("seg").over(by_seg).isNull(),
    })
    starts = (F.col("before") > 0) | F.col("first") | (F.col("full") != F.col("full_before"))
    rows = rows.withColumn("island", F.sum(starts.cast("int")).over(by_seg.rowsBetween(Window.unboundedPreceding, 0)))
    low, high = F.min(F.struct("seg", "cnt", "before", "full_before")), F.max(F.struct("seg", "cnt", "after", "full_after"))
    islands = rows.groupBy(*KEY, "n_segs", "island", "full").agg(
        F.count("*").alias("len"), F.sum("cnt").alias("cnt"), low.alias("low"), high.alias("high"), F.max("first").alias("first"), F.max("end").alias("end"),
    ).select(
        *KEY, "n_segs", "full", "len", "cnt", "first", "end", F.col("low.seg").alias("start"), F.col("high.seg").alias("last"), F.col("low.cnt").alias("low"), F.col("high.cnt").alias("high"),
        F.col("low.before").alias("gap"), F.col("low.full_before").alias("full_before"), F.col("high.after").alias("after"), F.col("high.full_after").alias("full_after"),
    )
    if not whole:
        tail = F.first("n_segs") - 1 - F.max("last")
        return _totals(islands.groupBy(*KEY).agg(*_sums(s), tail.alias("tail")), KEY, s)
    at = F.col("chunk") * (chunk_rows // s)
    islands = islands.withColumns({"start": F.col("start") + at, "last": F.col("last") + at})
    edge = F.col("first") | F.col("end")
    chunks = islands.groupBy(*KEY).agg(F.collect_list(F.when(edge, F.struct(*_EDGE))).alias("edges"), F.struct(*_sums(s, ~edge)).alias("inner"))
    edges = chunks.select("attr", "bin", "inner", F.explode("edges").alias("e"))
    edges = edges.select("attr", "bin", "e.*", *[F.when(F.col("e.first"), F.col(f"inner.{n}")).alias(f"inner_{n}") for n in _HOW])
    return _merged(edges, s, n_rows)


def _merged(edges: DataFrame, s: int, n_rows: int) -> DataFrame:
    """Profiles of whole vectors from the edge runs of their chunks, joined, and the sums over the others."""
    by_start, total = Window.partitionBy("attr", "bin").orderBy("start"), F.lit(-(-n_rows // s)).cast("long")
    edges = edges.withColumns({
        "gap": F.when(F.col("first"), F.col("start") - F.coalesce(F.lag("last").over(by_start), F.lit(-1)) - 1).otherwise(F.col("gap")),
        "full_before": F.when(F.col("first"), F.coalesce(F.lag("full").over(by_start), F.lit(False))).otherwise(F.col("full_before")),
        "after": F.when(F.col("end"), F.coalesce(F.lead("start").over(by_start), total) - F.col("last") - 1).otherwise(F.col("after")),
        "full_after": F.when(F.col("end"), F.coalesce(F.lead("full").over(by_start), F.lit(False))).otherwise(F.col("full_after")),
        "head": F.lag("start").over(by_start).isNull(),
    })
    starts = (F.col("gap") > 0) | F.col("head") | (F.col("full") != F.col("full_before"))
    edges = edges.withColumn("island", F.sum(starts.cast("int")).over(by_start.rowsBetween(Window.unboundedPreceding, 0)))
    low, high = F.min(F.struct("start", "low", "gap", "full_before")), F.max(F.struct("last", "high", "after", "full_after"))
    inner = [f(f"inner_{n}").alias(f"inner_{n}") for n, f in _HOW.items()]
    merged = edges.groupBy("attr", "bin", "island", "full").agg(F.sum("len").alias("len"), F.sum("cnt").alias("cnt"), low.alias("l"), high.alias("h"), *inner)
    merged = merged.select(
        "attr", "bin", "full", "len", "cnt", F.col("l.start").alias("start"), F.col("h.last").alias("last"), F.col("l.low").alias("low"), F.col("h.high").alias("high"),
        F.col("l.gap").alias("gap"), F.col("l.full_before").alias("full_before"), F.col("h.after").alias("after"), F.col("h.full_after").alias("full_after"), *[f"inner_{n}" for n in _HOW],
    )
    sums = merged.groupBy("attr", "bin").agg(*_sums(s), *[f(f"inner_{n}").alias(f"inner_{n}") for n, f in _HOW.items()], (total - 1 - F.max("last")).alias("tail"))
    both = lambda n: F.greatest(n, f"inner_{n}") if n == "max_run" else F.col(n) + F.coalesce(f"inner_{n}", F.lit(0))
    return _totals(sums.select("attr", "bin", "tail", *[both(n).alias(n) for n in _HOW]), ["attr", "bin"], s)


_CAPPED = ("wah", "plwah", "ewah")
#: How the measures of runs come together.
_HOW = {x: F.sum for x in ("n_set", "literals", "islands", "gaps", *(f"fills_{c}" for c in _CAPPED), "more_markers", "joins_after", "joins_before")} | {"max_run": F.max}


def _sums(s: int, only: Column | None = None) -> list[Column]:
    """Sums over runs (those of `only`) of what they take under every codec."""
    full, gap = F.col("full"), F.col("gap")
    lit, ones = F.when(~full, F.col("len")).otherwise(0), F.when(full, F.col("len")).otherwise(0)
    # Of a run of literals only the first can join the fill before it, and the last the one behind.
    joins = lambda away, fill, cnt: (~full & (((F.col(away) > 0) & (F.col(cnt) == 1)) | ((F.col(away) == 0) & F.col(fill) & (F.col(cnt) == s - 1)))).cast("int")
    most = (1 << s // 2) - 1
    each = {
        "n_set": F.col("cnt"), "literals": lit, "islands": F.lit(1), "gaps": (gap > 0).cast("int"),
        **{f"fills_{c}": _up(gap, fill_capacity(c, s)) + _up(ones, fill_capacity(c, s)) for c in _CAPPED},
        "more_markers": F.when(~full, _up(F.col("len"), most) - F.when(F.col("start") > 0, 1).otherwise(0)).otherwise(0),
        "joins_after": joins("gap", "full_before", "low"), "joins_before": joins("after", "full_after", "high"), "max_run": F.greatest(ones, gap),
    }
    return [_HOW[n](x if only is None else F.when(only, x)).alias(n) for n, x in each.items()]


def _totals(sums: DataFrame, key: list[str], s: int) -> DataFrame:
    """Blocks of every codec from the sums and the segments behind the last run."""
    tail = lambda c: _up(F.col("tail"), fill_capacity(c, s))
    fills = lambda c: F.col(f"fills_{c}") + tail(c) + F.col("literals")
    return sums.select(
        *key, "n_set", "literals", "max_run",
        (F.col("islands") + F.col("gaps") + (F.col("tail") > 0).cast("int")).alias("n_runs"),
        fills("wah").alias("wah"), (fills("plwah") - F.col("joins_after")).alias("plwah"), (fills("plwah") - F.col("joins_before")).alias("concise"),
        (fills("ewah") + F.col("more_markers")).alias("ewah"), fills("wah").alias("vlc"),
    )


def bits_of(blocks: Column, scheme: Scheme) -> Column:
    """Bits of a vector in whole words."""
    if scheme.codec == "vlc":
        return _up(blocks * (scheme.s + 1), scheme.w) * scheme.w
    each = 1 if scheme.codec == "ewah_full" else blocks_per_word(scheme.w, scheme.b, scheme.s)
    return _up(blocks, each) * scheme.w


def sizes(long: DataFrame, schemes: list[Scheme], n_rows: int, chunk_rows: int, whole: bool = True) -> DataFrame:
    """attr, bin, scheme, s, blocks and bits of every vector, as one stream; if not `whole`, summed over its chunks.

    `long` may be cells, which all lengths read; else they are packed for each.
    """
    out, packed = [], cells(long, n_rows, chunk_rows)
    for s in sorted({x.s for x in schemes}):
        own = [x for x in schemes if x.s == s]
        profile = run_profile(packed, s, n_rows, chunk_rows, whole)
        kinds = F.array(*[
            F.struct(F.lit(x.name).alias("scheme"), F.lit(x.s).alias("s"), F.col(x.codec.removesuffix("_full")).alias("blocks"), bits_of(F.col(x.codec.removesuffix("_full")), x).alias("bits"))
            for x in own
        ])
        rows = profile.select("attr", "bin", F.explode(kinds).alias("x"))
        out.append(rows.groupBy("attr", "bin", "x.scheme", "x.s").agg(F.sum("x.blocks").alias("blocks"), F.sum("x.bits").alias("bits")))
    return reduce(DataFrame.unionByName, out)


def framework_schemes(params: CodecParams, codec: str = "wah") -> list[Scheme]:
    return [Scheme(f"flex{s}", codec, s, params.w, params.b) for s in params.lengths]


def verbatim_bits(n_rows: int) -> int:
    """Bits of one uncompressed vector: what ratios are normalised by."""
    return n_rows


def sampled_sizes(long: DataFrame, schemes: list[Scheme], n_rows: int, chunk_rows: int, one_in: int) -> DataFrame:
    """Estimated sizes from about one in `one_in` chunks, chosen by number: whole chunks keep runs whole.

    Scaled by the rows that the chosen chunks hold. A table of which no chunk is chosen has none.
    """
    drawn = lambda chunk: (chunk * 40503 + 11) % 65536 % one_in == 0
    chunks = -(-n_rows // chunk_rows)
    # Whole cycles of the draw are counted once; what is left over is walked.
    cycle = 65536
    per_cycle = sum(map(drawn, range(cycle))) if chunks > cycle else 0
    kept_chunks = chunks // cycle * per_cycle + sum(map(drawn, range(chunks % cycle)))
    kept_rows = kept_chunks * chunk_rows - (chunks * chunk_rows - n_rows if chunks and drawn(chunks - 1) else 0)
    chunk = F.floor(F.col("rid") / chunk_rows)
    exact = sizes(long.where(F.pmod(F.pmod(chunk * 40503 + 11, F.lit(65536)), F.lit(one_in)) == 0), schemes, n_rows, chunk_rows, whole=False)
    scaled = lambda c: F.round(F.col(c) * F.lit(n_rows) / F.lit(float(max(1, kept_rows)))).cast("long")
    return exact.withColumns({"blocks": scaled("blocks"), "bits": scaled("bits")})


__all__ = ["BASELINES", "KEY", "bits_of", "cells", "cells_of", "chunk_sizes", "framework_schemes", "rolled_up", "run_profile", "sampled_sizes", "segments", "sizes", "verbatim_bits"]
