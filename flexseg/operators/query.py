"""Queries on an index: pairs of vectors in bulk, and predicates over many vectors.

The cells that a batch of queries names are gathered by chunk, each once however many queries name
it, and all queries of a chunk run in one Arrow stage: what crosses the shuffle rests on the
vectors named, not on the number of queries. Batches too long to be sent with the stage join their
operands by chunk instead (inner for AND, outer where a missing operand is a vector of zeros).
"""

from __future__ import annotations

import json
import time

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from flexseg.functions import codecs, runs
from flexseg.operators.index import NAMES, batch_of, decoded
from flexseg.sources.lineage import cut

_CELL = ["n_rows", "codec", "s", "w", "b", "words"]

COUNTS = "qid int, chunk long, n_hit long, iterations long, blocks_x long, blocks_y long, words_x long, words_y long, literal_steps long, fill_steps long, skipped_literals long"
#: Operations for which a missing operand decides the result.
_NEEDS = {"and": (True, True), "andnot": (True, False)}


def workload(spark, pairs: list[tuple[int, str, int, str, int]]) -> DataFrame:
    return spark.createDataFrame(pairs, "qid int, a_attr string, a_bin int, b_attr string, b_bin int")


def joined(index: DataFrame, work: DataFrame, op: str) -> DataFrame:
    """qid, chunk and both operands' cells as structs x and y."""
    cell = F.struct(*_CELL)

    def side(attr: str, bin_: str, name: str) -> DataFrame:
        own = index.select(F.col("attr").alias(attr), F.col("bin").alias(bin_), "chunk", cell.alias(name))
        return work.select("qid", attr, bin_).join(own, [attr, bin_]).select("qid", "chunk", name)

    need_x, need_y = _NEEDS.get(op, (False, False))
    how = {(True, True): "inner", (True, False): "left"}.get((need_x, need_y), "full")
    return side("a_attr", "a_bin", "x").join(side("b_attr", "b_bin", "y"), ["qid", "chunk"], how)


def _operands(r: dict):
    """Both streams of a joined row; a missing one is all zeros at the other's length."""
    n = (r["x"] or r["y"])["n_rows"]
    x, y = (decoded(r[k]) if r[k] else None for k in "xy")
    s = (x or y).s
    blank = runs.make([0], [0], [-(-n // s)], s)
    return x or blank, y or blank, n


def word_wise(r: dict, op: str) -> tuple[int, runs.Cost, object] | None:
    """Hits, cost and positions (a call) of operands that meet without run streams, else None.

    Verbatim operands meet word by word, and EWAH's in an AND by stretches, so that literals under
    zero fills are skipped unread.
    """
    x, y = r["x"], r["y"]
    if not x or not y or x["codec"] != y["codec"] or x["w"] != y["w"]:
        return None
    if x["codec"] == "verbatim":
        kind = "<u4" if x["w"] == 32 else "<u8"
        z = runs.OPERATIONS[op](*(np.frombuffer(c["words"], kind) for c in (x, y)))
        over = len(z) * x["w"] - x["n_rows"]
        if len(z) and over:
            z[-1] = z[-1] >> z.dtype.type(over) << z.dtype.type(over)
        return int(np.bitwise_count(z).sum()), runs.Cost(len(z), len(z), len(z), len(z), 0, 0), lambda: codecs.word_positions(z, x["w"])
    if x["codec"] == "ewah_full" and op == "and":
        hits, cost, z = runs.intersect_groups(*(codecs.ewah_groups(codecs.from_bytes(c["words"], c["w"]), c["w"]) for c in (x, y)))
        return hits, cost, lambda: runs.positions(runs.ungrouped(z))
    return None


def combined(r: dict, op: str, align: str) -> tuple[int, runs.Cost, object]:
    """The same for operands of any codec."""
    direct = word_wise(r, op)
    if direct is not None:
        return direct
    x, y, n = _operands(r)
    z, cost = runs.combine(x, y, op, n, align)
    return runs.cardinality(z), cost, lambda: runs.positions(z)


#: Queries that are sent along with a stage; a longer batch is joined.
MOST_QUERIES = 100_000


def by_chunk(index: DataFrame, wanted: DataFrame, domain: tuple[int, int] | None = None) -> DataFrame:
    """chunk and `cells`, the cells in it of the vectors `wanted` (attr, bin; at most two a query).

    `domain` (rows, rows of a chunk) adds the chunks without any such cell. Where the index has a
    column `lane`, each is gathered by itself; cells may be `parts` to be encoded where they are read.
    """
    cell = [c if c != "words" or c in index.columns else "parts" for c in _CELL]
    lane = [c for c in index.columns if c == "lane"]
    found = index.join(F.broadcast(wanted), ["attr", "bin"]).select("chunk", *lane, F.struct("attr", "bin", *cell).alias("cell"))
    # A number of partitions that is asked for is kept: cells are small, the work on them is not.
    parts = int(index.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    groups = found.repartition(parts, "chunk", *lane).groupBy("chunk", *lane).agg(F.collect_list("cell").alias("cells"))
    if domain:
        n_rows, chunk_rows = domain
        groups = index.sparkSession.range(-(-n_rows // chunk_rows)).select(F.col("id").alias("chunk")).join(groups, "chunk", "left")
    return groups


def _listed(work: DataFrame) -> list[tuple] | None:
    """The queries, if they are few enough."""
    found = work.select("qid", "a_attr", "a_bin", "b_attr", "b_bin").limit(MOST_QUERIES + 1).collect()
    return [tuple(r) for r in found] if len(found) <= MOST_QUERIES else None


def _named(index: DataFrame, queries: list[tuple]) -> DataFrame:
    names = sorted({q[1:3] for q in queries} | {q[3:5] for q in queries})
    return index.sparkSession.createDataFrame(names, "attr string, bin int")


def _asked(queries: list[tuple], cells: dict, op: str | None):
    """The queries that have a result in a chunk (without an `op`: a cell), and their operands' names."""
    need_x, need_y = _NEEDS.get(op, (False, False))
    blank = op in ("nand", "nor", "xnor")
    for q in queries:
        x, y = q[1:3], q[3:5]
        has_x, has_y = x in cells, y in cells
        if (has_x or not need_x) and (has_y or not need_y) and (has_x or has_y or blank):
            yield q[0], x, y


class _Chunk:
    """The cells of one chunk, each decoded at most once."""

    def __init__(self, cells: list[dict] | None, n_rows: int | None):
        self.cells = {(c["attr"], c["bin"]): c for c in cells or ()}
        self.n = n_rows if n_rows is not None else next(iter(self.cells.values()))["n_rows"]
        self.streams: dict[tuple, runs.Runs] = {}

    def stream(self, name: tuple, s: int) -> runs.Runs:
        if name not in self.cells:
            return runs.make([0], [0], [-(-self.n // s)], s)
        if name not in self.streams:
            self.streams[name] = decoded(self.cells[name])
        return self.streams[name]

    def combined(self, x: tuple, y: tuple, op: str, align: str):
        r = {"x": self.cells.get(x), "y": self.cells.get(y)}
        direct = word_wise(r, op)
        if direct is not None:
            return direct
        s = (r["x"] or r["y"] or {"s": 60})["s"]
        z, cost = runs.combine(self.stream(x, s), self.stream(y, s), op, self.n, align)
        return runs.cardinality(z), cost, lambda: runs.positions(z)


def _run_queries(index: DataFrame, work: DataFrame, op: str, align: str, domain, emit, schema: str) -> DataFrame | None:
    """`emit(chunk number, chunk, [(qid, x, y, result), ...])` batches of every chunk, or None if the queries are too many."""
    queries = _listed(work)
    if queries is None:
        return None
    groups = by_chunk(index, _named(index, queries), domain)

    def run(batches):
        for batch in batches:
            for row in range(batch.num_rows):
                r = batch.slice(row, 1).to_pylist()[0]
                n = min(domain[1], domain[0] - r["chunk"] * domain[1]) if domain else None
                chunk = _Chunk(r["cells"], n)
                found = ((qid, x, y, chunk.combined(x, y, op, align)) for qid, x, y in _asked(queries, chunk.cells, op))
                yield from emit(r["chunk"], chunk, found)

    return groups.mapInArrow(run, schema)


def _cost_row(qid, chunk, hits, c, cells) -> tuple:
    words = [len(x["words"]) * 8 // x["w"] if x else 0 for x in cells]
    return (qid, chunk, hits, c.iterations, c.blocks_x, c.blocks_y, *words, c.literal_steps, c.fill_steps, c.skipped_literals)


def pair_costs(index: DataFrame, work: DataFrame, op: str = "and", align: str = "down", domain: tuple[int, int] | None = None) -> DataFrame:
    """Hits and cost of every query in every chunk where an operand has bits (or in all of `domain`)."""

    def emit(at, chunk, found):
        yield batch_of([_cost_row(qid, at, z[0], z[1], (chunk.cells.get(x), chunk.cells.get(y))) for qid, x, y, z in found], COUNTS)

    out = _run_queries(index, work, op, align, domain, emit, COUNTS)
    return out if out is not None else joined_costs(index, work, op, align)


def whole_costs(index: DataFrame, work: DataFrame, n_rows: int, chunk_rows: int, op: str = "and", align: str = "down") -> DataFrame:
    """qid, n_hit, iterations, blocks_x, blocks_y and skipped_literals of every query both of whose vectors have rows, on whole vectors.

    Chunks are combined one by one, with those where only one operand has bits: the other is zeros
    there at its own length, as a pair meets at one length in all chunks. Each tells the steps
    inside of it and the kinds of its first and last segments; a step ends at the end of a chunk
    only if a run of an operand does. Hits are those of an AND.
    """
    queries, chunks = _listed(work), -(-n_rows // chunk_rows)
    if queries is None:
        raise ValueError(f"more than {MOST_QUERIES} queries in one batch")
    wanted = _named(index, queries)
    lengths = {(r["attr"], r["bin"]): r["s"] for r in index.join(F.broadcast(wanted), ["attr", "bin"]).select("attr", "bin", "s").distinct().collect()}
    schema = "qid int, chunk long, has_x int, has_y int, n_hit long, inside long, inside_x long, inside_y long, skipped_literals long, x_first int, x_last int, y_first int, y_last int"

    def run(batches):
        for batch in batches:
            for row in range(batch.num_rows):
                r, out = batch.slice(row, 1).to_pylist()[0], []
                chunk = _Chunk(r["cells"], None)
                for qid, a, b in _asked(queries, chunk.cells, None):
                    x, y = (chunk.stream(v, lengths.get(v) or lengths[other]) for v, other in ((a, b), (b, a)))
                    x, y = runs.aligned(x, y, align)
                    z, c = runs.combine(x, y, op, chunk.n)
                    ends = (int(k) for k in (x.kind[0], x.kind[-1], y.kind[0], y.kind[-1]))
                    out.append((qid, r["chunk"], int(a in chunk.cells), int(b in chunk.cells), runs.cardinality(z), c.iterations - 1, c.blocks_x - 1, c.blocks_y - 1, c.skipped_literals, *ends))
                yield batch_of(out, schema)

    rows = by_chunk(index, wanted).mapInArrow(run, schema)
    by_number = Window.partitionBy("qid").orderBy("chunk")
    at, before, after = F.col("chunk"), F.lag("chunk").over(by_number), F.coalesce(F.lead("chunk").over(by_number), F.lit(chunks))
    for side in "xy":
        # What is between the chunks of a query is zeros.
        last = F.when(before == at - 1, F.lag(f"{side}_last").over(by_number)).otherwise(0)
        rows = rows.withColumns({
            f"starts_{side}": (at > 0) & ((last != F.col(f"{side}_first")) | (last == runs.LITERAL)),
            f"stops_{side}": (after > at + 1) & (F.col(f"{side}_last") != runs.ZERO),
        })
    count = lambda start, stop: start.cast("long") + stop.cast("long")
    seams = {side: count(F.col(f"starts_{side}"), F.col(f"stops_{side}")) for side in "xy"}
    both = count(F.col("starts_x") | F.col("starts_y"), F.col("stops_x") | F.col("stops_y"))
    out = rows.groupBy("qid").agg(
        F.sum("n_hit").alias("n_hit"), (F.sum(F.col("inside") + both) + 1).alias("iterations"), *[(F.sum(F.col(f"inside_{x}") + seams[x]) + 1).alias(f"blocks_{x}") for x in "xy"],
        F.sum("skipped_literals").alias("skipped_literals"), (F.max("has_x") + F.max("has_y")).alias("operands"),
    )
    return out.where("operands = 2").drop("operands")


def joined_costs(index: DataFrame, work: DataFrame, op: str = "and", align: str = "down") -> DataFrame:
    """The same for batches of any length, in chunks where an operand has bits: operands are joined."""

    def run(batches):
        for batch in batches:
            out = []
            for r in batch.to_pylist():
                hits, c, _ = combined(r, op, align)
                out.append(_cost_row(r["qid"], r["chunk"], hits, c, (r["x"], r["y"])))
            yield batch_of(out, COUNTS)

    return joined(index, work, op).mapInArrow(run, COUNTS)


def pair_counts(index: DataFrame, work: DataFrame, op: str = "and", align: str = "down", domain: tuple[int, int] | None = None) -> DataFrame:
    """qid, its operands and n_hit; queries that no chunk answers have 0.

    Operations that turn zeros into ones need the `domain`.
    """
    hits = pair_costs(index, work, op, align, domain).groupBy("qid").agg(F.sum("n_hit").alias("n_hit"))
    return work.join(hits, "qid", "left").withColumn("n_hit", F.coalesce("n_hit", F.lit(0)).cast("long"))


def pair_rids(index: DataFrame, work: DataFrame, chunk_rows: int, op: str = "and", align: str = "down") -> DataFrame:
    """qid and rid of every hit."""
    schema = "qid int, rid long"

    def rows(qid, at):
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(at), qid), pa.int32()), pa.array(at, pa.int64())], ["qid", "rid"])

    def emit(number, chunk, found):
        for qid, _, _, z in found:
            yield rows(qid, z[2]() + number * chunk_rows)

    def run(batches):
        for batch in batches:
            for r in batch.to_pylist():
                yield rows(r["qid"], combined(r, op, align)[2]() + r["chunk"] * chunk_rows)

    out = _run_queries(index, work, op, align, None, emit, schema)
    return out if out is not None else joined(index, work, op).mapInArrow(run, schema)


def pair_seconds(index: DataFrame, work: DataFrame, op: str = "and", align: str = "down", reps: int = 6, drop: int = 1) -> DataFrame:
    """Seconds that all queries take in every chunk, cells loaded: the mean of `reps` runs but the first `drop`.

    Each query decodes its operands anew, as a query on its own would.
    """
    queries = _listed(work)
    groups = by_chunk(index, _named(index, queries))

    def run(batches):
        for batch in batches:
            for r in batch.to_pylist():
                cells = {(c["attr"], c["bin"]): c for c in r["cells"]}
                asked, times = list(_asked(queries, cells, op)), []
                for _ in range(reps):
                    began = time.perf_counter()
                    for _, x, y in asked:
                        combined({"x": cells.get(x), "y": cells.get(y)}, op, align)
                    times.append(time.perf_counter() - began)
                yield batch_of([(r["chunk"], sum(times[drop:]) / (reps - drop))], "chunk long, seconds double")

    return groups.mapInArrow(run, "chunk long, seconds double")


# -- predicates ----------------------------------------------------------------------------------


def evaluate(index: DataFrame, plan: list, n_rows: int, chunk_rows: int) -> DataFrame:
    """rid of every row that a bitmap plan selects.

    A plan is ["bins", attr, [bin, ...]], ["and" | "or", plan, ...] or ["not", plan]. The cells of
    all its bins are gathered by chunk: at most as many as the plan names bins. Chunks without any
    are visited only if the plan holds a NOT.
    """
    leaves, negated = [], False
    stack = [plan]
    while stack:
        node = stack.pop()
        if node[0] == "bins":
            leaves += [(node[1], b) for b in node[2]]
        else:
            negated |= node[0] == "not"
            stack += node[1:]
    spark = index.sparkSession
    wanted = spark.createDataFrame(sorted(set(leaves)), "attr string, bin int") if leaves else spark.createDataFrame([], "attr string, bin int")
    attrs = sorted({a for a, _ in leaves})
    found = index.where(F.col("attr").isin(attrs)).join(F.broadcast(wanted), ["attr", "bin"])
    groups = found.groupBy("chunk").agg(F.collect_list(F.struct("attr", "bin", *_CELL)).alias("cells"))
    if negated:
        chunks = spark.range(-(-n_rows // chunk_rows)).select(F.col("id").alias("chunk"))
        groups = chunks.join(groups, "chunk", "left")
    text = json.dumps(plan)

    def run(batches):
        tree = json.loads(text)
        for batch in batches:
            for r in batch.to_pylist():
                n = min(chunk_rows, n_rows - r["chunk"] * chunk_rows)
                known = {(c["attr"], c["bin"]): decoded(c) for c in r["cells"] or ()}
                s = next(iter(known.values())).s if known else 60
                at = runs.positions(_value(tree, known, n, s)) + r["chunk"] * chunk_rows
                yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64())], ["rid"])

    return groups.mapInArrow(run, "rid long")


def _value(node: list, known: dict, n: int, s: int) -> runs.Runs:
    if node[0] == "bins":
        own = [known[node[1], b] for b in node[2] if (node[1], b) in known]
        return runs.fold(own, "or", n)[0] if own else runs.make([0], [0], [-(-n // s)], s)
    parts = [_value(x, known, n, s) for x in node[1:]]
    return runs.negate(parts[0], n) if node[0] == "not" else runs.fold(parts, node[0], n)[0]


def negated(index: DataFrame, n_rows: int, chunk_rows: int) -> DataFrame:
    """attr, bin and the number of rows outside of every vector; absent cells are all outside."""
    schema = "attr string, bin int, n_out long, seen long"

    def run(batches):
        for batch in batches:
            out = [(r["attr"], r["bin"], runs.cardinality(runs.negate(decoded(r), r["n_rows"])), r["n_rows"]) for r in batch.to_pylist()]
            yield batch_of(out, schema)

    sums = index.select(*NAMES).mapInArrow(run, schema).groupBy("attr", "bin").agg(F.sum("n_out").alias("n_out"), F.sum("seen").alias("seen"))
    return sums.select("attr", "bin", (F.col("n_out") + n_rows - F.col("seen")).alias("n_out"))


def cardinalities(index: DataFrame) -> DataFrame:
    """attr, bin and set bits, counted from decoded blocks."""
    schema = "attr string, bin int, n long"

    def run(batches):
        for batch in batches:
            yield batch_of([(r["attr"], r["bin"], runs.cardinality(decoded(r))) for r in batch.to_pylist()], schema)

    return index.mapInArrow(run, schema).groupBy("attr", "bin").agg(F.sum("n").alias("n_set"))


def crosstab(index: DataFrame, a: str, b: str) -> DataFrame:
    """Rows in every pair of bins of two attributes (pairs without rows left out).

    Each cell is decoded once: a chunk's vectors of one attribute, of which every row is in exactly
    one, give each row's bin, and the pairs of bins are counted over the rows.
    """
    schema = "a_bin int, b_bin int, n long"
    found = index.where(F.col("attr").isin(a, b)).select("chunk", F.struct("attr", "bin", *_CELL).alias("cell"))

    def run(batches):
        for batch in batches:
            for r in batch.to_pylist():
                rows = r["cells"][0]["n_rows"]
                bins = {x: np.full(rows, np.iinfo(np.int32).min, np.int64) for x in {a, b}}
                for c in r["cells"]:
                    bins[c["attr"]][runs.positions(decoded(c))] = c["bin"]
                both, n = np.unique((bins[a] << 32) + (bins[b] + (1 << 31)), return_counts=True)
                x, y = both >> 32, (both & 0xFFFFFFFF) - (1 << 31)
                known = (x > np.iinfo(np.int32).min) & (y > np.iinfo(np.int32).min)
                yield pa.RecordBatch.from_arrays([pa.array(x[known], pa.int32()), pa.array(y[known], pa.int32()), pa.array(n[known], pa.int64())], ["a_bin", "b_bin", "n"])

    pairs = found.groupBy("chunk").agg(F.collect_list("cell").alias("cells")).mapInArrow(run, schema)
    return pairs.groupBy("a_bin", "b_bin").agg(F.sum("n").alias("n"))


#: Chunks with hits whose numbers are broadcast to prune the base rows.
MOST_CHUNKS = 1_000_000


def fetch(base: DataFrame, hits: DataFrame, recheck=None, chunk_rows: int | None = None) -> DataFrame:
    """Rows of `base` (with rid) among the hits; `recheck` is the residual predicate, for bins
    that the condition covers in part.

    With `chunk_rows`, only rows of chunks that have a hit reach the join on rid; a base that is
    stored by a column `chunk` is not read elsewhere.
    """
    hits = hits.select("rid").distinct()
    rows = base
    if chunk_rows:
        hits = cut(hits)
        number = F.floor(F.col("rid") / chunk_rows).cast("long")
        chunks = cut(hits.select(number.alias("chunk")).distinct())
        own = rows if "chunk" in base.columns else rows.withColumn("chunk", number)
        few = chunks.count() <= MOST_CHUNKS
        rows = own.join(F.broadcast(chunks) if few else chunks, "chunk", "left_semi").select(*base.columns)
    rows = rows.join(hits, "rid", "left_semi")
    return rows.where(recheck) if recheck is not None else rows
