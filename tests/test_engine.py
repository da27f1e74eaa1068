"""The Spark side: order, profiles against real encodings, stores, SQL, streams, plans."""

import os

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from flexseg.functions import runs
from flexseg.functions import sql as fs
from flexseg.functions.params import BASELINES, CodecParams, Scheme
from flexseg.operators import binning, ordering, profile, query
from flexseg.operators import index as ix
from flexseg.operators.measures import gain, time_workload
from flexseg.operators.select import allowance, select_length
from flexseg.plans import predicate as p
from flexseg.plans import figures, registry
from flexseg.plans import workloads as w
from flexseg.sources import index_store, tables
from flexseg.streaming import append, windows

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no test tables")


@pytest.fixture(scope="module")
def db():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{SF}/{f}'")
    return con


#: One of each kind; the driver compares them all.
CHECKED = [
    "legal_lengths", "lambda_factors", "bins_zipf", "bins_equi_depth", "gray_order_rids", "profile_runs", "size_by_length",
    "size_plwah32", "encoded_plwah32", "encoded_concise32", "encoded_ewah32", "encoded_vlc7", "select_length_l06", "blocks_s15",
    "decode_rids_chunked", "convert_down_60_15", "convert_up_15_60", "xor_pairs", "nor_kernel_pairs", "mixed_codec_and",
    "in_query", "recheck_rows", "crosstab", "not_bins", "w_long_run", "gain_model", "op_cost", "stream_windows", "stream_sessions",
    "auto_index", "and_pairs_vlc", "tail_blocks", "bins_least_squares", "skipped_literals", "nand_pairs", "w_grid_cell", "stream_sliding", "stream_dedup",
]


@pytest.mark.parametrize("name", CHECKED)
def test_against_sql(spark, db, name):
    got = figures.registered()[name](spark, SF)
    want = db.sql(registry.ORACLES[name])
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    key = lambda r: tuple(str(x) for x in r)
    rows = sorted((tuple(r[c] for c in columns) for r in got.collect()), key=key)
    assert rows == sorted(want.select(*columns).fetchall(), key=key)


def test_gray_order_is_the_order_of_gray_ranks(spark):
    rng = np.random.default_rng(1)
    rows = [tuple(int(x) for x in r) for r in rng.integers(0, 4, (300, 4))]
    df = spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "i int, a1 int, a2 int, a3 int, a4 int")
    one_hot = lambda a: F.array(*[(F.col(a) == v).cast("int") for v in range(4)])
    bits = F.flatten(F.array(*[one_hot(a) for a in ("a1", "a2", "a3", "a4")]))
    keyed = df.withColumn("k", F.concat_ws("", ordering.gray_key(bits).cast("array<string>")))
    by_key = [r["i"] for r in keyed.orderBy("k", "i").collect()]
    by_sort = [r["i"] for r in df.orderBy(*ordering.gray_order(["a1", "a2", "a3", "a4"]), "i").collect()]
    assert by_key == by_sort


def test_row_ids_do_not_depend_on_partitions(spark):
    rows = tables.read_table(spark, SF, "lineitem")
    a, b = (ordering.assign_rid(rows, list(tables.LINEITEM_KEY), n).select("rid", *tables.LINEITEM_KEY) for n in (3, 7))
    assert a.exceptAll(b).count() == 0 and sorted(r["rid"] for r in a.select("rid").collect()) == list(range(a.count()))


def test_chunks_change_no_result(spark):
    long, n = w.long(spark, SF, "z1"), w.rows_of(spark, SF, "z1")
    work = w.pairs(spark)
    results = []
    for chunk in (1_260, 6_300, 624_960):
        index = ix.build_selected(long, CodecParams(lam=0.6, chunk_rows=chunk), n)
        results.append({(r["qid"], r["n_hit"]) for op in ("and", "xor") for r in query.pair_counts(index, work, op).collect()})
    assert results[0] == results[1] == results[2]


def test_selector_facts(spark):
    assert allowance(0, 1) == 0.5 and allowance(1, 3) == 8
    size = w.sizes(spark, SF, "z2", "gray", w.FLEX)
    zero, low = (select_length(size, x) for x in (0.0, 0.2))
    assert zero.exceptAll(low).count() == 0
    longer = [select_length(size, x).agg(F.sum("s")).first()[0] for x in (0.0, 0.4, 0.6, 0.8, 1.0)]
    assert longer == sorted(longer)


def test_sizes_fall_in_the_published_order(spark):
    rows = {r["codec"]: r["ratio"] for r in w.ratios(spark, SF, "z2", "gray", [BASELINES[x] for x in ("wah32", "wah64", "ewah64", "vlc7")], (0.0,)).collect()}
    assert rows["vlc"] < rows["flex_l00"] < rows["wah32"] < rows["wah64"] < rows["ewah64"]


def test_gain():
    assert gain(1.0, 1.0) == 1.0 and gain(0.5, 0.5) == 2.0 and gain(0.5, 0.2) > gain(0.5, 0.4)
    assert time_workload(lambda: None, 3) >= 0


def test_least_squares_error_never_grows(spark):
    cuts, errors = binning.least_squares(tables.read_table(spark, SF, "events"), "value", 25)
    assert len(cuts) == 24 and all(a >= b - 1e-6 for a, b in zip(errors, errors[1:]))
    nulls = spark.createDataFrame([(None,), (1.0,), (2.0,)], "value double")
    assert {r["bin"] for r in binning.bin_equi_width(nulls, "value", 4, "bin").collect()} == {-1, 0, 3}


def test_predicates_lose_no_row(spark):
    base, index = registry._quantity(spark, SF)
    n = base.count()
    for node in (p.Range("qty", 4.0, 11.0), p.Not(p.Range("qty", 4.0, 11.0)), p.Or((p.In("qty", (2.0, 50.0)), p.Not(p.Range("qty", None, 30.0)))), p.Range("qty", 50.0)):
        hits = query.evaluate(index, p.plan(node, registry.QUANTITY), n, w.PARAMS.chunk_rows)
        condition = p.condition(node, registry.QUANTITY)
        assert query.fetch(base, hits, condition).count() == base.where(condition).count()


def test_store_source_and_sql(spark, tmp_path):
    index = w.index(spark, SF, "z1")
    path = str(tmp_path / "index")
    index_store.write_index(index, path, w.PARAMS, w.rows_of(spark, SF, "z1"))
    back, params, n = index_store.read_index(spark, path)
    assert params == w.PARAMS and n == w.rows_of(spark, SF, "z1") and back.count() == index.count()
    want = {r["rid"] for r in w.binned(spark, SF, "z1").where("a2 = 3").collect()}
    from flexseg.sources.datasource import IndexSource

    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(IndexSource)
    got = spark.read.format("flexseg").option("path", path).load().where("attr = 'a2' AND bin = 3")
    assert {r["rid"] for r in got.collect()} == want
    fs.register(spark, index)
    both = spark.sql(
        "SELECT fs_count(fs_and(x.cell, y.cell)) AS n, fs_count(fs_not(x.cell)) AS out, fs_len(x.cell) AS len, size(fs_rids(x.cell)) AS rids FROM flexseg_index x "
        "JOIN flexseg_index y USING (chunk) WHERE x.attr = 'a1' AND x.bin = 0 AND y.attr = 'a2' AND y.bin = 0"
    ).first()
    rows = w.binned(spark, SF, "z1")
    folded = spark.sql("SELECT chunk, fs_or_agg(packed) AS p FROM flexseg_index WHERE attr = 'a1' AND bin IN (1, 4) GROUP BY chunk")
    folded.createOrReplaceTempView("folded")
    bits = spark.sql("SELECT b.at FROM folded, LATERAL fs_bits(p) b").count()
    assert bits == rows.where("a1 IN (1, 4)").count()
    assert spark.sql("SELECT fs_and_agg(packed) AS p FROM flexseg_index WHERE (attr = 'a1' AND bin = 0) OR (attr = 'a2' AND bin = 0)").selectExpr("p").createOrReplaceTempView("anded") is None
    assert spark.sql("SELECT b.at FROM anded, LATERAL fs_bits(p) b").count() == rows.where("a1 = 0 AND a2 = 0").count()
    rows.createOrReplaceTempView("rows_")
    built = spark.sql(f"SELECT fs_build(rid, {rows.count()}L) AS p FROM rows_ WHERE a3 = 2")
    built.createOrReplaceTempView("built")
    assert {r[0] for r in spark.sql("SELECT b.at FROM built, LATERAL fs_bits(p) b").collect()} == {r[0] for r in rows.where("a3 = 2").select("rid").collect()}
    segs = spark.sql("SELECT sum(b.n_segs) AS n FROM built, LATERAL fs_blocks(p) b").first()["n"]
    assert segs == -(-rows.count() // 15)
    assert both["n"] == rows.where("a1 = 0 AND a2 = 0").count()
    assert both["out"] + both["rids"] == both["len"] == rows.count()


def test_stream_append_equals_batch(spark, tmp_path):
    events = tables.read_table(spark, SF, "events").select("event_id", (F.col("user_id") % 5).cast("int").alias("user"), "ts", "event_type", "value")
    source = str(tmp_path / "in")
    events.repartition(3).write.parquet(source)
    scheme, out = Scheme("flex15", "wah", 15, 64, 16), str(tmp_path / "out")
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(source)
    append.append(stream, out, str(tmp_path / "cp"), ["user"], ["event_id"], scheme, w.PARAMS).awaitTermination()
    cells = spark.read.parquet(f"{out}/cells")
    sizes = cells.groupBy("batch_id").agg(F.max("n_rows").alias("n_rows"))
    assert sizes.count() == 3
    whole = append.compacted(cells, sizes, w.PARAMS, scheme)
    counts = {r["bin"]: r["n_set"] for r in query.cardinalities(whole).collect()}
    chosen = append.compacted(cells, sizes, w.PARAMS)
    assert {r["bin"]: r["n_set"] for r in query.cardinalities(chosen).collect()} == counts
    assert counts == {r["user"]: r["count"] for r in events.groupBy("user").count().collect()}
    live = windows.tumbling(spark.readStream.schema(events.schema).parquet(source)).writeStream.format("memory").queryName("live").outputMode("complete").trigger(availableNow=True).start()
    live.awaitTermination()
    batch = windows.tumbling(events).withColumn("start", F.col("start").cast("timestamp"))
    assert spark.table("live").exceptAll(batch).count() == 0


def test_empty_and_missing_vectors(spark):
    long = spark.createDataFrame([("x", 0, 5), ("y", 1, 9)], "attr string, bin int, rid long")
    index = ix.build(long, Scheme("flex15", "wah", 15, 64, 16), 10, w.PARAMS.chunk_rows)
    work = query.workload(spark, [(0, "x", 0, "y", 1), (1, "x", 0, "y", 7)])
    counts = lambda op: [r["n_hit"] for r in query.pair_counts(index, work, op).orderBy("qid").collect()]
    assert counts("and") == [0, 0] and counts("or") == [2, 1] and counts("andnot") == [1, 1]
    assert profile.sampled_sizes(long, w.FLEX, 10, w.PARAMS.chunk_rows, 1).count() == 6
    assert runs.from_positions(np.empty(0, int), 31, 15).items() == [(0, 0, 3)]


def test_late_rows_and_numbers_kept_as_state(spark, tmp_path):
    import datetime as dt

    t = lambda h: dt.datetime(2024, 1, 1) + dt.timedelta(hours=h)
    batches = [[(i, i % 3, t(10 + i % 2)) for i in range(20)], [(100 + i, i % 3, t(1 if i < 4 else 12)) for i in range(20)], [(200, 0, t(20)), (201, 1, t(11))]]
    source = str(tmp_path / "in")
    for k, rows in enumerate(batches):
        spark.createDataFrame(rows, "id long, user int, ts timestamp").coalesce(1).write.mode("append").parquet(f"{source}/{k}")
    schema = spark.read.parquet(f"{source}/0").schema
    paths = sorted(os.listdir(source))
    out, scheme = str(tmp_path / "out"), Scheme("flex15", "wah", 15, 64, 16)
    for k, name in enumerate(paths):
        batch = spark.read.schema(schema).parquet(f"{source}/{name}")
        for _ in range(2):  # a replayed batch leaves the same
            kept = append.on_time(batch, k, out, "ts", "3 HOURS")
            assert kept.count() == [20, 16, 2][k]
            append.batch_cells(kept, k, ["user"], ["id"], scheme, w.PARAMS).drop("batch_id").write.mode("overwrite").parquet(f"{out}/cells/batch_id={k}")
    assert spark.read.parquet(f"{out}/late").count() == 4
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(source)
    numbered = append.numbered(stream, "user").writeStream.format("memory").queryName("numbered").outputMode("append").trigger(availableNow=True).start()
    numbered.awaitTermination()
    for r in spark.table("numbered").groupBy("user").agg(F.collect_set("rid").alias("r"), F.count("*").alias("n")).collect():
        assert sorted(r["r"]) == list(range(r["n"]))
    assert spark.table("numbered").count() == 42


def test_fetch_prunes_chunks_and_batches_shuffle_cells_once(spark):
    long, n = w.long(spark, SF, "z1"), w.rows_of(spark, SF, "z1")
    index = ix.build(long, Scheme("flex15", "wah", 15, 64, 16), n, 1_260)
    few, many = w.pairs(spark).where("qid < 5"), w.pairs(spark)
    for work in (few, many):
        plan = query.pair_costs(index, work)._jdf.queryExecution().executedPlan().toString()
        assert plan.count("SortMergeJoin") == 0 and "BroadcastHashJoin" in plan
    base = w.binned(spark, SF, "z1")
    hits = spark.createDataFrame([(1,), (2,), (5_000,)], "rid long")
    assert sorted(r["rid"] for r in query.fetch(base, hits, chunk_rows=1_260).collect()) == [1, 2, 5_000]
    joined = {r["qid"]: r["n"] for r in query.joined_costs(index, many, "or").groupBy("qid").agg(F.sum("n_hit").alias("n")).collect()}
    batch = {r["qid"]: r["n"] for r in query.pair_costs(index, many, "or").groupBy("qid").agg(F.sum("n_hit").alias("n")).collect()}
    assert joined == batch


def test_other_formats_generator_and_attribute_order(spark, tmp_path):
    rows = tables.read_table(spark, SF, "nation")
    for fmt in ("csv", "json", "orc"):
        rows.write.format(fmt).save(str(tmp_path / fmt))
        assert tables.read_any(spark, str(tmp_path / fmt), fmt, rows.schema).exceptAll(rows).count() == 0
    with pytest.raises(ValueError):
        tables.read_any(spark, str(tmp_path / "csv"), "csv")
    made = tables.synthetic(spark, 10_000, zipf=1.0)
    assert made.count() == 10_000 and made.agg(F.max("a1")).first()[0] <= 24
    assert ordering.attribute_order(w.binned(spark, SF, "r_wide"), ["nation", "linestatus"], "ascending") == ["linestatus", "nation"]
    assert ordering.attribute_order(w.binned(spark, SF, "r_wide"), ["linestatus", "nation"], "descending") == ["nation", "linestatus"]


def test_exact_cuts_equal_interpolated_quantiles(spark):
    rng = np.random.default_rng(4)
    values = np.concatenate((rng.exponential(3, 500), np.repeat(1.5, 300), np.arange(40.0)))
    df = spark.createDataFrame([(float(v),) for v in values] + [(None,)] * 9, "v double")
    want = sorted(set(np.quantile(values, [i / 25 for i in range(1, 25)]).tolist()))
    assert binning.equi_depth_cuts(df, "v", 25, exact=True) == pytest.approx(want)
    assert binning.equi_depth_cuts(df.limit(0), "v", 4, exact=True) == []


def test_gray_words_are_the_gray_key_in_words(spark):
    rng = np.random.default_rng(2)
    rows = [(i, *(int(x) for x in rng.integers(-1, 25, 7))) for i in range(200)]
    attrs = [f"a{k}" for k in range(7)]
    df = spark.createDataFrame(rows, "i int, " + ", ".join(f"{a} int" for a in attrs))
    one_hot = lambda a: F.transform(F.sequence(F.lit(0), F.lit(24)), lambda v: (F.col(a) == v).cast("int"))
    key = F.concat_ws("", ordering.gray_key(F.flatten(F.array(*[one_hot(a) for a in attrs]))).cast("array<string>"))
    words = {f"r{k}": x for k, x in enumerate(ordering.one_hot_words(attrs, 25))}
    keyed = ordering.gray_words(df.select("i", key.alias("key"), *[x.alias(k) for k, x in words.items()]), list(words))
    for r in keyed.collect():
        assert "".join(f"{r[k]:063b}" for k in words)[:175] == r["key"]


def test_a_value_is_worked_out_once_for_all_cuts(spark):
    df = spark.createDataFrame([(None,), (0.5,), (2.0,), (9.0,), (float("nan"),)], "v double")
    for cuts in ([1.0, 2.0, 3.0], [1.0 + x / 100 for x in range(200)]):
        binned = df.select(binning.bin_cuts(F.col("v") * F.lit(1.0), cuts).alias("b"))
        assert [r["b"] for r in binned.collect()] == [0, 0, sum(c <= 2 for c in cuts), len(cuts), len(cuts)]
        assert binned._jdf.queryExecution().optimizedPlan().toString().count("(v#") == 1


def _rows(df):
    return sorted(tuple(r[c] for c in sorted(df.columns)) for r in df.collect())


@pytest.fixture(scope="module")
def spanning(spark):
    """Vectors whose runs go over the ends of chunks of 1,260 rows: gaps, ones and literals, from the first row and to the last."""
    n, rng = 9_001, np.random.default_rng(3)
    sets = {
        ("x", 0): np.arange(1_000, 5_400), ("x", 1): np.array([0, 1_259, 1_260, 8_999]), ("x", 2): np.flatnonzero(rng.random(n) < 0.4),
        ("y", 0): np.arange(n), ("y", 1): np.flatnonzero(np.arange(n) // 700 % 3 == 1), ("y", 2): np.array([3_780]),
        ("y", 3): np.concatenate((np.arange(0, 2_519), np.arange(2_520, 7_561))), ("y", 4): np.flatnonzero(np.arange(n) % 60 < 45),
    }
    rows = [(a, b, int(r)) for (a, b), at in sets.items() for r in at]
    return spark.createDataFrame(rows, "attr string, bin int, rid long"), n


def test_sizes_and_profiles_span_chunks(spark, spanning):
    long, n = spanning
    schemes = [*registry._OFFERED, *(BASELINES[x] for x in registry.SIZED if x not in ("wah32", "wah64", "plwah32", "concise32", "ewah32", "ewah64"))]
    assert _rows(profile.sizes(long, schemes, n, 1_260)) == _rows(profile.sizes(long, schemes, n, w.PARAMS.chunk_rows))
    each = [profile.run_profile(profile.segments(long, 15, c), 15, n, c) for c in (1_260, w.PARAMS.chunk_rows)]
    assert _rows(each[0]) == _rows(each[1])


def test_streams_and_encodings_span_chunks(spark, spanning):
    long, n = spanning
    for codec in ("wah", "plwah", "ewah", "concise", "vlc", "verbatim"):
        scheme = Scheme("x", codec, 30, 64, 16)
        small, large = (ix.build(long, scheme, n, c) for c in (1_260, w.PARAMS.chunk_rows))
        assert _rows(ix.whole(small, n, 1_260)) == _rows(large)
    small, large = (ix.build(long, Scheme("x", "wah", 30, 64, 16), n, c) for c in (1_260, w.PARAMS.chunk_rows))
    for s in (None, 15, 60):
        assert _rows(ix.blocks(small, n, 1_260, s)) == _rows(ix.blocks(large, n, w.PARAMS.chunk_rows, s))


def test_costs_span_chunks(spark, spanning):
    long, n = spanning
    work = query.workload(spark, [(10 * i + j, "x", i, "y", j) for i in range(3) for j in range(6)])
    for scheme in (Scheme("x", "wah", 15, 64, 16), BASELINES["ewah32"]):
        chunk = 2_016 if scheme.s == 32 else 1_260
        got = query.whole_costs(ix.build(long, scheme, n, chunk), work, n, chunk)
        want = query.pair_costs(ix.build(long, scheme, n, w.PARAMS.chunk_rows), work)
        assert _rows(got) == _rows(want.select(got.columns))
        assert got.count() == 15


def test_costs_of_unlike_lengths_span_chunks(spark, spanning):
    """a vector without rows in a chunk is zeros there at its own length, so pairs meet at one length in all chunks."""
    long, n = spanning
    work = query.workload(spark, [(10 * i + j, "x", i, "y", j) for i in range(3) for j in range(5)])
    for turn in range(3):
        s = F.element_at(F.array(F.lit(15), F.lit(30), F.lit(60)), ((F.col("bin") + F.when(F.col("attr") == "x", turn).otherwise(0)) % 3 + 1).cast("int"))
        choice = long.select("attr", "bin").distinct().withColumns({"s": s, "codec": F.lit("wah")})
        small, large = (ix.build_chosen(long, choice, CodecParams(chunk_rows=c), n) for c in (1_260, w.PARAMS.chunk_rows))
        for align in ("down", "up"):
            got, want = query.whole_costs(small, work, n, 1_260, "and", align), query.pair_costs(large, work, "and", align)
            assert _rows(got.drop("skipped_literals")) == _rows(want.select([c for c in got.columns if c != "skipped_literals"]))


@pytest.mark.parametrize("data", ["u4h", "z2", "r_wide"])
def test_gain_of_own_lengths_on_several_chunks_against_sql(spark, monkeypatch, data):
    """500 ANDs of vectors of unlike lengths, many without rows in some chunks (of 1,260 rows, which hold words of 63 bits)."""
    monkeypatch.setattr(w, "PARAMS", CodecParams(chunk_rows=1_260))
    w._kept.clear()
    got, con = w.model_gain(spark, SF, data, "gray", [BASELINES["wah64"]]), duckdb.connect()
    for name in ("lineitem", "orders", "part", "customer"):
        con.sql(f"CREATE VIEW {name} AS SELECT * FROM '{SF}/{name}.parquet'")
    want = con.sql(registry._gain_sql(data, "gray", [BASELINES["wah64"]])).select(*got.columns).fetchall()
    assert sorted(tuple(r) for r in got.collect()) == sorted(want)


def test_every_query_reads_its_tables_anew(spark, tmp_path):
    import shutil

    copy = str(tmp_path / "tables")
    shutil.copytree(SF, copy)
    count = lambda: sum(r["n_set"] for r in figures.registered()["popcount"](spark, copy).collect())
    n = count()
    rows = spark.read.parquet(f"{SF}/lineitem.parquet")
    shutil.rmtree(f"{copy}/lineitem.parquet", ignore_errors=True)
    if os.path.exists(f"{copy}/lineitem.parquet"):
        os.remove(f"{copy}/lineitem.parquet")
    rows.where("l_linenumber = 1").write.parquet(f"{copy}/lineitem.parquet")
    assert count() == 4 * rows.where("l_linenumber = 1").count() < n


def test_stored_rows_are_read_again_and_deleted(spark):
    from flexseg.sources import lineage

    df = lineage.stored(spark.range(100).selectExpr("id", "CAST(id % 7 AS int) AS a"))
    placed = ordering.assign_rid(df, [F.col("a").desc(), "id"], keep=["a"], write=lineage.stored)
    assert placed.columns == ["a", "rid"] and [r["a"] for r in placed.orderBy("rid").collect()] == sorted((i % 7 for i in range(100)), reverse=True)
    folder = df.inputFiles()[0].removeprefix("file://").rsplit("/", 1)[0]
    assert os.path.isdir(folder)
    lineage.dropped(df)
    assert not os.path.isdir(folder)


def test_cells_are_packed_whatever_the_order_of_rows(spark, spanning):
    long, n = spanning
    mixed = long.repartition(3, "rid").sortWithinPartitions(F.col("rid").desc())
    for s in (15, 60):
        assert _rows(profile.run_profile(profile.cells(mixed, n, 1_260), s, n, 1_260)) == _rows(profile.run_profile(profile.segments(long, s, 1_260), s, n, 1_260))
    wide = spark.range(5_000).selectExpr("id AS rid", "CAST(id % 7 AS int) AS a", "CAST(nullif(id % 3, 1) AS int) AS b")
    scheme = Scheme("x", "wah", 15, 64, 16)
    packed = ix.build(profile.cells_of(wide, ["a", "b"], 5_000, 1_260), scheme, 5_000, 1_260)
    assert _rows(packed) == _rows(ix.build(binning.to_long(wide, ["a", "b"]), scheme, 5_000, 1_260))


@pytest.mark.parametrize("order", ["gray", "natural"])
def test_gains_pack_rows_once_and_take_all_codecs_in_one_batch(spark, monkeypatch, order):
    """one packing of the rows and one batch of queries serve all codecs."""
    calls = {"packed": 0, "batches": 0}

    def counted(name, f):
        def run(*args, **kwargs):
            calls[name] += 1
            return f(*args, **kwargs)

        return run

    monkeypatch.setattr(profile, "cells_of", counted("packed", profile.cells_of))
    monkeypatch.setattr(query, "whole_costs", counted("batches", query.whole_costs))
    w._kept.clear()
    rows = w.model_gain(spark, SF, "z1", order, registry._GAINED).collect()
    assert calls == {"packed": 1, "batches": 1} and len(rows) == 1 + len(registry._GAINED)


def test_a_grid_cell_is_joined_in_slices_and_stores_bins_only(spark, monkeypatch):
    """slices of the join give the rows that SQL gives, and no key is stored with them."""
    columns, joins, stored = set(), [], w.stored

    def recorded(*slices):
        columns.update(slices[0].columns)
        joins.append(len(slices))
        return stored(*slices)

    monkeypatch.setattr(tables, "SLICE_ROWS", 1_000, raising=False)
    monkeypatch.setattr(w, "stored", recorded)
    got = figures.registered()["w_grid_cell"](spark, SF)
    con = duckdb.connect()
    for name in ("lineitem", "orders", "part", "customer"):
        con.sql(f"CREATE VIEW {name} AS SELECT * FROM '{SF}/{name}.parquet'")
    assert sorted(r["rid"] for r in got.collect()) == sorted(r[0] for r in con.sql(registry.ORACLES["w_grid_cell"]).fetchall())
    assert max(joins) == 6 and not columns & set(tables.LINEITEM_KEY)


def test_gray_runs_are_the_sort_by_bins(spark):
    """Nulls, negative bins and more bits than a word holds; rows with the same bins are one run."""
    bin_ = lambda k: f"CAST(nullif(id * {1_000_003 + 2 * k} % {(3, 40, 1_000_000_000)[k % 3]}, 1) - 1 AS int) AS a{k}"
    attrs = [f"a{k}" for k in range(6)]
    rows = spark.range(3_000).selectExpr("id % 1500 AS id").selectExpr("id", *map(bin_, range(6)))
    rows = rows.unionByName(rows.where("id < 20"))
    found = ordering.gray_runs(rows, attrs, w.stored, 3)
    assert found.count() == rows.select(attrs).distinct().count() < 3_040 == found.agg(F.sum("n")).first()[0]
    want = [tuple(r) for r in rows.orderBy(*ordering.gray_order(attrs)).select(attrs).collect()]
    got = sorted((r["rid"], *(r[a] for a in attrs)) for r in ordering.each_row(found, attrs).collect())
    assert got == [(i, *r) for i, r in enumerate(want)]
    cells, plain = (profile.cells_of(x, attrs[:2], 3_040, 1_260) for x in (found, ordering.each_row(found, attrs)))
    scheme = Scheme("x", "wah", 15, 64, 16)
    assert _rows(ix.build(cells, scheme, 3_040, 1_260)) == _rows(ix.build(plain, scheme, 3_040, 1_260))
    assert ordering.each_row(ordering.gray_runs(rows.limit(0), attrs, w.stored), attrs).count() == 0


#: Findings F6 to F17 and chunks of which the small tables have several; those of compression_ratio must hold words of 31, 60 and 63 bits.
SPANNING = {
    "auto_index_sorted": 1_260, "bits_per_iteration": 1_260, "blocks_s15": 1_260, "blocks_s30": 1_260, "blocks_s60": 1_260, "cheapest_method": 1_260, "compression_ratio": 39_060,
    "convert_down_30_15": 1_260, "convert_down_60_15": 1_260, "convert_down_60_30": 1_260, "convert_up_15_30": 1_260, "convert_up_15_60": 1_260,
}


@pytest.mark.parametrize("name", SPANNING)
def test_queries_on_several_chunks_against_sql(spark, monkeypatch, name):
    folder = SF if SPANNING[name] < 6_000 else SF.replace("0.001", "0.01")
    if not os.path.isdir(folder):
        pytest.skip("no test tables")
    monkeypatch.setattr(w, "PARAMS", CodecParams(chunk_rows=SPANNING[name]))
    got = figures.registered()[name](spark, folder)
    columns, con = sorted(got.columns), duckdb.connect()
    con.sql(f"CREATE VIEW lineitem AS SELECT * FROM '{folder}/lineitem.parquet'")
    want = con.sql(registry.ORACLES[name]).select(*columns).fetchall()
    key = lambda r: tuple(str(x) for x in r)
    assert sorted((tuple(r[c] for c in columns) for r in got.collect()), key=key) == sorted(want, key=key)


#: Findings F21 to F30.
READING = [*(f"and_pairs_{x}" for x in ("concise32", "ewah32", "ewah64", "plwah32", "verbatim", "vlc28", "vlc7", "wah32")), "andnot_pairs", "auto_index_pairs"]


@pytest.mark.parametrize("name", READING)
def test_pairs_after_other_queries_read_the_table(spark, tmp_path, name):
    """A table replaced between two calls changes the counts."""
    path = str(tmp_path / "lineitem.parquet")
    rows = spark.read.parquet(f"{SF}/lineitem.parquet")
    ask = lambda: sum(r["n_hit"] for r in figures.registered()[name](spark, str(tmp_path)).collect())
    rows.where("l_linenumber < 3").write.parquet(path)
    first = ask()
    rows.where("l_linenumber = 1").write.mode("overwrite").parquet(path)
    assert 0 < ask() < first
