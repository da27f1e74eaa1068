"""A data source `flexseg`: rows of set bits straight from a stored index, with pushed filters.

    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(IndexSource)
    spark.read.format("flexseg").option("path", path).load().where("attr = 'a1' AND bin = 3")
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, In, InputPartition

SCHEMA = "attr string, bin int, chunk bigint, n_rows bigint, n_set bigint, rid bigint"
#: Set bits of an Arrow batch, but for the last cell's.
BATCH = 100_000


class IndexSource(DataSource):
    """Reads the Parquet files of an index by pyarrow; filters on attr and bin are pushed down."""

    @classmethod
    def name(cls) -> str:
        return "flexseg"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return IndexReader(self.options["path"], int(self.options.get("chunk_rows", 624_960)))


class _Group(InputPartition):
    """One row group of one file."""

    def __init__(self, path: str, group: int):
        super().__init__((path, group))


class IndexReader(DataSourceReader):
    def __init__(self, path: str, chunk_rows: int):
        self.path, self.chunk_rows, self.wanted = path, chunk_rows, {}

    def pushFilters(self, filters) -> Iterator:
        for f in filters:
            column = f.attribute[0] if getattr(f, "attribute", None) else None
            if column in ("attr", "bin") and isinstance(f, EqualTo):
                self.wanted[column] = {f.value} & self.wanted.get(column, {f.value})
            elif column in ("attr", "bin") and isinstance(f, In):
                self.wanted[column] = set(f.value) & self.wanted.get(column, set(f.value))
            else:
                yield f

    def partitions(self):
        import pyarrow.dataset as ds

        files = ds.dataset(f"{self.path}/cells", partitioning="hive").get_fragments()
        out = []
        for x in files:
            if "attr" in self.wanted and not any(f"/attr={a}/" in x.path for a in self.wanted["attr"]):
                continue
            # Row groups whose bins lie outside of what is wanted are not read.
            for group in x.split_by_row_group():
                ends = (group.row_groups[0].statistics or {}).get("bin")
                if "bin" not in self.wanted or not ends or any(ends["min"] <= b <= ends["max"] for b in self.wanted["bin"]):
                    out.append(_Group(x.path, group.row_groups[0].id))
        return out

    def read(self, partition):
        """Arrow batches of about BATCH bits, one cell or more in each."""
        import numpy as np
        import pyarrow as pa
        import pyarrow.parquet as pq

        from flexseg.functions import runs
        from flexseg.operators.index import decoded

        path, group = partition.value
        attr = path.rsplit("/attr=", 1)[1].split("/")[0]
        columns: list[list] = [[], [], [], [], []]

        def batch():
            sizes = [len(x) for x in columns[4]]
            fixed = [np.repeat(columns[i], sizes) for i in range(4)]
            types = (pa.int32(), pa.int64(), pa.int64(), pa.int64())
            arrays = [pa.array([attr] * sum(sizes), pa.string()), *(pa.array(x, t) for x, t in zip(fixed, types)), pa.array(np.concatenate(columns[4]), pa.int64())]
            return pa.RecordBatch.from_arrays(arrays, ["attr", "bin", "chunk", "n_rows", "n_set", "rid"])

        held = 0
        for row in pq.ParquetFile(path).read_row_group(group).to_pylist():
            if "bin" in self.wanted and row["bin"] not in self.wanted["bin"]:
                continue
            at = runs.positions(decoded(row)) + row["chunk"] * self.chunk_rows
            for column, value in zip(columns, (row["bin"], row["chunk"], row["n_rows"], row["n_set"], at)):
                column.append(value)
            held += len(at)
            if held >= BATCH:
                yield batch()
                columns, held = [[], [], [], [], []], 0
        if held:
            yield batch()
