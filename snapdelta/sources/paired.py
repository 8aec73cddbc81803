"""Two Parquet snapshots read in step: the window method without a shuffle.

The rows of a snapshot are numbered through its files in order.  A range of numbers is one
task: it reads that range of both snapshots, opening only the files and row groups that
hold it, and runs the window on their blocks.  Rows within ``halo_rows`` beyond the range
are read as well, so that a row near a border meets its partner; each message is reported by
the task whose range holds its row, so a halo as wide as the largest displacement leaves no
redundant pair at the borders.

``read_paired`` plans the ranges on the driver and gives a DataFrame; the data source
``paired_snapshots`` offers the same through ``spark.read.format``.  Paths are opened with
pyarrow's file systems (local, hdfs, viewfs, s3, gs); for stores that only Spark can open,
``diff_window`` does the same behind Spark's own readers, at the price of a shuffle.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from snapdelta.operators.window_arrays import DELETE, HOME, run_window
from snapdelta.spec import SnapshotError, SnapshotSpec

BATCH_ROWS = 16_384
#: Rows of one range when the number of ranges is not given.
RANGE_ROWS = 4_000_000
#: Footers that the driver reads itself; with more files Spark counts the rows.
FOOTERS = 64
OPS = ("delete", "update", "insert")


@dataclass(frozen=True)
class StoredSnapshot:
    """Files of a snapshot in their order, and the number of the first row of each; the last entry is the total."""

    files: tuple[str, ...]
    starts: tuple[int, ...]

    @property
    def rows(self) -> int:
        return self.starts[-1]

    def batches(self, low: int, high: int, columns: list[str]) -> Iterator[tuple[int, pa.Table]]:
        """(number of the first row, rows) of [low, high), block by block; reading stops at ``high``."""
        for file, start, stop in zip(self.files, self.starts, self.starts[1:]):
            if start < high and stop > low:
                yield from _file_batches(file, start, low, high, columns)


def _open(file: str):
    import pyarrow.parquet as pq
    from pyarrow import fs

    if "://" in file or file.startswith("file:"):
        system, path = fs.FileSystem.from_uri(file)
        return pq.ParquetFile(path, filesystem=system)
    return pq.ParquetFile(file)


def _file_batches(file: str, start: int, low: int, high: int, columns: list[str]) -> Iterator[tuple[int, pa.Table]]:
    parquet = _open(file)
    groups, first = [], None
    for g in range(parquet.metadata.num_row_groups):
        size = parquet.metadata.row_group(g).num_rows
        if start < high and start + size > low:
            groups.append(g)
            first = start if first is None else first
        start += size
    if not groups:
        return
    at = first
    for batch in parquet.iter_batches(row_groups=groups, columns=columns, batch_size=BATCH_ROWS):
        a, b = max(0, low - at), min(batch.num_rows, high - at)
        if b > a:
            yield at + a, pa.Table.from_batches([batch.slice(a, b - a)]).select(columns)
        at += batch.num_rows
        if at >= high:
            return


def stored_snapshot(spark: SparkSession | None, files: list[str]) -> StoredSnapshot:
    """Row numbers from the footers: read here while the files are few, counted by Spark beyond."""
    if spark is None or len(files) <= FOOTERS:
        sizes = [_open(f).metadata.num_rows for f in files]
    else:
        counted = spark.read.parquet(*files).groupBy(F.col("_metadata.file_path").alias("f")).count()
        found = {r[0]: r[1] for r in counted.collect()}
        sizes = [found.get(f, 0) for f in files]
    return StoredSnapshot(tuple(files), tuple(np.concatenate([[0], np.cumsum(sizes)]).astype(int).tolist()))


@dataclass(frozen=True)
class PairedPlan:
    """What every task needs to know."""

    old: StoredSnapshot
    new: StoredSnapshot
    keys: tuple[str, ...]
    values: tuple[str, ...]
    aging_rows: int
    halo_rows: int
    segments: int

    def ranges(self) -> list[tuple[int, int]]:
        total = max(self.old.rows, self.new.rows)
        size = max(1, -(-total // self.segments))
        return [(low, low + size) for low in range(0, max(total, 1), size)]

    def messages(self, low: int, high: int) -> Iterator[tuple[int, pa.Table]]:
        """(kind, rows) of the range [low, high)."""
        columns = [*self.keys, *self.values]
        halo = self.halo_rows if self.segments > 1 else 0
        sides = [s.batches(max(0, low - halo), high + halo, columns) for s in (self.old, self.new)]

        def tagged(side: Iterator) -> Iterator[pa.Table]:
            for first, table in side:
                place = np.arange(first, first + len(table))
                yield table.append_column(HOME, pa.array((place >= low) & (place < high)))

        yield from run_window(_in_step(*(_even(tagged(side)) for side in sides)), self.aging_rows, list(self.keys), list(self.values))


def _even(side: Iterator[pa.Table], rows: int = BATCH_ROWS) -> Iterator[pa.Table]:
    """Blocks of equal size whatever the row groups are, so that both sides advance by the same positions."""
    held, size = [], 0
    for table in side:
        held.append(table)
        size += len(table)
        while size >= rows:
            whole = pa.concat_tables(held)
            yield whole.slice(0, rows)
            held, size = [whole.slice(rows)], size - rows
    if size:
        yield pa.concat_tables(held)


def _in_step(old: Iterator[pa.Table], new: Iterator[pa.Table]) -> Iterator[tuple[pa.Table, pa.Table]]:
    """Blocks of both sides in pairs; the longer side goes on alone."""
    a, b = next(old, None), next(new, None)
    while a is not None or b is not None:
        yield (a if a is not None else b.slice(0, 0)), (b if b is not None else a.slice(0, 0))
        a, b = next(old, None), next(new, None)


def to_log(found: Iterator[tuple[int, pa.Table]], keys: list[str], values: list[str], schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    """Change-log rows (op, seq, key, values) in the declared types."""
    for kind, rows in found:
        n = len(rows)
        head = [pa.array([OPS[kind]] * n, type=pa.string()), pa.array(np.full(n, kind, dtype=np.int32))]
        body = [rows.column(c).combine_chunks() if c in keys or kind != DELETE else pa.nulls(n) for c in (*keys, *values)]
        arrays = [_flat(x).cast(f.type) for x, f in zip([*head, *body], schema)]
        yield pa.RecordBatch.from_arrays(arrays, schema=schema)


def _flat(column) -> pa.Array:
    return pa.concat_arrays(column.chunks) if isinstance(column, pa.ChunkedArray) else column


def _files_of(spark: SparkSession, path: str | list[str], spec: SnapshotSpec) -> list[str]:
    """Files in the declared order, or in the order of their paths."""
    files = sorted(spark.read.parquet(*([path] if isinstance(path, str) else path)).inputFiles())
    order = spec.position.files if spec.position else ()
    if order and sorted(order) != files:
        raise SnapshotError("the position order does not name every file")
    return list(order) or files


def log_schema(frame: DataFrame, spec: SnapshotSpec) -> T.StructType:
    kinds = {f.name: f.dataType for f in frame.schema}
    return T.StructType([T.StructField("op", T.StringType()), T.StructField("seq", T.IntegerType()), *[T.StructField(c, kinds[c]) for c in (*spec.key, *spec.values(frame))]])


def read_paired(spark: SparkSession, old: str | list[str], new: str | list[str], spec: SnapshotSpec, aging_rows: int = 55_000, halo_rows: int | None = None, segments: int | None = None) -> DataFrame:
    """Change log of two stored snapshots (paths or file lists), read in step without a shuffle.

    ``halo_rows`` defaults to the aging capacity; ``segments`` to ranges of RANGE_ROWS rows, or one
    for each core as long as a range is four halos wide.  Any key columns; repeated or null keys fail.
    """
    from pyspark.sql.pandas.types import to_arrow_schema

    frame = spark.read.parquet(*([new] if isinstance(new, str) else new))
    schema = log_schema(frame, spec)
    sides = [stored_snapshot(spark, _files_of(spark, p, spec)) for p in (old, new)]
    total = max(s.rows for s in sides)
    halo = aging_rows if halo_rows is None else halo_rows
    worth = min(spark.sparkContext.defaultParallelism, total // max(1, 4 * halo))
    segments = segments or max(1, worth, -(-total // RANGE_ROWS))
    plan = PairedPlan(*sides, tuple(spec.key), tuple(spec.values(frame)), aging_rows, halo, segments)
    ranges, arrow = plan.ranges(), to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in batch.column(0).to_pylist():
                yield from to_log(plan.messages(*ranges[k]), list(plan.keys), list(plan.values), arrow)

    return spark.range(0, len(ranges), 1, len(ranges)).mapInArrow(run, schema)


class _Range(InputPartition):
    def __init__(self, number: int, low: int, high: int):
        self.value, self.low, self.high = number, low, high


class PairedReader(DataSourceReader):
    def __init__(self, schema: T.StructType, options: dict):
        listed = lambda name: json.loads(options[name]) if options[name].startswith("[") else [options[name]]
        sides = [stored_snapshot(None, listed(name)) for name in ("old", "new")]
        keys, values = (tuple(x for x in options.get(name, "").split(",") if x) for name in ("key", "values"))
        aging = int(options.get("aging_rows", 55_000))
        self.schema = schema
        self.plan = PairedPlan(*sides, keys, values, aging, int(options.get("halo_rows", aging)), int(options.get("segments", 1)))

    def partitions(self) -> list[InputPartition]:
        return [_Range(i, low, high) for i, (low, high) in enumerate(self.plan.ranges())]

    def read(self, partition: _Range) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        found = self.plan.messages(partition.low, partition.high)
        yield from to_log(found, list(self.plan.keys), list(self.plan.values), to_arrow_schema(self.schema))


class PairedSnapshots(DataSource):
    """``spark.read.format("paired_snapshots").schema(...).options(old=, new=, key=, values=)``.

    ``old`` and ``new`` name a file or a JSON list of files; ``key`` and ``values`` are comma-separated columns.
    """

    @classmethod
    def name(cls) -> str:
        return "paired_snapshots"

    def reader(self, schema) -> PairedReader:
        return PairedReader(schema, dict(self.options))
