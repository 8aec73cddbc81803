"""One-pass differential of two snapshots whose rows stay near their old places.

The kernel reads both snapshots in step.  Rows of the two input blocks are matched with each
other, then with the other side's aging buffer; what is left is parked in its own aging
buffer, whose oldest rows, once displaced, are reported as deletes or inserts.

``WindowKernel`` is the row-by-row form, for streams and as the reference of the tests;
``window_arrays`` has the same on columns.  ``diff_window`` runs it for each segment of the
position axis; one segment is the sequential algorithm.  A halo lets rows near a border meet
their partners.  Too small buffers, or rows that moved farther than the halo, give redundant
delete and insert pairs, which ``filter_redundant_pairs`` removes.
"""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from snapdelta.functions.digest import types_of
from snapdelta.operators import classify as c
from snapdelta.operators.window_arrays import HOME, ArrayWindow, same
from snapdelta.sources.paired import to_log
from snapdelta.spec import SnapshotError, SnapshotSpec, same_schema

DELETE, UPDATE, INSERT = 0, 1, 2


class AgingBuffer:
    """Hash table with a queue: a match frees a slot, a push beyond capacity displaces the oldest row."""

    def __init__(self, capacity: int):
        self.capacity, self.rows, self.peak = capacity, OrderedDict(), 0

    def take(self, key):
        return self.rows.pop(key, None)

    def push(self, key, row):
        """Park a row; the displaced (key, row), if any, is returned."""
        if self.capacity <= 0:
            return key, row
        if key in self.rows:
            raise SnapshotError(f"key {key} is repeated in one snapshot")
        self.rows[key] = row
        if len(self.rows) > self.capacity:
            return self.rows.popitem(last=False)
        self.peak = max(self.peak, len(self.rows))
        return None


def _digests_differ(old: tuple, new: tuple) -> bool:
    return old[0] != new[0]


class WindowKernel:
    """Messages (kind, key, row) from two streams of blocks; a row is (digest, reference)."""

    def __init__(self, aging_rows: int, differs=_digests_differ):
        self.old, self.new, self.differs = AgingBuffer(aging_rows), AgingBuffer(aging_rows), differs

    def step(self, old_block: list, new_block: list) -> Iterator[tuple]:
        fresh = dict(new_block)
        if len(fresh) < len(new_block) or len(dict(old_block)) < len(old_block):
            raise SnapshotError("repeated keys in one snapshot: use diff_multiset, or last_by first")
        left = []
        for key, row in old_block:
            other = fresh.pop(key, None)
            if other is None:
                other = self.new.take(key)
            if other is None:
                left.append((key, row))
            elif self.differs(row, other):
                yield UPDATE, key, other
        kept = []
        for key, row in fresh.items():
            other = self.old.take(key)
            if other is None:
                kept.append((key, row))
            elif self.differs(other, row):
                yield UPDATE, key, row
        for rows, buffer, kind in ((left, self.old, DELETE), (kept, self.new, INSERT)):
            for key, row in rows:
                gone = buffer.push(key, row)
                if gone is not None:
                    yield kind, *gone

    def finish(self) -> Iterator[tuple]:
        for buffer, kind in ((self.old, DELETE), (self.new, INSERT)):
            for key, row in buffer.rows.items():
                yield kind, key, row
            buffer.rows.clear()


def run_kernel(old: Iterable[tuple], new: Iterable[tuple], block_rows: int, aging_rows: int) -> Iterator[tuple]:
    """Drain both streams, also when one is much longer than the other."""
    kernel, a, b = WindowKernel(aging_rows), iter(old), iter(new)
    while True:
        x = [row for _, row in zip(range(block_rows), a)]
        y = [row for _, row in zip(range(block_rows), b)]
        if not x and not y:
            break
        yield from kernel.step(x, y)
    yield from kernel.finish()


#: Rows of one segment when the number of segments is not given.
SEGMENT_ROWS = 4_000_000


def _segment_batches(aging_rows: int, keys: list[str], values: list[str], schema: pa.Schema):
    """Rows (_seg, _side, _home, key.., values..) come sorted by segment and position; what a batch holds of a segment is one block."""

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, pa.Table]]:
        for batch in batches:
            if not batch.num_rows:
                continue
            segment = np.asarray(batch.column("_seg"))
            edges = [0, *(np.flatnonzero(segment[1:] != segment[:-1]) + 1).tolist(), len(segment)]
            for a, b in zip(edges, edges[1:]):
                yield int(segment[a]), pa.Table.from_batches([batch.slice(a, b - a)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        window, current = None, None
        for segment, table in blocks(batches):
            if segment != current:
                if window is not None:
                    yield from to_log(window.finish(), keys, values, schema)
                window, current = ArrayWindow(aging_rows, keys, values), segment
            side = np.asarray(table.column("_side"))
            table = table.rename_columns([HOME if c == "_home" else c for c in table.schema.names])
            yield from to_log(window.step(table.filter(pa.array(side == 1)), table.filter(pa.array(side == 2))), keys, values, schema)
        if window is not None:
            yield from to_log(window.finish(), keys, values, schema)

    return run


def _row_batches(block_rows: int, aging_rows: int, keys: list[str], values: list[str], schema: pa.Schema):
    """As above with input blocks of a given size, row by row: rows (_seg, _side, _pos, _home, key.., values..)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernel, segment, edge = None, None, None
        old, new, out = [], [], []

        def emit() -> pa.RecordBatch:
            batch = pa.RecordBatch.from_arrays([pa.array(col, type=f.type) for col, f in zip(zip(*out), schema)], schema=schema)
            out.clear()
            return batch

        def collect(found: Iterator[tuple]) -> None:
            for kind, key, (home, row) in found:
                if home:
                    out.append((("delete", "update", "insert")[kind], kind, *key, *(row if kind != DELETE else [None] * len(values))))

        for batch in batches:
            for seg, side, pos, home, *rest in zip(*(batch.column(n).to_pylist() for n in ("_seg", "_side", "_pos", "_home", *keys, *values))):
                if seg != segment:
                    if kernel is not None:
                        collect(kernel.step(old, new))
                        collect(kernel.finish())
                        old, new = [], []
                    kernel, segment, edge = WindowKernel(aging_rows, lambda a, b: not same(a[1], b[1])), seg, pos - pos % block_rows + block_rows
                if pos >= edge:
                    collect(kernel.step(old, new))
                    old, new, edge = [], [], pos - pos % block_rows + block_rows
                (old if side == 1 else new).append((tuple(rest[: len(keys)]), (home, rest[len(keys) :])))
            if len(out) > 20_000:
                yield emit()
        if kernel is not None:
            collect(kernel.step(old, new))
            collect(kernel.finish())
        if out:
            yield emit()

    return run


def diff_window(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec, pos: str = "pos", aging_rows: int = 55_000, segments: int | None = None, halo_rows: int | None = None, block_rows: int | None = None) -> DataFrame:
    """Window differential of two frames with dense positions in ``pos``, behind any of Spark's readers.

    A segment is a range of positions of both sides; its rows are sorted by position inside the
    task that runs its window, and memory is two blocks and two aging buffers.  Rows within
    ``halo_rows`` (the aging capacity, if not given) of a border go to both segments and are
    reported by their own.  Values of both sides travel and are compared whole, so no change is
    missed; ``read_paired`` does the same without the exchange.  Input blocks are what an Arrow
    batch holds, or ``block_rows`` places, which runs the row-by-row kernel (for experiments).
    """
    if pos not in prev.columns or pos not in cur.columns:
        raise SnapshotError(f"window methods need the position column {pos}")
    spec = same_schema(prev, cur, SnapshotSpec(spec.key, spec.value, (*spec.ignore, pos)))
    values = [v for v in spec.values(cur) if v != pos]
    top = prev.agg(F.max(pos).alias("a")).first().a, cur.agg(F.max(pos).alias("a")).first().a
    rows = max([t for t in top if t is not None], default=0) + 1
    segments = segments or max(prev.sparkSession.sparkContext.defaultParallelism, -(-rows // SEGMENT_ROWS))
    size = max(1, -(-rows // segments))
    halo = (aging_rows if halo_rows is None else halo_rows) if segments > 1 else 0
    at = lambda shift: F.floor((F.col(pos) + F.lit(shift)) / F.lit(size)).cast("long")
    kinds = {f.name: f.dataType for f in cur.schema}
    columns = [*spec.key, *values]

    def side(df: DataFrame, number: int) -> DataFrame:
        named = df.select(F.col(pos).cast("long").alias(pos), *[F.col(f"`{c}`").cast(kinds[c]).alias(f"_c{i}") for i, c in enumerate(columns)])
        # A row has one copy for every segment that its halo touches.
        copies = F.explode(F.sequence(F.greatest(at(-halo), F.lit(0)), F.least(at(halo), F.lit(segments - 1)))) if halo else at(0)
        spread = named.withColumn("_seg", copies)
        return spread.select("_seg", F.lit(number).alias("_side"), F.col(pos).alias("_pos"), (F.col("_seg") == at(0)).alias("_home"), *[f"_c{i}" for i in range(len(columns))])

    dealt = side(prev, 1).unionByName(side(cur, 2)).repartition(max(1, segments), "_seg").sortWithinPartitions("_seg", "_pos", "_side")
    out = T.StructType([T.StructField("op", T.StringType()), T.StructField("seq", T.IntegerType()), *[T.StructField(f"_c{i}", kinds[c]) for i, c in enumerate(columns)]])
    from pyspark.sql.pandas.types import to_arrow_schema

    names = [f"_c{i}" for i in range(len(columns))]
    shape = names[: len(spec.key)], names[len(spec.key) :], to_arrow_schema(out)
    found = dealt.mapInArrow(_row_batches(block_rows, aging_rows, *shape) if block_rows else _segment_batches(aging_rows, *shape), out)
    return found.select("op", "seq", *[F.col(f"_c{i}").alias(c) for i, c in enumerate(columns)])


def diff_band(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec, pos: str = "pos", block_rows: int = 110, horizon_blocks: int = 10) -> DataFrame:
    """Declarative window: rows match if they share a key and stand at most ``horizon_blocks`` blocks apart.

    Position segments of twice the horizon are joined by (segment, key), once: the old side is
    copied to the neighbouring segments, so a row is shipped three times at most, and a small
    aggregate over the copies of an old row tells whether any of them met its partner.
    """
    values = [v for v in spec.values(cur) if v != pos]
    kinds = types_of(cur, values)
    width = max(1, 2 * horizon_blocks)
    block = F.floor(F.col(pos) / F.lit(block_rows)).cast("long")
    segment = lambda b: F.floor(b / F.lit(width)).cast("long")
    a = c.side(prev.withColumn("_b", block), spec, "_o_", [*values, "_b"])
    b = c.side(cur.withColumn("_b", block), spec, "_n_", [*values, "_b"]).withColumn("_seg", segment(F.col("_n__b")))
    low, home, high = (segment(F.col("_o__b") + F.lit(k)) for k in (-horizon_blocks, 0, horizon_blocks))
    spread = a.withColumn("_home", home).withColumn("_seg", F.explode(F.array_distinct(F.array(home, low, high))))
    keys = [f"_k{i}" for i in range(len(spec.key))]
    near = F.coalesce(F.abs(F.col("_o__b") - F.col("_n__b")) <= horizon_blocks, F.lit(False))
    met = spread.join(b, ["_seg", *keys], "full_outer").withColumn("_near", near)
    new = [F.col(f"`_n_{v}`").alias(v) for v in values]
    # New rows stand in one segment, so each is decided where it is; a partner out of reach leaves an insert here and a delete below.
    come = F.col("_n_here").isNotNull()
    op = F.when(come & ~F.col("_near"), F.lit(c.INSERT)).when(come & c.differs(values, kinds), F.lit(c.UPDATE))
    # Of an old row's copies one at most meets its partner in reach; where none does, the key is a delete.
    gone = met.where(F.col("_o_here").isNotNull()).groupBy(*keys).agg(F.max("_near").alias("_met")).where(~F.col("_met")).select(F.lit(c.DELETE).alias("op"), *keys)
    found = met.withColumn("op", op).where(F.col("op").isNotNull()).select("op", *keys, *new)
    out = found.unionByName(gone, allowMissingColumns=True)
    return out.select("op", c.seq_column().alias("seq"), *c.key_names(spec), *values)
