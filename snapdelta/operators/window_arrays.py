"""The window method on columns: blocks of both snapshots are matched as sorted key arrays.

Same rules as the row kernel: rows of the two input blocks meet first, then the other side's
aging buffer, then they are parked in their own, whose oldest rows leave once it is full.
Values are compared whole, so no change is missed.  What waits is one Arrow table a side, so
memory is two blocks and two aging buffers, whatever the files hold.  A repeated key fails
where both its rows are held at once; ``auto.diff`` checks whole snapshots beforehand.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from snapdelta.spec import SnapshotError

DELETE, UPDATE, INSERT = 0, 1, 2
#: Column that tells whether a row is reported here, or only read so that its partner finds it.
HOME = "_home"


def key_codes(table: pa.Table, keys: list[str]) -> np.ndarray:
    """64-bit codes of the keys: an integer key itself, else a hash (matches are then verified on the keys)."""
    columns = [table.column(k) for k in keys]
    if any(c.null_count for c in columns):
        raise SnapshotError("null keys: a snapshot's keys must be set")
    if exact_codes(table, keys):
        return np.asarray(columns[0].cast(pa.int64()))
    import pandas as pd

    total = np.zeros(len(table), dtype=np.uint64)
    for c in columns:
        each = pd.util.hash_array(c.to_pandas().to_numpy(), categorize=False)
        total = (total ^ each) * np.uint64(0x9E3779B97F4A7C15)
        total ^= total >> np.uint64(29)
    return total.view(np.int64)


def exact_codes(table: pa.Table, keys: list[str]) -> bool:
    return len(keys) == 1 and pa.types.is_signed_integer(table.schema.field(keys[0]).type)


def meet(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of the values that stand in both arrays; no value stands twice in one."""
    if len(a) < len(b):
        j, i = meet(b, a)
        return i, j
    if not len(b):
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    order = np.argsort(b, kind="stable")
    place = np.minimum(np.searchsorted(b[order], a), len(b) - 1)
    hit = b[order[place]] == a
    return np.flatnonzero(hit), order[place[hit]]


def _repeats(codes: np.ndarray) -> bool:
    ordered = np.sort(codes)
    return bool((ordered[1:] == ordered[:-1]).any())


def same(x, y) -> bool:
    """Equality of plain Python values in which NaN equals NaN."""
    if isinstance(x, float) and isinstance(y, float):
        return x == y or (x != x and y != y)
    if isinstance(x, (list, tuple)) and isinstance(y, (list, tuple)):
        return len(x) == len(y) and all(map(same, x, y))
    if isinstance(x, dict) and isinstance(y, dict):
        return x.keys() == y.keys() and all(same(x[k], y[k]) for k in x)
    return x == y


def unequal(x: pa.ChunkedArray, y: pa.ChunkedArray) -> np.ndarray:
    """Where two columns differ: a null on one side only is a difference, NaN and NaN are none."""
    if pa.types.is_nested(y.type):
        maps = pa.types.is_map(y.type)
        sides = zip(x.to_pylist(), y.to_pylist())
        return np.array([not same(dict(a), dict(b)) if maps and a is not None and b is not None else not same(a, b) for a, b in sides], dtype=bool)
    x = x.cast(y.type) if x.type != y.type else x
    differs = pc.fill_null(pc.not_equal(x, y), False)
    if pa.types.is_floating(y.type):
        differs = pc.and_(differs, pc.fill_null(pc.invert(pc.and_(pc.is_nan(x), pc.is_nan(y))), False))
    return np.asarray(pc.or_(differs, pc.not_equal(pc.is_null(x), pc.is_null(y))))


class _Aging:
    """Rows that wait, oldest first."""

    def __init__(self, capacity: int):
        self.capacity, self.codes, self.table, self.peak = capacity, np.zeros(0, dtype=np.int64), None, 0

    def drop(self, places: np.ndarray) -> None:
        if len(places):
            left = np.ones(len(self.codes), dtype=bool)
            left[places] = False
            self.codes, self.table = self.codes[left], self.table.filter(pa.array(left))

    def park(self, codes: np.ndarray, rows: pa.Table) -> pa.Table | None:
        """The displaced rows, if the buffer runs over."""
        self.table = rows if self.table is None else pa.concat_tables([self.table, rows]).combine_chunks()
        self.codes = np.concatenate([self.codes, codes])
        over = len(self.codes) - max(0, self.capacity)
        self.peak = max(self.peak, min(len(self.codes), max(0, self.capacity)))
        if over <= 0:
            return None
        # Copied, so that the rows which stay do not hold the memory of those which left.
        gone, self.table, self.codes = self.table.slice(0, over), self.table.take(np.arange(over, len(self.codes))), self.codes[over:]
        return gone


class ArrayWindow:
    """Messages (kind, table of the rows) from two streams of tables with keys, values and a HOME flag."""

    def __init__(self, aging_rows: int, keys: list[str], values: list[str]):
        self.keys, self.values = keys, values
        self.waiting = _Aging(aging_rows), _Aging(aging_rows)

    def step(self, old: pa.Table, new: pa.Table) -> Iterator[tuple[int, pa.Table]]:
        tables, codes, rest = (old, new), [], []
        for side, table in enumerate(tables):
            own = key_codes(table, self.keys)
            if _repeats(own) or len(meet(own, self.waiting[side].codes)[0]):
                raise SnapshotError("repeated keys in one snapshot: use diff_multiset, or last_by first")
            codes.append(own)
            rest.append(np.arange(len(own)))
        i, j = meet(codes[0], codes[1])
        yield from self._updates(old, i, new, j)
        rest = [np.delete(rest[0], i), np.delete(rest[1], j)]
        for side, table in enumerate(tables):
            other = self.waiting[1 - side]
            i, j = meet(codes[side][rest[side]], other.codes)
            mine = rest[side][i]
            if side == 0:
                yield from self._updates(old, mine, other.table, j)
            else:
                yield from self._updates(other.table, j, new, mine)
            other.drop(j)
            rest[side] = np.delete(rest[side], i)
        for side, kind in ((0, DELETE), (1, INSERT)):
            if len(rest[side]):
                gone = self.waiting[side].park(codes[side][rest[side]], tables[side].take(rest[side]))
                if gone is not None:
                    yield from self._report(kind, gone)

    def finish(self) -> Iterator[tuple[int, pa.Table]]:
        for side, kind in ((0, DELETE), (1, INSERT)):
            if self.waiting[side].table is not None and len(self.waiting[side].codes):
                yield from self._report(kind, self.waiting[side].table)
            self.waiting[side].table, self.waiting[side].codes = None, np.zeros(0, dtype=np.int64)

    def _report(self, kind: int, rows: pa.Table) -> Iterator[tuple[int, pa.Table]]:
        rows = rows.filter(rows.column(HOME)) if HOME in rows.schema.names else rows
        if len(rows):
            yield kind, rows

    def _updates(self, old: pa.Table, i: np.ndarray, new: pa.Table, j: np.ndarray) -> Iterator[tuple[int, pa.Table]]:
        if not len(i):
            return
        if HOME in new.schema.names:
            home = np.asarray(new.column(HOME))[j]
            i, j = i[home], j[home]
        changed = np.zeros(len(i), dtype=bool)
        if not exact_codes(new, self.keys):
            for k in self.keys:
                if unequal(old.column(k).take(i), new.column(k).take(j)).any():
                    raise SnapshotError("two keys share a 64-bit code: use a join differential for this pair")
        for c in self.values:
            changed |= unequal(old.column(c).take(i), new.column(c).take(j))
        if changed.any():
            yield UPDATE, new.take(j[changed])


def run_window(pairs: Iterator[tuple[pa.Table, pa.Table]], aging_rows: int, keys: list[str], values: list[str]) -> Iterator[tuple[int, pa.Table]]:
    """All messages of a sequence of block pairs; either block may be empty."""
    window = ArrayWindow(aging_rows, keys, values)
    for old, new in pairs:
        yield from window.step(old, new)
    yield from window.finish()
