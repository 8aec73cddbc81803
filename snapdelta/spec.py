"""What a snapshot looks like: key, value and position columns, and the checks on them."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class PositionSpec:
    """Where a row stands in its snapshot: a dense column, or file order plus row number.

    ``column`` names an integer column.  Otherwise the order of the files is the order of
    ``files`` (or of their sorted paths) and rows follow their number inside the file.
    """

    column: str | None = None
    files: tuple[str, ...] = ()


@dataclass(frozen=True)
class SnapshotSpec:
    """Format definition of a source: key fields, compared fields and how to read it."""

    key: tuple[str, ...]
    value: tuple[str, ...] | None = None
    ignore: tuple[str, ...] = ()
    position: PositionSpec | None = None
    format: str = "parquet"
    options: dict = field(default_factory=dict)
    schema: str | None = None

    def values(self, df: DataFrame) -> list[str]:
        if self.value is not None:
            return list(self.value)
        left_out = {*self.key, *self.ignore} | ({self.position.column} if self.position and self.position.column else set())
        return [c for c in df.columns if c not in left_out]

    def to_json(self) -> str:
        return json.dumps(asdict(self), sort_keys=True)

    @staticmethod
    def from_json(text: str) -> "SnapshotSpec":
        raw = json.loads(text)
        place = raw.pop("position")
        raw["key"], raw["ignore"] = tuple(raw["key"]), tuple(raw["ignore"])
        raw["value"] = tuple(raw["value"]) if raw["value"] is not None else None
        return SnapshotSpec(**raw, position=PositionSpec(place["column"], tuple(place["files"])) if place else None)


class SnapshotError(ValueError):
    """A snapshot does not fit its definition, or a method does not fit the snapshot."""


_REFUSED = (T.CalendarIntervalType, T.VariantType, T.DayTimeIntervalType, T.YearMonthIntervalType)


def validate(df: DataFrame, spec: SnapshotSpec, level: str = "schema") -> None:
    """``schema``: the columns exist and their types can be compared; ``full``: keys are non-null and unique.

    ``approx`` is a cheap check before a full one: one pass with a sketch of the distinct keys,
    which finds gross repetition (more than one row in twenty) and null keys, without an exchange of rows.
    """
    kinds = {f.name: f.dataType for f in df.schema}
    missing = [c for c in (*spec.key, *spec.values(df)) if c not in kinds]
    if missing:
        raise SnapshotError(f"columns not in the snapshot: {missing}")
    bad = [c for c in (*spec.key, *spec.values(df)) if isinstance(kinds[c], _REFUSED)]
    bad += [c for c in spec.key if isinstance(kinds[c], (T.MapType, T.ArrayType, T.StructType))]
    if bad:
        raise SnapshotError(f"types that cannot be compared: {bad}")
    if level in ("approx", "full"):
        nulls = F.sum(F.greatest(*[F.col(c).isNull().cast("int") for c in spec.key], F.lit(0)))
        if (n := df.agg(nulls.alias("n")).first().n) and n > 0:
            raise SnapshotError(f"{n} rows with a null key")
    if level == "approx":
        found = df.agg(F.count("*").alias("n"), F.approx_count_distinct(F.xxhash64(*spec.key), 0.01).alias("d")).first()
        if found.d < 0.95 * found.n:
            raise SnapshotError(f"about {found.d} distinct keys in {found.n} rows")
    if level == "full":
        if df.groupBy(*spec.key).count().where("count > 1").limit(1).count():
            raise SnapshotError("repeated keys: use diff_multiset, or last_by")


def same_schema(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec, mode: str = "strict") -> SnapshotSpec:
    """Fail on drift between two snapshots; ``common`` compares the shared columns instead."""
    a, b = ({f.name: f.dataType for f in d.schema} for d in (prev, cur))
    wide = lambda t: T.LongType() if isinstance(t, (T.ByteType, T.ShortType, T.IntegerType)) else T.DoubleType() if isinstance(t, T.FloatType) else t
    shared = [c for c in spec.values(cur) if c in a]
    drift = [c for c in set(spec.values(prev)) ^ set(spec.values(cur))] + [c for c in (*spec.key, *shared) if wide(a.get(c)) != wide(b.get(c))]
    if drift and mode != "common":
        raise SnapshotError(f"schemas differ in {sorted(set(drift))}")
    if drift:
        return SnapshotSpec(spec.key, tuple(c for c in shared if wide(a[c]) == wide(b[c])), spec.ignore, spec.position, spec.format, spec.options, spec.schema)
    return spec


def last_by(df: DataFrame, spec: SnapshotSpec, column: str) -> DataFrame:
    """One row per key: the one with the largest ``column``."""
    rest = [c for c in df.columns if c not in spec.key]
    best = df.groupBy(*spec.key).agg(F.max_by(F.struct(*rest), F.col(column)).alias("_r"))
    return best.select(*spec.key, *[F.col(f"_r.{c}").alias(c) for c in rest]).select(*df.columns)
