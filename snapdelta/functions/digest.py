"""Null-safe digests of column lists, in whole-stage code where Spark's hashes allow it."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

ALGORITHMS = ("xxhash", "murmur", "crc", "md5", "sha2", "lossless")


_NARROW = (T.ByteType, T.ShortType, T.IntegerType)
_FRACTIONS = (T.FloatType, T.DoubleType)


def _moves(kind: T.DataType) -> bool:
    """Whether the canonical form of a type is another one."""
    if isinstance(kind, T.ArrayType):
        return _moves(kind.elementType)
    if isinstance(kind, T.StructType):
        return any(_moves(f.dataType) for f in kind.fields)
    return isinstance(kind, (*_NARROW, *_FRACTIONS, T.MapType))


def canonical(column: Column, kind: T.DataType) -> Column:
    """One form for equal values, at any depth: wide integers and doubles, one zero and one NaN, maps as sorted entries."""
    if isinstance(kind, _NARROW):
        return column.cast("long")
    if isinstance(kind, _FRACTIONS):
        wide = column.cast("double")
        return F.when(F.isnan(wide), F.lit(float("nan"))).when(wide == 0.0, F.lit(0.0)).otherwise(wide)
    if isinstance(kind, T.MapType):
        # Spark neither hashes nor compares maps; sorted entries also make two orders of one map equal.
        entry = lambda e: F.struct(canonical(e["key"], kind.keyType).alias("key"), canonical(e["value"], kind.valueType).alias("value"))
        return F.array_sort(F.transform(F.map_entries(column), entry))
    if isinstance(kind, T.ArrayType) and _moves(kind):
        return F.transform(column, lambda x: canonical(x, kind.elementType))
    if isinstance(kind, T.StructType) and _moves(kind):
        return F.when(column.isNotNull(), F.struct(*[canonical(column[f.name], f.dataType).alias(f.name) for f in kind.fields]))
    return column


def canonical_type(kind: T.DataType) -> T.DataType:
    """The type of the canonical form."""
    if isinstance(kind, _NARROW):
        return T.LongType()
    if isinstance(kind, _FRACTIONS):
        return T.DoubleType()
    if isinstance(kind, T.MapType):
        entry = T.StructType([T.StructField("key", canonical_type(kind.keyType)), T.StructField("value", canonical_type(kind.valueType))])
        return T.ArrayType(entry)
    if isinstance(kind, T.ArrayType):
        return T.ArrayType(canonical_type(kind.elementType))
    if isinstance(kind, T.StructType):
        return T.StructType([T.StructField(f.name, canonical_type(f.dataType)) for f in kind.fields])
    return kind


def hashable(column: Column, kind: T.DataType) -> Column:
    """A canonical value with its nulls and sizes spelled out, since Spark's hashes skip nulls and chain elements without ends."""
    if isinstance(kind, T.ArrayType):
        nulls = F.transform(column, lambda x: x.isNull())
        if isinstance(kind.elementType, (T.ArrayType, T.StructType)):
            return F.struct(F.size(column), nulls, F.transform(column, lambda x: hashable(x, kind.elementType)))
        return F.struct(F.size(column), nulls, column)
    if isinstance(kind, T.StructType):
        return F.struct(*[x for f in kind.fields for x in (column[f.name].isNull(), hashable(column[f.name], f.dataType))])
    return column


def _null_map(columns: list[Column]) -> Column:
    """Which values are null: Spark's hashes skip nulls, so (null, 1) and (1, null) would collide for certain."""
    return F.concat(*[F.when(c.isNull(), F.lit("1")).otherwise(F.lit("0")) for c in columns]) if columns else F.lit("")


def portable_text(column: Column, kind: T.DataType, cents: bool = False) -> Column:
    """Text of a value that other engines can build: exact numbers, times in microseconds, lengths before strings.

    Fractions are written in hexadecimal, bit for bit.  ``cents`` rounds them to two places for
    oracles that have no such form; values that a long cannot hold stay exact.
    """
    if isinstance(kind, _FRACTIONS):
        wide = canonical(column, kind)
        exact = F.format_string("%a", wide)
        text = F.coalesce(F.when(F.abs(wide) < 9e15, F.round(wide * 100).try_cast("long")).cast("string"), exact) if cents else exact
    elif isinstance(kind, T.DecimalType):
        text = F.coalesce(F.round(column * 100).try_cast("long").cast("string"), column.cast("string")) if cents else column.cast("string")
    elif isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        text = F.unix_micros(column.cast("timestamp")).cast("string")
    elif isinstance(kind, T.BinaryType):
        text = F.hex(column)
    elif isinstance(kind, (T.ArrayType, T.StructType, T.MapType)):
        text = F.to_json(F.struct(canonical(column, kind).alias("v")), {"ignoreNullFields": "false"})
    else:
        text = column.cast("string")
    return F.when(column.isNull(), F.lit("-")).otherwise(F.concat(F.length(text).cast("string"), F.lit(":"), text))


def digest(columns: dict[str, T.DataType], bits: int = 64, algo: str = "xxhash", prefix: str = "", cents: bool = False) -> Column:
    """``bits`` wide image of some columns (name -> type) as a long; ``lossless`` gives a struct of the values.

    Equal values have equal images; different ones share theirs with probability 2^-bits, nulls
    and nested values included.  ``cents``: see :func:`portable_text`.
    """
    if algo not in ALGORITHMS:
        raise ValueError(f"algorithm {algo}")
    plain = {c: F.col(f"{prefix}`{c}`") for c in columns}
    if algo == "lossless":
        return F.struct(*[canonical(c, columns[n]).alias(n) for n, c in plain.items()])
    forms = [hashable(canonical(c, columns[n]), canonical_type(columns[n])) for n, c in plain.items()]
    nulls = _null_map(list(plain.values()))
    if algo == "xxhash":
        value, width = F.xxhash64(nulls, *forms), 64
    elif algo == "murmur":
        value, width = F.hash(nulls, *forms).cast("long").bitwiseAND(F.lit(0xFFFFFFFF)), 32
    else:
        text = F.concat(F.lit(""), *[portable_text(c, columns[n], cents) for n, c in plain.items()])
        if algo == "crc":
            value, width = F.crc32(text.cast("binary")), 32
        else:
            hexed = F.md5(text) if algo == "md5" else F.sha2(text, 256)
            value, width = F.conv(F.substring(hexed, 1, 15), 16, 10).cast("long"), 60
    if not 1 <= bits <= 64:
        raise ValueError("bits must be 1 to 64")
    if bits >= width:
        return value
    return F.shiftrightunsigned(value, width - bits)


def types_of(df, columns: list[str]) -> dict[str, T.DataType]:
    kinds = {f.name: f.dataType for f in df.schema}
    return {c: kinds[c] for c in columns}
