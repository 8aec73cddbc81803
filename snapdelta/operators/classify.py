"""Shared pieces of all differentials: the three-way classification and the change-log schema.

A change log has the columns op (delete, update, insert), seq (0, 1, 2: the order in which
a warehouse applies them), the key and the new values, null for deletes.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from snapdelta.functions.digest import canonical, digest, types_of
from snapdelta.spec import SnapshotSpec

DELETE, UPDATE, INSERT = "delete", "update", "insert"
SEQ = {DELETE: 0, UPDATE: 1, INSERT: 2}


def op_column(in_old: Column, in_new: Column, differs: Column) -> Column:
    """Presence is told by flags, not by null values: a row may well hold nothing but nulls."""
    return F.when(in_old.isNull(), F.lit(INSERT)).when(in_new.isNull(), F.lit(DELETE)).when(differs, F.lit(UPDATE))


def seq_column() -> Column:
    return F.when(F.col("op") == DELETE, F.lit(0)).when(F.col("op") == UPDATE, F.lit(1)).otherwise(F.lit(2))


def differs(values: list[str], kinds: dict, old: str = "_o_", new: str = "_n_") -> Column:
    tests = [~canonical(F.col(f"`{old}{c}`"), kinds[c]).eqNullSafe(canonical(F.col(f"`{new}{c}`"), kinds[c])) for c in values]
    return reduce(lambda a, b: a | b, tests, F.lit(False))


def side(df: DataFrame, spec: SnapshotSpec, mark: str, values: list[str]) -> DataFrame:
    """Key under the names _k0.., values with a side prefix, and a presence flag."""
    keys = [F.col(f"`{k}`").alias(f"_k{i}") for i, k in enumerate(spec.key)]
    return df.select(*keys, *[F.col(f"`{c}`").alias(f"{mark}{c}") for c in values], F.lit(True).alias(f"{mark}here"))


def key_join(left: DataFrame, right: DataFrame, spec: SnapshotSpec, how: str) -> DataFrame:
    return left.join(right, [f"_k{i}" for i in range(len(spec.key))], how)


def key_names(spec: SnapshotSpec) -> list[Column]:
    return [F.col(f"_k{i}").alias(k) for i, k in enumerate(spec.key)]


def digest_snapshot(df: DataFrame, spec: SnapshotSpec, bits: int = 64, algo: str = "xxhash", cents: bool = False) -> DataFrame:
    """Compressed snapshot: key and digest, the values reduced below any exchange."""
    return df.select(*spec.key, digest(types_of(df, spec.values(df)), bits, algo, cents=cents).alias("digest"))


def locator_snapshot(df: DataFrame, spec: SnapshotSpec, bits: int = 64, algo: str = "xxhash") -> DataFrame:
    """Compressed snapshot with a pointer to the full row: its file and row number there."""
    place = F.struct(F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("row"))
    return df.select(*spec.key, digest(types_of(df, spec.values(df)), bits, algo).alias("digest"), place.alias("locator"))
