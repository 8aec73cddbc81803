"""Deterministic snapshot pairs made from any table with an integer key, and their ground truth."""

from __future__ import annotations

import random

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def key_class(key: Column) -> Column:
    """0 to 99, spread evenly over keys; the same arithmetic holds in any SQL engine."""
    spread = (key.cast("long") * F.lit(2654435761) + F.lit(12345)) % F.lit(1 << 32)
    return F.shiftright(spread, 16) % F.lit(100)


def make_pair(df: DataFrame, key: Column, change: dict[str, Column], updates: int = 20, turn: int = 0) -> tuple[DataFrame, DataFrame]:
    """Old and new snapshot: class 0 appears, class 1 goes, classes 2 to 1 + updates get ``change``."""
    c = key_class(key + F.lit(turn))
    changed = c.between(2, 1 + updates) if updates else F.lit(False)
    new = df.where(c != 1).select(*[F.when(changed, change[n]).otherwise(F.col(n)).alias(n) if n in change else F.col(n) for n in df.columns])
    return df.where(c != 0), new


def position(key: Column, mode: str, size: int, n: int | None = None, shift: int = 0) -> Column:
    """Position of a key 0.. in the new snapshot for a mode whose distance has a closed form."""
    if mode == "identity":
        return key
    if mode == "block_reverse":
        return (key - key % size) + F.lit(size - 1) - key % size
    if mode == "global_reverse":
        return F.lit(n - 1) - key
    if mode == "rotate":
        return (key - key % size) + (key % size + F.lit(shift)) % size
    raise ValueError(mode)


def shifted(key: Column, mean: int) -> Column:
    """Where a key would like to stand: up to twice ``mean`` places before or behind its old one, evenly by a hash of the key."""
    spread = (key.cast("long") * F.lit(40503) + F.lit(977)) % F.lit(1 << 31)
    return key + F.shiftright(spread, 7) % F.lit(4 * mean + 1) - F.lit(2 * mean)


def random_shift(df: DataFrame, key: str, mean: int, chunk: int = 100_000, name: str = "pos") -> DataFrame:
    """New positions of the rows of dense keys 0.. by a random move of ``mean`` places on average, at any size.

    Rows are ranked by (wished place, key).  Wished places are cut into chunks; the rank is the
    count of earlier chunks (a table of n / chunk rows) plus the row number inside the chunk,
    so nothing is sorted globally.
    """
    wished = df.withColumn("_at", shifted(F.col(key), mean)).withColumn("_part", F.floor(F.col("_at") / F.lit(chunk)).cast("long"))
    totals = wished.groupBy("_part").agg(F.count("*").alias("_n"))
    before = totals.select("_part", F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    own = F.row_number().over(Window.partitionBy("_part").orderBy("_at", key))
    return wished.withColumn("_own", own).join(before, "_part").withColumn(name, (F.col("_before") + F.col("_own") - 1).cast("long")).drop("_at", "_part", "_own", "_before")


def random_swap(n: int, displacement: int, seed: int = 1) -> list[int]:
    """Order of keys 0..n-1 after swapping each place with one a uniform 0 to 2 * displacement away.

    Sequential, for small n on the driver, as a reference of tests; :func:`random_shift` is the
    form for tables.  The distance that results is to be measured.
    """
    rng, order = random.Random(seed), list(range(n))
    for i in range(n):
        step = rng.randint(0, 2 * displacement) * rng.choice((-1, 1))
        if 0 <= i + step < n:
            order[i], order[i + step] = order[i + step], order[i]
    return order
