"""Connected components of a link table, by star contraction in DataFrames.

Links are first contracted in portions of bounded size by union-find, which plays the part
of a map-side combine, then large-star and small-star steps alternate until no link changes.
Labels are never collected; hub nodes only meet aggregates with partial sums and joins
whose large side adaptive execution can split.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snapdelta.llm.words import releasing
from snapdelta.session import Workspace

_LINK = pa.schema([("u", pa.int64()), ("v", pa.int64())])
#: Links that one task contracts at once.
PORTION = 1 << 20


def _forest(us: np.ndarray, vs: np.ndarray) -> tuple[list[int], list[int]]:
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        while (p := parent.setdefault(x, x)) != x:
            parent[x] = x = parent.setdefault(p, p)
        return x

    for u, v in zip(us.tolist(), vs.tolist()):
        a, b = root(u), root(v)
        if a != b:
            parent[max(a, b)] = min(a, b)
    child = [x for x in parent if root(x) != x]
    return child, [root(x) for x in child]


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Replace the links of a partition by stars, in portions of bounded size."""
    us, vs, held = [], [], 0

    def flush() -> pa.RecordBatch:
        child, label = _forest(np.concatenate(us), np.concatenate(vs))
        return pa.RecordBatch.from_arrays([pa.array(child, type=pa.int64()), pa.array(label, type=pa.int64())], schema=_LINK)

    for batch in batches:
        us.append(np.asarray(batch.column(0)))
        vs.append(np.asarray(batch.column(1)))
        held += batch.num_rows
        if held >= 2 * PORTION:
            yield flush()
            us, vs, held = [], [], 0
    if held:
        yield flush()


def _large_star(links: DataFrame) -> DataFrame:
    both = links.select(F.col("u").alias("x"), F.col("v").alias("y")).unionByName(links.select(F.col("v").alias("x"), F.col("u").alias("y")))
    low = both.groupBy("x").agg(F.min("y").alias("m")).select("x", F.least("x", "m").alias("m"))
    return both.where(F.col("y") > F.col("x")).join(low, "x").select(F.col("y").alias("u"), F.col("m").alias("v")).where(F.col("u") != F.col("v"))


def _small_star(links: DataFrame) -> DataFrame:
    low = links.groupBy("u").agg(F.min("v").alias("m"))
    others = links.join(low, "u").where(F.col("v") != F.col("m")).select(F.col("v").alias("u"), F.col("m").alias("v"))
    return others.unionByName(low.select("u", F.col("m").alias("v"))).distinct()


def components(links: DataFrame, work: Workspace, name: str = "components", rounds: int = 64, portion: int = PORTION) -> DataFrame:
    """(u, v): the smallest node of its component for every linked node that is not it.

    ``links`` should be stored.  Portions of at most ``portion`` links are contracted to stars by union-find, each in one
    task.  One portion is the whole answer; more are joined by star steps until nothing moves.
    """
    plain = links.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where(F.col("u") != F.col("v"))
    # Links are read from stored tables, so counting them (repeated ones too) is a scan.
    tasks = max(1, -(-plain.count() // portion))
    dealt = plain.distinct().repartition(tasks) if tasks > 1 else plain.coalesce(1)
    now, last = work.put(dealt.mapInArrow(releasing(_contract), "u long, v long"), f"{name}-1", compact=True), f"{name}-1"
    if tasks == 1:
        return now
    mark = lambda df: df.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("s")).first()
    before = mark(now)
    for k in range(2, rounds):
        now = work.put(_small_star(_large_star(now)), f"{name}-{k}", compact=True)
        work.drop(last)
        last = f"{name}-{k}"
        after = mark(now)
        if after == before:
            return now
        before = after
    raise RuntimeError("components did not settle")
