"""SQL surface: a table function over both sides of a pair, a digest function, and views over change logs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from snapdelta.operators import classify as c
from snapdelta.operators.window_diff import WindowKernel

#: Input block and aging buffer of the table function, in rows of one side.
BLOCK, AGING = 110, 55_000


@udtf(returnType="op string, seq int, k string, v string")
class SnapshotDiff:
    """``snapshot_diff(TABLE(SELECT side, k, v ...) PARTITION BY ... ORDER BY (pos, side))``: sides 1 (old) and 2 (new).

    The window method on one partition's rows as they come, in two blocks and two aging buffers;
    keys and values are texts (cast them, or use JSON for several columns).
    """

    def __init__(self):
        self.kernel, self.blocks = WindowKernel(AGING), ([], [])

    def _step(self):
        old, new = self.blocks
        self.blocks = ([], [])
        for kind, key, row in self.kernel.step(old, new):
            yield (c.DELETE, c.UPDATE, c.INSERT)[kind], kind, key, row[1] if kind else None

    def eval(self, row):
        self.blocks[row["side"] - 1].append((str(row["k"]), (row["v"], row["v"])))
        if max(map(len, self.blocks)) >= BLOCK:
            yield from self._step()

    def terminate(self):
        yield from self._step()
        for kind, key, row in self.kernel.finish():
            yield (c.DELETE, c.UPDATE, c.INSERT)[kind], kind, key, row[1] if kind else None


def register(spark: SparkSession) -> None:
    """Register ``snapshot_diff`` and ``digest64``."""
    spark.udtf.register("snapshot_diff", SnapshotDiff)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION digest64(x STRING) RETURNS BIGINT RETURN xxhash64(x IS NULL, x)")


def register_log(changes: DataFrame, name: str) -> None:
    """Views ``changes_<name>`` over a log, and ``changes_<name>_deletes``, ``_updates`` and ``_inserts`` over its parts."""
    changes.createOrReplaceTempView(f"changes_{name}")
    for op in (c.DELETE, c.UPDATE, c.INSERT):
        changes.where(F.col("op") == op).createOrReplaceTempView(f"changes_{name}_{op}s")
