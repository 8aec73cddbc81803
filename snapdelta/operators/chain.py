"""Repeated differentials: each run leaves the state that the next one starts from."""

from __future__ import annotations

from pyspark.sql import DataFrame

from snapdelta.operators import join_diff as jd
from snapdelta.sources.state import SnapshotState
from snapdelta.spec import SnapshotError, SnapshotSpec


def differential(prev: SnapshotState | DataFrame, cur: DataFrame, spec: SnapshotSpec, keep: str = "digest", buckets: int | None = None, layout: str = "sorted") -> tuple[DataFrame, SnapshotState]:
    """Change log against the saved (or, on a first run, plain) old side, and the state for the next run.

    The new side is exchanged and written once, bucketed, sorted and with its digests, before it
    is matched: the match then needs no exchange on either side, and the state for the next run
    is that table, of which only key and digest are read if ``keep`` is "digest".  ``keep``
    "full" compares whole values next time.  A saved old side gives its bucket count to the new
    one; drop it (``SnapshotState.drop``) once the log is written.  ``layout`` "runs" leaves
    bucket files unsorted, a cheaper write for a sort on the next read.
    """
    if keep not in ("digest", "full"):
        raise SnapshotError(f"state kind {keep}")
    spark = cur.sparkSession
    if isinstance(prev, DataFrame):
        old, kind, bits, algo = prev, "full", 64, "xxhash"
    else:
        if prev.spec.key != spec.key:
            raise SnapshotError("the saved state has another key")
        old, kind, bits, algo, buckets = prev.read(spark), prev.kind, prev.bits, prev.algo, buckets or prev.buckets
    stored = SnapshotState.save(cur, spec, "full", bits, algo, buckets=buckets, layout=layout)
    new = stored.read(spark)
    state = stored if keep == "full" else stored.as_digest()
    if kind == "full":
        return jd.diff_merge(old, new, spec), state
    if kind == "locator":
        old = old.drop("locator")
    return jd.diff_merge_digest(old, new, spec, bits, algo), state
