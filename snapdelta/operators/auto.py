"""One entry point for all differentials: measure the pair, choose a method by the cost model, run it."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from snapdelta.operators import join_diff as jd
from snapdelta.operators.classify import digest_snapshot
from snapdelta.operators.window_diff import diff_window
from snapdelta.plans import cost, quality
from snapdelta.spec import SnapshotError, SnapshotSpec, last_by, validate

#: Rows of both sides that an Arrow batch may hold, doubled.
BLOCK_SLACK = 20_000
#: Bytes of a value of fixed width, and the guess for a text where nothing was measured.
_WIDTH = {T.ByteType: 1, T.ShortType: 2, T.IntegerType: 4, T.FloatType: 4, T.BooleanType: 1}


def row_bytes(df: DataFrame, columns: list[str]) -> float:
    """Average bytes of some columns: fixed widths, and the measured lengths of texts, by one scan."""
    kinds = {f.name: f.dataType for f in df.schema}
    fixed = sum(_WIDTH.get(type(kinds[c]), 8) for c in columns if not isinstance(kinds[c], (T.StringType, T.BinaryType)))
    texts = [F.avg(F.octet_length(f"`{c}`")) for c in columns if isinstance(kinds[c], (T.StringType, T.BinaryType))]
    return fixed + (sum(x or 0 for x in df.agg(*texts).first()) if texts else 0)


def pair_stats(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec, change_rate: float = 0.01, pos: str | None = None) -> cost.PairStats:
    """Rows and bytes measured; the change rate is the caller's guess (the last run's rate, say); with positions, aging rows that are enough."""
    values = spec.values(cur)
    stats = cost.PairStats(rows=max(prev.count(), cur.count()), row_bytes=row_bytes(cur, [*spec.key, *values]), key_bytes=row_bytes(cur, list(spec.key)), change_rate=change_rate)
    if pos is None:
        return stats
    return replace(stats, aging_rows=quality.max_displacement(prev, cur, spec, pos))


def unique_side(df: DataFrame, spec: SnapshotSpec, on_duplicate: str) -> DataFrame:
    """A side fit for matching by key: ``error`` checks it, ``last_by:column`` keeps one row a key, ``trust`` takes it as it is."""
    if on_duplicate == "trust":
        validate(df, spec)
        return df
    if on_duplicate.startswith("last_by:"):
        column = on_duplicate.partition(":")[2]
        df = last_by(df, spec, column)
        validate(df, spec)
        return df
    if on_duplicate != "error":
        raise SnapshotError(f"on_duplicate {on_duplicate}")
    validate(df, spec, "full")
    return df


def run_method(name: str, prev: DataFrame, cur: DataFrame, spec: SnapshotSpec, bits: int | None = None, pos: str | None = None, aging_rows: int | None = None) -> DataFrame:
    """One of the methods by its name, on two full snapshots."""
    bits = bits or 64
    if name == "merge":
        return jd.diff_merge(prev, cur, spec)
    if name == "hash":
        return jd.diff_hash(prev, cur, spec)
    if name == "window":
        if pos is None:
            raise SnapshotError("window methods need positions")
        # What the two input blocks hold comes on top.
        return diff_window(prev, cur, spec, pos, aging_rows=55_000 if aging_rows is None else int(aging_rows) + BLOCK_SLACK)
    form = {"probe_digest": jd.diff_probe_digest, "hash_digest": jd.diff_hash_digest, "merge_digest": jd.diff_merge_digest, "hash_locator": jd.diff_hash_locator, "merge_locator": jd.diff_merge_locator}.get(name)
    if form is None:
        raise SnapshotError(f"method {name}")
    return form(digest_snapshot(prev, spec, bits), cur, spec, bits)


def diff(
    prev: DataFrame, cur: DataFrame, spec: SnapshotSpec, method: str = "auto", max_error: float = 1e-6, allow_redundant: bool = False,
    change_rate: float = 0.01, pos: str | None = None, on_duplicate: str = "error", stored: bool = False,
) -> DataFrame:
    """Change log of two snapshots by a named method, or by the one that the cost model finds cheapest.

    Locator methods are considered only for a ``stored`` new side (a plain file scan).  Positions in
    ``pos`` let the window take part; they are no values.  With the window, redundant pairs stay
    impossible: its buffers and halos hold the largest displacement, which is measured here.
    """
    if pos is not None:
        spec = SnapshotSpec(spec.key, spec.value, (*spec.ignore, pos), spec.position, spec.format, spec.options, spec.schema)
    prev, cur = (unique_side(df, spec, on_duplicate) for df in (prev, cur))
    if method != "auto":
        return run_method(method, prev, cur, spec, pos=pos)
    stats = pair_stats(prev, cur, spec, change_rate, pos)
    plan = cost.choose_method(stats, max_error, allow_redundant)
    if not stored and plan["method"].endswith("locator"):
        costs = {m: x for m, x in plan["costs"].items() if not m.endswith("locator")}
        plan = {"method": min(costs, key=costs.get), "bits": plan["bits"]}
    return run_method(plan["method"], prev, cur, spec, plan["bits"], pos, stats.aging_rows)
