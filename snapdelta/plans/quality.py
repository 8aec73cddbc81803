"""Measures of snapshot pairs and of change logs."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from snapdelta.operators import classify as c
from snapdelta.operators.changes import apply_changes
from snapdelta.operators.join_diff import diff_merge
from snapdelta.spec import SnapshotSpec


def _positions(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec, pos: str, how: str) -> DataFrame:
    a = prev.select(*spec.key, F.col(pos).alias("p1"))
    return a.join(cur.select(*spec.key, F.col(pos).alias("p2")), list(spec.key), how)


def snapshot_distance(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec, pos: str = "pos") -> DataFrame:
    """matched, total_displacement, distance (0 to about 1) and avg_displacement, in one row.

    Sums are decimals: the total grows with the square of the row count.
    """
    rows = F.greatest(F.count("p1"), F.count("p2"))
    both = F.col("p1").isNotNull() & F.col("p2").isNotNull()
    gap = F.when(both, F.abs(F.col("p1") - F.col("p2"))).cast("decimal(38,0)")
    met = _positions(prev, cur, spec, pos, "full_outer")
    sums = met.agg(F.count(F.when(both, 1)).alias("matched"), F.coalesce(F.sum(gap), F.lit(0)).cast("decimal(38,0)").alias("t"), rows.alias("n"))
    n = F.col("n").cast("double")
    return sums.select(
        "matched",
        F.col("t").cast("long").alias("total_displacement"),
        (F.col("t").cast("double") / F.when(n > 0, n * n / 2)).alias("distance"),
        (F.col("t").cast("double") / F.when(F.col("matched") > 0, F.col("matched").cast("double"))).alias("avg_displacement"),
    )


def max_displacement(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec, pos: str = "pos") -> int:
    """Largest distance of a row's two places.  Rows that are parked while a row waits are no more than that, inserts and
    deletes included, so an aging capacity (and a halo) of this size never gives redundant pairs."""
    return int(_positions(prev, cur, spec, pos, "inner").agg(F.coalesce(F.max(F.abs(F.col("p1") - F.col("p2"))), F.lit(0))).first()[0])


def required_aging_rows(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec, pos: str = "pos", chunk: int = 100_000) -> DataFrame:
    """Smallest aging capacity without redundant pairs: the peak number of rows that wait at once.

    A row waits from the first to the second of its two places.  Entries and exits are summed
    for each position, running sums go inside chunks of the position axis, and the chunk
    totals (a table of n / chunk rows) carry over, so no sort is global.
    """
    met = _positions(prev, cur, spec, pos, "inner")
    wait = lambda first, last, name: met.where(F.col(first) < F.col(last)).select(
        F.lit(name).alias("side"), F.explode(F.array(F.struct(F.col(first).alias("at"), F.lit(1).alias("d")), F.struct(F.col(last).alias("at"), F.lit(-1).alias("d")))).alias("e")
    )
    events = wait("p1", "p2", "old").unionByName(wait("p2", "p1", "new")).groupBy("side", F.col("e.at").alias("at")).agg(F.sum("e.d").alias("d"))
    parts = events.withColumn("part", (F.col("at") / F.lit(chunk)).cast("long"))
    totals = parts.groupBy("side", "part").agg(F.sum("d").alias("s"))
    # Carried sums are a row for each chunk and side: small next to the rows, but not bounded, so Spark decides how to join them.
    carried = totals.select("side", "part", F.coalesce(F.sum("s").over(Window.partitionBy("side").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    inside = parts.withColumn("run", F.sum("d").over(Window.partitionBy("side", "part").orderBy("at")))
    peaks = inside.join(carried, ["side", "part"]).groupBy("side").agg(F.max(F.col("run") + F.col("before")).alias("peak"))
    wide = peaks.agg(*[F.coalesce(F.max(F.when(F.col("side") == s, F.col("peak"))), F.lit(0)).cast("long").alias(f"{s}_rows") for s in ("old", "new")])
    return wide.withColumn("aging_rows", F.greatest("old_rows", "new_rows"))


def redundant_pairs(changes: DataFrame, spec: SnapshotSpec) -> DataFrame:
    """Keys with a delete and an insert in one log, and how they would meet in the order given by seq."""
    by = changes.groupBy(*spec.key).agg(F.max_by("seq", F.when(F.col("op") == c.DELETE, 1)).alias("d"), F.max_by("seq", F.when(F.col("op") == c.INSERT, 1)).alias("i"))
    kind = F.when(F.col("d") < F.col("i"), F.lit("delete-insert")).otherwise(F.lit("insert-delete"))
    return by.where(F.col("d").isNotNull() & F.col("i").isNotNull()).select(*spec.key, kind.alias("kind"))


def extra_messages(changes: DataFrame, prev: DataFrame, cur: DataFrame, spec: SnapshotSpec) -> DataFrame:
    """messages, minimal and extra: a redundant pair costs two messages on an equal row, one on an updated one."""
    counts = changes.agg(F.count("*").alias("messages")).crossJoin(diff_merge(prev, cur, spec).agg(F.count("*").alias("minimal")))
    return counts.withColumn("extra", F.col("messages") - F.col("minimal"))


def missed_changes(changes: DataFrame, prev: DataFrame, cur: DataFrame, spec: SnapshotSpec) -> DataFrame:
    """True changes that a log leaves out."""
    return diff_merge(prev, cur, spec).join(changes.select(*spec.key).distinct(), list(spec.key), "left_anti")


def check_changes(prev: DataFrame, changes: DataFrame, cur: DataFrame, spec: SnapshotSpec) -> DataFrame:
    """Differences between the applied log and the new snapshot: no rows means that the log is right."""
    values = spec.values(cur)
    return diff_merge(apply_changes(prev.select(*spec.key, *values), changes, spec), cur.select(*spec.key, *values), SnapshotSpec(spec.key, tuple(values)))


def change_rate(changes: DataFrame, cur: DataFrame) -> DataFrame:
    """Share of updates and inserts in the rows of the new snapshot."""
    n = changes.agg(F.count(F.when(F.col("op") != c.DELETE, 1)).alias("u")).crossJoin(cur.agg(F.count("*").alias("n")))
    return n.select((F.col("u") / F.col("n")).alias("change_rate"))
