"""Working with change logs: order, clean-up, application, composition, inversion."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from snapdelta.functions.digest import digest, types_of
from snapdelta.operators import classify as c
from snapdelta.session import Workspace
from snapdelta.spec import SnapshotSpec


def order_for_apply(changes: DataFrame, spec: SnapshotSpec) -> DataFrame:
    """Deletes before updates before inserts of each key's partition, which makes redundant pairs harmless."""
    return changes.repartition(*spec.key).sortWithinPartitions("seq", *spec.key)


def write_log(changes: DataFrame, path: str, snapshot_id: str) -> None:
    """Append a change log, partitioned by snapshot and by seq so that deletes can be read first."""
    changes.withColumn("snapshot_id", F.lit(snapshot_id)).write.mode("append").partitionBy("snapshot_id", "seq").parquet(path)


#: Keys of redundant pairs that may be broadcast to pick old digests; more are joined by exchange.
PAIR_KEYS = 1_000_000


def filter_redundant_pairs(changes: DataFrame, spec: SnapshotSpec, prev_digest: DataFrame, bits: int = 64, algo: str = "xxhash") -> DataFrame:
    """Delete and insert of one key become nothing (same values) or one update; needs the old digests.

    Messages are exchanged by key once and the inserts of pairs are stored; while those are few
    their keys are broadcast to the scan of the old digests, so only digests of such keys move.
    """
    values = spec.values(changes.drop("op", "seq"))
    mine = changes.withColumn("_d", digest(types_of(changes, values), bits, algo))
    pair = Window.partitionBy(*spec.key)
    flagged = mine.withColumn("_both", (F.max((F.col("op") == c.DELETE).cast("int")).over(pair) + F.max((F.col("op") == c.INSERT).cast("int")).over(pair)) == 2)
    # Stored with its flag, as the window would else run for each of its two readers.
    stored = Workspace(changes.sparkSession, "pairs").put(flagged.select("op", *spec.key, *values, "_d", "_both"), "flagged")
    alone = stored.where(~F.col("_both"))
    inserts = stored.where(F.col("_both") & (F.col("op") == c.INSERT))
    old = prev_digest.select(*spec.key, F.col("digest").alias("_old"))
    if inserts.limit(PAIR_KEYS + 1).count() <= PAIR_KEYS:
        old = old.join(F.broadcast(inserts.select(*spec.key)), list(spec.key), "left_semi")
    updates = inserts.join(old, list(spec.key)).where(~F.col("_old").eqNullSafe(F.col("_d"))).withColumn("op", F.lit(c.UPDATE))
    out = alone.select("op", *spec.key, *values).unionByName(updates.select("op", *spec.key, *values))
    return out.select("op", c.seq_column().alias("seq"), *spec.key, *values)


def apply_changes(base: DataFrame, changes: DataFrame, spec: SnapshotSpec) -> DataFrame:
    """The snapshot after the log: deletes, then updates, then inserts of keys that are not there.

    A key may have several messages; the one with the highest seq decides, so a redundant
    delete and insert leave the inserted row.
    """
    values = spec.values(base)
    last = changes.groupBy(*spec.key).agg(F.max_by(F.struct("op", *values), "seq").alias("_m"))
    kept = base.join(last.select(*spec.key), list(spec.key), "left_anti")
    come = last.where(F.col("_m.op") != c.DELETE).select(*spec.key, *[F.col(f"_m.{v}").alias(v) for v in values])
    return kept.select(*spec.key, *values).unionByName(come)


def compose(first: DataFrame, second: DataFrame, spec: SnapshotSpec) -> DataFrame:
    """One log with the effect of two minimal logs in a row."""
    values = spec.values(first.drop("op", "seq"))
    both = first.withColumn("_s", F.lit(1)).unionByName(second.withColumn("_s", F.lit(2)))
    by = both.groupBy(*spec.key).agg(F.min_by("op", "_s").alias("_a"), F.max_by("op", "_s").alias("_z"), F.max_by(F.struct(*values), "_s").alias("_v"))
    gone = (F.col("_a") == c.INSERT) & (F.col("_z") == c.DELETE)
    op = (
        F.when(F.col("_z") == c.DELETE, F.lit(c.DELETE))
        .when(F.col("_a") == c.INSERT, F.lit(c.INSERT))
        .when((F.col("_a") == c.DELETE) & (F.col("_z") == c.INSERT), F.lit(c.UPDATE))
        .otherwise(F.col("_z"))
    )
    out = by.where(~gone).withColumn("op", op)
    return out.select("op", c.seq_column().alias("seq"), *spec.key, *[F.when(F.col("op") != c.DELETE, F.col(f"_v.{v}")).alias(v) for v in values])


def invert(changes: DataFrame, prev: DataFrame, spec: SnapshotSpec) -> DataFrame:
    """The log that leads back: inserts become deletes, deletes inserts, updates take the old values."""
    values = spec.values(prev)
    back = F.when(F.col("op") == c.INSERT, F.lit(c.DELETE)).when(F.col("op") == c.DELETE, F.lit(c.INSERT)).otherwise(F.lit(c.UPDATE))
    ops = changes.select(*spec.key, back.alias("op"))
    out = ops.join(prev.select(*spec.key, *values), list(spec.key), "left")
    return out.select("op", c.seq_column().alias("seq"), *spec.key, *values)


def as_of(log: DataFrame, spec: SnapshotSpec, version: int, column: str = "version") -> DataFrame:
    """State of each key after a version of a versioned log: its last message up to there."""
    values = [v for v in spec.values(log.drop("op", "seq")) if v != column]
    last = log.where(F.col(column) <= version).groupBy(*spec.key).agg(F.max_by(F.struct("op", *values), F.struct(column, "seq")).alias("_m"))
    return last.where(F.col("_m.op") != c.DELETE).select(*spec.key, *[F.col(f"_m.{v}").alias(v) for v in values])


def versions(log: DataFrame, spec: SnapshotSpec, column: str = "version") -> DataFrame:
    """Version chain of each key: every message with the version before it, the one after it, and the key's first and last."""
    chain = Window.partitionBy(*spec.key).orderBy(column, "seq")
    whole = chain.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return log.withColumns(
        {
            "before": F.lag(column).over(chain), "after": F.lead(column).over(chain),
            "first": F.first(column).over(whole), "last": F.last(column).over(whole),
        }
    )
