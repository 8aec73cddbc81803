"""Saved state between differentials: the previous side, compressed, bucketed and sorted by key."""

from __future__ import annotations

import uuid
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapdelta.functions.digest import digest, types_of
from snapdelta.operators.classify import digest_snapshot, locator_snapshot
from snapdelta.session import shared_dir
from snapdelta.spec import SnapshotError, SnapshotSpec


#: Column of the digest in a table that holds the full side.
IMAGE = "_digest"
#: Bytes of one bucket of a saved side.
BUCKET_BYTES = 256 << 20


def bucket_count(df: DataFrame) -> int:
    """Buckets for a side of the plan's estimated bytes, a power of two so that two states can still meet without exchange."""
    estimate = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    least = max(8, -(-min(estimate, 1 << 60) // BUCKET_BYTES))
    return min(1 << 16, 1 << (least - 1).bit_length())


@dataclass(frozen=True)
class SnapshotState:
    """Handle of a saved side; what it holds is written in the table's properties."""

    table: str
    spec: SnapshotSpec
    kind: str  # full, digest or locator; "full" tables hold the digest, too, and can be read as either
    bits: int = 64
    algo: str = "xxhash"
    buckets: int = 8

    @staticmethod
    def save(df: DataFrame, spec: SnapshotSpec, kind: str = "digest", bits: int = 64, algo: str = "xxhash", buckets: int | None = None, layout: str = "sorted", table: str | None = None) -> "SnapshotState":
        """Write the side as a bucketed table under the shared folder, in one exchange and one write.

        The same bucket count on the next run's join removes the exchange of this side; it
        follows from the estimated bytes if not given.  ``layout="runs"`` leaves the rows of a
        bucket unsorted: a cheaper write, a sort on read.
        """
        spark = df.sparkSession
        buckets = buckets or bucket_count(df)
        table = table or f"snapshot_state_{uuid.uuid4().hex}"
        if kind == "full":
            values = spec.values(df)
            body = df.select(*spec.key, *values, digest(types_of(df, values), bits, algo).alias(IMAGE))
        elif kind == "digest":
            body = digest_snapshot(df, spec, bits, algo)
        elif kind == "locator":
            body = locator_snapshot(df, spec, bits, algo)
        else:
            raise SnapshotError(f"state kind {kind}")
        # One file for each bucket, or a bucket's order is lost.
        writer = body.repartition(buckets, *spec.key).write.format("parquet").mode("overwrite").option("path", f"{shared_dir(spark)}/{table}").bucketBy(buckets, *spec.key)
        if layout == "sorted":
            writer = writer.sortBy(*spec.key)
        writer.saveAsTable(table)
        state = SnapshotState(table, spec, kind, bits, algo, buckets)
        properties = {"snapshot.spec": spec.to_json(), "snapshot.kind": kind, "snapshot.bits": str(bits), "snapshot.algo": algo, "snapshot.buckets": str(buckets)}
        listed = ", ".join("'{}' = '{}'".format(k, v.replace("'", "\\'")) for k, v in properties.items())
        spark.sql(f"ALTER TABLE {table} SET TBLPROPERTIES ({listed})")
        return state

    @staticmethod
    def load(spark: SparkSession, table: str) -> "SnapshotState":
        rows = {r[0]: r[1] for r in spark.sql(f"SHOW TBLPROPERTIES {table}").collect()}
        if "snapshot.spec" not in rows:
            raise SnapshotError(f"{table} is no saved snapshot state")
        return SnapshotState(table, SnapshotSpec.from_json(rows["snapshot.spec"]), rows["snapshot.kind"], int(rows["snapshot.bits"]), rows["snapshot.algo"], int(rows["snapshot.buckets"]))

    def as_digest(self) -> "SnapshotState":
        """The same table read as key and digest only, which is all of its columns that a scan then touches."""
        return replace(self, kind="digest") if self.kind == "full" else self

    def read(self, spark: SparkSession) -> DataFrame:
        found = spark.table(self.table)
        if IMAGE not in found.columns:
            return found
        return found.drop(IMAGE) if self.kind == "full" else found.select(*self.spec.key, F.col(IMAGE).alias("digest"))

    def drop(self, spark: SparkSession) -> None:
        """Remove the table and its files."""
        spark.sql(f"DROP TABLE IF EXISTS {self.table}")
        where = spark._jvm.org.apache.hadoop.fs.Path(f"{shared_dir(spark)}/{self.table}")
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
