"""Snapshot readers and dense row positions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapdelta.spec import SnapshotError, SnapshotSpec


def read_snapshot(spark: SparkSession, path: str, spec: SnapshotSpec) -> DataFrame:
    """Read a snapshot in its declared format (parquet, orc, csv, json, text with fixed-width fields).

    Fixed-width text takes ``options["fields"]`` = [(name, start, length, type), ...], start from 1.
    """
    options = dict(spec.options)
    fields = options.pop("fields", None)
    reader = spark.read.options(**options)
    if spec.schema and spec.format != "text":
        reader = reader.schema(spec.schema)
    df = reader.format(spec.format).load(path)
    if spec.format == "text" and fields:
        df = df.select(*[F.trim(F.substring("value", start, size)).cast(kind).alias(name) for name, start, size, kind in fields])
    return df


def with_position(df: DataFrame, spec: SnapshotSpec, name: str = "pos") -> DataFrame:
    """Add the dense position of every row.

    A named column is taken as it is.  Otherwise rows are numbered by file and row number:
    one count for each file gives prefix sums (a table of file size, not of row size), and
    no row is shuffled or globally sorted.
    """
    place = spec.position
    if place is None:
        raise SnapshotError("the snapshot has no declared order: give a PositionSpec")
    if place.column:
        return df.withColumn(name, F.col(place.column).cast("long"))
    tagged = df.select("*", F.col("_metadata.file_path").alias("_file"), F.col("_metadata.row_index").alias("_row"))
    counts = {r[0]: r[1] for r in tagged.groupBy("_file").count().collect()}
    order = [f for f in place.files if f in counts] if place.files else sorted(counts)
    if len(order) != len(counts):
        raise SnapshotError("the position order does not name every file")
    start, starts = 0, []
    for file in order:
        starts.append((file, start))
        start += counts[file]
    offsets = df.sparkSession.createDataFrame(starts, "_file string, _start long")
    return tagged.join(F.broadcast(offsets), "_file").withColumn(name, F.col("_start") + F.col("_row")).drop("_file", "_row", "_start")
