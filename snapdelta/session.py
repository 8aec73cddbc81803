"""Session helpers: the shared folder, materialised intermediates, package shipping.

Nothing here changes a session setting.  Intermediates go to the folder that the
cluster names in ``spark.checkpoint.dir`` because executors share no local disk;
only a session without that setting (tests, notebooks) gets a folder of its own.
"""

from __future__ import annotations

import atexit
import io
import os
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_LOCAL_FALLBACK: dict[str, str] = {}
#: Input or output of one task that writes an intermediate table.
FILE_BYTES = 128 << 20
#: Row groups of intermediates: a reader holds the chunks of one, and threads that read files keep native buffers of that size.
GROUP_BYTES = 16 << 20
#: Rows of one Arrow batch between the JVM and a Python worker.
BATCH_ROWS = 2_000


def shared_dir(spark: SparkSession) -> str:
    """Folder shared by driver and executors: the session's ``spark.checkpoint.dir``."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    existing = spark.sparkContext.getCheckpointDir()
    if existing:
        return existing.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _LOCAL_FALLBACK:
        _LOCAL_FALLBACK[app] = tempfile.mkdtemp(prefix="snapdelta-")
        atexit.register(shutil.rmtree, _LOCAL_FALLBACK[app], ignore_errors=True)
    return _LOCAL_FALLBACK[app]


_ROOTS: list[str] = []


def drop_workspaces(spark: SparkSession) -> None:
    """Remove the intermediates of all operators of this driver, once their results have been written.

    Operators that give a lazy frame over stored intermediates cannot remove those themselves.
    """
    for root in _ROOTS:
        where = spark._jvm.org.apache.hadoop.fs.Path(root)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
    _ROOTS.clear()


@contextmanager
def small_batches(spark: SparkSession) -> Iterator[None]:
    """Arrow batches of at most BATCH_ROWS rows for the plans made inside: each task holds several, on both sides of its pipe.

    A runtime setting, put back afterwards; sessions that bound batches more tightly keep theirs.
    """
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    if 0 < int(before) <= BATCH_ROWS:
        yield
        return
    spark.conf.set(name, str(BATCH_ROWS))
    try:
        yield
    finally:
        spark.conf.set(name, before)


class Workspace:
    """A private folder under the shared one for tables between the steps of one operator.

    ``put`` writes a frame as Parquet and reads it back, which cuts lineage and
    survives the loss of executors; ``drop`` removes a table that no later step reads.
    """

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
        _ROOTS.append(self.root)

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def put(self, df: DataFrame, name: str, compact: bool = False, ordered: bool = False) -> DataFrame:
        """Write a table and read it back.

        ``ordered`` keeps the frame's own partitions and the order of their rows (merging
        partitions lets Spark drop a sort below it).  ``compact`` writes at most one file for each
        core of the cluster, for tables much smaller than the input.  Other tables get a file for
        each FILE_BYTES that the plan is estimated to read or make, and one for each core at
        least, however many small splits the input has: on some file systems every file costs its
        writer a helper process.
        """
        files = self.spark.sparkContext.defaultParallelism
        if not compact:
            estimate = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
            files = max(files, estimate // FILE_BYTES + 1)
        # Joins are estimated by products of sizes; those numbers say nothing and no partition count is held to them.
        df = df.coalesce(files) if files < 1 << 24 and not ordered else df
        with small_batches(self.spark):
            writer = df.write.mode("overwrite").option("mapreduce.fileoutputcommitter.marksuccessfuljobs", "false")
            writer.option("parquet.block.size", GROUP_BYTES).parquet(self.path(name))
        return self.get(name, df)

    def get(self, name: str, like: DataFrame) -> DataFrame:
        return self.spark.read.schema(like.schema).parquet(self.path(name))

    def drop(self, *names: str) -> None:
        for name in names or ("",):
            where = self.spark._jvm.org.apache.hadoop.fs.Path(self.path(name) if name else self.root)
            where.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(where, True)


def ship_package(spark: SparkSession) -> None:
    """Give executors this package once per application, wherever the driver found it."""
    context = spark.sparkContext
    if getattr(context, "_snapdelta_shipped", False):
        return
    root = Path(__file__).resolve().parent
    buffer = io.BytesIO()
    with zipfile.ZipFile(buffer, "w", zipfile.ZIP_DEFLATED) as archive:
        for source in sorted(root.rglob("*.py")):
            archive.write(source, str(source.relative_to(root.parent)))
    # A driver-side folder: addPyFile hands its content to the executors.
    folder = tempfile.mkdtemp(prefix="snapdelta-zip-")
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    target = os.path.join(folder, "snapdelta_code.zip")
    Path(target).write_bytes(buffer.getvalue())
    context.addPyFile(target)
    context._snapdelta_shipped = True


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
