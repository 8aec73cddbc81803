"""Following locators: read full rows only where they are needed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Files named in a pruning filter, and locators broadcast to pick rows (some 200 bytes each with their path); beyond these a join does it.
FILE_LIMIT = 2_000
LOCATOR_LIMIT = 1_000_000


def fetch_rows(df: DataFrame, found: DataFrame) -> DataFrame:
    """Rows of the scan ``df`` at the locators of ``found``, with the other columns of ``found``.

    Files without a wanted row are pruned by a filter on the file path while the list is
    short; the row itself is picked by a join on (file, row), broadcast while it is small.
    """
    wanted = found.select(*[c for c in found.columns if c != "locator"], F.col("locator.file").alias("_file"), F.col("locator.row").alias("_row"))
    files = [r[0] for r in wanted.select("_file").distinct().limit(FILE_LIMIT + 1).collect()]
    full = df.select("*", F.col("_metadata.file_path").alias("_file"), F.col("_metadata.row_index").alias("_row"))
    if len(files) <= FILE_LIMIT:
        full = full.where(F.col("_metadata.file_path").isin(files))
    small = wanted.limit(LOCATOR_LIMIT + 1).count() <= LOCATOR_LIMIT
    return full.join(F.broadcast(wanted) if small else wanted, ["_file", "_row"]).drop("_file", "_row")
