"""Streaming window differential: position as event time, unmatched rows leave with the watermark.

Position i becomes second i + 1 (the row at event time 0 would be late from the start), and
both streams end with sentinels far behind the last row, which push the watermark over the
tail.  Sentinels carry a null key and are filtered out.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapdelta.functions.digest import digest, types_of
from snapdelta.operators import classify as c
from snapdelta.operators.window_diff import WindowKernel
from snapdelta.spec import SnapshotSpec


def diff_stream(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec, pos: str = "pos", horizon: int = 1000, delay: int = 0) -> DataFrame:
    """Full outer interval join of two streams of rows in position order: rows match within ``horizon`` places.

    State is bounded by the horizon and the delay.  A partner farther away gives a redundant
    pair, as in the batch form.
    """
    values = [v for v in spec.values(cur) if v != pos]
    at = F.timestamp_seconds(F.col(pos) + 1)
    d = digest(types_of(cur, values))
    keys = [F.col(k).alias(f"_k{i}") for i, k in enumerate(spec.key)]
    a = prev.select(at.alias("_t1"), d.alias("_d1"), *[k.alias(f"_o{i}") for i, k in enumerate(keys)]).withWatermark("_t1", f"{delay} seconds")
    b = cur.select(at.alias("_t2"), d.alias("_d2"), *[k.alias(f"_n{i}") for i, k in enumerate(keys)], *[F.col(v).alias(f"_v_{v}") for v in values]).withWatermark("_t2", f"{delay} seconds")
    on = F.expr(f"_t1 >= _t2 - interval {horizon} seconds and _t1 <= _t2 + interval {horizon} seconds")
    for i in range(len(spec.key)):
        on = (F.col(f"_o{i}") == F.col(f"_n{i}")) & on
    met = a.join(b, on, "full_outer")
    op = F.when(F.col("_d1").isNull(), F.lit(c.INSERT)).when(F.col("_d2").isNull(), F.lit(c.DELETE)).when(F.col("_d1") != F.col("_d2"), F.lit(c.UPDATE)).otherwise(F.lit("match"))
    key = [F.coalesce(F.col(f"_o{i}"), F.col(f"_n{i}")).alias(k) for i, k in enumerate(spec.key)]
    return met.select(op.alias("op"), *key, *[F.col(f"_v_{v}").alias(v) for v in values]).where(F.col(spec.key[0]).isNotNull())


def with_sentinels(rows: DataFrame, pos: str, last: int, beyond: int) -> DataFrame:
    """Rows plus two sentinels of null keys past the end, to be written as the last chunk of a stream."""
    spark = rows.sparkSession
    marks = spark.createDataFrame([(last + beyond,), (last + 2 * beyond,)], f"{pos} long")
    return rows.unionByName(marks, allowMissingColumns=True)


def read_chunks(spark: SparkSession, path: str, like: DataFrame, per_trigger: int = 1) -> DataFrame:
    """A file stream of snapshot chunks in name order."""
    return spark.readStream.schema(like.schema).option("maxFilesPerTrigger", per_trigger).parquet(path)


def change_windows(changes: DataFrame, ts: str, size: str, slide: str | None = None, delay: str | None = None) -> DataFrame:
    """Messages by operation and tumbling (or sliding) time window; a stream takes a watermark of ``delay``."""
    source = changes.withWatermark(ts, delay) if delay else changes
    window = F.window(ts, size, slide) if slide else F.window(ts, size)
    return source.groupBy(window.alias("w"), "op").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "op", "n")


def change_sessions(changes: DataFrame, ts: str, key: str, gap: str, delay: str | None = None) -> DataFrame:
    """Bursts of changes of one key, closed by a gap."""
    source = changes.withWatermark(ts, delay) if delay else changes
    return source.groupBy(F.session_window(ts, gap).alias("w"), key).agg(F.count("*").alias("n")).select(key, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def apply_stream(changes: DataFrame, sink, checkpoint: str):
    """Deliver each micro-batch of a change stream, deletes first, to ``sink(frame, batch id)``."""

    def deliver(batch: DataFrame, number: int) -> None:
        sink(batch.withColumn("seq", c.seq_column()).sortWithinPartitions("seq"), number)

    return changes.where(F.col("op") != "match").writeStream.foreachBatch(deliver).option("checkpointLocation", checkpoint)


def _fifo_step(block_rows: int, aging_rows: int):
    """One micro-batch of a segment: feed its rows to the kernel kept in the state, block by block."""

    def run(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        kernel, held = pickle.loads(state.get[0]) if state.exists else (WindowKernel(aging_rows), ([], []))
        rows = pd.concat(list(frames)).sort_values(["pos", "side"], kind="stable")
        found, ended = [], False
        for side, k, d, v in zip(rows["side"], rows["k"], rows["d"], rows["v"]):
            if side == 0:
                ended = True
                continue
            held[side - 1].append((int(k), (int(d), v)))
            if min(len(held[0]), len(held[1])) >= block_rows:
                found += kernel.step(held[0][:block_rows], held[1][:block_rows])
                held = (held[0][block_rows:], held[1][block_rows:])
        if ended:
            found += kernel.step(*held)
            found += kernel.finish()
            state.update((pickle.dumps((WindowKernel(aging_rows), ([], []))),))
        else:
            state.update((pickle.dumps((kernel, held)),))
        if found:
            yield pd.DataFrame({"segment": key[0], "op": [(c.DELETE, c.UPDATE, c.INSERT)[f[0]] for f in found], "k": [f[1] for f in found], "v": [f[2][1] if f[0] else None for f in found]})

    return run


def diff_fifo_stream(tagged: DataFrame, block_rows: int = 110, aging_rows: int = 55_000) -> DataFrame:
    """The window algorithm itself as a stateful stream: exact queues, displacement by age.

    ``tagged`` streams (segment, side 1 or 2, pos, k long, d long, v string) in position order; a row
    of side 0 ends its segment and reports what still waits.  State: two queues of a segment.
    """
    step = _fifo_step(block_rows, aging_rows)
    grouped = tagged.select("segment", "side", "pos", "k", "d", "v").groupBy("segment")
    return grouped.applyInPandasWithState(step, "segment long, op string, k long, v string", "kernel binary", "append", "NoTimeout")
