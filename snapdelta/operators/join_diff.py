"""Exact and digest differentials as outer joins on the key.

``prev`` is a full snapshot, or for the digest forms a compressed one (key, digest) such as
the saved state of the last run.  Filters on a key range must be put on both inputs: Spark
keeps them above a full outer join, and a filter on one side turns it into a one-sided one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from snapdelta.functions.digest import digest, types_of
from snapdelta.operators import classify as c
from snapdelta.operators.fetch import fetch_rows
from snapdelta.session import Workspace
from snapdelta.spec import SnapshotSpec, same_schema

#: Bytes of a compressed snapshot that may be broadcast, and bytes of one of its rows in memory beside the characters of its key.
PROBE_BYTES = 256 << 20
PROBE_ROW_BYTES = 64
#: Rows of a key bucket whose fingerprints are compared before any row is.
PRUNE_ROWS = 100_000


def _full(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec, hint: str) -> DataFrame:
    spec = same_schema(prev, cur, spec)
    values, kinds = spec.values(cur), types_of(cur, spec.values(cur))
    met = c.key_join(c.side(prev, spec, "_o_", values).hint(hint), c.side(cur, spec, "_n_", values), spec, "full_outer")
    named = met.withColumn("op", c.op_column(F.col("_o_here"), F.col("_n_here"), c.differs(values, kinds)))
    changed = named.where(F.col("op").isNotNull())
    return changed.select("op", c.seq_column().alias("seq"), *c.key_names(spec), *[F.col(f"`_n_{v}`").alias(v) for v in values])


def diff_merge(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec) -> DataFrame:
    """Sort-merge outer differential; a bucketed and sorted ``prev`` keeps its order without exchange."""
    return _full(prev, cur, spec, "merge")


def diff_hash(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec) -> DataFrame:
    """Partitioned-hash outer differential: one bucket pair at a time, the old side built in memory."""
    return _full(prev, cur, spec, "shuffle_hash")


def _digest_join(prev_digest: DataFrame, cur: DataFrame, spec: SnapshotSpec, bits: int, algo: str, hint: str, cents: bool = False) -> DataFrame:
    values = spec.values(cur)
    old = c.side(prev_digest, spec, "_o_", ["digest"]).hint(hint)
    new = c.side(cur.withColumn("digest", digest(types_of(cur, values), bits, algo, cents=cents)), spec, "_n_", [*values, "digest"])
    met = c.key_join(old, new, spec, "full_outer")
    differs = ~F.col("_o_digest").eqNullSafe(F.col("_n_digest"))
    changed = met.withColumn("op", c.op_column(F.col("_o_here"), F.col("_n_here"), differs)).where(F.col("op").isNotNull())
    return changed.select("op", c.seq_column().alias("seq"), *c.key_names(spec), *[F.col(f"`_n_{v}`").alias(v) for v in values])


def diff_merge_digest(prev_digest: DataFrame, cur: DataFrame, spec: SnapshotSpec, bits: int = 64, algo: str = "xxhash", cents: bool = False) -> DataFrame:
    """Sort-merge with a compressed old side: full rows of the new side take part, so none is fetched."""
    return _digest_join(prev_digest, cur, spec, bits, algo, "merge", cents)


def diff_hash_digest(prev_digest: DataFrame, cur: DataFrame, spec: SnapshotSpec, bits: int = 64, algo: str = "xxhash") -> DataFrame:
    """Partitioned hash with a compressed old side, which is also the build side."""
    return _digest_join(prev_digest, cur, spec, bits, algo, "shuffle_hash")


def _locator_join(prev_digest: DataFrame, cur: DataFrame, spec: SnapshotSpec, bits: int, algo: str, hint: str) -> DataFrame:
    values = spec.values(cur)
    narrow = c.locator_snapshot(cur, spec, bits, algo)
    met = c.key_join(c.side(prev_digest, spec, "_o_", ["digest"]).hint(hint), c.side(narrow, spec, "_n_", ["digest", "locator"]), spec, "full_outer")
    differs = ~F.col("_o_digest").eqNullSafe(F.col("_n_digest"))
    named = met.withColumn("op", c.op_column(F.col("_o_here"), F.col("_n_here"), differs))
    found = named.where(F.col("op").isNotNull()).select("op", *c.key_names(spec), F.col("_n_locator").alias("locator"))
    # Written once: the fetch and the deletes both read it, and the join must not run twice.
    found = Workspace(cur.sparkSession, "locator").put(found, "changed")
    full = fetch_rows(cur, found.where(F.col("op") != c.DELETE).select("op", "locator"))
    gone = found.where(F.col("op") == c.DELETE).select("op", *spec.key)
    out = full.select("op", *spec.key, *values).unionByName(gone, allowMissingColumns=True)
    return out.select("op", c.seq_column().alias("seq"), *spec.key, *values)


def diff_merge_locator(prev_digest: DataFrame, cur: DataFrame, spec: SnapshotSpec, bits: int = 64, algo: str = "xxhash") -> DataFrame:
    """Both sides compressed before sorting; full rows are fetched for inserts and updates only."""
    return _locator_join(prev_digest, cur, spec, bits, algo, "merge")


def diff_hash_locator(prev_digest: DataFrame, cur: DataFrame, spec: SnapshotSpec, bits: int = 64, algo: str = "xxhash") -> DataFrame:
    return _locator_join(prev_digest, cur, spec, bits, algo, "shuffle_hash")


def probe_bytes(prev_digest: DataFrame, spec: SnapshotSpec) -> int:
    """Bytes that the compressed old snapshot takes in memory: rows and the characters of their keys, by one narrow scan."""
    kinds = {f.name: f.dataType for f in prev_digest.schema}
    texts = [F.sum(F.octet_length(f"`{k}`")) for k in spec.key if isinstance(kinds[k], (T.StringType, T.BinaryType))]
    found = prev_digest.agg(F.count("*"), *texts).first()
    return (found[0] or 0) * PROBE_ROW_BYTES + sum(2 * (x or 0) for x in found[1:])


def diff_probe_digest(prev_digest: DataFrame, cur: DataFrame, spec: SnapshotSpec, bits: int = 64, algo: str = "xxhash", most: int = PROBE_BYTES) -> DataFrame:
    """In-memory probe: the compressed old side is broadcast and the new side streamed past it.

    Spark turns a broadcast full outer join into sort-merge, so the plan has two parts: a
    right outer join for inserts and updates, and the old keys that met no new row for
    deletes.  An old side of more than ``most`` bytes takes the partitioned form, with the same result.
    """
    if probe_bytes(prev_digest, spec) > most:
        return diff_hash_digest(prev_digest, cur, spec, bits, algo)
    values = spec.values(cur)
    old = F.broadcast(c.side(prev_digest, spec, "_o_", ["digest"]))
    new = c.side(cur.withColumn("digest", digest(types_of(cur, values), bits, algo)), spec, "_n_", [*values, "digest"])
    met = c.key_join(old, new, spec, "right_outer")
    differs = ~F.col("_o_digest").eqNullSafe(F.col("_n_digest"))
    named = met.withColumn("op", c.op_column(F.col("_o_here"), F.col("_n_here"), differs)).where(F.col("op").isNotNull())
    kept = named.select("op", *c.key_names(spec), *[F.col(f"`_n_{v}`").alias(v) for v in values])
    seen = cur.select(*spec.key).join(F.broadcast(prev_digest.select(*spec.key)), list(spec.key), "left_semi")
    gone = prev_digest.select(*spec.key).join(seen, list(spec.key), "left_anti").withColumn("op", F.lit(c.DELETE))
    out = kept.unionByName(gone, allowMissingColumns=True)
    return out.select("op", c.seq_column().alias("seq"), *spec.key, *values)


def diff_probe_locator(prev_digest: DataFrame, cur: DataFrame, spec: SnapshotSpec, bits: int = 64, algo: str = "xxhash", most: int = PROBE_BYTES) -> tuple[DataFrame, DataFrame]:
    """As the digest probe, and the compressed new side with locators, made in the same scan's terms.

    The full new row is at hand while probing, so no pointer is followed.
    """
    return diff_probe_digest(prev_digest, cur, spec, bits, algo, most), c.locator_snapshot(cur, spec, bits, algo)


def diff_replace_all(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec) -> DataFrame:
    """Baseline: delete every old row, insert every new one."""
    values = spec.values(cur)
    gone = prev.select(F.lit(c.DELETE).alias("op"), *spec.key)
    come = cur.select(F.lit(c.INSERT).alias("op"), *spec.key, *values)
    return come.unionByName(gone, allowMissingColumns=True).select("op", c.seq_column().alias("seq"), *spec.key, *values)


def diff_setops(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec) -> DataFrame:
    """Baseline: whole-row set difference both ways, paired up by key."""
    columns = [*spec.key, *spec.values(cur)]
    a, b = prev.select(*columns), cur.select(*columns)
    return _full(a.exceptAll(b), b.exceptAll(a), spec, "merge")


def diff_multiset(prev: DataFrame, cur: DataFrame, columns: list[str] | None = None) -> DataFrame:
    """Differential without keys: how often each row went or came, by one aggregate over both sides."""
    columns = columns or cur.columns
    both = prev.select(*columns, F.lit(-1).alias("_m")).unionByName(cur.select(*columns, F.lit(1).alias("_m")))
    net = both.groupBy(*columns).agg(F.sum("_m").alias("_m")).where(F.col("_m") != 0)
    op = F.when(F.col("_m") < 0, F.lit(c.DELETE)).otherwise(F.lit(c.INSERT))
    return net.select(op.alias("op"), *columns, F.abs("_m").cast("long").alias("multiplicity"))


def diff_lossless(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec) -> DataFrame:
    """The digest form with a lossless image: no two values share it, so no change is missed, and little is saved."""
    return _digest_join(c.digest_snapshot(prev, spec, 64, "lossless"), cur, spec, 64, "lossless", "merge")


def block_digest(df: DataFrame, spec: SnapshotSpec, pos: str = "pos", rows_per_block: int = 110, bits: int = 64, algo: str = "xxhash", cents: bool = False) -> DataFrame:
    """(block, n, x): one order-free image of each run of positions, from the images of whole rows."""
    values = [v for v in spec.values(df) if v != pos]
    image = digest(types_of(df, [*spec.key, *values]), bits, algo, cents=cents)
    block = F.floor(F.col(pos) / F.lit(rows_per_block)).cast("long").alias("block")
    return df.groupBy(block).agg(F.count("*").alias("n"), F.bit_xor(image).alias("x"))


def prune_equal_blocks(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec, blocks: int | None = None) -> tuple[DataFrame, DataFrame]:
    """Drop the rows of key buckets whose fingerprints agree on both sides; the digest covers key and values.

    ``blocks`` defaults to one bucket for each PRUNE_ROWS old rows.  A fingerprint is the row
    count, the exclusive or and the exact sum of the rows' images, in any order.
    """
    blocks = blocks or max(64, -(-prev.count() // PRUNE_ROWS))
    bucket = F.pmod(F.xxhash64(*[F.col(f"`{k}`").cast("string") for k in spec.key]), F.lit(blocks))

    def print_of(df: DataFrame) -> DataFrame:
        d = digest(types_of(df, [*spec.key, *spec.values(df)]))
        return df.groupBy(bucket.alias("_b")).agg(F.count("*").alias("n"), F.bit_xor(d).alias("x"), F.sum(d.cast("decimal(38,0)")).alias("s"))

    a, b = print_of(prev), print_of(cur)
    same = a.join(b, ["_b", "n", "x", "s"], "inner").select("_b")
    # A narrow list of numbers, an eighth of a byte a row at most; beyond what may be broadcast it is joined.
    same = F.broadcast(same) if blocks <= 4_000_000 else same
    return tuple(df.withColumn("_b", bucket).join(same, "_b", "left_anti").drop("_b") for df in (prev, cur))
