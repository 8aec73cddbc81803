"""The experiment workloads on the given tables: pairs, method runs, measures and change analytics."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window
from pyspark.sql import functions as F

from snapdelta.functions.digest import digest, types_of
from snapdelta.operators import changes as ch
from snapdelta.operators import join_diff as jd
from snapdelta.operators.auto import diff
from snapdelta.operators.chain import differential
from snapdelta.operators.classify import digest_snapshot
from snapdelta.operators.window_diff import diff_band, diff_window
from snapdelta.plans import cost, measure, quality
from snapdelta.session import Workspace, read_table, shared_dir
from snapdelta.sources.paired import read_paired
from snapdelta.sources.pairs import key_class, make_pair, position, random_shift
from snapdelta.sources.state import SnapshotState
from snapdelta.spec import SnapshotSpec
from snapdelta.streaming import diff_stream as st


@dataclass(frozen=True)
class TablePair:
    """How a table becomes a pair: its key, an integer made of it, the values compared, and what an update changes."""

    table: str
    key: tuple[str, ...]
    number: str
    values: tuple[str, ...]
    changed: str
    update: str  # SQL over the changed column, valid in Spark and DuckDB

    @property
    def spec(self) -> SnapshotSpec:
        return SnapshotSpec(self.key, self.values)

    def frames(self, spark: SparkSession, sf_dir: str, updates: int = 20) -> tuple[DataFrame, DataFrame]:
        df = read_table(spark, sf_dir, self.table).select(*self.key, *self.values)
        return make_pair(df, F.expr(self.number).cast("long"), {self.changed: F.expr(self.update)}, updates)


ORDERS = TablePair("orders", ("o_orderkey",), "o_orderkey", ("o_custkey", "o_orderstatus", "o_totalprice", "o_orderpriority"), "o_totalprice", "o_totalprice + 1")
EVENTS = TablePair("events", ("event_id",), "event_id", ("user_id", "event_type", "value", "props"), "value", "value + 1")
DOCUMENTS = TablePair("documents", ("doc_id",), "doc_id", ("text", "lang", "source", "n_chars"), "text", "concat(text, '!')")
PAGES = TablePair("pages", ("page_id",), "page_id", ("url", "html"), "html", "concat(html, '!')")
EMBEDDINGS = TablePair("embeddings", ("vec_id",), "vec_id", ("embedding", "label"), "label", "label + 1")
TURNS = TablePair("conversations", ("conv_id", "turn"), "conv_id * 8 + turn", ("role", "text"), "text", "concat(text, '!')")
CUSTOMER = TablePair("customer", ("c_custkey",), "c_custkey", ("c_name", "c_nationkey", "c_acctbal", "c_mktsegment"), "c_acctbal", "c_acctbal + 1")
PART = TablePair("part", ("p_partkey",), "p_partkey", ("p_name", "p_brand", "p_type", "p_size", "p_retailprice"), "p_size", "p_size + 1")
SUPPLIER = TablePair("supplier", ("s_suppkey",), "s_suppkey", ("s_name", "s_nationkey", "s_acctbal"), "s_acctbal", "s_acctbal + 1")
NATION = TablePair("nation", ("n_nationkey",), "n_nationkey", ("n_name", "n_regionkey"), "n_regionkey", "n_regionkey + 1")


def run_pair(pair: TablePair, method, show: dict[str, str] | None = None):
    """A query: the method on the pair's frames; ``show`` maps output columns to expressions over the log."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        found = method(*pair.frames(spark, sf_dir), pair.spec)
        return found if show is None else found.select("op", "seq", *pair.key, *[F.expr(e).alias(n) for n, e in show.items()])

    return query


def with_digest(method, **options):
    """Wrap a digest method so that it takes the full old snapshot."""

    def run(prev: DataFrame, cur: DataFrame, spec: SnapshotSpec) -> DataFrame:
        found = method(digest_snapshot(prev, spec), cur, spec, **options)
        return found[0] if isinstance(found, tuple) else found

    return run


def located(pair: TablePair, method, show: dict[str, str] | None = None):
    """Locator methods read the stored table itself; the pair's new side is written first, as a source would."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        prev, cur = pair.frames(spark, sf_dir)
        stored = Workspace(spark, "snapshot").put(cur, "new")
        found = method(digest_snapshot(prev, pair.spec), stored, pair.spec)
        return found if show is None else found.select("op", "seq", *pair.key, *[F.expr(e).alias(n) for n, e in show.items()])

    return query


def placed(pair: TablePair, spark: SparkSession, sf_dir: str, mode: str, size: int, updates: int = 20, edits: bool = True) -> tuple[DataFrame, DataFrame]:
    """The pair with positions: the old one in key order, the new one moved by a closed-form rule."""
    if edits:
        prev, cur = pair.frames(spark, sf_dir, updates)
    else:
        prev = cur = read_table(spark, sf_dir, pair.table).select(*pair.key, *pair.values)
    key = F.col(pair.key[0])
    return prev.withColumn("pos", key), cur.withColumn("pos", position(key, mode, size))


def window_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Window method behind Spark's readers, with buffers and halos for every waiting row: the exact log, unfiltered."""
    prev, cur = placed(ORDERS, spark, sf_dir, "block_reverse", 100)
    return diff_window(prev, cur, ORDERS.spec, aging_rows=2_000, segments=4)


def window_paired(segments: int | None):
    """Window method on two stored snapshots in position order, read in step without an exchange; the exact log, unfiltered."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        work = Workspace(spark, "paired")
        for name, side in zip(("old", "new"), placed(ORDERS, spark, sf_dir, "block_reverse", 100)):
            work.put(side.repartitionByRange(3, "pos").sortWithinPartitions("pos").drop("pos"), name, ordered=True)
        return read_paired(spark, work.path("old"), work.path("new"), ORDERS.spec, aging_rows=2_000, segments=segments)

    return query


def auto_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The method that the cost model chooses for a small pair: the in-memory probe."""
    return diff(*ORDERS.frames(spark, sf_dir), ORDERS.spec)


def auto_exact_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """No error allowed, and rows near their places: the window."""
    return diff(*placed(ORDERS, spark, sf_dir, "block_reverse", 100), ORDERS.spec, max_error=0, pos="pos")


def method_choices(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the cost model chooses from a small to a large pair, without and with error, with and without positions."""
    rows = []
    for n in (1e5, 1e9, 1e12):
        for error, near in ((0.0, False), (0.0, True), (1e-6, False)):
            s = cost.PairStats(rows=n, row_bytes=150, aging_rows=1e5 if near else None)
            rows.append((n, error, near, cost.choose_method(s, error)["method"]))
    return spark.createDataFrame(rows, "rows double, max_error double, near boolean, method string")


def window_small_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Too small an aging buffer on equal snapshots: a redundant pair for every row that is displaced before its partner comes."""
    prev, cur = placed(EVENTS, spark, sf_dir, "block_reverse", 1000, edits=False)
    return diff_window(prev, cur, EVENTS.spec, aging_rows=100, segments=1, block_rows=1)


def band_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    prev, cur = placed(ORDERS, spark, sf_dir, "block_reverse", 3000)
    return diff_band(prev, cur, ORDERS.spec, block_rows=110, horizon_blocks=10)


def filter_pairs_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    prev, cur = placed(ORDERS, spark, sf_dir, "block_reverse", 3000)
    log = diff_band(prev, cur, ORDERS.spec, block_rows=110, horizon_blocks=10)
    return ch.filter_redundant_pairs(log, ORDERS.spec, digest_snapshot(prev, ORDERS.spec))


def extra_messages_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    prev, cur = placed(ORDERS, spark, sf_dir, "block_reverse", 3000)
    log = diff_band(prev, cur, ORDERS.spec, block_rows=110, horizon_blocks=10)
    return quality.extra_messages(log, prev, cur, ORDERS.spec)


def redundant_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    prev, cur = placed(ORDERS, spark, sf_dir, "block_reverse", 3000)
    log = diff_band(prev, cur, ORDERS.spec, block_rows=110, horizon_blocks=10)
    return quality.redundant_pairs(log, ORDERS.spec).groupBy("kind").agg(F.count("*").alias("n"))


def distance_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    prev, cur = placed(ORDERS, spark, sf_dir, "block_reverse", 100, edits=False)
    return quality.snapshot_distance(prev, cur, ORDERS.spec)


def required_aging_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    prev, cur = placed(ORDERS, spark, sf_dir, "block_reverse", 1000, edits=False)
    return quality.required_aging_rows(prev, cur, ORDERS.spec, chunk=777)


def reversed_extra(pair: TablePair, spark: SparkSession, sf_dir: str, size: int, aging_rows: int, block_rows: int = 1, values: tuple[str, ...] | None = None) -> DataFrame:
    """(messages, peak): what the window sends for two equal snapshots, one reversed blockwise, beside the waiting rows at the peak.

    The snapshots are equal, so every message is extra.
    """
    spec = SnapshotSpec(pair.key, values or pair.values)
    prev, cur = placed(pair, spark, sf_dir, "block_reverse", size, edits=False)
    prev, cur = (d.select(*spec.key, *spec.value, "pos") for d in (prev, cur))
    log = diff_window(prev, cur, spec, aging_rows=aging_rows, segments=1, block_rows=block_rows)
    need = quality.required_aging_rows(prev, cur, spec).select(F.col("aging_rows").alias("peak"))
    return log.agg(F.count("*").alias("extra")).crossJoin(need)


def _sweep(runs: dict[tuple, DataFrame], names: str) -> DataFrame:
    out = None
    for key, df in runs.items():
        one = df.select(*[F.lit(v).alias(n) for n, v in zip(names.split(), key)], "extra", "peak")
        out = one if out is None else out.unionByName(one)
    return out


def aging_sweep_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Extra messages against aging capacity, for one pair: none once the capacity reaches the peak of waiting rows."""
    return _sweep({(rows,): reversed_extra(EVENTS, spark, sf_dir, 400, rows) for rows in (50, 100, 199, 200, 400)}, "aging_rows")


def block_sweep_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Extra messages against input block size, well above the critical capacity: no effect."""
    return _sweep({(rows,): reversed_extra(EVENTS, spark, sf_dir, 400, 1000, rows) for rows in (20, 50, 200)}, "block_rows")


#: Record sizes of the ablation: the compared columns of ``documents`` from a few bytes to whole texts.
RECORDS = {"narrow": ("lang",), "middle": ("lang", "source", "n_chars"), "wide": ("text", "lang", "source", "n_chars")}


def record_sweep_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Extra messages against record size, the aging capacity counted in rows: no effect, below the critical capacity as above it."""
    return _sweep({(name, rows): reversed_extra(DOCUMENTS, spark, sf_dir, 100, rows, 1, own) for name, own in RECORDS.items() for rows in (20, 60)}, "record aging_rows")


#: Three sizes of snapshot (tables of different row counts), and the reversals that set the distance.
SIZES = {"part": PART, "orders": ORDERS, "events": EVENTS}
TURNS_OF = (50, 200, 500, 1000)
FIXED_AGING = 150


def distance_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Extra messages against distance at a fixed capacity, for three sizes: none below the critical distance, rising above it."""
    out = None
    for name, pair in SIZES.items():
        for size in TURNS_OF:
            prev, cur = placed(pair, spark, sf_dir, "block_reverse", size, edits=False)
            gap = quality.snapshot_distance(prev, cur, pair.spec).select(F.round("distance", 6).alias("distance"))
            one = reversed_extra(pair, spark, sf_dir, size, FIXED_AGING).crossJoin(gap).select(F.lit(name).alias("name"), F.lit(size).alias("size"), "distance", "extra", "peak")
            out = one if out is None else out.unionByName(one)
    return out


def critical_distances(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each of the three sizes, the largest distance of the sweep without an extra message, and its average displacement in rows."""
    found = distance_sweep(spark, sf_dir).where("extra = 0").groupBy("name").agg(F.max("distance").alias("distance"))
    out = None
    for name, pair in SIZES.items():
        one = read_table(spark, sf_dir, pair.table).agg(F.count("*").alias("n")).select(F.lit(name).alias("name"), "n")
        out = one if out is None else out.unionByName(one)
    return found.join(out, "name").select("name", "distance", F.round(F.col("distance") * F.col("n") / 2, 2).alias("displacement"))


def random_places(spark: SparkSession, sf_dir: str, mean: int) -> tuple[DataFrame, DataFrame]:
    prev = read_table(spark, sf_dir, "events").select("event_id", "value")
    return prev.withColumn("pos", F.col("event_id")), random_shift(prev, "event_id", mean)


def distance_random_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.snapshot_distance(*random_places(spark, sf_dir, 200), SnapshotSpec(("event_id",), ("value",)))


def required_aging_random_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.required_aging_rows(*random_places(spark, sf_dir, 200), SnapshotSpec(("event_id",), ("value",)), chunk=1000)


def window_random_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Window on randomly shifted rows with buffers for the largest displacement: no message is extra, so only edits show."""
    spec = SnapshotSpec(("event_id",), ("value",))
    prev, cur = random_places(spark, sf_dir, 200)
    edited = F.when(key_class(F.col("event_id")) < 10, F.col("value") + 1).otherwise(F.col("value"))
    return diff_window(prev, cur.withColumn("value", edited), spec, aging_rows=1_000, segments=3)


def digest_nested_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Digest differential over arrays in which a null moves by one place: every such row is an update."""
    spec = SnapshotSpec(("vec_id",), ("v",))
    df = read_table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    hole = lambda at: F.transform("embedding", lambda x, i: F.when(i != at, x))
    old = df.select("vec_id", hole(F.lit(0)).alias("v"))
    new = df.select("vec_id", hole(F.when(F.col("vec_id") % 3 == 0, F.lit(1)).otherwise(F.lit(0))).alias("v"))
    return jd.diff_hash_digest(digest_snapshot(old, spec), new, spec).select("op", "seq", "vec_id")


def lossless_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jd.diff_lossless(*ORDERS.frames(spark, sf_dir), ORDERS.spec)


def change_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Messages by operation, by priority, and in all, in one pass with grouping sets."""
    _order_log(spark, sf_dir).createOrReplaceTempView("snapdelta_order_log")
    return spark.sql("SELECT op, o_orderpriority, count(*) AS n FROM snapdelta_order_log GROUP BY GROUPING SETS ((op), (o_orderpriority), ())")


def version_chains_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Messages of three versions with the versions before and after them in their key's chain."""
    v0, v1 = ORDERS.frames(spark, sf_dir)
    v2 = make_pair(v1, F.col("o_orderkey"), {"o_totalprice": F.expr("o_totalprice + 1")}, turn=1)[1]
    logs = [jd.diff_merge(a, b, ORDERS.spec).withColumn("version", F.lit(k)) for k, (a, b) in enumerate(((v0, v1), (v1, v2)), 1)]
    return ch.versions(logs[0].unionByName(logs[1]), ORDERS.spec).select("o_orderkey", "version", "op", "before", "after", "first", "last")


def change_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = st.change_windows(_event_log(spark, sf_dir), "ts", "2 days", "1 day")
    return found.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "op", "n")


def json_keys_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """JSON values compared as maps: texts that only order their keys differently are equal."""
    df = read_table(spark, sf_dir, "events").select("event_id", F.from_json("props", "map<string,string>").alias("props"))
    turned = F.map_from_entries(F.reverse(F.map_entries("props")))
    new = df.withColumn("props", F.when(F.col("event_id") % 7 == 0, F.map_concat(F.coalesce("props", F.create_map().cast("map<string,string>")), F.create_map(F.lit("zz"), F.lit("1")))).otherwise(turned))
    spec = SnapshotSpec(("event_id",), ("props",))
    return jd.diff_hash_digest(digest_snapshot(df, spec), new, spec).select("op", "seq", "event_id")


def multiset_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = read_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice")
    prev, cur = make_pair(df, F.expr("l_orderkey * 8 + l_linenumber").cast("long"), {"l_quantity": F.expr("l_quantity + 1")})
    return jd.diff_multiset(prev, cur)


def pruned_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Equal key buckets are dropped by fingerprint first; only few rows change, so most buckets go."""
    df = read_table(spark, sf_dir, "orders").select(*ORDERS.key, *ORDERS.values)
    cur = df.withColumn("o_totalprice", F.when(F.col("o_orderkey") % 5000 == 7, F.col("o_totalprice") + 1).otherwise(F.col("o_totalprice")))
    return jd.diff_hash(*jd.prune_equal_blocks(df, cur, ORDERS.spec), ORDERS.spec)


def apply_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    prev, cur = ORDERS.frames(spark, sf_dir)
    return ch.apply_changes(prev, jd.diff_merge(prev, cur, ORDERS.spec), ORDERS.spec)


def invert_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    prev, cur = ORDERS.frames(spark, sf_dir)
    return ch.invert(jd.diff_hash(prev, cur, ORDERS.spec), prev, ORDERS.spec)


def check_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Count of differences between the applied log of the band method and the new snapshot: zero."""
    prev, cur = placed(ORDERS, spark, sf_dir, "block_reverse", 3000)
    log = diff_band(prev, cur, ORDERS.spec)
    return quality.check_changes(prev, log, cur, ORDERS.spec).agg(F.count("*").alias("wrong"))


def state_chain_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three snapshots, each run reading the state that the run before has saved; the two logs composed."""
    v0, v1 = ORDERS.frames(spark, sf_dir)
    v2 = make_pair(v1, F.col("o_orderkey"), {"o_totalprice": F.expr("o_totalprice + 1")}, turn=1)[1]
    first, state = differential(SnapshotState.save(v0, ORDERS.spec), v1, ORDERS.spec)
    second, _ = differential(state, v2, ORDERS.spec, keep="full")
    return ch.compose(first, second, ORDERS.spec)


def state_runs_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As the chain, but the saved sides are left as unsorted runs, which the match sorts as it reads."""
    v0, v1 = ORDERS.frames(spark, sf_dir)
    return differential(SnapshotState.save(v0, ORDERS.spec, layout="runs"), v1, ORDERS.spec, layout="runs")[0]


def logged_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The log as it is stored for a warehouse, deletes in a folder of their own, and read back."""
    work = Workspace(spark, "log")
    log = jd.diff_merge(*ORDERS.frames(spark, sf_dir), ORDERS.spec)
    ch.write_log(ch.order_for_apply(log, ORDERS.spec), work.path("orders"), "v1")
    return spark.read.parquet(work.path("orders")).where("snapshot_id = 'v1'").select("op", F.col("seq").cast("int").alias("seq"), *ORDERS.key, *ORDERS.values)


def change_rate_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    prev, cur = ORDERS.frames(spark, sf_dir)
    return quality.change_rate(jd.diff_merge(prev, cur, ORDERS.spec), cur).select(F.round("change_rate", 9).alias("change_rate"))


def asof_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """State after version 2 of a log whose version 1 inserts the old snapshot."""
    prev, cur = ORDERS.frames(spark, sf_dir)
    start = prev.select(F.lit("insert").alias("op"), F.lit(2).alias("seq"), *ORDERS.key, *ORDERS.values, F.lit(1).alias("version"))
    log = start.unionByName(jd.diff_merge(prev, cur, ORDERS.spec).withColumn("version", F.lit(2)))
    return ch.as_of(log, ORDERS.spec, 2)


def missed_orders(bits: int):
    """Updates, and those that a digest of so many bits of the price misses (in cents, a form that oracles can build)."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        spec = SnapshotSpec(("o_orderkey",), ("o_totalprice",))
        prev, cur = (d.select("o_orderkey", "o_totalprice") for d in ORDERS.frames(spark, sf_dir))
        log = jd.diff_merge_digest(digest_snapshot(prev, spec, bits, "md5", cents=True), cur, spec, bits, "md5", cents=True)
        missed = quality.missed_changes(log, prev, cur, spec).agg(F.count("*").alias("missed"))
        return jd.diff_merge(prev, cur, spec).where("op = 'update'").agg(F.count("*").alias("updates")).crossJoin(missed)

    return query


def digest_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = read_table(spark, sf_dir, "orders")
    return df.select("o_orderkey", digest(types_of(df, ["o_custkey", "o_orderstatus", "o_totalprice"]), 60, "md5", cents=True).alias("digest"))


def block_digest_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Block images of both sides of a pair; blocks with other images hold a change."""
    spec = SnapshotSpec(("o_orderkey",), ("o_custkey", "o_totalprice"))
    df = read_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_totalprice")
    edited = df.withColumn("o_totalprice", F.when(F.col("o_orderkey") % 1000 == 5, F.col("o_totalprice") + 1).otherwise(F.col("o_totalprice")))
    old, new = (jd.block_digest(d.withColumn("pos", F.col("o_orderkey")), spec, bits=60, algo="md5", cents=True) for d in (df, edited))
    met = old.join(new.withColumnRenamed("x", "y"), ["block", "n"])
    return met.select("block", "n", F.col("x").alias("digest"), (F.col("x") != F.col("y")).alias("changed"))


def compression_factors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Average bytes of a record over those of key and 64-bit digest, for narrow to wide tables."""
    sizes = {"orders": "28 + length(o_orderstatus) + length(o_orderpriority)", "documents": "16 + length(text) + length(lang) + length(source)", "pages": "8 + length(url) + length(html)"}
    out = None
    for table, size in sizes.items():
        one = read_table(spark, sf_dir, table).agg(F.round(F.avg(F.expr(f"cast({size} as double)")) / 16, 6).alias("factor")).select(F.lit(table).alias("name"), "factor")
        out = one if out is None else out.unionByName(one)
    return out


def _order_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jd.diff_merge(*ORDERS.frames(spark, sf_dir), ORDERS.spec)


def change_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    log = _order_log(spark, sf_dir).where("op <> 'delete'")
    return log.rollup("op", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level"))


def change_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    log = _order_log(spark, sf_dir).where("op <> 'delete'")
    return log.cube("op", "o_orderstatus").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level"))


def change_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 10 customers with most changed orders (a report, so limited)."""
    log = _order_log(spark, sf_dir).where("op <> 'delete'")
    return log.groupBy("o_custkey").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "o_custkey").limit(10)


def change_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dense rank of changed orders by new price inside a priority."""
    log = _order_log(spark, sf_dir).where("op = 'update'")
    order = Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"))
    return log.select("o_orderkey", "o_orderpriority", F.dense_rank().over(order).alias("rank"))


def _event_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = read_table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "value")
    pair = make_pair(df, F.col("event_id"), {"value": F.expr("value + 1")})
    return jd.diff_merge(*pair, SnapshotSpec(("event_id",), ("ts", "user_id", "value"))).where("op <> 'delete'")


def change_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = st.change_windows(_event_log(spark, sf_dir), "ts", "1 day")
    return found.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "op", "n")


def change_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = st.change_sessions(_event_log(spark, sf_dir), "ts", "user_id", "6 hours")
    return found.select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


def stream_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The pair as two file streams, a chunk of places at a time, through the streaming window differential.

    Rows move less than 50 places, so a horizon of 100 and no delay keep the state to a chunk and a horizon.
    """
    spec = SnapshotSpec(("event_id",), ("value",))
    prev, cur = (d.select("event_id", "value", F.col("pos").cast("long").alias("pos")) for d in placed(EVENTS, spark, sf_dir, "block_reverse", 50))
    work = Workspace(spark, "stream")
    last = int(max(d.agg(F.max("pos")).first()[0] or 0 for d in (prev, cur)))
    chunk = max(50, (last // 150 + 1) * 50)
    streams = []
    for name, side in (("old", prev), ("new", cur)):
        # Files of a stream come in the order of their times, so the chunks are written one after another.
        for low in range(0, last + 1, chunk):
            side.where(F.col("pos").between(low, low + chunk - 1)).coalesce(1).write.mode("append").parquet(work.path(name))
        st.with_sentinels(side.limit(0), "pos", last, 10 * last + 10_000).coalesce(1).write.mode("append").parquet(work.path(name))
        streams.append(st.read_chunks(spark, work.path(name), side))
    found = st.diff_stream(*streams, spec, horizon=100)
    run = found.where("op <> 'match'").writeStream.format("parquet").option("path", work.path("log")).option("checkpointLocation", work.path("progress")).outputMode("append").trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.read.schema(found.schema).parquet(work.path("log"))


def measured_methods(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measured twin of the cost table on the pair of orders: bytes read, exchanged and spilled by each method, CPU, and what it keeps for the next run."""
    work = Workspace(spark, "measured")
    prev, cur = (work.put(d, name) for d, name in zip(ORDERS.frames(spark, sf_dir), ("old", "new")))
    states = {kind: SnapshotState.save(prev, ORDERS.spec, kind) for kind in ("full", "digest", "locator")}
    kept = {kind: measure.folder_bytes(spark, f"{shared_dir(spark)}/{state.table}") for kind, state in states.items()}
    digests = states["digest"].read(spark)
    runs = {
        "read": (lambda: measure.read_only(prev, cur), 0),
        "merge": (lambda: jd.diff_merge(states["full"].read(spark), cur, ORDERS.spec), kept["full"]),
        "hash": (lambda: jd.diff_hash(states["full"].read(spark), cur, ORDERS.spec), kept["full"]),
        "merge_digest": (lambda: jd.diff_merge_digest(digests, cur, ORDERS.spec), kept["digest"]),
        "hash_digest": (lambda: jd.diff_hash_digest(digests, cur, ORDERS.spec), kept["digest"]),
        "probe_digest": (lambda: jd.diff_probe_digest(digests, cur, ORDERS.spec), kept["digest"]),
        "hash_locator": (lambda: jd.diff_hash_locator(states["locator"].read(spark), cur, ORDERS.spec), kept["locator"]),
        "window": (lambda: read_paired(spark, work.path("old"), work.path("new"), ORDERS.spec), 0),
    }
    rows = []
    for name, (make, size) in runs.items():
        found = measure.measure(make, spark)
        rows.append((name, found["bytes_read"], found["shuffle_bytes"], found["spill_bytes"], found["cpu_s"], float(size)))
    for state in states.values():
        state.drop(spark)
    work.drop()
    return spark.createDataFrame(rows, "method string, bytes_read double, shuffle_bytes double, spill_bytes double, cpu_s double, state_bytes double")


def fifo_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The exact window algorithm as a stateful stream: both sides in one stream of chunks, the queues kept in the state."""
    sides = placed(EVENTS, spark, sf_dir, "block_reverse", 50)
    image = lambda df: digest(types_of(df, ["value"]))
    tagged = [d.select(F.lit(0).cast("long").alias("segment"), F.lit(k).alias("side"), F.col("pos").cast("long").alias("pos"), F.col("event_id").cast("long").alias("k"), image(d).alias("d"), F.col("value").cast("string").alias("v")) for k, d in enumerate(sides, 1)]
    both = tagged[0].unionByName(tagged[1])
    work, last = Workspace(spark, "fifo"), int(both.agg(F.max("pos")).first()[0] or 0)
    chunk = max(50, (last // 150 + 1) * 50)
    for low in range(0, last + 1, chunk):
        both.where(F.col("pos").between(low, low + chunk - 1)).coalesce(1).write.mode("append").parquet(work.path("in"))
    end = spark.createDataFrame([(0, 0, last + 1, None, None, None)], "segment long, side int, pos long, k long, d long, v string")
    end.coalesce(1).write.mode("append").parquet(work.path("in"))
    found = st.diff_fifo_stream(st.read_chunks(spark, work.path("in"), both), block_rows=20, aging_rows=2_000)
    run = found.writeStream.format("parquet").option("path", work.path("log")).option("checkpointLocation", work.path("progress")).outputMode("append").trigger(availableNow=True).start()
    run.awaitTermination()
    log = spark.read.schema(found.schema).parquet(work.path("log"))
    return log.select("op", F.col("k").alias("event_id"), F.col("v").cast("double").alias("value"))


def cost_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = cost.cost_table(spark)
    return found.select("method", "file_mb", F.round("io_blocks", 3).alias("io_blocks"), F.round("savings", 6).alias("savings"), F.round("intermediate_blocks", 3).alias("intermediate_blocks"))


def cost_sweep(what: str, values: list[float]):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return cost.cost_sweep(spark, what, values).select("method", what, F.round("io_blocks", 3).alias("io_blocks"))

    return query


def error_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = cost.CostParams().records
    rows = [(b, cost.p_clean(cost.collision_prob(b), n), cost.expected_clean_runs(cost.collision_prob(b), n)) for b in (16, 24, 32)]
    df = spark.createDataFrame(rows, "bits int, p_clean double, expected_runs double")
    return df.select("bits", F.round("p_clean", 6).alias("p_clean"), F.round("expected_runs", 1).alias("expected_runs"))


