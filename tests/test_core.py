"""Differentials, window kernel, measures and cost model on hand-made and random snapshots."""

import random

import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from snapdelta.functions.digest import digest, types_of
from snapdelta.operators import changes as ch
from snapdelta.operators import join_diff as jd
from snapdelta.operators.classify import digest_snapshot, locator_snapshot
from snapdelta.operators.window_diff import diff_band, diff_window, run_kernel
from snapdelta.plans import cost, quality
from snapdelta.session import Workspace
from snapdelta.sources.pairs import make_pair, random_swap
from snapdelta.sources.scan import read_snapshot, with_position
from snapdelta.sources.state import SnapshotState
from snapdelta.spec import PositionSpec, SnapshotError, SnapshotSpec, last_by, validate

SPEC = SnapshotSpec(("k",), ("a", "b"))
KIND = "k long, a string, b long"


def frames(spark, old, new, kind=KIND):
    return spark.createDataFrame(old, kind), spark.createDataFrame(new, kind)


def log_of(df):
    return sorted((r.op, r.k, r.a, r.b) for r in df.collect())


METHODS = {
    "merge": jd.diff_merge,
    "hash": jd.diff_hash,
    "merge_digest": lambda p, c, s: jd.diff_merge_digest(digest_snapshot(p, s), c, s),
    "hash_digest": lambda p, c, s: jd.diff_hash_digest(digest_snapshot(p, s), c, s),
    "probe": lambda p, c, s: jd.diff_probe_digest(digest_snapshot(p, s), c, s),
    "setops": jd.diff_setops,
}


@pytest.mark.parametrize("method", METHODS)
def test_micro_fixtures(spark, method):
    run = METHODS[method]
    cases = [
        ([(1, "a", 1), (2, "b", 1), (3, "c", 1)], [(2, "b", 1), (3, "x", 1), (4, "d", 1)], [("delete", 1, None, None), ("insert", 4, "d", 1), ("update", 3, "x", 1)]),
        ([], [(1, "a", 1)], [("insert", 1, "a", 1)]),
        ([(1, "a", 1)], [], [("delete", 1, None, None)]),
        ([], [], []),
        ([(k, "a", 1) for k in (1, 2, 3)], [(1, "a", 1)], [("delete", 2, None, None), ("delete", 3, None, None)]),
        ([(1, None, 7)], [(1, "7", None)], [("update", 1, "7", None)]),
        ([(1, None, None)], [(1, None, None)], []),
        ([(1, None, None)], [(1, None, 0)], [("update", 1, None, 0)]),
    ]
    for old, new, expected in cases:
        assert log_of(run(*frames(spark, old, new), SPEC)) == expected


def test_values_that_only_look_different(spark):
    spec = SnapshotSpec(("k",))
    old = spark.sql("SELECT 1 AS k, 0.0D AS x, double('NaN') AS y, map('a', 1, 'b', 2) AS m")
    new = spark.sql("SELECT 1L AS k, -0.0D AS x, double('NaN') AS y, map('b', 2, 'a', 1) AS m")
    for method in ("merge", "merge_digest", "hash_digest"):
        assert METHODS[method](old.withColumn("k", F.col("k").cast("long")), new, spec).count() == 0


def test_digest_is_not_blind_to_nulls_or_joins(spark):
    rows = spark.createDataFrame([(None, "7"), ("7", None), ("a", "bc"), ("ab", "c"), (None, None)], "x string, y string")
    for algo in ("xxhash", "murmur", "crc", "md5", "sha2"):
        d = digest(types_of(rows, ["x", "y"]), 64, algo)
        assert rows.select(d.alias("d")).distinct().count() == 5
    eight = rows.select(digest(types_of(rows, ["x"]), 8).alias("d")).agg(F.max("d")).first()[0]
    assert 0 <= eight < 256


def test_validation(spark):
    with pytest.raises(SnapshotError):
        validate(spark.createDataFrame([(1, "a", 1), (1, "b", 2)], KIND), SPEC, "full")
    with pytest.raises(SnapshotError):
        validate(spark.createDataFrame([(None, "a", 1)], KIND), SPEC, "full")
    with pytest.raises(SnapshotError):
        jd.diff_merge(spark.sql("SELECT 1L k, 'a' a, 'x' b"), spark.sql("SELECT 1L k, 'a' a, 1L b"), SPEC)
    with pytest.raises(SnapshotError):
        validate(spark.createDataFrame([(1, "a", 1)] * 9 + [(2, "a", 1)], KIND), SPEC, "approx")
    validate(spark.createDataFrame([(k, "a", 1) for k in range(200)], KIND), SPEC, "approx")
    assert SnapshotSpec.from_json(SPEC.to_json()) == SPEC
    best = last_by(spark.createDataFrame([(1, "a", 1), (1, "b", 2)], KIND), SPEC, "b").collect()
    assert [(r.k, r.a) for r in best] == [(1, "b")]


def test_multiset(spark):
    old, new = frames(spark, [(1, "a", 0), (1, "a", 0), (1, "b", 0)], [(1, "a", 0), (1, "c", 0)])
    got = sorted((r.op, r.a, r.multiplicity) for r in jd.diff_multiset(old, new).collect())
    assert got == [("delete", "a", 1), ("delete", "b", 1), ("insert", "c", 1)]


def test_kernel_frees_slots_and_displaces():
    rows = lambda ks: [((k,), ("d", k)) for k in ks]
    assert list(run_kernel(rows([1, 2, 3]), rows([3, 2, 1]), 1, 3)) == []
    late = list(run_kernel(rows([1, 2, 3, 4]), rows([2, 3, 4, 1]), 1, 0))
    assert {(m[0], m[1][0]) for m in late if m[1] == (1,)} == {(0, 1), (2, 1)}
    tail = list(run_kernel(rows([1]), rows([1, 2, 3]), 1, 5))
    assert sorted((m[0], m[1][0]) for m in tail) == [(2, 2), (2, 3)]


@settings(max_examples=60, deadline=None, suppress_health_check=[HealthCheck.function_scoped_fixture])
@given(st.lists(st.integers(0, 40), unique=True), st.lists(st.integers(0, 40), unique=True), st.integers(1, 6), st.integers(0, 12), st.sets(st.integers(0, 40)))
def test_kernel_log_always_leads_to_the_new_snapshot(old, new, block, aging, edited):
    before = {k: 0 for k in old}
    after = {k: int(k in edited) for k in new}
    messages = list(run_kernel([((k,), (v, v)) for k, v in before.items()], [((k,), (v, v)) for k, v in after.items()], block, aging))
    state = dict(before)
    for kind, (key,), row in sorted(messages, key=lambda m: m[0]):
        if kind == 0:
            state.pop(key, None)
        else:
            state[key] = row[1]
    assert state == after
    told = {key for _, (key,), _ in messages}
    assert told >= {k for k in before.keys() | after.keys() if before.get(k) != after.get(k)}


def test_capacity_rule_is_exact(spark):
    order = random_swap(1500, 60)
    place = {k: i for i, k in enumerate(order)}
    old = spark.createDataFrame([(k, "v", 1, k) for k in range(1500)], KIND + ", pos long")
    new = spark.createDataFrame([(k, "v", 1, place[k]) for k in range(1500)], KIND + ", pos long")
    need = quality.required_aging_rows(old, new, SPEC, chunk=100).first().aging_rows
    stream = lambda ks: [((k,), (0, k)) for k in ks]
    assert not list(run_kernel(stream(range(1500)), stream(order), 1, need))
    assert list(run_kernel(stream(range(1500)), stream(order), 1, need - 1))
    assert diff_window(old, new, SPEC, block_rows=1, aging_rows=need, segments=1).count() == 0
    assert diff_window(old, new, SPEC, aging_rows=quality.max_displacement(old, new, SPEC), segments=4).count() == 0
    distance = quality.snapshot_distance(old, new, SPEC).first()
    assert distance.total_displacement == sum(abs(k - place[k]) for k in place)


def test_window_band_and_filter_agree(spark):
    rng = random.Random(2)
    old = [(k, rng.choice("ab"), k, k) for k in range(300) if k % 17]
    new = [(k, "c" if k % 9 == 0 else a, b, 299 - p if 100 <= p < 200 else p) for k, a, b, p in [(k, dict((x[0], x[1]) for x in old).get(k, "n"), k, k) for k in range(300) if k % 13]]
    a, b = (spark.createDataFrame(rows, KIND + ", pos long") for rows in (old, new))
    exact = log_of(jd.diff_merge(a, b, SPEC))
    assert log_of(diff_window(a, b, SPEC, block_rows=5, aging_rows=500)) == exact
    state = digest_snapshot(a, SPEC)
    for log in (diff_window(a, b, SPEC, block_rows=5, aging_rows=7, segments=3), diff_window(a, b, SPEC, aging_rows=7, segments=3, halo_rows=0), diff_band(a, b, SPEC, block_rows=5, horizon_blocks=2)):
        assert quality.check_changes(a, log, b, SPEC).count() == 0
        assert log_of(ch.filter_redundant_pairs(log, SPEC, state)) == exact
        assert quality.extra_messages(log, a, b, SPEC).first().extra == log.count() - len(exact)


@pytest.fixture
def stored(spark):
    work = Workspace(spark, "test-core")
    df = spark.range(400).select(F.col("id").alias("k"), F.concat(F.lit("v"), "id").alias("a"), (F.col("id") * 2).alias("b"))
    return work.put(df.repartitionByRange(4, "k"), "snapshot", ordered=True)


@pytest.mark.parametrize("files,locators", [(2_000, 2_000_000), (0, 2_000_000), (2_000, 0)])
def test_locators_fetch_only_touched_files(spark, stored, monkeypatch, files, locators):
    from snapdelta.operators import fetch

    monkeypatch.setattr(fetch, "FILE_LIMIT", files)
    monkeypatch.setattr(fetch, "LOCATOR_LIMIT", locators)
    prev = stored.withColumn("a", F.when(F.col("k") == 7, F.lit("old")).otherwise(F.col("a"))).where("k <> 9").unionByName(spark.createDataFrame([(999, "gone", 1)], KIND))
    for method in (jd.diff_merge_locator, jd.diff_hash_locator):
        assert log_of(method(digest_snapshot(prev, SPEC), stored, SPEC)) == [("delete", 999, None, None), ("insert", 9, "v9", 18), ("update", 7, "v7", 14)]
    assert locator_snapshot(stored, SPEC).select("locator.file").distinct().count() == 4


def test_positions_follow_files(spark, stored):
    placed = with_position(stored, SnapshotSpec(("k",), position=PositionSpec()))
    assert sorted(r.pos for r in placed.select("pos").collect()) == list(range(400))
    with pytest.raises(SnapshotError):
        with_position(stored, SPEC)


def test_saved_state_joins_without_exchange(spark, stored):
    state = SnapshotState.save(stored.where("k <> 3"), SPEC, buckets=4)
    loaded = SnapshotState.load(spark, state.table)
    assert loaded == state
    found = jd.diff_merge_digest(loaded.read(spark), stored, SPEC)
    assert log_of(found) == [("insert", 3, "v3", 6)]
    plan = found._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[0]
    assert plan.count("Exchange hashpartitioning") == 1 and "SortMergeJoin" in plan
    state.drop(spark)


def test_plans_are_the_ones_asked_for(spark, stored):
    prev = digest_snapshot(stored, SPEC)
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    assert "ShuffledHashJoin" in plan(jd.diff_hash_digest(prev, stored, SPEC))
    probe = plan(jd.diff_probe_digest(prev, stored, SPEC))
    assert "BroadcastHashJoin" in probe and "RightOuter" in probe
    narrow = plan(jd.diff_hash_digest(prev, stored, SPEC))
    assert narrow.index("Exchange") < narrow.rindex("xxhash64")
    beyond = jd.diff_probe_digest(prev.where("k <> 9"), stored, SPEC, most=100)
    assert "ShuffledHashJoin" in plan(beyond) and log_of(beyond) == [("insert", 9, "v9", 18)]


def test_compose_and_invert(spark):
    v0, v1 = frames(spark, [(1, "a", 1), (2, "b", 2), (3, "c", 3)], [(2, "x", 2), (3, "c", 3), (4, "d", 4), (5, "e", 5)])
    v2 = spark.createDataFrame([(1, "z", 1), (3, "c", 3), (4, "d2", 4)], KIND)
    both = ch.compose(jd.diff_merge(v0, v1, SPEC), jd.diff_merge(v1, v2, SPEC), SPEC)
    assert log_of(both) == log_of(jd.diff_merge(v0, v2, SPEC))
    assert log_of(ch.invert(jd.diff_merge(v0, v1, SPEC), v0, SPEC)) == log_of(jd.diff_merge(v1, v0, SPEC))
    mid = ch.apply_changes(v0, both, SPEC)
    assert sorted(map(tuple, mid.collect())) == sorted(map(tuple, v2.collect()))


def test_pruning_keeps_all_changes(spark, stored):
    cur = stored.withColumn("b", F.when(F.col("k") == 5, F.lit(-1)).otherwise(F.col("b")))
    a, b = jd.prune_equal_blocks(stored, cur, SPEC, blocks=16)
    assert a.count() < 100 and log_of(jd.diff_hash(a, b, SPEC)) == [("update", 5, "v5", -1)]


def test_generator_counts(spark):
    orders = spark.read.parquet("/root/testdata/sf0.001/orders.parquet")
    old, new = make_pair(orders, F.col("o_orderkey"), {"o_totalprice": F.expr("o_totalprice + 1")})
    log = jd.diff_merge(old, new, SnapshotSpec(("o_orderkey",), ("o_totalprice",)))
    assert {r.op: r["count"] for r in log.groupBy("op").count().collect()} == {"insert": 17, "delete": 17, "update": 299}


def test_published_cost_figures():
    small, big = cost.CostParams(), cost.CostParams(file_mb=1024)
    expected = {"merge": (81920, 327680), "merge_digest": (51336, 205346), "merge_locator": (40833, 163333), "hash": (65536, 262144), "hash_digest": (18568, 205346), "hash_locator": (19660, 156779), "window": (32768, 131072)}
    for method, (a, b) in expected.items():
        assert abs(cost.io_cost(method, small) - a) < 1 and abs(cost.io_cost(method, big) - b) < 1
    assert [round(100 * cost.savings(m, big)) for m in cost.METHODS] == [0, 37, 50, 20, 37, 52, 60]
    assert round(cost.expected_clean_runs(2.3e-10, 1_789_570)) == 2430 and round(cost.expected_clean_runs(2.0**-32, 1_789_570)) == 2400
    assert [round(cost.critical_displacement(d, n, 150), 2) for d, n in ((0.44, 162_500), (0.34, 325_000), (0.24, 650_000))] == [5.11, 7.9, 11.16]
    assert round(100 * cost.break_even_rate("hash", big), 2) == 1.68 and round(100 * cost.break_even_rate("merge", big), 2) == 1.59
    assert cost.memory_threshold_mb("hash_locator", big) == 320 and cost.memory_threshold_mb("hash_digest", big) == 480
    assert cost.sort_io(10_000, 50) > cost.sort_io(10_000, 200) == 40_000


def test_method_choice():
    base = cost.PairStats(rows=6.7e11, row_bytes=150)
    choose = lambda s=base, **k: cost.choose_method(s, **k)["method"]
    assert choose(max_error=0) == "hash"
    assert choose(cost.PairStats(rows=1e5, row_bytes=150)) == "probe_digest"
    assert choose(cost.PairStats(rows=6.7e11, row_bytes=150, aging_rows=1e5)) == "window"
    assert choose(cost.PairStats(rows=6.7e11, row_bytes=150, aging_rows=1e5), max_error=0) == "window"
    assert choose(cost.PairStats(rows=6.7e11, row_bytes=150, aging_rows=1e8)) != "window"
    assert choose(cost.PairStats(rows=6.7e11, row_bytes=150, change_rate=1e-9)) == "hash_locator"
    assert choose(cost.PairStats(rows=6.7e11, row_bytes=150, change_rate=0.5, buckets=1 << 10)) == "merge_locator"
    assert choose(cost.PairStats(rows=6.7e11, row_bytes=24, change_rate=0.5, buckets=1 << 10)) == "merge_digest"
    assert cost.choose_method(base)["bits"] > 48 and cost.choose_method(base, max_error=0)["bits"] is None
    plan = cost.choose_method(base)
    assert plan["blocks"] == min(plan["costs"].values()) == cost.spark_cost(plan["method"], base, plan["bits"])


def test_automatic_differential(spark):
    from snapdelta.operators.auto import diff, run_method

    old = [(k, "a" if k % 3 else None, k, 9 - k if k < 10 else k) for k in range(60) if k % 7]
    new = [(k, "b" if k % 5 == 0 else "a" if k % 3 else None, k, k) for k in range(60) if k % 11]
    a, b = (spark.createDataFrame(rows, KIND + ", pos long") for rows in (old, new))
    exact = log_of(jd.diff_merge(a, b, SPEC))
    assert log_of(diff(a, b, SPEC)) == log_of(diff(a, b, SPEC, max_error=0)) == exact
    assert log_of(diff(a, b, SPEC, max_error=0, pos="pos")) == exact
    for name in ("merge", "hash", "probe_digest", "hash_digest", "merge_digest", "window"):
        assert log_of(diff(a, b, SPEC, method=name, pos="pos" if name == "window" else None)) == exact
    twice = a.unionByName(spark.createDataFrame([(1, "z", 99, 70)], KIND + ", pos long"))
    with pytest.raises(SnapshotError):
        diff(twice, b, SPEC)
    assert ("update", 1, "a", 1) in log_of(diff(twice, b, SPEC, on_duplicate="last_by:b"))
    with pytest.raises(SnapshotError):
        diff(a, b, SPEC, on_duplicate="guess")
    with pytest.raises(SnapshotError):
        run_method("best", a, b, SPEC)


def test_snapshot_formats(spark, tmp_path):
    (tmp_path / "fixed.txt").write_text("0001alice  12.5\n0002bob     3.0\n")
    fields = [("k", 1, 4, "long"), ("name", 5, 7, "string"), ("x", 12, 4, "double")]
    df = read_snapshot(spark, str(tmp_path / "fixed.txt"), SnapshotSpec(("k",), format="text", options={"fields": fields}))
    assert [tuple(r) for r in df.collect()] == [(1, "alice", 12.5), (2, "bob", 3.0)]
    for kind in ("csv", "json", "orc"):
        df.write.format(kind).save(str(tmp_path / kind))
        back = read_snapshot(spark, str(tmp_path / kind), SnapshotSpec(("k",), format=kind, schema="k long, name string, x double"))
        assert back.count() == 2


def test_paired_source_and_sql_function(spark, tmp_path):
    import json

    import pandas as pd

    from snapdelta.plans.sql import register
    from snapdelta.sources.paired import PairedSnapshots, read_paired

    old, new = [(k, f"v{k}") for k in range(500)], [(k, "x" if k % 50 == 0 else f"v{k}") for k in range(3, 505)]
    for name, rows in (("old", old), ("new", new)):
        (tmp_path / name).mkdir()
        for i, (low, high) in enumerate(((0, 190), (190, 200), (200, 1000))):
            pd.DataFrame(rows[low:high], columns=["k", "v"]).to_parquet(tmp_path / name / f"{i}.parquet", row_group_size=64)
    spark.dataSource.register(PairedSnapshots)
    spec = SnapshotSpec(("k",), ("v",))
    a, b = (spark.createDataFrame(r, "k long, v string") for r in (old, new))
    expected = sorted((r.op, r.k, r.v) for r in jd.diff_merge(a, b, spec).collect())
    got = lambda df: sorted((r.op, r.k, r.v) for r in df.collect())
    listed = lambda name: json.dumps([str(tmp_path / name / f"{i}.parquet") for i in range(3)])
    for segments in ("1", "4"):
        options = {"old": listed("old"), "new": listed("new"), "key": "k", "values": "v", "segments": segments, "aging_rows": "20"}
        assert got(spark.read.format("paired_snapshots").schema("op string, seq int, k long, v string").options(**options).load()) == expected
    for segments in (1, 3, 7, None):
        assert got(read_paired(spark, str(tmp_path / "old"), str(tmp_path / "new"), spec, aging_rows=20, segments=segments)) == expected
    assert len(got(read_paired(spark, str(tmp_path / "old"), str(tmp_path / "new"), spec, aging_rows=20, halo_rows=0, segments=7))) > len(expected)
    register(spark)
    a.withColumn("side", F.lit(1)).unionByName(b.withColumn("side", F.lit(2))).createOrReplaceTempView("both_sides")
    out = spark.sql("SELECT * FROM snapshot_diff(TABLE(SELECT side, k, v FROM both_sides) PARTITION BY k % 5 ORDER BY (k, side))")
    assert sorted((r.op, int(r.k), r.v) for r in out.collect()) == expected
    from snapdelta.plans.sql import register_log

    register_log(jd.diff_merge(a, b, spec), "kv")
    assert spark.sql("SELECT (SELECT count(*) FROM changes_kv) = (SELECT count(*) FROM changes_kv_deletes) + (SELECT count(*) FROM changes_kv_updates) + (SELECT count(*) FROM changes_kv_inserts)").first()[0]
    assert spark.sql("SELECT digest64(null) <> digest64('')").first()[0]


def test_paired_source_with_odd_keys_and_values(spark, tmp_path):
    from snapdelta.sources.paired import read_paired

    rows = [(f"k{i // 3}", i % 3, [float(i), None], {"a": i, "b": None}, float("nan") if i % 2 else 0.0, None if i % 5 else "t") for i in range(300)]
    kind = "k string, n int, x array<double>, m map<string,int>, d double, s string"
    old = spark.createDataFrame(rows, kind)
    new = [(k, n, x if i % 7 else [None, float(i)], dict(reversed(m.items())) if i % 11 else {"a": i}, -0.0 if d == 0.0 else d, s) for i, (k, n, x, m, d, s) in enumerate(rows) if i != 8]
    new = spark.createDataFrame(new, kind)
    for name, side in (("old", old), ("new", new)):
        side.coalesce(1).write.parquet(str(tmp_path / name))
    spec = SnapshotSpec(("k", "n"))
    keyed = lambda df: sorted((r.op, r.k, r.n) for r in df.collect())
    expected = keyed(jd.diff_merge(old, new, spec))
    assert len(expected) > 60
    assert keyed(read_paired(spark, str(tmp_path / "old"), str(tmp_path / "new"), spec, segments=2)) == expected
    assert keyed(jd.diff_merge_digest(digest_snapshot(old, spec), new, spec)) == expected
    assert keyed(jd.diff_lossless(old, new, spec)) == expected
    with pytest.raises(Exception, match="repeated keys"):
        read_paired(spark, str(tmp_path / "old"), str(tmp_path / "old"), SnapshotSpec(("k",), ("n",)), segments=1).collect()


@settings(max_examples=80, deadline=None, suppress_health_check=[HealthCheck.function_scoped_fixture])
@given(st.lists(st.integers(0, 40), unique=True), st.lists(st.integers(0, 40), unique=True), st.integers(1, 6), st.integers(0, 12), st.sets(st.integers(0, 40)), st.booleans())
def test_window_on_columns_equals_the_row_kernel(old, new, block, aging, edited, texts):
    import pyarrow as pa

    from snapdelta.operators.window_arrays import run_window

    key = (lambda k: f"key{k}") if texts else (lambda k: k)
    table = lambda rows: pa.table({"k": pa.array([key(k) for k, _ in rows], type=pa.string() if texts else pa.int64()), "v": pa.array([v for _, v in rows], type=pa.int64())})
    before, after = [(k, 0) for k in old], [(k, int(k in edited)) for k in new]
    blocks = max(-(-len(old) // block), -(-len(new) // block))
    pairs = ((table(before[i * block : (i + 1) * block]), table(after[i * block : (i + 1) * block])) for i in range(blocks))
    got = sorted((kind, k) for kind, rows in run_window(pairs, aging, ["k"], ["v"]) for k in rows.column("k").to_pylist())
    stream = lambda rows: [((key(k),), (v, v)) for k, v in rows]
    assert got == sorted((m[0], m[1][0]) for m in run_kernel(stream(before), stream(after), block, aging))


def test_repeated_keys_are_refused_by_windows(spark):
    a, b = (spark.createDataFrame(r, KIND + ", pos long") for r in ([(1, "a", 1, 0), (1, "b", 1, 1)], [(1, "a", 1, 0), (1, "c", 1, 1)]))
    for options in ({}, {"block_rows": 5}):
        with pytest.raises(Exception, match="repeated"):
            diff_window(a, b, SPEC, segments=1, **options).collect()


NESTED = st.one_of(st.none(), st.lists(st.one_of(st.none(), st.integers(0, 2)), max_size=3))


@settings(max_examples=12, deadline=None, suppress_health_check=[HealthCheck.function_scoped_fixture])
@given(st.lists(st.tuples(NESTED, NESTED, st.lists(NESTED, max_size=2), st.one_of(st.none(), st.dictionaries(st.sampled_from("ab"), st.one_of(st.none(), st.sampled_from([0.0, -0.0, 1.001, 1.002, float("nan")])), max_size=2))), min_size=2, max_size=8))
def test_methods_agree_on_nested_values(spark, values):
    kind = "k long, x array<int>, y struct<z:array<int>,m:map<string,double>>, w array<array<int>>"
    row = lambda k, v: (k, v[0], (v[1], v[3]), v[2])
    spec = SnapshotSpec(("k",))
    old = spark.createDataFrame([row(i, v) for i, v in enumerate(values)], kind)
    new = spark.createDataFrame([row(i, v) for i, v in enumerate(values[1:] + values[:1])], kind)
    keyed = lambda df: sorted((r.op, r.k) for r in df.collect())
    exact = keyed(jd.diff_merge(old, new, spec))
    for algo in ("xxhash", "md5", "lossless"):
        assert keyed(jd.diff_merge_digest(digest_snapshot(old, spec, 64, algo), new, spec, 64, algo)) == exact


def test_digests_see_nulls_fractions_and_maps_at_any_depth(spark):
    def images(values, kind, **options):
        df = spark.createDataFrame([(v,) for v in values], f"v {kind}")
        return [r[0] for r in df.select(digest(types_of(df, ["v"]), **options)).collect()]

    for algo in ("xxhash", "murmur", "md5", "sha2", "crc"):
        assert len(set(images([[None, 1], [1, None], [None], [], None, [0]], "array<int>", algo=algo))) == 6
        assert len(set(images([[[1, None]], [[None, 1]], [[1], [None]], [[1], []], [[], [1]], [None, [1]]], "array<array<int>>", algo=algo))) == 6
        assert len(set(images([1.001, 1.002, float("nan"), 1e18, 1e300, 0.0], "double", algo=algo))) == 6
        assert len(set(images([0.0, -0.0], "double", algo=algo))) == 1
        maps = images([({"a": 1, "b": None}, 2), ({"b": None, "a": 1}, 2), ({"a": None, "b": 1}, 2), (None, 2), ({}, None)], "struct<m:map<string,int>,x:int>", algo=algo)
        assert len(set(maps)) == 4 and maps[0] == maps[1]
    cents = images([float("nan"), 1e18, 1.001, 1.002], "double", algo="md5", cents=True)
    assert len(set(cents)) == 3 and cents[2] == cents[3]


def test_fingerprints_of_large_buckets_do_not_overflow(spark):
    many = spark.range(1 << 21).select(F.col("id").alias("k"), F.lit("x").alias("a"), F.lit(1).cast("long").alias("b"))
    a, b = jd.prune_equal_blocks(many, many, SPEC, blocks=1)
    assert a.count() == b.count() == 0


def test_nested_loop_agrees_on_small_pairs(spark):
    """The textbook baseline: every old row against every new one."""
    rng = random.Random(9)
    old = [(k, rng.choice("ab"), rng.randint(0, 3)) for k in rng.sample(range(60), 40)]
    new = [(k, rng.choice("ab"), rng.randint(0, 3)) for k in rng.sample(range(60), 40)]
    a, b = frames(spark, old, new)
    pairs = a.alias("o").crossJoin(b.alias("n"))
    met = pairs.where("o.k = n.k")
    updates = met.where("NOT (o.a <=> n.a AND o.b <=> n.b)").selectExpr("'update' AS op", "n.k", "n.a", "n.b")
    gone = a.join(met.select("o.k"), "k", "left_anti").selectExpr("'delete' AS op", "k", "cast(null AS string) AS a", "cast(null AS long) AS b")
    come = b.join(met.select("n.k"), "k", "left_anti").selectExpr("'insert' AS op", "k", "a", "b")
    assert log_of(updates.unionByName(gone).unionByName(come)) == log_of(jd.diff_merge(a, b, SPEC))


def test_measures_count_bytes_and_cpu(spark, stored):
    from snapdelta.plans.measure import folder_bytes, measure

    found = measure(lambda: stored.groupBy((F.col("k") % 7).alias("m")).count(), spark)
    assert found["bytes_read"] > 0 and found["shuffle_bytes"] > 0 and found["jvm_cpu_s"] > 0
    python = measure(lambda: stored.mapInArrow(lambda batches: batches, stored.schema), spark)
    assert python["python_cpu_s"] >= 0
    assert folder_bytes(spark, stored.inputFiles()[0]) > 0


def test_random_shift_equals_a_global_ranking(spark):
    from snapdelta.sources.pairs import random_shift, shifted

    df = spark.range(3000).select(F.col("id").alias("k"))
    got = {r.k: r.pos for r in random_shift(df, "k", 40, chunk=100).collect()}
    wish = {r.k: r.w for r in df.select("k", shifted(F.col("k"), 40).alias("w")).collect()}
    order = sorted(range(3000), key=lambda k: (wish[k], k))
    assert [got[k] for k in order] == list(range(3000))
    assert 20 < sum(abs(k - got[k]) for k in got) / 3000 < 60


def test_redundant_pairs_on_both_sides_of_the_broadcast_limit(spark, monkeypatch):
    a, b = (spark.createDataFrame(r, KIND + ", pos long") for r in ([(k, "a", 1, k) for k in range(50)], [(k, "a" if k % 3 else "b", 1, 49 - k) for k in range(50)]))
    log = diff_window(a, b, SPEC, aging_rows=1, block_rows=2, segments=1)
    exact = log_of(jd.diff_merge(a, b, SPEC))
    assert log.count() > len(exact)
    for limit in (1_000, 1):
        monkeypatch.setattr(ch, "PAIR_KEYS", limit)
        assert log_of(ch.filter_redundant_pairs(log, SPEC, digest_snapshot(a, SPEC))) == exact


def test_empty_and_tiny_sf_queries(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() > 0
    missing = set(__spark_entry__.oracle_sql()) - set(__spark_entry__.queries())
    assert not missing


def test_exact_queues_in_a_stream(spark, tmp_path):
    from snapdelta.streaming.diff_stream import diff_fifo_stream

    order = random_swap(200, 8, seed=4)
    rows = [(0, 1, i, i, 0, "v") for i in range(200)] + [(0, 2, p, k, int(k % 10 == 0), "n") for p, k in enumerate(order) if k % 25]
    kind = "segment long, side int, pos long, k long, d long, v string"
    for n, part in enumerate((rows[:150] + rows[200:350], rows[150:200] + rows[350:], [(0, 0, 999, None, None, None)])):
        spark.createDataFrame(part, kind).coalesce(1).write.mode("append").parquet(str(tmp_path / f"in/chunk={n}"))
    stream = spark.readStream.schema(kind).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in/*"))
    run = diff_fifo_stream(stream, 5, 500).writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    run.awaitTermination()
    got = sorted((r.op, r.k) for r in spark.read.parquet(str(tmp_path / "out")).collect())
    expected = [("delete", k) for k in range(0, 200, 25)] + [("update", k) for k in range(0, 200, 10) if k % 25]
    assert got == sorted(expected)


def test_chain_of_differentials_needs_no_exchange(spark, stored):
    from snapdelta.operators.chain import differential

    v1 = stored.withColumn("b", F.when(F.col("k") == 5, F.lit(-1)).otherwise(F.col("b")))
    log, state = differential(stored.where("k <> 3"), v1, SPEC)
    assert log_of(log) == [("insert", 3, "v3", 6), ("update", 5, "v5", -1)]
    for keep in ("digest", "full", "locator"):
        if keep == "locator":
            state = SnapshotState.save(v1, SPEC, "locator")
        log, state = differential(state, v1.where("k <> 9"), SPEC, keep="digest", layout="runs")
        assert log_of(log) == [("delete", 9, None, None)]
        assert "Exchange hashpartitioning" not in log._jdf.queryExecution().executedPlan().toString()
        log, state = differential(state, v1, SPEC, keep=keep if keep != "locator" else "digest")
        assert log_of(log) == [("insert", 9, "v9", 18)]


def test_late_rows_of_a_stream_are_repaired_by_the_pair_filter(spark, tmp_path):
    """A partner beyond the horizon leaves a delete and an insert; with the old digests they become what they were."""
    from snapdelta.streaming import diff_stream as sm

    spec = SnapshotSpec(("k",), ("v",))
    old, new = [(k, "a", k) for k in range(60)], [(k, "b" if k == 7 else "a", 55 if k in (5, 7) else k) for k in range(60)]
    streams = []
    for name, rows in (("old", old), ("new", new)):
        df = spark.createDataFrame(rows, "k long, v string, pos long")
        for low in range(0, 60, 20):
            df.where(F.col("pos").between(low, low + 19)).coalesce(1).write.mode("append").parquet(str(tmp_path / name))
        sm.with_sentinels(df.limit(0), "pos", 60, 10_000).coalesce(1).write.mode("append").parquet(str(tmp_path / name))
        streams.append(sm.read_chunks(spark, str(tmp_path / name), df))
    found = sm.diff_stream(*streams, spec, horizon=5)
    run = found.where("op <> 'match'").writeStream.format("parquet").option("path", str(tmp_path / "log")).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    run.awaitTermination()
    log = spark.read.parquet(str(tmp_path / "log")).withColumn("seq", F.when(F.col("op") == "delete", 0).otherwise(2))
    assert sorted((r.op, r.k) for r in log.collect()) == [("delete", 5), ("delete", 7), ("insert", 5), ("insert", 7)]
    prev = spark.createDataFrame(old, "k long, v string, pos long").select("k", "v")
    repaired = ch.filter_redundant_pairs(log.select("op", "seq", "k", "v"), spec, digest_snapshot(prev, spec))
    assert [(r.op, r.k, r.v) for r in repaired.collect()] == [("update", 7, "b")]


def test_logs_are_written_in_the_order_of_application(spark, tmp_path):
    old, new = frames(spark, [(1, "a", 1), (2, "b", 1), (3, "c", 1)], [(2, "b", 1), (3, "x", 1), (4, "d", 1)])
    log = jd.diff_merge(old, new, SPEC)
    parts = ch.order_for_apply(log, SPEC).rdd.glom().collect()
    assert all([r.seq for r in part] == sorted(r.seq for r in part) for part in parts)
    ch.write_log(log, str(tmp_path / "log"), "s1")
    back = spark.read.parquet(str(tmp_path / "log"))
    assert log_of(back) == log_of(log) and {r.snapshot_id for r in back.collect()} == {"s1"}
    assert quality.change_rate(log, new).first().change_rate == pytest.approx(2 / 3)
