"""Queries of the snapshot engine by name, and the DuckDB statements that give the same rows."""

from __future__ import annotations

import re

from snapdelta.operators import join_diff as jd
from snapdelta.plans import workloads as w

TEXT_MD5 = {"text_md5": "md5(text)"}


def _sides(pair: w.TablePair) -> str:
    """Common tables b, o (old) and n (new) of a pair."""
    changed = f"CASE WHEN c BETWEEN 2 AND 21 THEN {pair.update} ELSE {pair.changed} END AS {pair.changed}"
    return f"""
        b AS (SELECT *, ((((({pair.number})::BIGINT * 2654435761 + 12345) % 4294967296) >> 16) % 100) AS c FROM {pair.table}),
        o AS (SELECT * FROM b WHERE c <> 0),
        n AS (SELECT * REPLACE ({changed}) FROM b WHERE c <> 1)"""


def _log(pair: w.TablePair, show: dict[str, str] | None = None, old: str = "o", new: str = "n", match: str = "", values: str = "n") -> str:
    """The change log of two common tables, as a select."""
    first = pair.key[0]
    on = " AND ".join(f"o.{k} = n.{k}" for k in pair.key) + match
    differs = " OR ".join(f"o.{v} IS DISTINCT FROM n.{v}" for v in pair.values)
    keys = ", ".join(f"coalesce(o.{k}, n.{k}) AS {k}" for k in pair.key)
    shown = show or {v: v for v in pair.values}
    columns = ", ".join(f"{_qualified(e, values, pair)} AS {name}" for name, e in shown.items())
    kind = "CASE WHEN o.{0} IS NULL THEN {1} WHEN n.{0} IS NULL THEN {2} ELSE {3} END"
    return f"""
        SELECT {kind.format(first, "'insert'", "'delete'", "'update'")} AS op, {kind.format(first, 2, 0, 1)} AS seq, {keys}, {columns}
        FROM {old} o FULL JOIN {new} n ON {on}
        WHERE o.{first} IS NULL OR n.{first} IS NULL OR {differs}"""


def _qualified(text: str, side: str, pair: w.TablePair) -> str:
    return re.sub(r"\b(" + "|".join(pair.values) + r")\b", rf"{side}.\1", text)


def _diff(pair: w.TablePair, show: dict[str, str] | None = None) -> str:
    return f"WITH {_sides(pair)} {_log(pair, show)}"


_VALUES = ", ".join(w.ORDERS.values)
#: Blocks of 110 places; the new place is the reverse inside 3000.
_BAND = """
        op AS (SELECT *, o_orderkey // 110 AS blk FROM o),
        np AS (SELECT *, ((o_orderkey // 3000) * 3000 + 2999 - o_orderkey % 3000) // 110 AS blk FROM n)"""
_BAND_LOG = _log(w.ORDERS, None, "op", "np", " AND abs(o.blk - n.blk) <= 10")

_COST = """
    SELECT m AS method, {out},
        round(CASE m
            WHEN 'merge' THEN 5 * f WHEN 'hash' THEN 4 * f WHEN 'window' THEN 2 * f
            WHEN 'merge_digest' THEN 3 * f + 2 * f / ud
            WHEN 'merge_locator' THEN f + 4 * f / ul + x
            WHEN 'hash_digest' THEN CASE WHEN mb / ud <= 32 THEN f + 2 * f / ud ELSE 3 * f + 2 * f / ud END
            ELSE CASE WHEN mb / ul <= 32 THEN f + 2 * f / ul ELSE f + 3 * f / ul + x END
        END, 3) AS io_blocks
    FROM (SELECT *, mb * 64 AS f, rate * mb * 1048576 / 150 AS x FROM (SELECT {params} FROM (VALUES {values}) t(v)))
    CROSS JOIN (VALUES ('merge'), ('merge_digest'), ('merge_locator'), ('hash'), ('hash_digest'), ('hash_locator'), ('window')) g(m)"""


def _sweep(what: str, values: list[float]) -> str:
    params = {"file_mb": "v AS mb, 15.0::DOUBLE AS ud, 10.0::DOUBLE AS ul, 0.01::DOUBLE AS rate", "u": "1024.0::DOUBLE AS mb, v AS ud, v AS ul, 0.01::DOUBLE AS rate", "change_rate": "1024.0::DOUBLE AS mb, 15.0::DOUBLE AS ud, 10.0::DOUBLE AS ul, v AS rate"}[what]
    shown = {"file_mb": "mb AS file_mb", "u": "ud AS u", "change_rate": "rate AS change_rate"}[what]
    return _COST.format(out=shown, params=params, values=", ".join(f"({float(v)!r}::DOUBLE)" for v in values))


SIZES = [64, 128, 256, 320, 480, 512, 1024, 2048]
FACTORS = [1.0, 1.5, 2.0, 2.5, 5.0, 10.0, 15.0, 20.0, 50.0]
RATES = [0.0, 0.005, 0.01, 0.015, 0.02, 0.05, 0.2]

_ORDERS_DIFF = _diff(w.ORDERS)
_PLACES = """
    p AS (SELECT o_orderkey AS p1, (o_orderkey // {0}) * {0} + {0} - 1 - o_orderkey % {0} AS p2 FROM orders)"""


def _reversal(table: str, key: str, size: int, aging: int) -> str:
    """(extra, peak) of equal snapshots, one reversed in blocks of ``size``, by the closed form of a queue.

    In a block the first half of the old rows waits for its partners, which come in reverse, and
    the new ones likewise; the queue keeps the last ``aging`` of each half, so that many meet, and
    every other row sends a delete and an insert.
    """
    half = size // 2
    met = lambda rows: f"(least({aging}, least({rows}, {half})) + least({aging}, greatest(0, {rows} - {half})))"
    return f"""(SELECT (2 * ((n // {size}) * ({size} - {met(size)}) + (n % {size}) - {met(f"(n % {size})")}))::BIGINT AS extra,
        least({half}, greatest(n, 0))::BIGINT AS peak FROM (SELECT count(*) AS n FROM {table}))"""


def _rows_of(kind: str, runs: dict[str, str]) -> str:
    return " UNION ALL ".join(f"SELECT {shown}, extra, peak FROM {rows}" for shown, rows in runs.items())


_SHIFTED = """
    p AS (
        SELECT event_id, value, event_id AS p1, row_number() OVER (ORDER BY wished, event_id) - 1 AS p2
        FROM (SELECT event_id, value, event_id + (((event_id * 40503 + 977) % 2147483648) >> 7) % 801 - 400 AS wished FROM events)
    )"""
_WAITING = """
    e AS (
        SELECT 'old' AS side, p1 AS place, 1 AS d FROM p WHERE p1 < p2 UNION ALL SELECT 'old', p2, -1 FROM p WHERE p1 < p2
        UNION ALL SELECT 'new', p2, 1 FROM p WHERE p2 < p1 UNION ALL SELECT 'new', p1, -1 FROM p WHERE p2 < p1
    ), s AS (SELECT side, place, sum(d) AS d FROM e GROUP BY 1, 2),
    r AS (SELECT side, sum(d) OVER (PARTITION BY side ORDER BY place) AS run FROM s)
    SELECT max(run) FILTER (side = 'old')::BIGINT AS old_rows, max(run) FILTER (side = 'new')::BIGINT AS new_rows, max(run)::BIGINT AS aging_rows FROM r"""
_DISTANCE = """
    SELECT count(*) AS matched, sum(abs(p1 - p2))::BIGINT AS total_displacement,
        sum(abs(p1 - p2))::DOUBLE / (count(*)::DOUBLE * count(*)::DOUBLE / 2) AS distance,
        sum(abs(p1 - p2))::DOUBLE / count(*)::DOUBLE AS avg_displacement FROM p"""


def _distance_sweep() -> str:
    parts = []
    for name, pair in w.SIZES.items():
        for size in w.TURNS_OF:
            key = pair.key[0]
            gap = f"(SELECT round(sum(abs({key} - (({key} // {size}) * {size} + {size} - 1 - {key} % {size})))::DOUBLE / (count(*)::DOUBLE * count(*)::DOUBLE / 2), 6) AS distance FROM {pair.table})"
            parts.append(f"SELECT '{name}' AS name, {size} AS size, distance, extra, peak FROM {_reversal(pair.table, key, size, w.FIXED_AGING)} CROSS JOIN {gap}")
    return " UNION ALL ".join(parts)


def _missed(bits: int) -> str:
    digits = bits // 4
    return f"""WITH {_sides(w.ORDERS)},
        u AS (SELECT round(o.o_totalprice * 100)::BIGINT::VARCHAR AS x, round(n.o_totalprice * 100)::BIGINT::VARCHAR AS y FROM o JOIN n USING (o_orderkey) WHERE o.o_totalprice <> n.o_totalprice)
        SELECT count(*) AS updates, count(*) FILTER (substr(md5(length(x) || ':' || x), 1, {digits}) = substr(md5(length(y) || ':' || y), 1, {digits})) AS missed FROM u"""


_THREE = f"""{_sides(w.ORDERS)},
        d AS (SELECT * EXCLUDE (c), ((((o_orderkey + 1) * 2654435761 + 12345) % 4294967296) >> 16) % 100 AS c FROM n),
        e AS (SELECT * REPLACE (CASE WHEN c BETWEEN 2 AND 21 THEN o_totalprice + 1 ELSE o_totalprice END AS o_totalprice) FROM d WHERE c <> 1),
        m AS (SELECT * FROM d WHERE c <> 0)"""

QUERIES = {
    "diff_merge_orders": w.run_pair(w.ORDERS, jd.diff_merge),
    "diff_hash_orders": w.run_pair(w.ORDERS, jd.diff_hash),
    "diff_merge_digest_orders": w.run_pair(w.ORDERS, w.with_digest(jd.diff_merge_digest)),
    "diff_merge_locator_orders": w.located(w.ORDERS, jd.diff_merge_locator),
    "diff_hash_digest_documents": w.run_pair(w.DOCUMENTS, w.with_digest(jd.diff_hash_digest), TEXT_MD5),
    "diff_hash_locator_documents": w.located(w.DOCUMENTS, jd.diff_hash_locator, TEXT_MD5),
    "diff_probe_digest_customer": w.run_pair(w.CUSTOMER, w.with_digest(jd.diff_probe_digest)),
    "diff_probe_locator_part": w.located(w.PART, lambda old, cur, spec: jd.diff_probe_locator(old, cur, spec)[0]),
    "diff_window_orders": w.window_orders,
    "diff_window_small_events": w.window_small_events,
    "diff_window_paired_orders": w.window_paired(None),
    "diff_window_one_pass_orders": w.window_paired(1),
    "diff_window_random_events": w.window_random_events,
    "diff_auto_orders": w.auto_orders,
    "diff_auto_exact_orders": w.auto_exact_orders,
    "diff_lossless_orders": w.lossless_orders,
    "digest_nested_embeddings": w.digest_nested_embeddings,
    "diff_json_keys_events": w.json_keys_events,
    "diff_band_orders": w.band_orders,
    "diff_multiset_lineitem": w.multiset_lineitem,
    "diff_composite_conversations": w.run_pair(w.TURNS, jd.diff_merge, {"role": "role", "text_md5": "md5(text)"}),
    "diff_arrays_embeddings": w.run_pair(w.EMBEDDINGS, jd.diff_hash, {"label": "label"}),
    "diff_html_pages": w.run_pair(w.PAGES, w.with_digest(jd.diff_merge_digest), {"url": "url", "html_md5": "md5(html)"}),
    "diff_json_events": w.run_pair(w.EVENTS, w.with_digest(jd.diff_hash_digest)),
    "diff_replace_all_supplier": w.run_pair(w.SUPPLIER, jd.diff_replace_all),
    "diff_setops_nation": w.run_pair(w.NATION, jd.diff_setops),
    "diff_pruned_orders": w.pruned_orders,
    "diff_stream_events": w.stream_events,
    "diff_fifo_stream_events": w.fifo_events,
    "state_chain_orders": w.state_chain_orders,
    "state_runs_orders": w.state_runs_orders,
    "logged_changes_orders": w.logged_orders,
    "change_rate_orders": w.change_rate_orders,
    "apply_changes_orders": w.apply_orders,
    "invert_changes_orders": w.invert_orders,
    "check_changes_orders": w.check_orders,
    "filter_pairs_orders": w.filter_pairs_orders,
    "redundant_pairs_orders": w.redundant_orders,
    "extra_messages_orders": w.extra_messages_orders,
    "distance_orders": w.distance_orders,
    "required_aging_orders": w.required_aging_orders,
    "aging_sweep_events": w.aging_sweep_events,
    "block_sweep_events": w.block_sweep_events,
    "distance_sweep": w.distance_sweep,
    "critical_distances": w.critical_distances,
    "record_sweep_documents": w.record_sweep_documents,
    "distance_random_events": w.distance_random_events,
    "required_aging_random_events": w.required_aging_random_events,
    "measured_methods_orders": w.measured_methods,
    "cost_table": w.cost_table,
    "cost_sweep_size": w.cost_sweep("file_mb", SIZES),
    "cost_sweep_factor": w.cost_sweep("u", FACTORS),
    "cost_sweep_rate": w.cost_sweep("change_rate", RATES),
    "error_model": w.error_model,
    "missed_updates_8bit": w.missed_orders(8),
    "missed_updates_12bit": w.missed_orders(12),
    "missed_updates_16bit": w.missed_orders(16),
    "digest_md5_orders": w.digest_orders,
    "block_digest_orders": w.block_digest_orders,
    "compression_factors": w.compression_factors,
    "change_rollup": w.change_rollup,
    "change_cube": w.change_cube,
    "change_grouping_sets": w.change_sets,
    "version_chains_orders": w.version_chains_orders,
    "change_topk": w.change_topk,
    "change_rank_window": w.change_rank,
    "change_tumbling_events": w.change_tumbling,
    "change_sliding_events": w.change_sliding,
    "change_session_events": w.change_sessions,
    "asof_state_orders": w.asof_orders,
}

ORACLES = {
    **dict.fromkeys(("diff_merge_orders", "diff_hash_orders", "diff_merge_digest_orders", "diff_merge_locator_orders", "diff_window_orders", "diff_window_paired_orders", "diff_window_one_pass_orders", "diff_auto_orders", "diff_auto_exact_orders", "diff_lossless_orders", "filter_pairs_orders", "state_runs_orders", "logged_changes_orders"), _ORDERS_DIFF),
    **dict.fromkeys(("diff_hash_digest_documents", "diff_hash_locator_documents"), _diff(w.DOCUMENTS, TEXT_MD5)),
    "diff_probe_digest_customer": _diff(w.CUSTOMER),
    "diff_probe_locator_part": _diff(w.PART),
    "diff_band_orders": f"WITH {_sides(w.ORDERS)}, {_BAND} {_BAND_LOG}",
    "diff_multiset_lineitem": """
        WITH b AS (SELECT *, (((((l_orderkey * 8 + l_linenumber)::BIGINT * 2654435761 + 12345) % 4294967296) >> 16) % 100) AS c FROM lineitem),
        both_sides AS (
            SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, -1 AS m FROM b WHERE c <> 0
            UNION ALL
            SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber, CASE WHEN c BETWEEN 2 AND 21 THEN l_quantity + 1 ELSE l_quantity END, l_extendedprice, 1 FROM b WHERE c <> 1
        )
        SELECT CASE WHEN sum(m) < 0 THEN 'delete' ELSE 'insert' END AS op, l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, abs(sum(m))::BIGINT AS multiplicity
        FROM both_sides GROUP BY ALL HAVING sum(m) <> 0""",
    "diff_composite_conversations": _diff(w.TURNS, {"role": "role", "text_md5": "md5(text)"}),
    "diff_arrays_embeddings": _diff(w.EMBEDDINGS, {"label": "label"}),
    "diff_html_pages": _diff(w.PAGES, {"url": "url", "html_md5": "md5(html)"}),
    "diff_json_events": _diff(w.EVENTS),
    "diff_replace_all_supplier": f"""WITH {_sides(w.SUPPLIER)}
        SELECT 'delete' AS op, 0 AS seq, s_suppkey, NULL AS s_name, NULL::INTEGER AS s_nationkey, NULL::DOUBLE AS s_acctbal FROM o
        UNION ALL SELECT 'insert', 2, s_suppkey, s_name, s_nationkey, s_acctbal FROM n""",
    "diff_setops_nation": _diff(w.NATION),
    "diff_pruned_orders": f"SELECT 'update' AS op, 1 AS seq, o_orderkey, o_custkey, o_orderstatus, o_totalprice + 1 AS o_totalprice, o_orderpriority FROM orders WHERE o_orderkey % 5000 = 7",
    # The queue keeps the last 100 of the rows that wait in each half of a block of 1000; the others are told twice.
    "diff_window_small_events": """
        WITH n AS (SELECT count(*) AS n FROM events),
        u AS (
            SELECT * FROM (SELECT *, event_id % 1000 AS o, least(1000, n - (event_id // 1000) * 1000) AS r FROM events CROSS JOIN n)
            WHERE o < least(r, 500) - 100 OR o >= 600
        )
        SELECT 'delete' AS op, 0 AS seq, event_id, NULL AS user_id, NULL AS event_type, NULL::DOUBLE AS value, NULL AS props FROM u
        UNION ALL SELECT 'insert', 2, event_id, user_id, event_type, value, props FROM u""",
    "change_rate_orders": f"WITH {_sides(w.ORDERS)}, l AS ({_log(w.ORDERS)}) SELECT round((SELECT count(*) FROM l WHERE op <> 'delete')::DOUBLE / (SELECT count(*) FROM n), 9) AS change_rate",
    "diff_fifo_stream_events": f"WITH {_sides(w.EVENTS)} SELECT op, event_id, value FROM ({_log(w.EVENTS)})",
    "diff_stream_events": f"WITH {_sides(w.EVENTS)} SELECT op, event_id, value FROM ({_log(w.EVENTS)})",
    "state_chain_orders": f"""WITH {_sides(w.ORDERS)},
        d AS (SELECT * EXCLUDE (c), ((((o_orderkey + 1) * 2654435761 + 12345) % 4294967296) >> 16) % 100 AS c FROM n),
        e AS (SELECT * REPLACE (CASE WHEN c BETWEEN 2 AND 21 THEN o_totalprice + 1 ELSE o_totalprice END AS o_totalprice) FROM d WHERE c <> 1)
        {_log(w.ORDERS, None, "o", "e")}""",
    "apply_changes_orders": f"WITH {_sides(w.ORDERS)} SELECT o_orderkey, {_VALUES} FROM n",
    "asof_state_orders": f"WITH {_sides(w.ORDERS)} SELECT o_orderkey, {_VALUES} FROM n",
    "invert_changes_orders": f"WITH {_sides(w.ORDERS)} {_log(w.ORDERS, None, 'n', 'o')}",
    "check_changes_orders": "SELECT 0::BIGINT AS wrong",
    "redundant_pairs_orders": f"""WITH {_sides(w.ORDERS)}, {_BAND}, l AS ({_BAND_LOG})
        SELECT 'delete-insert' AS kind, count(*) AS n FROM (SELECT o_orderkey FROM l GROUP BY 1 HAVING count(*) = 2) HAVING count(*) > 0""",
    "extra_messages_orders": f"""WITH {_sides(w.ORDERS)}, {_BAND}, l AS ({_BAND_LOG}), e AS ({_log(w.ORDERS)})
        SELECT (SELECT count(*) FROM l) AS messages, (SELECT count(*) FROM e) AS minimal, (SELECT count(*) FROM l) - (SELECT count(*) FROM e) AS extra""",
    "distance_orders": f"""WITH {_PLACES.format(100)}
        SELECT count(*) AS matched, sum(abs(p1 - p2))::BIGINT AS total_displacement,
            sum(abs(p1 - p2))::DOUBLE / (count(*)::DOUBLE * count(*)::DOUBLE / 2) AS distance,
            sum(abs(p1 - p2))::DOUBLE / count(*)::DOUBLE AS avg_displacement FROM p""",
    "required_aging_orders": f"""WITH {_PLACES.format(1000)},
        e AS (
            SELECT 'old' AS side, p1 AS place, 1 AS d FROM p WHERE p1 < p2 UNION ALL SELECT 'old', p2, -1 FROM p WHERE p1 < p2
            UNION ALL SELECT 'new', p2, 1 FROM p WHERE p2 < p1 UNION ALL SELECT 'new', p1, -1 FROM p WHERE p2 < p1
        ), s AS (SELECT side, place, sum(d) AS d FROM e GROUP BY 1, 2),
        r AS (SELECT side, sum(d) OVER (PARTITION BY side ORDER BY place) AS run FROM s)
        SELECT max(run) FILTER (side = 'old')::BIGINT AS old_rows, max(run) FILTER (side = 'new')::BIGINT AS new_rows, max(run)::BIGINT AS aging_rows FROM r""",
    "cost_table": f"""WITH c AS ({_sweep("file_mb", [256, 1024])})
        SELECT method, file_mb, io_blocks, round(1 - exact / (5 * file_mb * 64), 6) AS savings,
            round(CASE WHEN method = 'window' THEN 0 WHEN method LIKE '%locator' THEN file_mb * 64 / 10 ELSE file_mb * 64 END, 3) AS intermediate_blocks
        FROM (SELECT *, io_blocks AS exact FROM c)""",
    "cost_sweep_size": _sweep("file_mb", SIZES),
    "cost_sweep_factor": _sweep("u", FACTORS),
    "cost_sweep_rate": _sweep("change_rate", RATES),
    "error_model": """
        SELECT bits, round(p, 6) AS p_clean, round(1 / (1 - p), 1) AS expected_runs
        FROM (SELECT bits, power(1 - power(2.0::DOUBLE, -bits), 256.0::DOUBLE * 1048576 / 150) AS p FROM (VALUES (16), (24), (32)) t(bits))""",
    **{f"missed_updates_{bits}bit": _missed(bits) for bits in (8, 12, 16)},
    "aging_sweep_events": _rows_of("aging_rows", {f"{a} AS aging_rows": _reversal("events", "event_id", 400, a) for a in (50, 100, 199, 200, 400)}),
    "block_sweep_events": _rows_of("block_rows", {f"{b} AS block_rows": _reversal("events", "event_id", 400, 1000) for b in (20, 50, 200)}),
    "record_sweep_documents": _rows_of("record", {f"'{r}' AS record, {a} AS aging_rows": _reversal("documents", "doc_id", 100, a) for r in w.RECORDS for a in (20, 60)}),
    "distance_sweep": _distance_sweep(),
    "critical_distances": f"""WITH s AS ({_distance_sweep()}),
        t AS (SELECT 'part' AS name, count(*) AS n FROM part UNION ALL SELECT 'orders', count(*) FROM orders UNION ALL SELECT 'events', count(*) FROM events)
        SELECT name, distance, round(distance * n / 2, 2) AS displacement FROM (SELECT name, max(distance) AS distance FROM s WHERE extra = 0 GROUP BY name) JOIN t USING (name)""",
    "distance_random_events": f"WITH {_SHIFTED} {_DISTANCE}",
    "required_aging_random_events": f"WITH {_SHIFTED}, {_WAITING}",
    "diff_window_random_events": """
        SELECT 'update' AS op, 1 AS seq, event_id, value + 1 AS value FROM events
        WHERE ((event_id * 2654435761 + 12345) % 4294967296 >> 16) % 100 < 10 AND value IS DISTINCT FROM value + 1""",
    "digest_nested_embeddings": "SELECT 'update' AS op, 1 AS seq, vec_id FROM embeddings WHERE vec_id % 3 = 0 AND (embedding[1] IS NOT NULL OR embedding[2] IS NOT NULL)",
    "diff_json_keys_events": "SELECT 'update' AS op, 1 AS seq, event_id FROM events WHERE event_id % 7 = 0",
    "change_grouping_sets": f"WITH {_sides(w.ORDERS)}, l AS ({_log(w.ORDERS)}) SELECT op, o_orderpriority, count(*) AS n FROM l GROUP BY GROUPING SETS ((op), (o_orderpriority), ())",
    "version_chains_orders": f"""WITH {_THREE}, l AS (
            SELECT o_orderkey, op, seq, 1 AS version FROM ({_log(w.ORDERS)}) UNION ALL SELECT o_orderkey, op, seq, 2 FROM ({_log(w.ORDERS, None, "n", "e")})
        )
        SELECT o_orderkey, version, op, lag(version) OVER c AS before, lead(version) OVER c AS after,
            first_value(version) OVER (c ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS first,
            last_value(version) OVER (c ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last
        FROM l WINDOW c AS (PARTITION BY o_orderkey ORDER BY version, seq)""",
    "change_sliding_events": f"""WITH {_sides(w.EVENTS)}
        SELECT strftime(date_trunc('day', n.ts) - to_days(k), '%Y-%m-%d') AS day, CASE WHEN n.c = 0 THEN 'insert' ELSE 'update' END AS op, count(*) AS n
        FROM n CROSS JOIN (VALUES (0), (1)) t(k) WHERE n.c = 0 OR n.c BETWEEN 2 AND 21 GROUP BY ALL""",
    "digest_md5_orders": """
        SELECT o_orderkey, ('0x' || substr(md5(length(a) || ':' || a || length(b) || ':' || b || length(c) || ':' || c), 1, 15))::BIGINT AS digest
        FROM (SELECT o_orderkey, o_custkey::VARCHAR AS a, o_orderstatus AS b, round(o_totalprice * 100)::BIGINT::VARCHAR AS c FROM orders)""",
    "block_digest_orders": """
        WITH r AS (
            SELECT o_orderkey, o_orderkey::VARCHAR AS k, o_custkey::VARCHAR AS a, round(o_totalprice * 100)::BIGINT::VARCHAR AS b,
                round((o_totalprice + CASE WHEN o_orderkey % 1000 = 5 THEN 1 ELSE 0 END) * 100)::BIGINT::VARCHAR AS e FROM orders
        ), d AS (
            SELECT o_orderkey // 110 AS block,
                ('0x' || substr(md5(length(k) || ':' || k || length(a) || ':' || a || length(b) || ':' || b), 1, 15))::BIGINT AS x,
                ('0x' || substr(md5(length(k) || ':' || k || length(a) || ':' || a || length(e) || ':' || e), 1, 15))::BIGINT AS y FROM r
        )
        SELECT block, count(*) AS n, bit_xor(x) AS digest, bit_xor(x) <> bit_xor(y) AS changed FROM d GROUP BY block""",
    "compression_factors": """
        SELECT 'orders' AS name, round(avg((28 + length(o_orderstatus) + length(o_orderpriority))::DOUBLE) / 16, 6) AS factor FROM orders
        UNION ALL SELECT 'documents', round(avg((16 + length(text) + length(lang) + length(source))::DOUBLE) / 16, 6) FROM documents
        UNION ALL SELECT 'pages', round(avg((8 + length(url) + length(html))::DOUBLE) / 16, 6) FROM pages""",
    "change_rollup": f"WITH {_sides(w.ORDERS)}, l AS ({_log(w.ORDERS)}) SELECT op, o_orderpriority, count(*) AS n, grouping(op, o_orderpriority)::BIGINT AS level FROM l WHERE op <> 'delete' GROUP BY ROLLUP (op, o_orderpriority)",
    "change_cube": f"WITH {_sides(w.ORDERS)}, l AS ({_log(w.ORDERS)}) SELECT op, o_orderstatus, count(*) AS n, grouping(op, o_orderstatus)::BIGINT AS level FROM l WHERE op <> 'delete' GROUP BY CUBE (op, o_orderstatus)",
    "change_topk": f"WITH {_sides(w.ORDERS)}, l AS ({_log(w.ORDERS)}) SELECT o_custkey, count(*) AS n FROM l WHERE op <> 'delete' GROUP BY 1 ORDER BY n DESC, o_custkey LIMIT 10",
    "change_rank_window": f"WITH {_sides(w.ORDERS)}, l AS ({_log(w.ORDERS)}) SELECT o_orderkey, o_orderpriority, dense_rank() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC)::INTEGER AS rank FROM l WHERE op = 'update'",
    "change_tumbling_events": f"""WITH {_sides(w.EVENTS)}
        SELECT strftime(date_trunc('day', n.ts), '%Y-%m-%d') AS day, CASE WHEN n.c = 0 THEN 'insert' ELSE 'update' END AS op, count(*) AS n
        FROM n WHERE n.c = 0 OR n.c BETWEEN 2 AND 21 GROUP BY ALL""",
    "change_session_events": f"""WITH {_sides(w.EVENTS)},
        g AS (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS before FROM n WHERE c = 0 OR c BETWEEN 2 AND 21),
        s AS (SELECT user_id, ts, sum(CASE WHEN before IS NULL OR ts - before >= INTERVAL 6 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
        SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM s GROUP BY user_id, k""",
}
