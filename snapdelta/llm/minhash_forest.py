"""Near-duplicate documents by an LSH forest over MinHash signatures, confirmed on full sets.

1. One pass over the texts gives each document its shingle-set size, a 128-bit fingerprint
   of the set and a MinHash signature.  Documents with equal sets are one class, kept by
   its smallest id, so exact copies never meet in pairs.
2. Each of ORDERS sort orders lists all classes by its own part of the signature, then by
   set size.  A range exchange plus a sort inside partitions makes every order one globally
   sorted list, whatever the group sizes.  Candidates are the next WINDOW rows that share at
   least the base depth; region by region the depth adapts, since rows with longer common
   prefixes stand closer.  Edge rows of the partitions are joined in one small extra pass.
3. The strongest candidate of each class is confirmed on the full shingle sets first; then
   only candidates between different components are, after a size test and an estimate from
   the whole signature that a true link fails with probability below 1e-5.
4. In regions denser than the window that still hold several components, in any order, the
   forest can go no deeper without losing links, so their members are joined exactly: two
   sets at the threshold share one of their rarest shingles (each set's first n - t n + 1 by
   frequency).  Postings of such shingles give the pairs between components; a posting of
   more than HOT_ROWS rows is cut into blocks, and pairs of blocks are compared on full sets.
5. Components come from star contraction over the confirmed links.

The chance that a pair at the threshold shares no region is (1 - t^depth)^orders: 4e-7 at
0.85 (depth 4, 20 orders) and 8e-9 at 0.8 (depth 3, 26 orders).

Defined cases: a null or empty text has no shingle, is linked with nothing and is its own
component; a row with a null id takes no part (component null, kept); rows that share an
id are one node; extra columns, whatever their names, are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snapdelta.llm import words
from snapdelta.llm.graph import components
from snapdelta.session import Workspace

VALUES = 80
KEY_VALUES = 8
WINDOW = 4
#: Rows of a posting whose pairs are listed; in larger ones, shingles and rows of one comparison on full sets, and shingles of a block.
HOT_ROWS = 64
DENSE_SHINGLES, DENSE_ROWS = 1 << 14, 512
DENSE_BLOCK = 1 << 20
#: Cells in which the frequencies of shingles are counted: an order by rarity is all that is taken from them.
CELLS = 1 << 18
#: Signature values of which two bits each travel with a posting's rows.
SKETCH = 64
#: A pair this far below the threshold by the signature's estimate (4.5 to 5 standard errors) is not tested on full sets.
SLACK = 0.2
#: Ids up to this count are broadcast (8 bytes each) to pick the texts to confirm; more are joined by shuffle.
BROADCAST_IDS = 2_000_000

_SIGNED = pa.schema([("id", pa.int64()), ("n_shingles", pa.int64()), ("f1", pa.int64()), ("f2", pa.int64()), ("signature", pa.binary())])
SIGNED = "id long, n_shingles long, f1 long, f2 long, signature binary"


def _signatures(k: int, with_signature: bool = True):
    seeds = words.mix64(np.arange(VALUES, dtype=np.uint64), 11) | np.uint64(1)
    flips = words.mix64(np.arange(VALUES, dtype=np.uint64), 13)

    def one(block: words.Block) -> tuple[np.ndarray, ...]:
        values, at = words.shingle_sets(block, k)
        n = len(at) - 1
        sizes = np.diff(at)
        some = np.flatnonzero(sizes)
        f1, f2 = np.zeros(n, dtype=np.uint64), np.zeros(n, dtype=np.uint64)
        signature = np.zeros((n, VALUES), dtype=">u4")
        if len(some):
            begin = at[:-1][some]
            f1[some] = np.add.reduceat(words.mix64(values, 3), begin)
            f2[some] = np.add.reduceat(words.mix64(values, 5), begin)
            for j in range(VALUES):
                low = np.minimum.reduceat((values ^ flips[j]) * seeds[j], begin)
                signature[some, j] = (low >> np.uint64(32)).astype(np.uint32)
        return sizes, f1, f2, signature

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0)
            for block in words.blocks(batch.column(1), lower=True):
                sizes, f1, f2, signature = one(block)
                n = len(sizes)
                width = 4 * VALUES
                offsets = pa.py_buffer((np.arange(n + 1, dtype=np.int32) * width).tobytes())
                packed = pa.Array.from_buffers(pa.binary(), n, [None, offsets, pa.py_buffer(signature.tobytes())])
                yield pa.RecordBatch.from_arrays([ids.slice(block.first_row, n), pa.array(sizes.astype(np.int64)), pa.array(f1.view(np.int64)), pa.array(f2.view(np.int64)), packed], schema=_SIGNED)

    return run


def _narrow(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("id"), F.col("text").cast("string").alias("text"))


def signed(docs: DataFrame, k: int) -> DataFrame:
    """Set size, fingerprint and signature of every row."""
    return _narrow(docs).mapInArrow(words.releasing(_signatures(k)), SIGNED)


_PAIRS = pa.schema([("kind", pa.int32()), ("a", pa.int64()), ("b", pa.int64()), ("lcp", pa.int32()), ("t", pa.int32()), ("key", pa.binary()), ("n", pa.int64()), ("comp", pa.int64()), ("place", pa.int64())])
PAIRS = "kind int, a long, b long, lcp int, t int, key binary, n long, comp long, place long"
PAIR, EDGE, DENSE = 0, 1, 2


def _neighbours(depth: int, window: int, share: tuple[int, int], edges: bool):
    """Candidates among the sorted rows (t, key, id, n, comp) of a partition.

    Pairs of rows from the same place (see EDGE) are skipped, as their own partition has
    given them.  EDGE rows are the first and last ``window`` rows of a partition; DENSE rows
    name regions whose rows have more than ``window`` followers.
    """
    num, den = share

    def pairs(t, key, ids, n, comp, place, fresh_from: int):
        out = []
        total = len(ids)
        dense = np.zeros(0, dtype=np.int64)
        for s in range(1, window + 1):
            if s >= total:
                break
            lo = max(0, fresh_from - s)
            a, b = np.arange(lo, total - s), np.arange(lo + s, total)
            same = (t[a] == t[b]) & (key[a, :depth] == key[b, :depth]).all(axis=1)
            if s == window:
                dense = a[same]
            if place is not None:
                same &= place[a] != place[b]
            same &= (comp[a] != comp[b]) & (ids[a] != ids[b])
            same &= np.minimum(n[a], n[b]) * den >= np.maximum(n[a], n[b]) * num
            a, b = a[same], b[same]
            if len(a):
                lcp = np.cumprod(key[a] == key[b], axis=1).sum(axis=1)
                out.append((np.minimum(ids[a], ids[b]), np.maximum(ids[a], ids[b]), lcp))
        return out, dense

    def emit(kind, a, b, lcp, t, key, n, comp, place):
        size = len(a)
        packed = [row.tobytes() for row in key] if key is not None else [b""] * size
        return pa.RecordBatch.from_arrays(
            [pa.array(np.full(size, kind, dtype=np.int32)), pa.array(a), pa.array(b), pa.array(lcp.astype(np.int32)), pa.array(t.astype(np.int32)), pa.array(packed, type=pa.binary()), pa.array(n), pa.array(comp), pa.array(place)],
            schema=_PAIRS,
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = 0
        tail = None
        head_left = window
        zero = lambda x: np.zeros(len(x), dtype=np.int64)
        for batch in batches:
            if not batch.num_rows:
                continue
            raw = batch.column("key")
            key = np.frombuffer(b"".join(raw.to_pylist()), dtype=">u4").reshape(-1, KEY_VALUES)
            now = [np.asarray(batch.column("t")).astype(np.int64), key, np.asarray(batch.column("id")), np.asarray(batch.column("n")), np.asarray(batch.column("comp"))]
            now.append(np.asarray(batch.column("place")) if not edges else zero(now[0]))
            if edges and tail is None:
                # Each row stands in one partition of the sorted lists, so its first row names it.
                own = int(words.mix64(np.array([now[2][0], now[0][0]]).astype(np.uint64), 37).sum().view(np.int64))
            if edges and head_left:
                h = min(head_left, len(key))
                head_left -= h
                yield emit(EDGE, now[2][:h], now[2][:h], zero(now[2][:h]), now[0][:h], key[:h], now[3][:h], now[4][:h], np.full(h, own, dtype=np.int64))
            old = len(tail[0]) if tail is not None else 0
            full = [np.concatenate([x, y]) for x, y in zip(tail, now)] if old else now
            t, key, ids, n, comp, place = full
            found, dense = pairs(t, key, ids, n, comp, None if edges else place, old)
            if found:
                a, b, lcp = (np.concatenate(x) for x in zip(*found))
                # One row for a pair and batch, with its longest prefix and the orders that gave it.
                order = np.lexsort((-lcp, b, a))
                a, b, lcp = a[order], b[order], lcp[order]
                new = np.flatnonzero(np.concatenate([[True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])]))
                yield emit(PAIR, a[new], b[new], lcp[new], zero(new), None, np.diff(np.concatenate([new, [len(a)]])), zero(new), zero(new))
            if len(dense):
                regions = np.concatenate([t[dense][:, None].astype(np.int64), key[dense, :depth].astype(np.int64)], axis=1)
                keep = np.unique(regions, axis=0)
                yield emit(DENSE, zero(keep), zero(keep), zero(keep), keep[:, 0], keep[:, 1:].astype(">u4"), zero(keep), zero(keep), zero(keep))
            tail = [x[-window:] for x in full]
        if edges and tail is not None:
            t, key, ids, n, comp, _ = tail
            yield emit(EDGE, ids, ids, zero(ids), t, key, n, comp, np.full(len(ids), own, dtype=np.int64))

    return run


def forest_candidates(rows: DataFrame, work: Workspace, name: str, depth: int, window: int, share: tuple[int, int]) -> tuple[DataFrame, DataFrame]:
    """(pairs (a, b, lcp, orders), dense regions (t, region)) of the sorted orders in ``rows``."""
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    listed = rows.repartitionByRange(parts, "t", "key", "n", "id").sortWithinPartitions("t", "key", "n", "id")
    found = work.put(listed.mapInArrow(words.releasing(_neighbours(depth, window, share, True)), PAIRS), f"{name}-found", compact=True)
    # 2 * window rows for each partition of the sorted lists: bounded by the partition count.
    edge = found.where(F.col("kind") == EDGE).select("t", "key", F.col("a").alias("id"), "n", "comp", "place").dropDuplicates(["t", "id", "place"])
    seam = edge.repartition(1).sortWithinPartitions("t", "key", "n", "id", "place").mapInArrow(words.releasing(_neighbours(depth, window, share, False)), PAIRS)
    both = found.where(F.col("kind") == PAIR).unionByName(seam.where(F.col("kind") == PAIR))
    pairs = both.groupBy("a", "b").agg(F.max("lcp").alias("lcp"), F.sum("n").alias("orders"))
    # A region may be denser than the window only over the border of two partitions.
    dense = found.unionByName(seam).where(F.col("kind") == DENSE).select("t", F.col("key").alias("region")).distinct()
    return pairs, dense


def order_rows(classes: DataFrame, depth: int) -> DataFrame:
    """One row for each class and sort order; the order's key is a run of the doubled signature."""
    orders = VALUES // depth
    doubled = F.concat("signature", F.substring("signature", 1, 4 * KEY_VALUES))
    wide = classes.select("id", F.col("n_shingles").alias("n"), "comp", doubled.alias("s"), F.explode(F.sequence(F.lit(0), F.lit(orders - 1))).alias("t"))
    return wide.select("t", F.substring("s", F.col("t") * (4 * depth) + 1, F.lit(4 * KEY_VALUES)).alias("key"), "id", "n", "comp")


def _set_batches(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("id", pa.int64()), ("s", pa.binary())])
        for batch in batches:
            for block in words.blocks(batch.column(1), lower=True):
                values, at = words.shingle_sets(block, k)
                packed = values.astype("<u8").tobytes()
                rows = [packed[8 * a : 8 * b] for a, b in zip(at[:-1].tolist(), at[1:].tolist())]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(block.first_row, len(rows)), pa.array(rows, type=pa.binary())], schema=schema)

    return run


def _unpack(data: bytes) -> np.ndarray:
    return np.frombuffer(data, dtype="<u8")


def _confirm_batches(share: tuple[int, int]):
    num, den = share

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("u", pa.int64()), ("v", pa.int64())])
        for batch in batches:
            us, vs = [], []
            for a, b, x, y in zip(batch.column("a").to_pylist(), batch.column("b").to_pylist(), batch.column("x"), batch.column("y")):
                x, y = _unpack(x.as_py()), _unpack(y.as_py())
                both = np.sort(np.concatenate([x, y]), kind="stable")
                common = int(np.count_nonzero(both[1:] == both[:-1]))
                if den * common >= num * (len(x) + len(y) - common) and common:
                    us.append(b)
                    vs.append(a)
            if us:
                yield pa.RecordBatch.from_arrays([pa.array(us, type=pa.int64()), pa.array(vs, type=pa.int64())], schema=schema)

    return run


def shingle_table(ids: DataFrame, most: int, docs: DataFrame, k: int, work: Workspace, name: str) -> DataFrame:
    """(id, s): packed shingle sets of the documents in ``ids``, of which there are ``most`` at most."""
    ids = F.broadcast(ids) if most <= BROADCAST_IDS else ids
    sets = _narrow(docs).join(ids, "id", "left_semi").mapInArrow(words.releasing(_set_batches(k)), "id long, s binary")
    return work.put(sets.dropDuplicates(["id"]), f"{name}-sets", compact=True)


def _cell_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Shingles by cell of a table of fixed size."""
    table = np.zeros(CELLS, dtype=np.int64)
    for batch in batches:
        for s in batch.column("s"):
            np.add.at(table, (_unpack(s.as_py()) % np.uint64(CELLS)).astype(np.int64), 1)
    at = np.flatnonzero(table)
    yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(table[at])], names=["cell", "n"])


def shingle_levels(sets: DataFrame) -> np.ndarray:
    """Rarity of the shingles of each cell: quarter steps of the logarithm of the count, 0 for the rarest."""
    found = sets.select("s").mapInArrow(words.releasing(_cell_counts), "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()
    counts = np.zeros(CELLS)
    counts[np.asarray(found.column("cell"))] = np.asarray(found.column("n"))
    return np.minimum(255, np.round(4 * np.log2(1 + counts))).astype(np.uint8)


_POSTED = pa.schema([("w", pa.int64()), ("id", pa.int64()), ("comp", pa.int64()), ("n", pa.int64()), ("x", pa.int64()), ("y", pa.int64())])
POSTED = "w long, id long, comp long, n long, x long, y long"


def _prefix_batches(share: tuple[int, int], shared):
    """The rarest shingles of each set (id, comp, s, signature): as many as two sets at the threshold must share one of."""
    num, den = share

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        levels = shared.value
        for batch in batches:
            if not batch.num_rows:
                continue
            bits = (np.frombuffer(b"".join(batch.column("signature").to_pylist()), dtype=">u4").reshape(-1, VALUES)[:, :SKETCH] & 3).astype(np.uint64)
            x, y = ((bits[:, k : k + SKETCH // 2] << np.arange(0, SKETCH, 2, dtype=np.uint64)).sum(axis=1, dtype=np.uint64).view(np.int64) for k in (0, SKETCH // 2))
            found, sizes, held = [], [], 0
            low = 0
            for i, s in enumerate(batch.column("s")):
                values = _unpack(s.as_py())
                n = len(values)
                take = n - -(-num * n // den) + 1
                cell = levels[(values % np.uint64(CELLS)).astype(np.int64)]
                found.append(values[np.lexsort((values, cell))[:take]])
                sizes.append(n)
                held += take
                if held >= 1 << 17 or i + 1 == batch.num_rows:
                    own = np.repeat(np.arange(low, i + 1), [len(f) for f in found])
                    columns = [np.concatenate(found).view(np.int64), np.asarray(batch.column("id"))[own], np.asarray(batch.column("comp"))[own], np.array(sizes)[own - low], x[own], y[own]]
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], schema=_POSTED)
                    found, sizes, held, low = [], [], 0, i + 1

    return run


def _posting_pairs(share: tuple[int, int]):
    """Pairs (a, b) between components among the rows of each posting, which come sorted by (w, n): sizes and sketches must allow a link."""
    num, den = share
    q = num / den + (1 - num / den) / 4
    most = SKETCH - int(SKETCH * q - 5 * np.sqrt(SKETCH * q * (1 - q)))
    odd = np.uint64(0x5555555555555555)

    def unlike(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        z = (a ^ b).view(np.uint64)
        return np.bitwise_count((z | (z >> np.uint64(1))) & odd).astype(np.int64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tail = None
        for batch in batches:
            if not batch.num_rows:
                continue
            now = [np.asarray(batch.column(c)) for c in _POSTED.names]
            old = len(tail[0]) if tail else 0
            w, ids, comp, n, x, y = full = [np.concatenate([a, b]) for a, b in zip(tail, now)] if old else now
            # How many rows of its own posting stand before each row.
            first = np.concatenate([[True], w[1:] != w[:-1]])
            start = np.flatnonzero(first)
            place = np.arange(len(w)) - np.repeat(start, np.diff(np.concatenate([start, [len(w)]])))
            b = np.arange(old, len(w))
            us, vs = [], []
            for s in range(1, int(place.max()) + 1):
                b = b[place[b] >= s]
                if not len(b):
                    break
                a = b - s
                near = (comp[a] != comp[b]) & (n[a] * den >= n[b] * num)
                i, j = a[near], b[near]
                near = unlike(x[i], x[j]) + unlike(y[i], y[j]) <= most
                us.append(np.minimum(ids[i], ids[j])[near])
                vs.append(np.maximum(ids[i], ids[j])[near])
            if us and sum(map(len, us)):
                found = np.unique(np.stack([np.concatenate(us), np.concatenate(vs)], axis=1), axis=0)
                yield pa.RecordBatch.from_arrays([pa.array(found[:, 0]), pa.array(found[:, 1])], names=["a", "b"])
            tail = [c[start[-1] :] for c in full]

    return run


def _dense_batches(share: tuple[int, int], run_shingles: int):
    """Links between components in the groups (g, i, j, own, id, comp, s) of a partition, which come sorted by g, i, j, comp.

    A group holds one block of a posting (i = j) or two.  Its rows are cut into runs of about
    ``run_shingles`` shingles and at most DENSE_ROWS rows, and all runs are compared with each
    other; of two blocks, only rows of different blocks.  Components that a link joins count as
    one from there on, and runs of one component, or of sizes too far apart, are passed over.
    """
    num, den = share

    def close(x: tuple, y: tuple, cross: bool) -> tuple[np.ndarray, np.ndarray]:
        sets = x[1] + y[1]
        n = np.array([len(v) for v in sets])
        owner = np.repeat(np.arange(len(sets)), n)
        # Only shingles of two rows or more can be common: one product of 0/1 matrices over those gives all intersections.
        _, column, count = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
        place = np.cumsum(count > 1) - 1
        kept = count[column] > 1
        matrix = np.zeros((len(sets), int((count > 1).sum())), dtype=np.float32)
        matrix[owner[kept], place[column[kept]]] = 1
        m = len(x[1])
        common = (matrix[:m] @ matrix[m:].T).astype(np.int64)
        near = (den * common >= num * (n[:m, None] + n[None, m:] - common)) & (common > 0)
        if cross:
            near &= x[2][:, None] != y[2][None, :]
        return np.nonzero(near)

    def links(rows: list, cross: bool) -> list[tuple[int, int]]:
        comp = np.array([r[2] for r in rows])
        ids, own = np.array([r[1] for r in rows]), np.array([r[0] for r in rows])
        runs, begin, size = [], 0, 0
        for k, r in enumerate(rows):
            size += len(r[3])
            if size >= run_shingles or k + 1 - begin >= DENSE_ROWS or k + 1 == len(rows):
                runs.append((slice(begin, k + 1), [q[3] for q in rows[begin : k + 1]], own[begin : k + 1]))
                begin, size = k + 1, 0
        found = []
        for p, x in enumerate(runs):
            for y in runs[p:]:
                a, b = comp[x[0]], comp[y[0]]
                if max(map(len, x[1])) * den < num * min(map(len, y[1])) or max(map(len, y[1])) * den < num * min(map(len, x[1])):
                    continue
                if a.min() == a.max() == b.min() == b.max() or (cross and x[2].min() == x[2].max() == y[2].min() == y[2].max()):
                    continue
                for u, v in zip(*(c.tolist() for c in close(x, y, cross))):
                    u, v = x[0].start + u, y[0].start + v
                    if comp[u] != comp[v]:
                        comp[comp == comp[v]] = comp[u]
                        found.append((max(ids[u], ids[v]), min(ids[u], ids[v])))
        return found

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("u", pa.int64()), ("v", pa.int64())])
        group, rows = None, []

        def flush() -> Iterator[pa.RecordBatch]:
            found = links(rows, group[1] != group[2]) if len(rows) > 1 else []
            if found:
                yield pa.RecordBatch.from_arrays([pa.array([int(x) for x in c], type=pa.int64()) for c in zip(*found)], schema=schema)

        for batch in batches:
            for g, i, j, own, doc, comp, s in zip(*(batch.column(c).to_pylist() for c in ("g", "i", "j", "own", "id", "comp", "s"))):
                if (g, i, j) != group:
                    yield from flush() if group else ()
                    group, rows = (g, i, j), []
                rows.append((own, doc, comp, _unpack(s)))
        if group:
            yield from flush()

    return run


def dense_members(named: DataFrame, dense: DataFrame, depth: int) -> DataFrame:
    """(id, comp, signature): classes in ``dense`` regions, of any order, that hold more than one component."""
    inside = order_rows(named, depth).withColumn("region", F.substring("key", 1, 4 * depth)).drop("key")
    inside = inside.join(dense, ["t", "region"], "left_semi")
    mixed = inside.groupBy("t", "region").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi")
    members = inside.join(mixed, ["t", "region"], "left_semi").select("id").distinct()
    return named.select("id", "comp", "signature").join(members, "id", "left_semi")


def dense_candidates(named: DataFrame, dense: DataFrame, docs: DataFrame, k: int, depth: int, share: tuple[int, int], work: Workspace) -> tuple[DataFrame, DataFrame]:
    """(pairs (a, b) to be tested, links (u, v)) between the components of ``named`` in ``dense`` regions: no link is left out.

    Small postings give pairs.  Large ones are cut into blocks of about DENSE_BLOCK shingles and
    every pair of blocks is one group, so a posting of any size spreads over the tasks; postings
    with the same members are compared once.
    """
    members = work.put(dense_members(named, dense, depth), "dense-members", compact=True)
    sets = shingle_table(members.select("id"), members.count(), docs, k, work, "dense")
    shared = named.sparkSession.sparkContext.broadcast(shingle_levels(sets))
    own = sets.join(members, "id").select("id", "comp", "s", "signature")
    posted = own.mapInArrow(words.releasing(_prefix_batches(share, shared)), POSTED)
    posted = work.put(posted, "dense-posted", compact=True)
    several = posted.groupBy("w").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.count("*").alias("rows")).where("lo < hi").select("w", "rows")
    met = work.put(posted.join(several, "w"), "dense-met", compact=True)
    shared.destroy()
    work.drop("dense-posted")
    parts = int(named.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    usual, hot = met.where(F.col("rows") <= HOT_ROWS).drop("rows"), met.where(F.col("rows") > HOT_ROWS).drop("rows")
    pairs = usual.repartition(parts, "w").sortWithinPartitions("w", "n", "id").mapInArrow(words.releasing(_posting_pairs(share)), "a long, b long").distinct()
    none = usual.limit(0).select(F.col("id").alias("u"), F.col("id").alias("v"))
    return pairs, hot_links(hot, sets, share, work) if hot.limit(1).count() else none


def hot_links(hot: DataFrame, sets: DataFrame, share: tuple[int, int], work: Workspace) -> DataFrame:
    """Links (u, v) between components among the rows of the ``hot`` postings, on full sets."""
    inside = hot.select("w", "id", "comp", "n")
    whole = [F.sum(F.xxhash64("id", F.lit(seed)).cast("decimal(38,0)")).alias(f"h{seed}") for seed in (1, 2)]
    named = inside.groupBy("w").agg(F.count("*").alias("rows"), F.sum("n").alias("size"), *whole)
    once = named.groupBy("rows", "h1", "h2").agg(F.min(F.struct("w", "size")).alias("m")).select("m.w", F.ceil(F.col("m.size") / DENSE_BLOCK).cast("int").alias("blocks"))
    own = F.pmod(F.xxhash64("id", F.lit(3)), F.col("blocks")).cast("int")
    dealt = inside.join(once, "w").withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.select(F.col("w").alias("g"), F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "id", "comp")
    parts = int(hot.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    listed = dealt.join(sets, "id").repartition(parts, "g", "i", "j").sortWithinPartitions("g", "i", "j", "comp", "id")
    return work.put(listed.mapInArrow(words.releasing(_dense_batches(share, DENSE_SHINGLES)), "u long, v long").distinct(), "dense-links", compact=True)


def confirm(pairs: DataFrame, docs: DataFrame, k: int, share: tuple[int, int], work: Workspace, name: str) -> DataFrame:
    """Links (u, v) among ``pairs`` (a, b), tested on the full shingle sets."""
    pairs = work.put(pairs.select("a", "b"), f"{name}-pairs", compact=True)
    sets = shingle_table(pairs.select(F.explode(F.array("a", "b")).alias("id")).distinct(), 2 * pairs.count(), docs, k, work, name)
    met = pairs.join(sets.select(F.col("id").alias("a"), F.col("s").alias("x")), "a").join(sets.select(F.col("id").alias("b"), F.col("s").alias("y")), "b")
    links = work.put(met.select("a", "b", "x", "y").mapInArrow(words.releasing(_confirm_batches(share)), "u long, v long"), f"{name}-links", compact=True)
    work.drop(f"{name}-sets", f"{name}-pairs")
    return links


def _likely(least: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])
        for batch in batches:
            if not batch.num_rows:
                continue
            x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), dtype=np.uint32).reshape(-1, VALUES) for c in ("x", "y"))
            keep = pa.array((x == y).mean(axis=1) >= least)
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(keep), batch.column("b").filter(keep)], schema=schema)

    return run


def _across(pairs: DataFrame, labels: DataFrame) -> DataFrame:
    """Pairs whose ends are in different components so far."""
    u, v = labels.select(F.col("u").alias("a"), F.col("v").alias("ca")), labels.select(F.col("u").alias("b"), F.col("v").alias("cb"))
    named = pairs.join(u, "a", "left").join(v, "b", "left")
    return named.where(F.coalesce("ca", "a") != F.coalesce("cb", "b")).select("a", "b", "lcp", "orders")


def near_duplicates(docs: DataFrame, k: int = 5, share: tuple[int, int] = (80, 100), window: int = WINDOW) -> DataFrame:
    """One row per input row: doc_id, n_shingles, component_id, kept.

    ``share`` = (num, den): documents are linked when den * intersection >= num * union of
    their sets of distinct ``k``-word shingles of A-Z lower-cased words.
    """
    spark = docs.sparkSession
    num, den = share
    least = num / den
    depth = 4 if least >= 0.85 else 3 if least >= 0.75 else 2
    work = Workspace(spark, "nearDup")
    table = work.put(signed(docs, k), "signed")
    usable = table.where(F.col("id").isNotNull() & (F.col("n_shingles") > 0))
    classes = work.put(usable.groupBy("n_shingles", "f1", "f2").agg(F.min("id").alias("id"), F.first("signature").alias("signature")), "classes", compact=True)
    table = work.put(table.drop("signature"), "members", compact=True)
    work.drop("signed")
    alone = classes.withColumn("comp", F.col("id"))
    pairs, dense = forest_candidates(order_rows(alone, depth), work, "first", depth, window, share)
    pairs = work.put(pairs, "pairs", compact=True)

    # Wave 1: the strongest candidate of each class; in most groups this already joins all members.
    strong = F.struct("orders", "lcp", F.col("a"), F.col("b"))
    best = pairs.groupBy("a").agg(F.max(strong).alias("m")).unionByName(pairs.groupBy(F.col("b").alias("a")).agg(F.max(strong).alias("m")))
    first = best.select("m.*").where((F.col("orders") >= 3) | (F.col("lcp") >= 6)).select("a", "b").distinct()
    links = confirm(first, docs, k, share, work, "wave1")
    labels = components(links, work, "labels1")
    # Wave 2: whatever still stands between components.
    rest = _across(pairs, labels).join(first, ["a", "b"], "left_anti")
    labels = _wave(rest, classes, docs, k, share, least, labels, work, "wave2")

    # Denser regions than the window: exact among all members of different components.
    if dense.limit(1).count():
        named = classes.join(labels.select(F.col("u").alias("id"), F.col("v").alias("_c")), "id", "left").withColumn("comp", F.coalesce("_c", "id")).drop("_c")
        more, fresh = dense_candidates(named, dense, docs, k, depth, share, work)
        labels = _wave(more, classes, docs, k, share, least, labels.unionByName(fresh), work, "wave3")
        work.drop("dense-met", "dense-sets", "dense-members")

    members = table.join(classes.select("n_shingles", "f1", "f2", F.col("id").alias("rep")), ["n_shingles", "f1", "f2"], "left")
    final = members.join(labels.select(F.col("u").alias("rep"), F.col("v").alias("root")), "rep", "left")
    component = F.when(F.col("id").isNotNull(), F.coalesce("root", "rep", "id"))
    return final.select(F.col("id").alias("doc_id"), "n_shingles", component.alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def _wave(pairs: DataFrame, classes: DataFrame, docs: DataFrame, k: int, share: tuple[int, int], least: float, labels: DataFrame, work: Workspace, name: str) -> DataFrame:
    """Estimate and confirm the candidates between components; the labels with what was linked."""
    own = classes.select("id", "signature")
    met = pairs.join(own.select(F.col("id").alias("a"), F.col("signature").alias("x")), "a").join(own.select(F.col("id").alias("b"), F.col("signature").alias("y")), "b")
    likely = met.select("a", "b", "x", "y").mapInArrow(words.releasing(_likely(least - SLACK)), "a long, b long")
    return components(labels.unionByName(confirm(likely, docs, k, share, work, name)), work, f"labels-{name}")
