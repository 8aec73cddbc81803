"""Exact top-k inner products with a vector-approximation file.

Vectors are stored in blocks twice: as one-byte cells of a uniform grid and exactly.  A
search scans the cells of a block only and gets, for every query, an upper bound of each
score; the exact vectors are then read in bound order, until the k-th best exact score is
above every bound that is left, so the result is exact, ties included (smaller id first).

Scale: the stated query set goes against all rows in blocks: rounds of queries of a bounded
size are broadcast to the blocks of vectors, which are never shuffled; each round is a job of
its own, so one round's queries are held at a time.  A task keeps only k rows per query for
all blocks it sees, and the k-th of them already ends the walk through the next block, so
what is merged at the end is k rows per query and task.

Defined cases: vectors that are null, have another length than the query, or hold a null
or non-finite component take no part; repeated vectors are all kept, ties go to the smaller
id; an empty table or query set gives an empty result; extra columns are not read.  Scores
are exact at every size; components or reported scores beyond 64 bits, for which the result
has no type, fail with ScoreRangeError.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window
from pyspark.sql import functions as F

from snapdelta.llm.words import releasing
from snapdelta.session import Workspace

SCALE = 1024
BLOCK = 4096
CELLS = 256
#: Bytes of query vectors that one round may broadcast; more queries mean more rounds.
ROUND_BYTES = 32 << 20
TOP = "query_id long, vec_id long, score long"
_TOP = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.int64())])
_BLOCKS = pa.schema([("dims", pa.int32()), ("ids", pa.binary()), ("cells", pa.binary()), ("low", pa.binary()), ("step", pa.binary()), ("exact", pa.binary())])
BLOCKS = "dims int, ids binary, cells binary, low binary, step binary, exact binary"
#: Components must stay below this: their integers, and a cell's ends, then fit in 64 bits.
COMPONENT_LIMIT = float(1 << 61)


class ScoreRangeError(ArithmeticError):
    """A component or a score does not fit in 64 bits."""


def integer_vectors(df: DataFrame, key: str = "vec_id", vector: str = "embedding", scale: int = SCALE) -> DataFrame:
    """(vec_id, v): components as floor(scale * x), x as double; unusable vectors are left out."""
    x = F.col(vector)
    usable = x.isNotNull() & F.col(key).isNotNull() & ~F.exists(x, lambda e: e.isNull() | F.isnan(e) | (F.abs(e) == float("inf")))
    beyond = F.raise_error(F.lit(f"ScoreRangeError: a component of {scale} * {vector} does not fit in 62 bits")).cast("long")
    whole = lambda e: F.when(F.abs(e * scale) < COMPONENT_LIMIT, F.floor(e * scale)).otherwise(beyond)
    return df.where(usable).select(F.col(key).cast("long").alias("vec_id"), F.transform(x, lambda e: whole(e.cast("double"))).alias("v"))


def _matrix(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Ids and matrix of each vector length in a batch."""
    ids = np.asarray(batch.column("vec_id"))
    column = batch.column("v")
    sizes = np.asarray(column.value_lengths())
    flat = np.asarray(column.flatten())
    at = np.cumsum(sizes) - sizes
    for d in np.unique(sizes):
        rows = np.flatnonzero(sizes == d)
        yield ids[rows], flat[at[rows][:, None] + np.arange(d)] if d else np.zeros((len(rows), 0), dtype=np.int64)


def _row(ids: np.ndarray, m: np.ndarray) -> tuple:
    """Pack one block: grid per dimension, one byte per cell, and the exact components."""
    low = m.min(axis=0) if len(m) else np.zeros(m.shape[1], dtype=np.int64)
    width = (m.max(axis=0) - low) if len(m) else low
    step = np.maximum(1, -(-(width + 1) // CELLS))
    cells = ((m - low) // step).astype(np.uint8)
    return (m.shape[1], ids.astype("<i8").tobytes(), cells.tobytes(), low.astype("<i8").tobytes(), step.astype("<i8").tobytes(), m.astype("<i8").tobytes())


def _block_batches(size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        count: dict[int, int] = {}

        def flush(d: int) -> pa.RecordBatch:
            ids, m = np.concatenate([x[0] for x in held[d]]), np.concatenate([x[1] for x in held[d]])
            held[d], count[d] = [], 0
            rows = [_row(ids[k : k + size], m[k : k + size]) for k in range(0, len(ids), size)]
            return pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*rows), _BLOCKS)], schema=_BLOCKS)

        for batch in batches:
            if not batch.num_rows:
                continue
            for ids, m in _matrix(batch):
                d = m.shape[1]
                held.setdefault(d, []).append((ids, m))
                count[d] = count.get(d, 0) + len(ids)
                if count[d] >= size:
                    yield flush(d)
        for d in [d for d in held if held[d]]:
            yield flush(d)

    return run


def to_blocks(vectors: DataFrame, size: int = BLOCK) -> DataFrame:
    """The approximation file: one row per block of up to ``size`` vectors."""
    return vectors.mapInArrow(releasing(_block_batches(size)), BLOCKS)


def _load(row: dict) -> tuple[np.ndarray, ...]:
    d = row["dims"]
    ids = np.frombuffer(row["ids"], dtype="<i8")
    shape = (len(ids), d)
    return ids, np.frombuffer(row["cells"], dtype=np.uint8).reshape(shape), np.frombuffer(row["low"], dtype="<i8"), np.frombuffer(row["step"], dtype="<i8"), np.frombuffer(row["exact"], dtype="<i8").reshape(shape)


def _most(a: np.ndarray) -> int:
    return max(abs(int(a.max())), abs(int(a.min()))) if a.size else 0


def _product(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Inner products of integers: by floating matrix product where that is exact, else in integers of enough bits."""
    top = _most(a) * _most(b) * max(1, a.shape[-1])
    if top < 1 << 53:
        return (a.astype(np.float64) @ b.astype(np.float64)).astype(np.int64)
    if top < 1 << 62:
        return a.astype(np.int64) @ b.astype(np.int64)
    return a.astype(object) @ b.astype(object)


def _best(ids: np.ndarray, scores: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k highest scores, ties to the smaller id."""
    if scores.dtype == object:
        pick = np.array(sorted(range(len(ids)), key=lambda i: (-scores[i], ids[i]))[:k], dtype=np.int64)
    else:
        pick = np.lexsort((ids, -scores))[:k]
    return ids[pick], scores[pick]


_NONE = np.zeros(0, dtype=np.int64)


def search_block(query_ids: np.ndarray, queries: np.ndarray, block: tuple[np.ndarray, ...], k: int, first: int = 32, best: dict | None = None) -> list[tuple[int, np.ndarray, np.ndarray]]:
    """(query, ids, scores) of the k best vectors for every query, of this block and of ``best``, what earlier blocks gave.

    The bound of a cell is exact at its corner: the cell's low end for non-negative query
    components, its high end for others.
    """
    ids, cells, low, step, exact = block
    best = best if best is not None else {}
    wide = _most(queries) * max(_most(low), _most(exact), _most(step)) * 512 * max(1, queries.shape[1]) >= 1 << 62
    if wide:
        queries, low, step, exact = (x.astype(object) for x in (queries, low, step, exact))
    plus = np.maximum(queries, 0)
    # high end of a cell: low + (cell + 1) * step - 1; low end: low + cell * step
    base = _product(queries, low[:, None])[:, 0] + _product(plus, (step - 1)[:, None])[:, 0]
    bound = _product(queries * step, cells.T.astype(np.int64)) + base[:, None]
    found = []
    for i, query in enumerate(query_ids.tolist()):
        b = bound[i]
        kept_ids, kept = best.get(query, (_NONE, _NONE))
        if len(kept) == k and len(b) and b.max() < kept[-1]:
            continue
        order = np.argsort(-b)
        done, take = 0, first
        # An equal bound may still hide an equal score with a smaller id, so only a lower one ends the walk.
        while done < len(order) and (len(kept) < k or b[order[done]] >= kept[-1]):
            pick = order[done : done + take]
            done, take = done + take, take * 2
            pick = pick[ids[pick] != query]
            scores = _product(exact[pick], queries[i][:, None])[:, 0]
            kept_ids, kept = _best(np.concatenate([kept_ids, ids[pick]]), np.concatenate([kept, scores]), k)
        found.append((query, kept_ids, kept))
    return found


def _search_batches(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for batch in batches:
            names = batch.schema.names
            for i in range(batch.num_rows):
                row = {c: batch.column(c)[i].as_py() for c in names}
                d = row["dims"]
                query_ids = np.frombuffer(row["q_ids"], dtype="<i8")
                queries = np.frombuffer(row["q_exact"], dtype="<i8").reshape(len(query_ids), d)
                for query, ids, scores in search_block(query_ids, queries, _load(row), k, best=best):
                    best[query] = (ids, scores)
        best = {q: v for q, v in best.items() if len(v[0])}
        if best:
            sizes = [len(v[0]) for v in best.values()]
            scores = [int(x) for v in best.values() for x in v[1].tolist()]
            if max(map(abs, scores)) >= 1 << 63:
                raise ScoreRangeError("a score does not fit in 64 bits")
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(list(best), sizes).astype(np.int64)), pa.array(np.concatenate([v[0] for v in best.values()])), pa.array(scores, type=pa.int64())], schema=_TOP)

    return run


def exact_top_k(vectors: DataFrame, queries: DataFrame, k: int = 10, block: int = BLOCK, query_block: int = 1024, round_bytes: int = ROUND_BYTES) -> DataFrame:
    """(query_id, rank, vec_id, score): the k best rows for every query, the query's own row left out.

    Both inputs are (vec_id, v) as from :func:`integer_vectors`.
    """
    work = Workspace(vectors.sparkSession, "vafile")
    stored = work.put(to_blocks(vectors, block), "blocks")
    plain = work.put(queries, "plain")
    size = plain.agg(F.count("*").alias("n"), F.coalesce(F.max(F.size("v")), F.lit(1)).alias("d")).first()
    dealt = to_blocks(plain.repartition(max(1, -(-size.n // query_block)), F.xxhash64("vec_id")), query_block)
    asked = work.put(dealt.select("dims", F.col("ids").alias("q_ids"), F.col("exact").alias("q_exact"), F.xxhash64("ids").alias("_row")), "queries")
    work.drop("plain")
    rounds = max(1, -(-size.n * (8 * size.d + 8) // round_bytes))
    near = None
    for r in range(rounds):
        own = asked.where(F.pmod("_row", F.lit(rounds)) == r).drop("_row")
        part = stored.join(F.broadcast(own), "dims").mapInArrow(releasing(_search_batches(k)), TOP)
        part = work.put(part, f"round{r}", compact=True) if rounds > 1 else part
        near = part if near is None else near.unionByName(part)
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return near.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def top10_embeddings(embeddings: DataFrame) -> DataFrame:
    vectors = integer_vectors(embeddings)
    return exact_top_k(vectors, vectors.where(F.col("vec_id") % 100 == 0), 10)
