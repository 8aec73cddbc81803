"""Byte-level BPE: ranked merges folded over the words of a text.

Two forms share the rank tables.  :class:`ByteBpe` stays in Spark expressions: texts are cut
by the vocabulary's pattern in the JVM, a word starts as the ids of its bytes, and a fold
merges the adjacent pair of lowest rank, leftmost first, until no pair has a rank; the rank
map is a literal in hashed buckets, since a lookup in one Spark map reads it from end to
end; decoding concatenates binary pieces from a literal array.  The most frequent words of a
bounded sample are folded beforehand into a literal cache.

Interpreted higher-order functions cost about 45 microseconds a word that is not cached,
2,524 CPU seconds a GB in all, so :func:`encode` and the registered query do the same fold in
Arrow batches, once for each distinct word of a worker.  Neither form explodes or shuffles
tokens; a text stays in its row and task.

Defined cases: a null text is empty; an empty text has no ids and decodes to no bytes;
repeated rows are encoded alike; an empty table gives an empty result; other columns are
kept, but for those with an output name, which are replaced.
"""

from __future__ import annotations

import array
import base64
import hashlib
import heapq
import json
import zlib
from collections.abc import Iterator

import numpy as np
from snapdelta import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from snapdelta.llm.words import releasing

PAIR_BUCKETS = 1 << 15
#: Ids must stay below this.
ID_LIMIT = 1 << 20
#: Bounds of the cache of encoded words: texts sampled, characters a text may have to be sampled, words kept.
SAMPLE_TEXTS = 6_000
SAMPLE_CHARS = 20_000
CACHE_WORDS = 100_000

# The characters that the pattern's \s stands for.
_SPACE = r"\t-\r \x{85}\x{A0}\x{1680}\x{2000}-\x{200A}\x{2028}\x{2029}\x{202F}\x{205F}\x{3000}"


def jvm_pattern(pattern: str = _tokenizer_assets.PATTERN) -> str:
    """The splitting pattern with its white space spelled out, as Java's \\s is ASCII only."""
    negated = pattern.replace(r"[^\s", f"[^{_SPACE}")
    return negated.replace(r"\S", f"[^{_SPACE}]").replace(r"\s", f"[{_SPACE}]")


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


# Elements are read with [], which evaluates its index once; the null-safe ``get`` would evaluate
# it three times, and nested indices as many times over.


def _bucketed(entries: dict[str, object], buckets: int, kind: str) -> Column:
    """A literal array of maps: entry k stands in map crc32(k) mod buckets."""
    maps: list[dict] = [{} for _ in range(buckets)]
    for key, value in entries.items():
        maps[zlib.crc32(key.encode()) % buckets][key] = value
    return F.from_json(F.lit(json.dumps(maps, ensure_ascii=True, separators=(",", ":"))), f"array<map<string,{kind}>>")


def _look_up(table: Column, key: Column, buckets: int) -> Column:
    return table[F.pmod(F.crc32(key.cast("binary")), F.lit(buckets)).cast("int")][key]


def _fold(word: bytes, ranks: dict[bytes, int], pairs: dict[tuple[int, int], int]) -> list[int]:
    ids = [ranks[word[i : i + 1]] for i in range(len(word))]
    while len(ids) > 1:
        low, at = min((pairs.get((ids[i], ids[i + 1]), ID_LIMIT), i) for i in range(len(ids) - 1))
        if low == ID_LIMIT:
            break
        ids[at : at + 2] = [low]
    return ids


def _is_text(word: bytes) -> bool:
    try:
        word.decode()
    except UnicodeDecodeError:
        return False
    return True


def _bind(value: Column, use) -> Column:
    """``use(value)`` with the value computed once."""
    return F.transform(F.array(value), use)[0]


def mergeable_pairs(ranks: dict[bytes, int]) -> dict[tuple[int, int], int]:
    """Every pair of pieces whose joined bytes have a rank, with that rank."""
    pairs = {}
    for piece, rank in ranks.items():
        for i in range(1, len(piece)):
            a, b = ranks.get(piece[:i]), ranks.get(piece[i:])
            if a is not None and b is not None:
                pairs[a, b] = rank
    return pairs


class ByteBpe:
    """Encoding and decoding columns for one rank file.

    A rank is also the id of the merged piece, so a word is folded as a list of ids: the
    state keeps the rank of every adjacent pair beside them and a merge renews only the two
    ranks next to it.  Both lists are framed by -1, which pairs with nothing.
    """

    def __init__(self, path: str, pattern: str = _tokenizer_assets.PATTERN):
        ranks = load_ranks(path)
        if max(ranks.values()) >= ID_LIMIT or any(bytes([i]) not in ranks for i in range(256)):
            raise ValueError("ranks must cover all bytes and stay below ID_LIMIT")
        self.pattern = jvm_pattern(pattern)
        pairs = mergeable_pairs(ranks)
        keys: list[list[int]] = [[] for _ in range(PAIR_BUCKETS)]
        values: list[list[int | None]] = [[None] for _ in range(PAIR_BUCKETS)]
        for (a, b), rank in pairs.items():
            slot = (a * 40503 + b) % PAIR_BUCKETS
            keys[slot].append(a * ID_LIMIT + b)
            values[slot].append(rank)
        literal = lambda rows, kind: F.from_json(F.lit(json.dumps(rows, separators=(",", ":"))), kind)
        own = [ranks[bytes([i])] for i in range(256)]
        #: The rank map in buckets and the ids of single bytes: one literal, bound once in an expression.
        self.tables = literal({"k": keys, "v": values, "b": own}, "k array<array<bigint>>, v array<array<int>>, b array<int>")
        size = max(ranks.values()) + 1
        pieces, little = [""] * size, [""] * size
        for piece, rank in ranks.items():
            pieces[rank] = piece.hex()
            little[rank] = rank.to_bytes(4, "little").hex()
        self.pieces, self.little = literal(pieces, "array<string>"), literal(little, "array<string>")
        #: Words that are pieces themselves but that merging would not give; their own id comes first.
        self.odd = {w.decode(): [r] for w, r in ranks.items() if _fold(w, ranks, pairs) != [r] and _is_text(w)}
        self.cache: Column | None = None
        self.cache_buckets = 1
        self._fill(self.odd)

    def _fill(self, entries: dict[str, list[int]]) -> None:
        if entries:
            self.cache_buckets = 2 * len(entries)
            self.cache = _bucketed(entries, self.cache_buckets, "array<int>")

    @staticmethod
    def rank(tables: Column, a: Column, b: Column) -> Column:
        """Rank of a pair of ids, null if it does not merge."""
        slot = (a * F.lit(40503) + b).bitwiseAND(F.lit(PAIR_BUCKETS - 1)).cast("int")
        # The place is 0 for a key that is not there, and each list of ranks starts with a null.
        return tables["v"][slot][F.array_position(tables["k"][slot], a.cast("long") * F.lit(ID_LIMIT) + b.cast("long")).cast("int")]

    def words(self, text: Column) -> Column:
        return F.regexp_extract_all(F.coalesce(text.cast("string"), F.lit("")), F.lit(self.pattern), F.lit(0))

    def fold(self, tables: Column, word: Column) -> Column:
        """Ids of one word: repeated merges of the leftmost adjacent pair of lowest rank."""
        frame = F.array(F.lit(-1))

        def first_ids(h: Column) -> Column:
            n = (F.length(h) / F.lit(2)).cast("int")
            own = F.transform(F.sequence(F.lit(0), n - F.lit(1)), lambda i: tables["b"][F.conv(F.substring(h, i * 2 + 1, F.lit(2)), 16, 10).cast("int")])
            return F.flatten(F.array(frame, own, frame))

        def merges(ids: Column) -> Column:
            ranks = F.transform(F.sequence(F.lit(0), F.size(ids) - F.lit(2)), lambda i: self.rank(tables, ids[i], ids[i + F.lit(1)]))
            start = F.struct(ids.alias("p"), ranks.alias("r"), F.array_min(ranks).alias("low"))

            def again(acc: Column, _) -> Column:
                parts, old, low = acc["p"], acc["r"], acc["low"]

                def at(k: Column) -> Column:
                    new = F.flatten(F.array(F.slice(parts, F.lit(1), k - F.lit(1)), F.array(low), F.slice(parts, k + F.lit(2), F.size(parts))))
                    beside = F.array(self.rank(tables, parts[k - F.lit(2)], low), self.rank(tables, low, parts[k + F.lit(1)]))
                    now = F.flatten(F.array(F.slice(old, F.lit(1), k - F.lit(2)), beside, F.slice(old, k + F.lit(2), F.size(old))))
                    return _bind(now, lambda r: F.struct(new.alias("p"), r.alias("r"), F.array_min(r).alias("low")))

                return F.when(low.isNull(), acc).otherwise(_bind(F.array_position(old, low).cast("int"), at))

            return F.aggregate(F.sequence(F.lit(1), F.greatest(F.size(ids) - F.lit(3), F.lit(1))), start, again)["p"]

        framed = _bind(_bind(F.hex(F.encode(word, "UTF-8")), first_ids), merges)
        return _bind(framed, lambda p: F.slice(p, F.lit(2), F.size(p) - F.lit(2)))

    def warm(self, texts: DataFrame, column: str = "text", words: int = CACHE_WORDS, sample: int = SAMPLE_TEXTS) -> "ByteBpe":
        """Encode the most frequent words of at most ``sample`` texts; they become a literal cache."""
        source = texts.select(F.col(column).cast("string").alias("t")).where(F.length("t").between(1, SAMPLE_CHARS))
        n = source.count()
        if not n or not words:
            return self
        share = min(1 << 20, -(-sample * (1 << 20) // n))
        picked = source.where(F.shiftrightunsigned(F.xxhash64("t"), 44) < share).limit(2 * sample)
        counted = picked.select(F.explode(self.words(F.col("t"))).alias("w")).groupBy("w").agg(F.count("*").alias("n"))
        top = counted.orderBy(F.desc("n"), "w").limit(words).select("w", _bind(self.tables, lambda t: self.fold(t, F.col("w"))).alias("ids"))
        self._fill({r.w: r.ids for r in top.collect()} | self.odd)
        return self

    def ids(self, text: Column) -> Column:
        """array<int> of ids of a text."""
        words = self.words(text)
        if self.cache is None:
            return _bind(self.tables, lambda t: F.flatten(F.transform(words, lambda w: self.fold(t, w))))
        known = lambda c, w: _look_up(c, w, self.cache_buckets)
        return _bind(self.tables, lambda t: _bind(self.cache, lambda c: F.flatten(F.transform(words, lambda w: F.coalesce(known(c, w), self.fold(t, w))))))

    def decoded(self, ids: Column) -> Column:
        """Bytes of an id array."""
        return F.unhex(_bind(self.pieces, lambda t: F.array_join(F.transform(ids, lambda i: t[i]), "")))

    def packed(self, ids: Column) -> Column:
        """Ids as little-endian unsigned 32-bit integers."""
        return F.unhex(_bind(self.little, lambda t: F.array_join(F.transform(ids, lambda i: t[i]), "")))


def encode_native(docs: DataFrame, bpe: ByteBpe, text: str = "text", out: str = "ids") -> DataFrame:
    """Ids by Spark expressions alone."""
    return docs.withColumn(out, bpe.ids(F.col(text)))


def decode_native(encoded: DataFrame, bpe: ByteBpe, ids: str = "ids", out: str = "decoded") -> DataFrame:
    return encoded.withColumn(out, bpe.decoded(F.col(ids)))


class WordFold(dict):
    """Ids of words as little-endian bytes: each distinct word of a task is folded once, a bounded number is kept."""

    KEPT = 400_000

    def __init__(self, path: str, pattern: str):
        super().__init__()
        import regex

        self.ranks = load_ranks(path)
        self.pairs = mergeable_pairs(self.ranks)
        self.single = [self.ranks[bytes([i])] for i in range(256)]
        self.find = regex.compile(pattern).findall
        self.pieces = [b""] * (max(self.ranks.values()) + 1)
        for piece, rank in self.ranks.items():
            self.pieces[rank] = piece

    def __missing__(self, word: str) -> bytes:
        data = word.encode("utf-8")
        whole = self.ranks.get(data)
        ids = [whole] if whole is not None else self.fold(data)
        packed = array.array("I", ids).tobytes()
        if len(self) < self.KEPT and len(data) <= 64:
            self[word] = packed
        return packed

    def fold(self, data: bytes) -> list[int]:
        """Merge the leftmost adjacent pair of lowest rank until none has a rank; a heap serves long words."""
        ids, pairs = [self.single[b] for b in data], self.pairs
        n = len(ids)
        if n <= 48:
            ranks = [pairs.get(p, ID_LIMIT) for p in zip(ids, ids[1:])]
            while ranks:
                low = min(ranks)
                if low == ID_LIMIT:
                    break
                k = ranks.index(low)
                ids[k : k + 2] = [low]
                del ranks[k]
                if k:
                    ranks[k - 1] = pairs.get((ids[k - 1], low), ID_LIMIT)
                if k < len(ranks):
                    ranks[k] = pairs.get((low, ids[k + 1]), ID_LIMIT)
            return ids
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [(rank, k) for k in range(n - 1) if (rank := pairs.get((ids[k], ids[k + 1]))) is not None]
        heapq.heapify(heap)
        while heap:
            rank, k = heapq.heappop(heap)
            right = after[k]
            if ids[k] < 0 or right >= n or pairs.get((ids[k], ids[right])) != rank:
                continue
            ids[k], ids[right] = rank, -1
            after[k] = after[right]
            if after[k] < n:
                before[after[k]] = k
                if (new := pairs.get((rank, ids[after[k]]))) is not None:
                    heapq.heappush(heap, (new, k))
            if before[k] >= 0 and (new := pairs.get((ids[before[k]], rank))) is not None:
                heapq.heappush(heap, (new, before[k]))
        return [i for i in ids if i >= 0]

    def encode(self, text: str) -> bytes:
        return b"".join(map(self.__getitem__, self.find(text)))

    def decode(self, ids: np.ndarray) -> bytes:
        return b"".join(map(self.pieces.__getitem__, ids.tolist()))


_FOLDS: dict[tuple[str, str], WordFold] = {}


def word_fold(path: str, pattern: str) -> WordFold:
    if (path, pattern) not in _FOLDS:
        _FOLDS[path, pattern] = WordFold(path, pattern)
    return _FOLDS[path, pattern]


#: Text bytes or ids that go into one batch of results.
_FLUSH = 8 << 20


def _encode_batches(path: str, pattern: str, column: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = word_fold(path, pattern).encode
        for batch in batches:
            kept = [c for c in batch.schema.names if c != column]
            schema = pa.schema([*(batch.schema.field(c) for c in kept), pa.field("ids", pa.list_(pa.int32()))])
            packed, size, low = [], 0, 0
            for i, text in enumerate(batch.column(column)):
                packed.append(encode(text.as_py() or ""))
                size += len(packed[-1])
                if size >= _FLUSH or i + 1 == batch.num_rows:
                    offsets = np.concatenate([[0], np.cumsum([len(p) // 4 for p in packed])]).astype(np.int32)
                    ids = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.frombuffer(b"".join(packed), dtype="<i4")))
                    part = batch.slice(low, len(packed))
                    yield pa.RecordBatch.from_arrays([*(part.column(c) for c in kept), ids], schema=schema)
                    packed, size, low = [], 0, i + 1

    return run


def encode(docs: DataFrame, path: str, text: str = "text", pattern: str = _tokenizer_assets.PATTERN) -> DataFrame:
    """Replace the text column by ``ids`` (array<int>), in Arrow batches; no shuffle."""
    docs = docs.drop(*[c for c in docs.columns if c.lower() == "ids" and c != text]).withColumn(text, F.col(text).cast("string"))
    kinds = [f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema if f.name != text]
    return docs.mapInArrow(releasing(_encode_batches(path, pattern, text)), ", ".join([*kinds, "ids array<int>"]))


def _lists(column: pa.Array) -> Iterator[np.ndarray]:
    flat = np.asarray(column.flatten())
    at = np.concatenate([[0], np.cumsum(np.asarray(column.value_lengths().fill_null(0)))])
    for a, b in zip(at[:-1].tolist(), at[1:].tolist()):
        yield flat[a:b]


def _decode_batches(path: str, pattern: str, column: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decode = word_fold(path, pattern).decode
        for batch in batches:
            schema = batch.schema.append(pa.field("decoded", pa.binary()))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([decode(ids) for ids in _lists(batch.column(column))], type=pa.binary())], schema=schema)

    return run


def decode(encoded: DataFrame, path: str, ids: str = "ids", pattern: str = _tokenizer_assets.PATTERN) -> DataFrame:
    """Add ``decoded``, the bytes of the ids; a null list decodes to no bytes."""
    encoded = encoded.drop(*[c for c in encoded.columns if c.lower() == "decoded"])
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in encoded.schema)
    return encoded.mapInArrow(releasing(_decode_batches(path, pattern, ids)), f"{kinds}, decoded binary")


_DIGEST = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])


def _digest_batches(path: str, pattern: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decode_ids = word_fold(path, pattern).decode
        for batch in batches:
            rows = [(len(ids), hashlib.sha256(ids.astype("<u4").tobytes()).hexdigest(), hashlib.sha256(decode_ids(ids)).hexdigest()) for ids in _lists(batch.column("ids"))]
            if rows:
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(c, type=f.type) for c, f in zip(zip(*rows), list(_DIGEST)[1:]))], schema=_DIGEST)

    return run


def bpe_digests(docs: DataFrame, path: str) -> DataFrame:
    """Encode whole texts, decode the ids again, and digest both."""
    encoded = encode(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), path)
    return encoded.mapInArrow(releasing(_digest_batches(path, _tokenizer_assets.PATTERN)), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
