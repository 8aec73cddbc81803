"""Best-fit packing of documents into sequences: tokenise, cut, vector best-fit.

Pieces are packed in decreasing length by vector best-fit: every open bin keeps three
residual capacities (tokens, documents, attention cost = sum of squared lengths), and a
piece goes to the bin that fulfils all of them and has the best score: the norm of what
would be left, or the weighted dot product of demand and residual over the residual's length
(the bin whose room has the shape of the piece).  Equal scores go to the tightest bin.

Scale: token ids never leave the task that made them; only (doc, piece, length) is
shuffled.  Pieces are dealt evenly by hash into groups of a bounded token count, each
packed in one task; the under-filled bins of all groups are dissolved and packed again,
level by level, until one group is left or a level no longer halves what is open (pieces
that simply do not fit together), so the number of sequences does not grow with the number
of groups.

Defined cases: a null text is an empty document (one piece holding the end id); equal
texts give equal pieces; documents longer than a sequence are cut, no others; an empty
table gives an empty result; extra input columns are not read.
"""

from __future__ import annotations

import array
import bisect
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snapdelta.llm.words import releasing
from snapdelta.session import Workspace

MAX_TOKENS = 4096
END_ID = 1
#: Tokens of one packing group: bounds the rows and the work of a task.
GROUP_TOKENS = 1 << 22
MAX_LEVEL = 29
#: Bins filled less than this share are packed again on the next level.
WELL_FILLED = 0.985

# The letters and numbers of plain texts; texts with other characters take the
# library's own path, whose Unicode tables decide.
_LETTERS, _NUMBERS = "a-zA-ZªµºÀ-ÖØ-öø-ɏ", "0-9²³¹¼-¾"
_PLAIN = r"[^\t\n\r -~\xa0-ɏ]"
#: How the vocabulary's own splitter cuts a lower-cased plain text.
WORD_PATTERN = rf"[{_LETTERS}]+|[{_NUMBERS}]|'(?:s|t|re|ve|m|ll|d)|[^\s{_LETTERS}{_NUMBERS}]+"
#: Characters of an unusual text that the library encodes at once, cut at white space, and bytes of cached words and ids in a process.
PORTION = 1 << 16
CACHE_BYTES = 80 << 20
_ENTRY_BYTES = 200  # of one cached word beside its characters and ids
#: Words that the library encodes at once, and characters of texts whose words are looked up together.
LEARN, TOGETHER = 4_000, 1 << 20


class _Words(dict):
    """Ids of one word as little-endian bytes: words are learned in batches, and a bounded number of bytes is kept."""

    def __init__(self, library):
        super().__init__()
        self.library, self.room, self.passing = library, CACHE_BYTES, {}
        vocabulary = library.get_vocab()
        self.ends = np.zeros(max(vocabulary.values()) + 1, dtype=bool)
        suffix = library.model.end_of_word_suffix
        for piece, number in vocabulary.items():
            self.ends[number] = piece.endswith(suffix)

    def __missing__(self, word: str) -> bytes:
        found = self.passing.get(word)
        return found if found is not None else array.array("I", self.library.encode(word, add_special_tokens=False).ids).tobytes()

    def learn(self, words: set[str]) -> None:
        """Encode the words that are not kept, side by side: the last id of every word says so."""
        self.passing.clear()
        fresh = [w for w in words if w not in self]
        for k in range(0, len(fresh), LEARN):
            part = fresh[k : k + LEARN]
            ids = np.array(self.library.encode(" ".join(part), add_special_tokens=False).ids, dtype="<u4")
            cuts = (4 * (np.flatnonzero(self.ends[ids]) + 1)).tolist()
            if len(cuts) != len(part):
                continue  # the words are then encoded one by one
            raw = ids.tobytes()
            for word, low, high in zip(part, [0, *cuts], cuts):
                size = _ENTRY_BYTES + len(word) + high - low
                if size <= self.room:
                    self[word] = raw[low:high]
                    self.room -= size
                else:
                    self.passing[word] = raw[low:high]


class Tokenizer:
    """Ids of the word-level vocabulary, word by word with a bounded cache; special strings are ordinary text."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer as Library

        self.library = Library.from_file(path)
        self.library.encode_special_tokens = True
        self.words = _Words(self.library)
        self.find = re.compile(WORD_PATTERN).findall
        self.odd = re.compile(_PLAIN).search
        self.gap = re.compile(r"[\t\n\r ]").search

    def encode(self, text: str) -> bytes:
        return next(self.encode_all([text]))

    def encode_all(self, texts: list[str]) -> Iterator[bytes]:
        """The ids of each text; the texts' words are looked up together."""
        split = []
        for text in texts:
            low = text.lower()
            # Some letters of the range have small forms outside it, so the lower-cased text decides.
            split.append(None if self.odd(low) else self.find(low))
        self.words.learn(set().union(*(found for found in split if found)))
        for text, found in zip(texts, split):
            if found is None:
                yield b"".join(array.array("I", self.library.encode(part, add_special_tokens=False).ids).tobytes() for part in self.portions(text))
            else:
                yield b"".join(map(self.words.__getitem__, found))

    def portions(self, text: str) -> Iterator[str]:
        """Cuts at white space, where no word and no composed character goes on."""
        at = 0
        while len(text) - at > PORTION:
            gap = self.gap(text, at + PORTION)
            if gap is None:
                break
            yield text[at : gap.end()]
            at = gap.end()
        yield text[at:]


_LOADED: dict[str, Tokenizer] = {}


def tokenizer(path: str) -> Tokenizer:
    if path not in _LOADED:
        _LOADED[path] = Tokenizer(path)
    return _LOADED[path]


def _portions(batch: pa.RecordBatch) -> Iterator[tuple[list, list[str]]]:
    """Rows of a batch (doc, text) in runs of about TOGETHER characters."""
    docs, texts, size = [], [], 0
    for doc, text in zip(batch.column(0).to_pylist(), batch.column(1)):
        docs.append(doc)
        texts.append(text.as_py() or "")
        size += len(texts[-1])
        if size >= TOGETHER:
            yield docs, texts
            docs, texts, size = [], [], 0
    if docs:
        yield docs, texts


def _each(texts: list[str], encode) -> Iterator[bytes]:
    """Ids of each text; a text that repeats the one before it is encoded once."""
    fresh = [t for i, t in enumerate(texts) if not i or t != texts[i - 1]]
    found, ids = encode(fresh), b""
    for i, text in enumerate(texts):
        if not i or text != texts[i - 1]:
            ids = next(found)
        yield ids


PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"
_PIECES = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64())])


def _pieces(path: str, max_tokens: int, end_id: int, with_ids: bool):
    schema = _PIECES.append(pa.field("ids", pa.binary())) if with_ids else _PIECES

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = tokenizer(path).encode_all
        end = int(end_id).to_bytes(4, "little")
        step = 4 * max_tokens
        for batch in batches:
            for docs, texts in _portions(batch):
                rows = []
                for doc, ids in zip(docs, _each(texts, encode)):
                    ids += end
                    for k in range(0, len(ids), step):
                        cut = ids[k : k + step]
                        rows.append((doc, k // step, k // 4, len(cut) // 4, zlib.crc32(cut)) + ((cut,) if with_ids else ()))
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*rows), schema)], schema=schema)

    return run


def token_pieces(docs: DataFrame, vocabulary: str, max_tokens: int = MAX_TOKENS, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """Pieces of at most ``max_tokens`` ids of every document, its end id included."""
    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return source.mapInArrow(releasing(_pieces(vocabulary, max_tokens, end_id, with_ids)), PIECES + (", ids binary" if with_ids else ""))


class _Bin:
    __slots__ = ("number", "tokens", "docs", "cost", "used")

    def __init__(self, number: int, tokens: int, docs: int, cost: int):
        self.number, self.tokens, self.docs, self.cost, self.used = number, tokens, docs, cost, 0


def vector_best_fit(lengths: list[int], max_tokens: int, max_docs: int, max_cost: int, rule: str = "norm", weights=(1.0, 0.05, 0.1), tries: int = 8) -> list[tuple[int, int]]:
    """(bin, offset) of each piece, in the order given.

    Open bins are kept by residual tokens.  The candidates of a piece are the ``tries``
    tightest bins that fulfil every constraint (bins that fail on documents or cost are
    passed over, not counted); the best score among them wins, and a new bin is opened
    only when no bin fits.
    """
    if rule not in ("norm", "dot"):
        raise ValueError(rule)
    w = weights
    shelves: dict[int, list[_Bin]] = {}
    levels: list[int] = []
    placed: list[tuple[int, int]] = [(0, 0)] * len(lengths)
    count = 0

    def store(b: _Bin) -> None:
        if b.tokens > 0 and b.docs > 0 and b.cost > 0:
            shelf = shelves.get(b.tokens)
            if shelf is None:
                shelves[b.tokens] = shelf = []
                bisect.insort(levels, b.tokens)
            shelf.append(b)

    for i in sorted(range(len(lengths)), key=lambda k: (-lengths[k], k)):
        n = lengths[i]
        if n > max_tokens or n * n > max_cost:
            raise ValueError(f"a piece of {n} tokens fits no empty sequence")
        best, best_score, seen = None, 0.0, 0
        at = bisect.bisect_left(levels, n)
        while at < len(levels) and seen < tries:
            shelf = shelves[levels[at]]
            for b in reversed(shelf):
                if b.docs < 1 or b.cost < n * n:
                    continue
                r = (b.tokens / max_tokens, b.docs / max_docs, b.cost / max_cost)
                d = (n / max_tokens, 1 / max_docs, n * n / max_cost)
                if rule == "norm":
                    score = -sum(k * (x - y) ** 2 for k, x, y in zip(w, r, d))
                else:
                    score = sum(k * x * y for k, x, y in zip(w, r, d)) / sum(k * x * x for k, x in zip(w, r)) ** 0.5
                if best is None or score > best_score:
                    best, best_score = b, score
                seen += 1
                break
            at += 1
        if best is None:
            best = _Bin(count, max_tokens, max_docs, max_cost)
            count += 1
        else:
            shelf = shelves[best.tokens]
            shelf.remove(best)
            if not shelf:
                del shelves[best.tokens]
                levels.pop(bisect.bisect_left(levels, best.tokens))
        placed[i] = (best.number, best.used)
        best.used += n
        best.tokens -= n
        best.docs -= 1
        best.cost -= n * n
        store(best)
    return placed


PACKED = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence long, offset long, filled long, grp long"


def _pack_group(max_tokens: int, max_docs: int, max_cost: int, rule: str, weights):
    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["doc_id", "piece", "start"], kind="stable", na_position="first").reset_index(drop=True)
        placed = vector_best_fit(rows["length"].tolist(), max_tokens, max_docs, max_cost, rule, weights)
        rows["sequence"] = [p[0] for p in placed]
        rows["offset"] = [p[1] for p in placed]
        rows["filled"] = rows.groupby("sequence")["length"].transform("sum")
        rows["doc_id"] = rows["doc_id"].astype("Int64")
        return rows[["doc_id", "piece", "start", "length", "ids_crc32", "sequence", "offset", "filled", "grp"]]

    return run


def pack_pieces(
    pieces: DataFrame,
    max_tokens: int = MAX_TOKENS,
    max_docs: int | None = None,
    max_cost: int | None = None,
    rule: str = "norm",
    weights: tuple[float, float, float] = (1.0, 0.05, 0.1),
    group_tokens: int = GROUP_TOKENS,
) -> DataFrame:
    """Assign (sequence_id, offset) to all pieces under the three capacities.

    ``max_docs`` and ``max_cost`` default to values that every full sequence of one-token
    pieces resp. of one piece fulfils, so tokens alone bind.  Pieces that fill a sequence
    skip the groups.
    """
    spark = pieces.sparkSession
    max_docs = max_docs or max_tokens
    max_cost = max_cost or max_tokens * max_tokens
    work = Workspace(spark, "packing")
    rest = work.put(pieces, "pieces")
    names = [f.name for f in pieces.schema]
    full = rest.where(F.col("length") == max_tokens)
    done = [full.select(*names, F.xxhash64("doc_id", "piece", "start").alias("_s"), F.lit(0).cast("long").alias("offset"), F.lit(-1).alias("_level"), F.monotonically_increasing_id().alias("_g"))]
    rest = rest.where(F.col("length") < max_tokens)
    level, before = 0, None
    while True:
        total = rest.agg(F.sum("length")).first()[0] or 0
        if not total:
            break
        groups = max(1, -(-total // group_tokens))
        last = groups == 1 or level == MAX_LEVEL or (before is not None and total > 0.5 * before)
        dealt = rest.withColumn("grp", F.pmod(F.xxhash64("doc_id", "piece", "start", F.lit(level)), F.lit(groups)))
        packed = dealt.groupBy("grp").applyInPandas(_pack_group(max_tokens, max_docs, max_cost, rule, weights), PACKED)
        packed = work.put(packed, f"level{level}", compact=True)
        keep = F.lit(True) if last else F.col("filled") >= int(WELL_FILLED * max_tokens)
        done.append(packed.where(keep).select(*names, F.col("sequence").alias("_s"), "offset", F.lit(level).alias("_level"), F.col("grp").alias("_g")))
        if last:
            break
        rest, before, level = packed.where(~keep).select(*names), total, level + 1
    out = done[0]
    for part in done[1:]:
        out = out.unionByName(part)
    # A sequence is named by level (5 bits), group (34 bits) and bin (24 bits, as a group has at most GROUP_TOKENS pieces).
    packed_id = F.shiftleft(F.col("_level").cast("long") + 1, 58) + F.shiftleft(F.col("_g").cast("long"), 24) + F.col("_s")
    lone_id = F.col("_g")
    return out.withColumn("sequence_id", F.when(F.col("_level") < 0, lone_id).otherwise(packed_id)).select(*names, "sequence_id", "offset")


def pack_documents(docs: DataFrame, vocabulary: str, **options) -> DataFrame:
    """Tokenise and pack whole documents: one row per piece."""
    max_tokens = options.get("max_tokens", MAX_TOKENS)
    return pack_pieces(token_pieces(docs, vocabulary, max_tokens), **options)


def sequence_report(packed: DataFrame, max_tokens: int = MAX_TOKENS) -> DataFrame:
    """Sequences, pieces, tokens, the lower bound on sequences and the share of filled places."""
    total = packed.agg(F.count_distinct("sequence_id").alias("sequences"), F.count("*").alias("pieces"), F.sum("length").alias("tokens"))
    return total.select("*", F.ceil(F.col("tokens") / max_tokens).alias("lower_bound"), (F.col("tokens") / (F.col("sequences") * max_tokens)).alias("filled"))
