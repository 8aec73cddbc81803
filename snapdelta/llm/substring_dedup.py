"""Exact substring dedup: suffix automata of reference shards, matched by streamed passages.

A window is WINDOW consecutive words.  Words covered by a window that also starts in a
document with a smaller id are removed; windows are judged on the input.

Every window has an anchor, its smallest 8-word gram by hash, so equal windows have equal
anchors in whatever document they stand.  That routes passages to reference shards without
sending every document past every shard, which would be quadratic:

1. One pass gives each document its anchors and a fingerprint of its words.  A document
   whose words all equal those of a smaller id is decided at once (hot groups of exact
   copies end here).  Anchors found in one document only are dropped by one aggregate.
2. A second pass cuts out the windows whose anchors repeat (in two hash orders), one piece
   per run of windows with the same anchor (92 words at most, unless a text repeats itself).  Equal pieces are combined map-side.
3. All distinct pieces with one anchor make a reference shard.  A suffix automaton over the
   shard, whose states carry the smallest document id of their occurrences, is built where
   the shard is, and the pieces stream through it: the state at matching length WINDOW
   gives each window's first document.
4. A shard with more than HOT_PIECES distinct pieces (a common phrase in ever new contexts)
   is cut into its windows, which are combined by a 128-bit hash, so no task grows with it.

:func:`match_reference` is the plain form: automata of the shards of a bounded reference are
broadcast one after another, documents stream past them, and the matching statistics give
the maximal spans that also stand in the reference.  A corpus against itself has no such
bound: its automata would be larger than its text, and every document would pass every
shard.  There shards follow the anchor hash and only passages travel.

Defined cases: a null or empty text has no words; texts with fewer words than a window keep
all; a row with a null id neither removes nor loses words; rows that share an id never
remove each other's words; extra columns are not read unless asked for.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snapdelta.llm import words
from snapdelta.session import Workspace

WINDOW = 50
GRAM = 8
#: Independent hash orders; a passage goes on only if its anchor in each of them repeats.
ORDERS = 2
HOT_PIECES = 1024
#: Document keys that may be broadcast to keep untouched texts out of an exchange.
BROADCAST_KEYS = 2_000_000


def _source(docs: DataFrame, *extra: str) -> DataFrame:
    text = F.col("text").cast("string")
    return docs.select(F.col("doc_id").cast("long").alias("id"), F.xxhash64(text).alias("h"), text.alias("text"), *extra)


def _sliding_min(values: np.ndarray, span: int) -> np.ndarray:
    """Smallest value in every run of ``span`` values, by doubling."""
    width = 1
    while width * 2 <= span:
        values = np.minimum(values[: len(values) - width], values[width:])
        width *= 2
    shift = span - width
    return np.minimum(values[: len(values) - shift], values[shift:]) if shift else values


def anchors(block: words.Block, window: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """First word of every window, and its anchor's key in each hash order.

    Only a window's own smallest gram is sure to be an anchor wherever the window stands;
    grams chosen by its neighbours are not.  Two independent orders give each window two keys.
    """
    n = len(block.hashes)
    first, _ = block.windows(window)
    if not len(first):
        return first, [first.astype(np.uint64)] * ORDERS
    grams = words.window_hashes(block.hashes, np.arange(n - GRAM + 1), GRAM)
    keys = []
    for order in range(ORDERS):
        values = words.mix64(grams, 40 + order)
        keys.append(_sliding_min(values, window - GRAM + 1)[first])
    return first, keys


_MARKED = pa.schema([("id", pa.int64()), ("h", pa.int64()), ("n_words", pa.int64()), ("f1", pa.int64()), ("f2", pa.int64()), ("keys", pa.list_(pa.int64()))])
MARKED = "id long, h long, n_words long, f1 long, f2 long, keys array<long>"


def _mark_batches(window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for block in words.blocks(batch.column(2)):
                n = len(block.word_at) - 1
                counts = np.diff(block.word_at)
                order = (np.arange(len(block.hashes)) - np.repeat(block.word_at[:-1], counts)).astype(np.uint64)
                f = []
                for seed in (17, 19):
                    each = words.mix64(block.hashes ^ words.mix64(order, seed), seed)
                    sums = np.concatenate([np.zeros(1, dtype=np.uint64), np.cumsum(each)])
                    f.append((sums[block.word_at[1:]] - sums[block.word_at[:-1]]).view(np.int64))
                first, keys = anchors(block, window)
                row = np.searchsorted(block.word_at, first, side="right") - 1
                # Neighbouring windows mostly share their anchor; those go before the sort.
                news = [np.flatnonzero(np.concatenate([[True], (k[1:] != k[:-1]) | (row[1:] != row[:-1])])) if len(k) else row for k in keys]
                key = np.concatenate([k[x] for k, x in zip(keys, news)]).view(np.int64)
                row = np.concatenate([row[x] for x in news])
                order = np.lexsort((key, row))
                key, row = key[order], row[order]
                if len(key):
                    fresh = np.concatenate([[True], (key[1:] != key[:-1]) | (row[1:] != row[:-1])])
                    key, row = key[fresh], row[fresh]
                offsets = pa.array(np.searchsorted(row, np.arange(n + 1)).astype(np.int32))
                part = [batch.column(c).slice(block.first_row, n) for c in (0, 1)]
                yield pa.RecordBatch.from_arrays([*part, pa.array(counts.astype(np.int64)), pa.array(f[0]), pa.array(f[1]), pa.ListArray.from_arrays(offsets, pa.array(key))], schema=_MARKED)

    return run


def _joined_words(block: words.Block) -> tuple[np.ndarray, np.ndarray]:
    """All words with one space after each, and the offset of every word in that."""
    sizes = block.ends - block.starts + 1
    at = np.concatenate([[0], np.cumsum(sizes)])
    take = np.arange(at[-1]) + np.repeat(block.starts - at[:-1], sizes)
    padded = np.append(block.data, np.uint8(32))
    out = padded[np.minimum(take, len(padded) - 1)]
    out[at[1:] - 1] = 32
    return out, at


_PIECE = pa.schema([("id", pa.int64()), ("h", pa.int64()), ("start", pa.int64()), ("key", pa.int64()), ("piece", pa.binary())])
PIECE = "id long, h long, start long, key long, piece binary"


def _piece_batches(window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("keys")
            sizes = np.asarray(lists.value_lengths())
            flat = np.asarray(lists.flatten())
            list_at = np.concatenate([[0], np.cumsum(sizes)])
            for block in words.blocks(batch.column("text")):
                first, keys = anchors(block, window)
                if not len(first):
                    continue
                n = len(block.word_at) - 1
                # Are the anchors of a window among its own document's repeated ones?  Looked up as (row, key) pairs.
                row = words.mix64((np.searchsorted(block.word_at, first, side="right") - 1).astype(np.uint64), 23)
                known = flat[list_at[block.first_row] : list_at[block.first_row + n]]
                known_row = np.repeat(np.arange(n, dtype=np.uint64), sizes[block.first_row : block.first_row + n])
                theirs = np.sort(words.mix64(known.view(np.uint64) + words.mix64(known_row, 23), 29))
                if not len(theirs):
                    continue
                suspect = np.ones(len(first), dtype=bool)
                for each in keys:
                    mine = words.mix64(each + row, 29)
                    hit = np.minimum(np.searchsorted(theirs, mine), len(theirs) - 1)
                    suspect &= theirs[hit] == mine
                keep = np.flatnonzero(suspect)
                if not len(keep):
                    continue
                # A run goes on while the anchor's content stays, so a repeating text is one piece.
                f, a = first[keep], keys[0][keep]
                cut = np.flatnonzero(np.concatenate([[True], (a[1:] != a[:-1]) | (f[1:] != f[:-1] + 1)]))
                last = np.concatenate([cut[1:], [len(f)]]) - 1
                begin, end = f[cut], f[last] + window
                text, word_off = _joined_words(block)
                doc = np.searchsorted(block.word_at, begin, side="right") - 1
                low, high = word_off[begin], word_off[end] - 1
                lengths = high - low
                off = np.concatenate([[0], np.cumsum(lengths)])
                data = text[np.arange(off[-1]) + np.repeat(low - off[:-1], lengths)]
                pieces = pa.Array.from_buffers(pa.large_binary(), len(low), [None, pa.py_buffer(off.astype(np.int64).tobytes()), pa.py_buffer(data.tobytes())]).cast(pa.binary())
                rows = pa.array(doc + block.first_row)
                yield pa.RecordBatch.from_arrays([batch.column("id").take(rows), batch.column("h").take(rows), pa.array(begin - block.word_at[doc]), pa.array(a[cut].view(np.int64)), pieces], schema=_PIECE)

    return run


class SuffixAutomaton:
    """Suffix automaton of several word sequences; each state knows the smallest document of its occurrences."""

    def __init__(self):
        self.length, self.link, self.next, self.first = [0], [-1], [{}], [None]

    def add(self, sequence: list, document: int) -> None:
        last = 0
        for word in sequence:
            last = self._extend(last, word)
            self.first[last] = document if self.first[last] is None else min(self.first[last], document)

    def _state(self, length: int, link: int, next_: dict) -> int:
        self.length.append(length)
        self.link.append(link)
        self.next.append(next_)
        self.first.append(None)
        return len(self.length) - 1

    def _extend(self, last: int, word) -> int:
        length, link, next_ = self.length, self.link, self.next
        known = next_[last].get(word)
        if known is not None and length[known] == length[last] + 1:
            return known
        new = -1 if known is not None else self._state(length[last] + 1, 0, {})
        p = last
        if known is None:
            while p != -1 and word not in next_[p]:
                next_[p][word] = new
                p = link[p]
            if p == -1:
                return new
        q = next_[p][word]
        if length[q] != length[p] + 1:
            clone = self._state(length[p] + 1, link[q], dict(next_[q]))
            link[q] = clone
            while p != -1 and next_[p].get(word) == q:
                next_[p][word] = clone
                p = link[p]
            q = clone
        if known is not None:
            return q
        link[new] = q
        return new

    def close(self) -> None:
        """Carry the smallest document from every state to the states of its suffixes."""
        for state in sorted(range(1, len(self.length)), key=self.length.__getitem__, reverse=True):
            up, own = self.link[state], self.first[state]
            if up > 0 and own is not None and (self.first[up] is None or own < self.first[up]):
                self.first[up] = own

    def matches(self, sequence: list) -> Iterator[tuple[int, int]]:
        """Matching statistics: (state, length) of the longest suffix at each place that occurs here."""
        state, size = 0, 0
        for word in sequence:
            while state and word not in self.next[state]:
                state = self.link[state]
                size = self.length[state]
            if word in self.next[state]:
                state, size = self.next[state][word], size + 1
            yield state, size

    def window_owners(self, sequence: list, window: int) -> list[int | None]:
        """Smallest document holding each window of the sequence, None where none does."""
        owners: list[int | None] = []
        for place, (state, size) in enumerate(self.matches(sequence)):
            if place + 1 < window:
                continue
            if size < window:
                owners.append(None)
                continue
            while self.length[self.link[state]] >= window:
                state = self.link[state]
            owners.append(self.first[state])
        return owners


class FlatAutomaton:
    """A suffix automaton as arrays: links, lengths and transitions sorted by (state, word)."""

    def __init__(self, shard: SuffixAutomaton, words_of: dict):
        self.link, self.length = np.array(shard.link, dtype=np.int32), np.array(shard.length, dtype=np.int32)
        edges = sorted((state, word, after) for state, own in enumerate(shard.next) for word, after in own.items())
        self.keys = np.array([state * len(words_of) + word for state, word, _ in edges], dtype=np.int64)
        self.after = np.array([after for _, _, after in edges], dtype=np.int32)
        self.words = words_of

    @property
    def bytes(self) -> int:
        return self.link.nbytes + self.length.nbytes + self.keys.nbytes + self.after.nbytes + sum(100 + len(w) for w in self.words)

    def statistics(self, sequence: list[bytes]) -> np.ndarray:
        """Length of the longest run of words that ends at each place and stands in the reference."""
        out = np.zeros(len(sequence), dtype=np.int64)
        state, size, total = 0, 0, len(self.words)
        for place, text in enumerate(sequence):
            word = self.words.get(text)
            if word is None:
                state, size = 0, 0
                continue
            while True:
                key = state * total + word
                at = int(np.searchsorted(self.keys, key))
                if at < len(self.keys) and self.keys[at] == key:
                    state, size = int(self.after[at]), size + 1
                    break
                if not state:
                    size = 0
                    break
                state = int(self.link[state])
                size = int(self.length[state])
            out[place] = size
        return out


def reference_automaton(texts: list[str | None]) -> FlatAutomaton:
    """The automaton of a shard of reference texts; matches do not run from one text into another."""
    shard, words_of = SuffixAutomaton(), {}
    for text in texts:
        shard.add([words_of.setdefault(w, len(words_of)) for w in (text or "").encode("utf-8").translate(_BLANKS).split(b" ") if w], 0)
    return FlatAutomaton(shard, words_of)


_BLANKS = bytes(32 if i in (9, 10, 11, 12, 13) else i for i in range(256))
#: Words of one reference shard, and of a whole reference that may be broadcast (shard by shard).
SHARD_WORDS, REFERENCE_WORDS = 200_000, 20_000_000


def maximal_spans(lengths: np.ndarray, least: int) -> list[tuple[int, int]]:
    """[start, end) word ranges covered by matches of ``least`` words or more, joined where they touch."""
    spans: list[list[int]] = []
    for place in np.flatnonzero(lengths >= least).tolist():
        low = place + 1 - int(lengths[place])
        if spans and low <= spans[-1][1]:
            spans[-1] = [min(low, spans[-1][0]), place + 1]
            while len(spans) > 1 and spans[-1][0] <= spans[-2][1]:
                spans[-2:] = [[min(spans[-2][0], spans[-1][0]), spans[-1][1]]]
        else:
            spans.append([low, place + 1])
    return [tuple(s) for s in spans]


_MATCHED = pa.schema([("id", pa.int64()), ("h", pa.int64()), ("s", pa.list_(pa.int64())), ("e", pa.list_(pa.int64()))])


def _match_batches(shared, least: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard = shared.value
        for batch in batches:
            rows = []
            for doc, h, text in zip(batch.column("id").to_pylist(), batch.column("h").to_pylist(), batch.column("text")):
                found = maximal_spans(shard.statistics([w for w in (text.as_py() or "").encode("utf-8").translate(_BLANKS).split(b" ") if w]), least)
                if found:
                    rows.append((doc, h, [a for a, _ in found], [b for _, b in found]))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*rows), _MATCHED)], schema=_MATCHED)

    return run


def match_reference(docs: DataFrame, reference: DataFrame, least: int = WINDOW, shard_words: int = SHARD_WORDS, most: int = REFERENCE_WORDS) -> DataFrame:
    """(doc_id, h, s, e): word ranges of documents that stand in a text of ``reference`` (column text), of ``least`` words or more.

    The reference is cut into shards of about ``shard_words`` words (its longest text at least);
    each is collected, made an automaton and broadcast in turn, and all documents stream past
    it in a job of its own.  A reference of more than ``most`` words is refused: put it beside
    the documents, with smaller ids, and use :func:`removal_spans`.  Null ids and texts match
    nothing; rows that share an id are told apart by ``h``, the hash of the text.
    """
    spark = docs.sparkSession
    plain = reference.select(F.col("text").cast("string").alias("text")).where("text IS NOT NULL").distinct()
    sized = plain.withColumn("n", F.size(F.split("text", "[ \\t\\n\\r]+")).cast("long"))
    total = sized.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    if total > most:
        raise ValueError(f"a reference of {total} words is not broadcast: use removal_spans")
    work = Workspace(spark, "reference")
    count = max(1, -(-total // shard_words))
    dealt = work.put(sized.withColumn("shard", F.pmod(F.xxhash64("text"), F.lit(count))), "shards", compact=True)
    source, out = _source(docs).where("id IS NOT NULL AND text IS NOT NULL"), None
    for k in range(count):
        shard = reference_automaton([r.text for r in dealt.where(F.col("shard") == k).select("text").collect()])
        shared = spark.sparkContext.broadcast(shard)
        found = work.put(source.mapInArrow(words.releasing(_match_batches(shared, least)), "id long, h long, s array<long>, e array<long>"), f"spans{k}", compact=True)
        shared.destroy()
        out = found if out is None else out.unionByName(found)
    work.drop("shards")
    return out.groupBy(F.col("id").alias("doc_id"), "h").agg(F.flatten(F.collect_list("s")).alias("s"), F.flatten(F.collect_list("e")).alias("e"))


_SPAN = pa.struct([("off", pa.int32()), ("len", pa.int32()), ("owner", pa.int64())])
_RUN = pa.schema([("key", pa.int64()), ("px", pa.int64()), ("runs", pa.list_(_SPAN))])
RUN = "key long, px long, runs array<struct<off:int,len:int,owner:bigint>>"


def _shard_batches(window: int):
    """Rows (key, px, piece, low, high) come sorted by key: one automaton for each key."""

    def solve(group: list, rows: list) -> None:
        if len(group) == 1:
            key, px, piece, low, high = group[0]
            if low < high:
                rows.append((key, px, [{"off": 0, "len": piece.count(b" ") + 2 - window, "owner": low}]))
            return
        shard = SuffixAutomaton()
        for _, _, piece, low, _ in group:
            shard.add(piece.split(b" "), low)
        shard.close()
        for key, px, piece, _, high in group:
            owners = shard.window_owners(piece.split(b" "), window)
            start, runs = 0, []
            for i in range(1, len(owners) + 1):
                if i == len(owners) or owners[i] != owners[start]:
                    if owners[start] is not None and owners[start] < high:
                        runs.append({"off": start, "len": i - start, "owner": owners[start]})
                    start = i
            if runs:
                rows.append((key, px, runs))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group: list = []
        rows: list = []
        for batch in batches:
            for item in zip(*(batch.column(c).to_pylist() for c in ("key", "px", "piece", "low", "high"))):
                if group and group[0][0] != item[0]:
                    solve(group, rows)
                    group = []
                group.append(item)
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*rows), _RUN)], schema=_RUN)
                rows = []
        if group:
            solve(group, rows)
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(zip(*rows), _RUN)], schema=_RUN)

    return run


def _window_batches(window: int):
    """Cut pieces (key, px, piece, low) into windows named by a 128-bit hash."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for key, px, piece, low in zip(*(batch.column(c).to_pylist() for c in ("key", "px", "piece", "low"))):
                parts = piece.split(b" ")
                rows += [(key, px, i, low, hashlib.md5(b" ".join(parts[i : i + window])).digest()) for i in range(len(parts) - window + 1)]
            if rows:
                columns = list(zip(*rows))
                yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.int64()), pa.array(columns[1], pa.int64()), pa.array(columns[2], pa.int32()), pa.array(columns[3], pa.int64()), pa.array(columns[4], pa.binary())], names=["key", "px", "off", "low", "w"])

    return run


def _among(source: DataFrame, wanted: DataFrame, how: str = "left_semi") -> DataFrame:
    """Rows of ``source`` whose (id, h) are wanted (or are not, with left_anti), by broadcast while the keys are few.

    Texts that have nothing to do in a join then stay out of its exchange.  With more keys
    than BROADCAST_KEYS (16 bytes each) a semi filter is left out, as the join itself does it.
    """
    keys = wanted.select("id", "h")
    if keys.count() <= BROADCAST_KEYS:
        return source.join(F.broadcast(keys), ["id", "h"], how)
    return source if how == "left_semi" else source.join(keys, ["id", "h"], how)


def removal_spans(docs: DataFrame, window: int = WINDOW, work: Workspace | None = None) -> DataFrame:
    """(id, h, copy, spans): documents that lose words; spans are [start, end) word ranges.

    ``h`` is xxhash64 of the text and tells rows that share an id apart.  ``copy`` marks a
    document all of whose words go because a smaller document has the same words.
    """
    work = work or Workspace(docs.sparkSession, "substring")
    marked = _source(docs).mapInArrow(words.releasing(_mark_batches(window)), MARKED)
    marked = work.put(marked.where(F.col("id").isNotNull() & (F.col("n_words") >= window)), "marked")
    groups = marked.groupBy("n_words", "f1", "f2").agg(F.min("id").alias("low"), F.max("id").alias("high"))
    again = work.put(groups.where("low < high"), "copies", compact=True)
    named = marked.join(again, ["n_words", "f1", "f2"], "left")
    copies = work.put(named.where(F.col("id") > F.col("low")).select("id", "h").distinct(), "copy_ids", compact=True)

    plain = named.where(F.col("low").isNull() | (F.col("id") <= F.col("low"))).select("id", "h", F.explode("keys").alias("key"))
    plain = work.put(plain, "anchors", compact=True)
    shared = plain.groupBy("key").agg(F.min("id").alias("low"), F.max("id").alias("high")).where("low < high").select("key")
    found = plain.join(shared, "key").groupBy("id", "h").agg(F.collect_set("key").alias("keys"))
    found = work.put(found, "found", compact=True)
    pieces = _among(_source(docs), found).join(found.hint("merge"), ["id", "h"]).mapInArrow(words.releasing(_piece_batches(window)), PIECE)
    pieces = work.put(pieces.withColumn("px", F.xxhash64("piece")), "pieces")
    work.drop("marked", "anchors", "found")

    distinct = work.put(pieces.groupBy("key", "px", "piece").agg(F.min("id").alias("low"), F.max("id").alias("high")), "distinct", compact=True)
    sizes = distinct.groupBy("key").agg(F.count("*").alias("n"), F.min("low").alias("kl"), F.max("high").alias("kh"))
    sizes = work.put(sizes.where("kl < kh").select("key", "n"), "shards", compact=True)
    usual = distinct.join(sizes.where(F.col("n") <= HOT_PIECES).select("key"), "key", "left_semi")
    runs = usual.repartition("key").sortWithinPartitions("key", "low", "px").mapInArrow(words.releasing(_shard_batches(window)), RUN)
    hot = distinct.join(sizes.where(F.col("n") > HOT_PIECES).select("key"), "key", "left_semi").select("key", "px", "piece", "low", "high")
    cut = hot.mapInArrow(words.releasing(_window_batches(window)), "key long, px long, off int, low long, w binary")
    owners = cut.groupBy("w").agg(F.min("low").alias("owner"))
    lone = cut.join(owners, "w").join(hot.select("key", "px", "high"), ["key", "px"]).where(F.col("owner") < F.col("high"))
    lone = lone.groupBy("key", "px").agg(F.collect_list(F.struct("off", F.lit(1).alias("len"), "owner")).alias("runs"))
    runs = work.put(runs.unionByName(lone), "runs", compact=True)

    # One row for each piece of a document; its runs stay an array until they are merged with the others.
    met = pieces.select("id", "h", "start", "key", "px").join(runs, ["key", "px"])
    own = F.filter("runs", lambda r: r["owner"] < F.col("id"))
    low = lambda r: F.col("start") + r["off"]
    ranges = F.transform(own, lambda r: F.struct(low(r).alias("s"), (low(r) + r["len"] + F.lit(window - 1)).alias("e")))
    spans = met.select("id", "h", ranges.alias("r")).where(F.size("r") > 0)
    spans = spans.groupBy("id", "h").agg(F.flatten(F.collect_list("r")).alias("spans"))
    spans = work.put(spans.select("id", "h", F.lit(False).alias("copy"), "spans").unionByName(copies.select("id", "h", F.lit(True).alias("copy"), F.lit(None).cast("array<struct<s:bigint,e:bigint>>").alias("spans"))), "spans", compact=True)
    work.drop("pieces", "distinct", "runs", "shards", "copies", "copy_ids")
    return spans


_KEPT = pa.schema([("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept", pa.string())])


def _apply_batches(original: bool):
    """Remove the spans from each text; the text itself stays beside the result if asked for."""
    dropped = ("copy", "spans") if original else ("copy", "spans", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield from _apply(batch, dropped)

    return run


def _apply(batch: pa.RecordBatch, dropped: tuple[str, ...]) -> Iterator[pa.RecordBatch]:
    if batch.num_rows:
        names = [c for c in batch.schema.names if c not in dropped]
        schema = pa.schema([*(batch.schema.field(c) for c in names), *_KEPT])
        copies, spans = batch.column("copy"), batch.column("spans")
        touched = np.asarray(spans.is_valid())
        for block in words.blocks(batch.column("text")):
            n = len(block.word_at) - 1
            gone = np.zeros(len(block.hashes) + 1, dtype=np.int64)
            for i in range(n):
                at = block.first_row + i
                if copies[at].as_py():
                    gone[block.word_at[i]] += 1
                    gone[block.word_at[i + 1]] -= 1
                elif touched[at]:
                    for span in spans[at].as_py():
                        gone[block.word_at[i] + span["s"]] += 1
                        gone[block.word_at[i] + span["e"]] -= 1
            keep = np.cumsum(gone)[:-1] == 0
            text, off = _joined_words(block)
            flags = np.repeat(keep, np.diff(off))
            kept_at = np.concatenate([[0], np.cumsum(keep)])
            size_at = np.concatenate([[0], np.cumsum(np.where(keep, np.diff(off), 0))])
            data = text[flags].tobytes()
            bounds = size_at[block.word_at]
            texts = [data[a : max(a, b - 1)].decode("utf-8") for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist())]
            count = np.diff(block.word_at)
            removed = count - np.diff(kept_at[block.word_at])
            part = batch.slice(block.first_row, n)
            yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), pa.array(count), pa.array(removed), pa.array(texts, type=pa.string())], schema=schema)


def remove_repeats(docs: DataFrame, window: int = WINDOW, keep: tuple[str, ...] = (), original: bool = False) -> DataFrame:
    """One row per document: id, h, the ``keep`` columns, the ``original`` text if asked for, n_words, n_removed and kept (words joined by one space)."""
    spans = removal_spans(docs, window)
    source = _source(docs, *(F.col(c).alias(f"_k{i}") for i, c in enumerate(keep)))
    columns = ["id", "h", *(f"_k{i}" for i in range(len(keep))), "text"]
    touched = _among(source, spans).join(spans.hint("merge"), ["id", "h"]).select(*columns, "copy", "spans")
    others = _among(source.where(F.col("id").isNotNull()), spans, "left_anti").unionByName(source.where(F.col("id").isNull()))
    nothing = F.lit(None).cast("array<struct<s:bigint,e:bigint>>").alias("spans")
    joined = touched.unionByName(others.select(*columns, F.lit(None).cast("boolean").alias("copy"), nothing))
    kinds = ", ".join([*(f"{f.name} {f.dataType.simpleString()}" for f in joined.schema if f.name not in ("copy", "spans") and (original or f.name != "text")), "n_words long, n_removed long, kept string"])
    out = joined.mapInArrow(words.releasing(_apply_batches(original)), kinds)
    return out.withColumnsRenamed({f"_k{i}": c for i, c in enumerate(keep)})


def substring_digests(docs: DataFrame) -> DataFrame:
    return remove_repeats(docs).select(F.col("id").alias("doc_id"), "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))
