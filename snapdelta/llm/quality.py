"""Quality classifier: a weak-label model over heuristic labellers trains a hashed linear scorer.

1. One pass reads every text and gives the votes of overlapping heuristic labellers (good,
   bad or no opinion) as one small code, stored beside the text's hash.
2. The codes of all documents are counted (at most 3^labellers rows) and expectation-
   maximisation on the counts estimates how accurate each labeller is, without any true
   label.  Every code gets a posterior probability of being bad.
3. A sample of about TRAIN_DOCS distinct texts, drawn evenly over the codes so that rare
   kinds are in it, trains a logistic model over hashed byte trigrams and word shapes on the
   posteriors.  Texts of any length take part: only their features travel.
4. A second pass over the texts scores every document, and the rows are stored with their
   scores.  The threshold is the score that all but one in a thousand of the corpus's
   confidently good documents stay below, from a histogram of all stored scores.
A document is accepted if its score is no higher and its own votes do not condemn it.

A second, equally hashed model marks harmful wording.  At most HARM_ROWS labelled rows of each
kind tell which words stand in harmful documents far more often than chance allows; near
copies, told by one MinHash of their shingles, count as one document, or the words of a text
that was copied often would all look harmful.  Two different such words mark a document, or
one that is frequent in harmful documents and in no other.

Defined cases: a null text, or one without words, gets no votes and is rejected (score 1);
ties and repeated rows are scored alike; an empty table gives an empty result; other
columns are kept, but for those with an output name, which are replaced; labels with a null
``doc_id`` or ``toxic`` take no part.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snapdelta.llm import words
from snapdelta.session import Workspace

#: Bound on the texts that train the scorer, and on labelled rows of each kind that train the harm model.
TRAIN_DOCS = 4_000
HARM_ROWS = 20_000
#: Log-likelihood ratio of a word's two rates from which it is harmful, and the share of harmful documents from which one such word marks a document.
EVIDENCE, FREQUENT = 15.0, 0.05
#: Documents that their votes alone call bad with this probability are not accepted.
CONDEMNED = 0.9
#: Bins of the score histogram.
BINS = 1 << 12
TRIGRAMS = 1 << 12
SHAPES = 1 << 8
LABELLERS = ("case", "marks", "symbols", "bars", "repeats", "runs", "lengths", "endings", "common", "lines")

#: What is believed beforehand of a labeller's chance to call a good resp. a bad text bad: they are written to accuse rarely, each for its own kind.
ON_GOOD, ON_BAD = 0.001, 0.2

# Very common words of the four languages.
COMMON = (
    "the of and to in is that for it with as on be at by this was are or an from not which have has "
    "der die das und ist nicht ein eine den von zu mit sich des auf für im dem "
    "le la les de des et un une est que qui dans pour pas sur au du en "
    "el los las y que no por con una se del para es al lo como"
).split()


def _word_key(word: str) -> int:
    block = next(words.blocks(pa.array([word]), lower=True))
    return int(block.hashes[0])


_COMMON_KEYS: list[np.ndarray] = []


def common_keys() -> np.ndarray:
    if not _COMMON_KEYS:
        _COMMON_KEYS.append(np.array(sorted({_word_key(w) for w in COMMON}), dtype=np.uint64))
    return _COMMON_KEYS[0]


_KIND = np.zeros(256, dtype=np.int8)  # 1 upper, 2 lower, 3 digit, 4 symbol, 5 sentence mark, 6 other text
_KIND[:] = 6
_KIND[65:91], _KIND[97:123], _KIND[48:58] = 1, 2, 3
for _c in b"#$%&*+=<>@^_`~\\{}[]/|":
    _KIND[_c] = 4
for _c in b".,;:!?'\"()-":
    _KIND[_c] = 5
_KIND[[9, 10, 11, 12, 13, 32]] = 0


def _per_text(values: np.ndarray, at: np.ndarray) -> np.ndarray:
    sums = np.concatenate([[0.0], np.cumsum(values, dtype=np.float64)])
    return sums[at[1:]] - sums[at[:-1]]


def measure(block: words.Block, offsets: np.ndarray) -> np.ndarray:
    """Votes of the labellers [texts, labellers]: +1 good, -1 bad, 0 no opinion."""
    data, at = block.data, block.word_at
    kind = _KIND[data]
    n_words = np.diff(at).astype(np.float64)
    some = np.maximum(n_words, 1)
    upper, lower = _per_text(kind == 1, offsets), _per_text(kind == 2, offsets)
    letters = np.maximum(upper + lower, 1)
    symbols = _per_text(kind == 4, offsets)
    visible = np.maximum(_per_text(kind != 0, offsets), 1)
    bang = np.zeros(len(data), dtype=bool)
    bang[1:] = (data[1:] == 33) & (data[:-1] == 33)
    bangs = _per_text(bang, offsets)
    sizes = block.ends - block.starts
    bars = _per_text((sizes == 1) & (data[block.starts] == 124), at) if len(sizes) else np.zeros(len(n_words))
    same = np.zeros(len(block.hashes), dtype=bool)
    same[1:] = block.hashes[1:] == block.hashes[:-1]
    same[at[:-1][n_words > 0]] = False
    repeats = _per_text(same, at)
    four = same.copy()  # a word that is the fifth or a later one of a run
    for k in range(1, 4):
        four[k:] &= same[:-k]
        four[:k] = False
    runs = _per_text(four, at)
    mean = _per_text(sizes, at) / some
    ended = _per_text(kind[block.ends - 1] == 5, at) if len(sizes) else np.zeros(len(n_words))
    lowered = words.hash_spans(data, block.starts, block.ends, lower=True)
    common = _per_text(np.isin(lowered, common_keys()), at)
    newline = _per_text(data == 10, offsets)

    def vote(bad: np.ndarray, good: np.ndarray, known: np.ndarray) -> np.ndarray:
        return np.where(known & bad, -1, np.where(known & good & ~bad, 1, 0)).astype(np.int8)

    few, more, many = n_words >= 3, n_words >= 12, n_words >= 60
    return np.stack(
        [
            vote(upper / letters > 0.5, upper / letters < 0.25, few & (upper + lower >= 8)),
            vote(bangs / some > 0.1, bangs == 0, few),
            vote(symbols / visible > 0.08, symbols / visible < 0.02, few),
            vote(bars / some > 0.15, bars / some < 0.02, few),
            vote(repeats / some > 0.25, repeats / some < 0.05, more),
            vote(runs / some > 0.1, runs == 0, more),
            vote((mean > 14) | (mean < 2), (mean > 3) & (mean < 10), few),
            vote((ended / some > 0.7) | (ended / some < 0.002), (ended / some > 0.02) & (ended / some < 0.35), many),
            vote(common / some < 0.01, common / some > 0.1, many),
            vote(newline / some > 0.5, newline / some < 0.2, more),
        ],
        axis=1,
    )


def text_offsets(column: pa.Array, block: words.Block) -> np.ndarray:
    """Byte offsets of the block's texts inside its data."""
    n = len(block.word_at) - 1
    part = column.slice(block.first_row, n).cast(pa.large_string()).fill_null("")
    raw = np.frombuffer(part.buffers()[1], dtype=np.int64)[part.offset : part.offset + n + 1]
    return raw - raw[0]


def features(block: words.Block, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Hashed byte trigrams with text offsets, and hashed word shapes with word offsets."""
    data = block.data.astype(np.int64)
    gram = np.zeros(len(data), dtype=np.int64)
    if len(data) > 2:
        gram[:-2] = ((data[:-2] * 65_599 + data[1:-1]) * 65_599 + data[2:]) * 2_654_435_761 % (1 << 32) >> 20
    kind = _KIND[block.data].astype(np.int64)
    if len(block.starts):
        sizes = np.minimum(block.ends - block.starts, 15)
        same = np.zeros(len(block.hashes), dtype=np.int64)
        same[1:] = block.hashes[1:] == block.hashes[:-1]
        shape = ((kind[block.starts] * 7 + kind[block.ends - 1]) * 2 + same) * 16 + sizes
        shape = shape * 2_654_435_761 % (1 << 32) >> 24
    else:
        shape = np.zeros(0, dtype=np.int64)
    return gram % TRIGRAMS, offsets, shape % SHAPES, block.word_at


def code_of(votes: np.ndarray) -> np.ndarray:
    return (votes.astype(np.int64) + 1) @ (3 ** np.arange(votes.shape[1], dtype=np.int64))


def votes_of(codes: np.ndarray, labellers: int) -> np.ndarray:
    return (codes[:, None] // 3 ** np.arange(labellers, dtype=np.int64)) % 3 - 1


@dataclass
class WeakLabels:
    """Class prior and, for each labeller, the chance that it votes bad on good resp. bad texts when it votes.

    A labeller without an opinion is no evidence: whether it speaks depends on the length
    of a text more than on its quality.
    """

    prior_bad: float
    says_bad: np.ndarray  # [labellers, class (good, bad)]

    def posterior(self, codes: np.ndarray) -> np.ndarray:
        votes = votes_of(codes, len(self.says_bad))
        odds = np.full(len(codes), np.log(self.prior_bad) - np.log1p(-self.prior_bad))
        for j, (on_good, on_bad) in enumerate(self.says_bad):
            odds += np.where(votes[:, j] < 0, np.log(on_bad / on_good), 0) + np.where(votes[:, j] > 0, np.log((1 - on_bad) / (1 - on_good)), 0)
        return 1 / (1 + np.exp(-np.clip(odds, -50, 50)))

    def accuracy(self) -> dict[str, float]:
        """Estimated share of right votes among those cast."""
        right = (1 - self.prior_bad) * (1 - self.says_bad[:, 0]) + self.prior_bad * self.says_bad[:, 1]
        return dict(zip(LABELLERS, right.tolist()))


def fit_weak_labels(codes: np.ndarray, counts: np.ndarray, labellers: int, steps: int = 200) -> WeakLabels:
    """Expectation-maximisation on counted vote codes, started from the texts that any labeller calls bad.

    The beliefs ON_GOOD and ON_BAD weigh as much as one document in five hundred; the votes decide the rest.
    """
    votes = votes_of(codes, labellers)
    q = np.where((votes < 0).any(axis=1), 0.9, 0.02)
    weight = 0.002 * counts.sum() + 1
    model = WeakLabels(0.1, np.tile([0.01, 0.2], (labellers, 1)))
    for _ in range(steps):
        prior = float(np.clip((counts * q).sum() / max(1e-9, counts.sum()), 1e-4, 0.5))
        says = np.empty((labellers, 2))
        for c, (w, belief) in enumerate(((counts * (1 - q), ON_GOOD), (counts * q, ON_BAD))):
            for j in range(labellers):
                no, yes = (w * (votes[:, j] > 0)).sum(), (w * (votes[:, j] < 0)).sum()
                says[j, c] = (yes + belief * weight) / (yes + no + weight)
        model = WeakLabels(prior, says)
        new = model.posterior(codes)
        if np.abs(new - q).max(initial=0) < 1e-6:
            break
        q = new
    return model


@dataclass
class Scorer:
    """Linear model over feature frequencies; ``harm`` holds the hashes of harmful words, sorted, and which of them mark alone."""

    trigram: np.ndarray
    shape: np.ndarray
    bias: float
    threshold: float = 0.7
    harm: tuple[np.ndarray, np.ndarray] | None = field(default=None)

    def scores(self, block: words.Block, offsets: np.ndarray) -> np.ndarray:
        gram, gram_at, shape, shape_at = features(block, offsets)
        n, m = np.diff(gram_at), np.diff(shape_at)
        z = self.bias + _per_text(self.trigram[gram], gram_at) / (n + 60) + _per_text(self.shape[shape], shape_at) / (m + 12)
        return np.where(m > 0, 1 / (1 + np.exp(-np.clip(z, -50, 50))), 1.0)

    def harmful(self, block: words.Block) -> np.ndarray:
        n = len(block.word_at) - 1
        if self.harm is None or not len(self.harm[0]) or not len(block.hashes):
            return np.zeros(n, dtype=bool)
        known, alone = self.harm
        keys = harm_keys(block)
        place = np.minimum(np.searchsorted(known, keys), len(known) - 1)
        hit = np.flatnonzero(known[place] == keys)
        text = np.searchsorted(block.word_at, hit, side="right") - 1
        found = np.unique(text * len(known) + place[hit])
        points = np.bincount(found // len(known), weights=1.0 + alone[found % len(known)], minlength=n)
        return points >= 2


def harm_keys(block: words.Block) -> np.ndarray:
    """Hashes of the words' letters, marks at their ends left out."""
    kind = _KIND[block.data]
    starts, ends = block.starts.copy(), block.ends.copy()
    for _ in range(3):
        at_end = (ends - starts > 1) & np.isin(kind[ends - 1], (4, 5))
        ends = ends - at_end
        at_start = (ends - starts > 1) & np.isin(kind[starts], (4, 5))
        starts = starts + at_start
    return words.hash_spans(block.data, starts, ends, lower=True)


def fit_scorer(x: np.ndarray, bad: np.ndarray, steps: int = 300, rate: float = 0.5, decay: float = 1e-4) -> Scorer:
    """Logistic regression on soft labels, by Adam on the whole sample; features are scaled by their spread, in place."""
    if not len(x):
        return Scorer(np.zeros(TRIGRAMS), np.zeros(SHAPES), 0.0)
    spread = x.std(axis=0) + 2e-3
    weight = np.where(bad > 0.5, 0.5 / max(1e-9, (bad > 0.5).sum()), 0.5 / max(1e-9, (bad <= 0.5).sum()))
    x /= spread
    w, b = np.zeros(x.shape[1], dtype=np.float32), 0.0
    m = v = np.zeros(x.shape[1] + 1)
    for t in range(1, steps + 1):
        p = 1 / (1 + np.exp(-np.clip(x @ w + b, -50, 50)))
        gap = ((p - bad) * weight).astype(np.float32)
        g = np.concatenate([x.T @ gap + decay * w, [gap.sum()]])
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        step = rate / 10 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-9)
        w, b = (w - step[:-1]).astype(np.float32), b - step[-1]
    w = (w / spread).astype(np.float64)
    return Scorer(w[:TRIGRAMS], w[TRIGRAMS:], float(b))


def _log_likelihood(hits: np.ndarray, total: float, rate: np.ndarray) -> np.ndarray:
    rate = np.clip(rate, 1e-300, 1 - 1e-16)
    return hits * np.log(rate) + (total - hits) * np.log1p(-rate)


def harmful_words(keys: np.ndarray, bad: np.ndarray, fine: np.ndarray, n_bad: int, n_fine: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted hashes of harmful words, and which of them mark a document alone, from the documents of each kind that hold them."""
    pooled = (bad + fine) / (n_bad + n_fine)
    ratio = 2 * sum(_log_likelihood(x, n, x / n) - _log_likelihood(x, n, pooled) for x, n in ((bad, n_bad), (fine, n_fine)))
    pick = np.flatnonzero((bad >= 3) & (bad * n_fine > 20 * fine * n_bad) & (ratio >= EVIDENCE))
    pick = pick[np.argsort(keys[pick])]
    return keys[pick], (fine[pick] == 0) & (bad[pick] >= FREQUENT * n_bad)


_CODED = pa.schema([("h", pa.int64()), ("code", pa.int64())])


def _vote_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        column = batch.column("text")
        for block in words.blocks(column):
            codes = code_of(measure(block, text_offsets(column, block)))
            yield pa.RecordBatch.from_arrays([batch.column("h").slice(block.first_row, len(codes)), pa.array(codes)], schema=_CODED)


def _hashed(docs: DataFrame) -> DataFrame:
    text = F.col("text").cast("string")
    return docs.select(F.xxhash64(text).alias("h"), text.alias("text"))


def vote_codes(docs: DataFrame, work: Workspace) -> DataFrame:
    """(h, code): text hash and votes of every document, stored."""
    return work.put(_hashed(docs).mapInArrow(words.releasing(_vote_batches), "h long, code long"), "codes")


def count_votes(coded: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Vote codes and their counts over all documents: at most 3^labellers rows."""
    rows = coded.groupBy("code").agg(F.count("*").alias("n")).orderBy("code").collect()
    return np.array([r.code for r in rows], dtype=np.int64), np.array([r.n for r in rows], dtype=np.float64)


_ROW = pa.schema([("h", pa.int64()), ("x", pa.binary())])


def _feature_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Features of each text, in half precision."""
    for batch in batches:
        for block in words.blocks(batch.column("text")):
            gram, gram_at, shape, shape_at = features(block, text_offsets(batch.column("text"), block))
            rows = []
            for i in range(len(gram_at) - 1):
                g, s = gram[gram_at[i] : gram_at[i + 1]], shape[shape_at[i] : shape_at[i + 1]]
                x = np.concatenate([np.bincount(g, minlength=TRIGRAMS) / (len(g) + 60), np.bincount(s, minlength=SHAPES) / (len(s) + 12)])
                rows.append(x.astype(np.float16).tobytes())
            yield pa.RecordBatch.from_arrays([batch.column("h").slice(block.first_row, len(rows)), pa.array(rows, type=pa.binary())], schema=_ROW)


def sample_features(docs: DataFrame, coded: DataFrame, codes: np.ndarray, counts: np.ndarray, rows: int = TRAIN_DOCS) -> tuple[np.ndarray, np.ndarray]:
    """(features, codes) of about ``rows`` distinct texts, 2 * rows at most: each code gives as many as the root of its count asks for.

    The texts are picked by hash, so copies of one text are one row; the picked hashes are
    broadcast to the texts, and only those texts leave the JVM.
    """
    if not len(codes):
        return np.zeros((0, TRIGRAMS + SHAPES), dtype=np.float32), codes
    root = np.sqrt(counts)
    shares = [(int(c), int(min(1 << 20, np.ceil((1 << 20) * rows * r / root.sum() / n)))) for c, r, n in zip(codes, root, counts)]
    share = F.broadcast(docs.sparkSession.createDataFrame(shares, "code long, share long"))
    drawn = coded.join(share, "code").where(F.shiftrightunsigned("h", 44) < F.col("share")).select("h", "code").distinct().orderBy("h").limit(2 * rows)
    picked = {r.h: r.code for r in drawn.collect()}
    wanted = F.broadcast(docs.sparkSession.createDataFrame([(h,) for h in picked], "h long"))
    texts = _hashed(docs).where(F.length("text") > 0).join(wanted, "h", "left_semi").dropDuplicates(["h"])
    table = texts.mapInArrow(words.releasing(_feature_batches), "h long, x binary").toArrow().combine_chunks()
    order = np.argsort(np.asarray(table.column("h")))
    x = np.empty((len(order), TRIGRAMS + SHAPES), dtype=np.float32)
    column = table.column("x")
    for i, at in enumerate(order.tolist()):
        x[i] = np.frombuffer(column[at].as_buffer(), dtype=np.float16)
    return x, np.array([picked[h] for h in np.asarray(table.column("h"))[order].tolist()], dtype=np.int64)


_WORDS = pa.schema([("toxic", pa.int32()), ("copy", pa.int64()), ("w", pa.list_(pa.int64()))])


def _word_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(toxic, copy, w): the distinct words of labelled documents; near copies mostly share ``copy``, their smallest shingle."""
    for batch in batches:
        for block in words.blocks(batch.column("text"), lower=True):
            keys = harm_keys(block)
            shingles, at = words.shingle_sets(block, 3)
            rows = range(len(block.word_at) - 1)
            copy = [int(shingles[at[i] : at[i + 1]].min().view(np.int64)) if at[i] < at[i + 1] else 0 for i in rows]
            own = [np.unique(keys[block.word_at[i] : block.word_at[i + 1]]).view(np.int64) for i in rows]
            yield pa.RecordBatch.from_arrays([batch.column("toxic").slice(block.first_row, len(own)), pa.array(copy, type=pa.int64()), pa.array(own, type=pa.list_(pa.int64()))], schema=_WORDS)


def fit_harm(docs: DataFrame, labels: DataFrame, rows: int = HARM_ROWS) -> tuple[np.ndarray, np.ndarray] | None:
    """Hashes of harmful words from the labelled documents; None without labels of both kinds.

    At most ``rows`` labels of each kind, those with the smallest hashes, are broadcast to the
    documents (16 bytes each), whose words are counted in Spark.
    """
    usable = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull())
    known = usable.select(F.col("doc_id").cast("long").alias("doc_id"), (F.col("toxic").cast("int") != 0).cast("int").alias("toxic"))
    drawn = known.where("toxic = 1").orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows).unionByName(known.where("toxic = 0").orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    joined = texts.join(F.broadcast(drawn), "doc_id").select("text", "toxic")
    found = joined.mapInArrow(words.releasing(_word_batches), "toxic int, copy long, w array<long>")
    # Bounded by the sample: one row for each group of near copies.
    single = Workspace(docs.sparkSession, "harm").put(found.groupBy("toxic", "copy").agg(F.min("w").alias("w")), "single", compact=True)
    sizes = {r.toxic: r.n for r in single.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    if not sizes.get(0) or not sizes.get(1):
        return None
    counts = single.select("toxic", F.explode("w").alias("w")).groupBy("w").agg(F.sum("toxic").alias("bad"), F.count("*").alias("n"))
    table = counts.where(f"bad >= 3 AND bad * {sizes[0]}L > 20 * (n - bad) * {sizes[1]}L").toArrow()
    keys, bad, n = (np.asarray(table.column(c)) for c in ("w", "bad", "n"))
    return harmful_words(keys.view(np.uint64), bad.astype(np.float64), (n - bad).astype(np.float64), sizes[1], sizes[0])


def fit_quality(docs: DataFrame, labels: DataFrame | None = None) -> tuple[Scorer, WeakLabels]:
    """The weak-label model on all documents, the scorer on a bounded sample of them; its threshold is still to be calibrated."""
    work = Workspace(docs.sparkSession, "quality")
    coded = vote_codes(docs, work)
    codes, counts = count_votes(coded)
    weak = fit_weak_labels(codes, counts, len(LABELLERS)) if len(codes) else WeakLabels(0.1, np.tile([0.01, 0.2], (len(LABELLERS), 1)))
    x, own = sample_features(docs, coded, codes, counts)
    work.drop()
    scorer = fit_scorer(x, weak.posterior(own))
    if labels is not None:
        scorer.harm = fit_harm(docs, labels)
    return scorer, weak


def _score_batches(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer, weak = shared.value
        for batch in batches:
            column = batch.column("text")
            column = column if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else column.cast(pa.string())
            for block in words.blocks(column):
                n = len(block.word_at) - 1
                offsets = text_offsets(column, block)
                score, bad = scorer.scores(block, offsets), weak.posterior(code_of(measure(block, offsets)))
                part = batch.slice(block.first_row, n)
                extra = [pa.array(np.round(score, 6)), pa.array(np.round(bad, 6)), pa.array(scorer.harmful(block)), pa.array(np.diff(block.word_at) > 0)]
                schema = pa.schema([*batch.schema, *_SCORED])
                yield pa.RecordBatch.from_arrays([*part.columns, *extra], schema=schema)

    return run


_SCORED = [pa.field("bad_score", pa.float64()), pa.field("weak_bad", pa.float64()), pa.field("harmful", pa.bool_()), pa.field("_worded", pa.bool_())]
SCORED = "bad_score double, weak_bad double, harmful boolean, _worded boolean"


def scored(docs: DataFrame, models: tuple[Scorer, WeakLabels]) -> DataFrame:
    """Every row with bad_score, weak_bad, harmful, and whether the text has words."""
    shared = docs.sparkSession.sparkContext.broadcast(models)
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return docs.mapInArrow(words.releasing(_score_batches(shared)), f"{kinds}, {SCORED}")


def calibrated(rows: DataFrame, keep: float = 0.999) -> float:
    """The score that a share ``keep`` of all confidently good rows stay below, between 0.7 and 0.95."""
    place = F.least(F.floor(F.col("bad_score") * BINS), F.lit(BINS - 1)).cast("int").alias("bin")
    found = {r.bin: r.n for r in rows.where("_worded AND weak_bad < 0.1").groupBy(place).agg(F.count("*").alias("n")).collect()}
    bins = np.zeros(BINS)
    bins[list(found)] = list(found.values())
    if not bins.any():
        return 0.7
    at = int(np.searchsorted(np.cumsum(bins), keep * bins.sum()))
    return float(np.clip((at + 1) / BINS, 0.7, 0.95))


def classify(docs: DataFrame, labels: DataFrame | None = None, models: tuple[Scorer, WeakLabels] | None = None, keep_text: bool = True) -> DataFrame:
    """Add bad_score, accepted, weak_bad and harmful to every row.

    Without ``models`` they are fitted here, and the scored rows are stored so that the threshold
    can be read off all of them; the text is stored too, unless ``keep_text`` is false.
    """
    names = {"bad_score", "accepted", "weak_bad", "harmful", "_worded"}
    docs = docs.drop(*[c for c in docs.columns if c.lower() in names])
    if models is not None:
        scorer, rows = models[0], scored(docs, models)
        threshold = scorer.threshold
    else:
        rows = scored(docs, fit_quality(docs, labels))
        rows = Workspace(docs.sparkSession, "quality").put(rows if keep_text else rows.drop("text"), "scored")
        threshold = calibrated(rows)
    accepted = (F.col("bad_score") <= F.lit(threshold)) & (F.col("weak_bad") < F.lit(CONDEMNED)) & F.col("_worded")
    rows = rows if keep_text or "text" not in rows.columns else rows.drop("text")
    return rows.withColumn("accepted", accepted).drop("_worded")
