"""URL filter: longest-match host/path rules, then a character language-model ratio.

Rules decide first.  A url that no rule fits is judged by two smoothed
variable-order Markov models over its characters, one for accepted and one for
rejected urls: the length-normalised difference of their log-likelihoods is
compared with a threshold calibrated on held-out urls.  Every distinct url of the table is
counted into the models, and the threshold comes from a histogram over all of them.

Defined cases: a null url, or one without ``://``, has an empty host and path and is
judged by the models on its text (a null one as the empty text, which scores 0 and is
allowed); repeated rows are judged alike; an empty table gives an empty result.  The
extra columns of the input stay untouched unless they carry an output name.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from snapdelta.llm.words import releasing
from snapdelta.session import Workspace

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

# Words that stand in hosts of unwanted sites.  They seed the rejected examples where no rejected urls are given.
SPAM_WORDS = (
    "casino", "poker", "jackpot", "slots", "betting", "gamble", "bonus", "lottery", "win",
    "pills", "pharma", "viagra", "cialis", "meds", "cheap", "discount", "replica", "coupon",
    "loan", "payday", "credit", "forex", "crypto", "spam", "farm", "clickbait", "traffic",
    "adult", "xxx", "sex", "porn", "escort", "dating", "warez", "crack", "torrent", "free",
)

ORDER = 4
BUCKETS = 1 << 16
PRIOR = 1.5
PAIRS = 1 << 20
#: Cells of one model's counts: for each order, pairs of context and character, then contexts.
CELLS = (ORDER + 1) * (PAIRS + BUCKETS)
#: Width of a bin of the score histogram, and urls that are counted at once.
BIN = 1e-4
BATCH_URLS = 4096


@dataclass(frozen=True)
class Rule:
    """``verdict`` ("allow" or "block") for a host with its subdomains and a path prefix."""

    verdict: str
    host: str
    path: str

    @property
    def text(self) -> str:
        return f"{self.host}{self.path}"


def parse_rule(verdict: str, text: str) -> Rule:
    host, slash, path = text.partition("/")
    return Rule(verdict, host.translate(str.maketrans(UPPER, LOWER)), slash + path)


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Host after the first ``://`` (A-Z lower-cased) and the path up to ``?`` or ``#``."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, url.substr(at + F.lit(3), F.length(url))).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), UPPER, LOWER)
    return host, F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def with_rule(df: DataFrame, rules: list[Rule]) -> DataFrame:
    """Add ``rule`` and ``rule_verdict`` of the longest fitting rule (null if none); needs host, path.

    Up to 256 rules become one CASE expression in length order, evaluated in the JVM;
    between equal rules a block wins.
    """
    if len(rules) > 256:
        raise ValueError("more than 256 rules: use with_rule_table")
    ordered = sorted(set(rules), key=lambda r: (-len(r.text), r.text, r.verdict != "block"))
    text = verdict = F.lit(None).cast("string")
    for rule in reversed(ordered):
        own = F.col("host") == rule.host
        fits = (own | F.col("host").endswith("." + rule.host)) & F.col("path").startswith(rule.path)
        text, verdict = F.when(fits, F.lit(rule.text)).otherwise(text), F.when(fits, F.lit(rule.verdict)).otherwise(verdict)
    return df.withColumns({"rule": text, "rule_verdict": verdict})


def with_rule_table(df: DataFrame, rules: DataFrame, key: str) -> DataFrame:
    """As :func:`with_rule` for any number of rules in a table (verdict, host, path).

    Every url joins its host suffixes (a handful) with the rules' hosts; the longest
    fitting rule is kept by one map-side combined aggregate.
    """
    labels = F.split(F.col("host"), r"\.")
    suffix = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.concat_ws(".", F.slice(labels, i, F.size(labels))))
    wide = df.select(key, "path", F.explode(F.array_distinct(suffix)).alias("_suffix"))
    hit = wide.join(rules.select(F.col("host").alias("_suffix"), F.col("path").alias("_rule_path"), "verdict"), "_suffix")
    hit = hit.where(F.col("path").startswith(F.col("_rule_path")))
    text = F.concat("_suffix", "_rule_path")
    best = hit.groupBy(key).agg(F.max(F.struct(F.length(text).alias("n"), (F.col("verdict") == "block").alias("b"), text.alias("rule"), "verdict")).alias("_m"))
    return df.join(best.select(key, F.col("_m.rule").alias("rule"), F.col("_m.verdict").alias("rule_verdict")), key, "left")


def _contexts(urls: list[bytes]) -> tuple[np.ndarray, np.ndarray, list[np.ndarray], np.ndarray]:
    """Characters, owner row and, for each order, the hashed context of every position."""
    lengths = np.array([len(u) + 1 for u in urls], dtype=np.int64)
    text = np.frombuffer(b"".join(u + b"\x00" for u in urls), dtype=np.uint8).astype(np.uint64)
    owner = np.repeat(np.arange(len(urls)), lengths)
    start = np.repeat(np.cumsum(lengths) - lengths, lengths)
    place = np.arange(len(text)) - start
    contexts, running = [], np.zeros(len(text), dtype=np.uint64)
    for k in range(ORDER + 1):
        contexts.append(((running * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(40)).astype(np.int64) % BUCKETS)
        before = np.zeros(len(text), dtype=np.uint64)
        if k < ORDER and len(text) > k + 1:
            before[k + 1 :] = text[: -(k + 1)] + np.uint64(1)
        before[place <= k] = np.uint64(257)
        running = running * np.uint64(1_000_003) + before * np.uint64(2 * k + 3)
    return text.astype(np.int64), owner, contexts, lengths


def count_cells(urls: list[bytes]) -> np.ndarray:
    """Places, with repeats, of the cells that the characters of ``urls`` add to."""
    text, _, contexts, _ = _contexts(urls)
    places = [k * (PAIRS + BUCKETS) + at for k, c in enumerate(contexts) for at in ((c * 256 + text) % PAIRS, PAIRS + c)]
    return np.concatenate(places)


class MarkovModel:
    """Interpolated character model: an order is used where its context was seen often enough."""

    def __init__(self, counts: np.ndarray):
        table = counts.astype(np.float32).reshape(ORDER + 1, PAIRS + BUCKETS)
        self.pair, self.total = table[:, :PAIRS], table[:, PAIRS:]

    def __reduce__(self):
        """Only cells that were counted travel."""
        table = np.concatenate([self.pair, self.total], axis=1).ravel()
        at = np.flatnonzero(table).astype(np.int32)
        return _unpacked, (at, table[at])

    def log_prob(self, text: np.ndarray, contexts: list[np.ndarray]) -> np.ndarray:
        p = np.full(len(text), 1.0 / 256)
        for k, c in enumerate(contexts):
            seen, total = self.pair[k][(c * 256 + text) % PAIRS], self.total[k][c]
            p = np.where(total >= 2, np.minimum(1.0, (seen + PRIOR * p) / (total + PRIOR)), p)
        return np.log(p)


def _unpacked(at: np.ndarray, values: np.ndarray) -> MarkovModel:
    counts = np.zeros(CELLS, dtype=np.float32)
    counts[at] = values
    return MarkovModel(counts)


@dataclass
class UrlModel:
    """``score(url) > threshold`` means accepted."""

    accepted: MarkovModel
    rejected: MarkovModel
    threshold: float

    def scores(self, urls: list[bytes]) -> np.ndarray:
        if not urls:
            return np.zeros(0)
        text, owner, contexts, lengths = _contexts(urls)
        gap = self.accepted.log_prob(text, contexts) - self.rejected.log_prob(text, contexts)
        mean = np.bincount(owner, weights=gap, minlength=len(urls)) / lengths
        return np.where(lengths > 1, mean, 0.0)


def host_bytes(url: bytes) -> bytes:
    rest = url.partition(b"://")[2]
    for mark in (b"/", b"?", b"#"):
        rest = rest.partition(mark)[0]
    return rest.lower()


def training_urls(urls: list[bytes]) -> tuple[list[bytes], list[bytes]]:
    """Accepted and rejected examples from plain urls.

    A url whose host holds an unwanted word is a rejected example; for each other url a
    rejected twin with the same path and a host of unwanted words is made, so the two
    sets differ only in what the host says.  The words follow from the url's checksum.
    """
    words = [w.encode() for w in SPAM_WORDS]
    clean, bad = [], []
    for url in urls:
        host = host_bytes(url)
        if any(p in words for p in host.replace(b".", b"-").split(b"-")):
            bad.append(url)
            continue
        clean.append(url)
        parts = host.split(b".")
        sites = [k for k, part in enumerate(parts[:-1] or parts) if part not in (b"www", b"m", b"blog", b"example")]
        i = zlib.crc32(url) >> 1
        a, b = words[(7 * i) % len(words)], words[(11 * i // len(words) + 3) % len(words)]
        parts[sites[0] if sites else 0] = a + (b"-", b"")[i % 2] + b
        at = url.find(b"://") + 3
        bad.append(url[:at] + b".".join(parts) + url[at + len(host) :])
    return clean, bad


def _examples(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[bytes]]]:
    """(kind, examples): accepted 0 and rejected 1, plus 2 where the url is held out for the threshold."""
    for batch in batches:
        for k in range(0, batch.num_rows, BATCH_URLS):
            urls = [u.encode("utf-8", "replace") for u in batch.column(0).slice(k, BATCH_URLS).to_pylist()]
            told = batch.column(1).slice(k, BATCH_URLS).to_pylist()
            for half in (0, 1):
                mine = [(u, t) for u, t in zip(urls, told) if zlib.crc32(u) & 1 == half]
                seeded = training_urls([u for u, t in mine if t is None])
                for kind in (0, 1):
                    some = seeded[kind] + [u for u, t in mine if t == kind]
                    if some:
                        yield 2 * half + kind, some


def _sums(name: str, found: Iterator[tuple[int, np.ndarray]], size: int) -> Iterator[pa.RecordBatch]:
    """Counts of (kind, place) of a partition, kept in tables of fixed size."""
    tables: dict[int, np.ndarray] = {}
    for kind, places in found:
        if kind not in tables:
            tables[kind] = np.zeros(size, dtype=np.int64)
        at, n = np.unique(places, return_counts=True)
        tables[kind][at] += n
    for kind, table in tables.items():
        at = np.flatnonzero(table)
        for k in range(0, len(at), 1 << 16):
            part = at[k : k + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(part + kind * size), pa.array(table[part])], names=[name, "n"])


def _summed(urls: DataFrame, run, size: int) -> np.ndarray:
    """[4, size]: the counts of all partitions."""
    found = urls.mapInArrow(releasing(run), "place long, n long").groupBy("place").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(4 * size, dtype=np.int64)
    out[np.asarray(found.column("place"))] = np.asarray(found.column("n"))
    return out.reshape(4, size)


def _quantile(bins: np.ndarray, share: float, low: float) -> float:
    """The value of the histogram below which ``share`` of its mass lies."""
    at = int(np.searchsorted(np.cumsum(bins), share * bins.sum(), side="right"))
    return low + BIN * min(at, len(bins) - 1)


def fit_models(df: DataFrame, url: str = "url", keep: float = 0.995, rejected: DataFrame | None = None) -> UrlModel:
    """Count every distinct url into the models; calibrate so that ``keep`` of the accepted pass.

    ``rejected`` is a table with a column ``url`` of known unwanted urls: they are the rejected
    examples, and all other urls of ``df`` the accepted ones.  Without it both sets come from
    ``df`` and the seed words (see :func:`training_urls`).  Scores of the held-out half under
    models of the other half make the histogram.  If the two held-out sets are separable the
    threshold is put in the middle of the gap.
    """
    urls = df.select(F.col(url).cast("string").alias("u"), F.lit(None if rejected is None else 0).cast("int").alias("told")).where(F.col("u").isNotNull())
    if rejected is not None:
        bad = rejected.select(F.col("url").cast("string").alias("u"), F.lit(1).alias("told")).where(F.col("u").isNotNull())
        urls = urls.unionByName(bad)
    urls = urls.groupBy("u").agg(F.max("told").alias("told"))
    work = Workspace(df.sparkSession, "urlModels")
    urls = work.put(urls, "urls", compact=True)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from _sums("place", ((kind, count_cells(some)) for kind, some in _examples(batches)), CELLS)

    counts = _summed(urls, count, CELLS)
    if not counts[[0, 2]].any():
        counts[0] += np.bincount(count_cells([b"https://www.example.org/en/1"]), minlength=CELLS)
    fitted = UrlModel(MarkovModel(counts[0] if counts[0].any() else counts[2]), MarkovModel(counts[1] if counts[1].any() else counts[3]), 0.0)
    shared = df.sparkSession.sparkContext.broadcast(fitted)
    low, size = -8.0, int(16 / BIN)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        place = lambda some: np.clip((shared.value.scores(some) - low) / BIN, 0, size - 1).astype(np.int64)
        yield from _sums("place", ((kind, place(some)) for kind, some in _examples(batches)), size)

    bins = _summed(urls, score, size)
    good, poor = (bins[2 + kind] if bins[2 + kind].any() else bins[kind] for kind in (0, 1))
    floor = _quantile(good, 1 - keep, low) if good.any() else 0.0
    ceiling = _quantile(poor, keep, low) + BIN if poor.any() else floor
    work.drop("urls")
    shared.destroy()
    threshold = min(floor, (floor + ceiling) / 2) if ceiling < floor else floor
    return UrlModel(MarkovModel(counts[0] + counts[2]), MarkovModel(counts[1] + counts[3]), threshold)


def filter_urls(df: DataFrame, rules: list[Rule], model: UrlModel | None = None, url: str = "url") -> DataFrame:
    """Add host, path, rule, verdict and lm_score to every row; no row goes.

    The models (at most 45 MB each, whatever the input) travel with the task; the scan itself
    needs no shuffle.
    """
    clash = {"host", "path", "rule", "verdict", "lm_score", "rule_verdict"} & ({c.lower() for c in df.columns} - {url.lower()})
    df = df.drop(*[c for c in df.columns if c.lower() in clash])
    model = model or fit_models(df, url)
    shared = df.sparkSession.sparkContext.broadcast(model)
    host, path = host_and_path(F.col(url))
    judged = with_rule(df.withColumns({"host": host, "path": path}), rules)

    @F.pandas_udf("double")
    def lm_score(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for part in parts:
            texts = [u.encode("utf-8", "replace") if isinstance(u, str) else b"" for u in part]
            yield pd.Series(shared.value.scores(texts))

    judged = judged.withColumn("lm_score", lm_score(F.col(url)))
    by_model = F.when((F.col("lm_score") > shared.value.threshold) | F.col(url).isNull() | (F.col(url) == ""), "allow").otherwise("block")
    return judged.withColumn("verdict", F.coalesce("rule_verdict", by_model)).drop("rule_verdict")


#: Production rules of the registered query (fixed values).
PAGE_RULES = [
    parse_rule("allow", "com/"),
    parse_rule("block", "example.com/en/"),
    parse_rule("allow", "www.example.com/en/"),
    parse_rule("block", "net/es/"),
    parse_rule("block", "net/fr/"),
]


def judge_pages(pages: DataFrame) -> DataFrame:
    narrow = pages.select("page_id", "url")
    return filter_urls(narrow, PAGE_RULES).select("page_id", "host", "path", "rule", "verdict", F.round("lm_score", 6).alias("lm_score"))
