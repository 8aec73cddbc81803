"""Operators against brute force on small fixtures, with nulls, ties, repeats, clashing columns and empty tables."""

import array
import base64
import hashlib
import itertools
import random
import re
import zlib

import numpy as np
import pyarrow as pa
from snapdelta import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from snapdelta.llm import byte_bpe, chat_format, graph, html_extract, media_tiff, minhash_forest, packing, quality, substring_dedup, url_filter, vector_search, words
from snapdelta.session import Workspace

WORD = re.compile(rb"[^\x20\x09-\x0D]+")
DOCS = "doc_id long, text string, kept string, h long"


def docs_of(spark, texts, start=0):
    """A documents table with extra columns whose names clash with results."""
    return spark.createDataFrame([(i + start, t, "x", 1) for i, t in enumerate(texts)], DOCS)


def mixed_texts(seed=1):
    rng = random.Random(seed)
    vocabulary = ["".join(rng.choice("abcdéß") for _ in range(rng.randint(1, 7))) for _ in range(400)]
    prose = lambda n: [rng.choice(vocabulary) for _ in range(n)]
    base, passage = prose(200), prose(70)
    texts = [None, "", "  \t\n ", "one", "one two", "ONE two", " ".join(base), " ".join(base).upper()]
    for k in range(12):
        copy = list(base)
        for _ in range(k):
            copy[rng.randrange(len(copy))] = rng.choice(vocabulary)
        texts.append(" ".join(copy))
    for k in range(8):
        texts.append(" ".join(prose(60) + passage[: 45 + 5 * k] + prose(30)))
    texts += [" ".join(prose(rng.randint(1, 300))) for _ in range(20)]
    texts += ["word " * 300, "word " * 120, " ".join(base), " ".join(prose(3000))]
    return texts


def shingles(text, k):
    lower = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))
    w = WORD.findall((text or "").encode().translate(lower))
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())


def brute_components(texts, k, num, den):
    sets = [shingles(t, k) for t in texts]
    parent = list(range(len(texts)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(range(len(texts)), 2):
        common = len(sets[a] & sets[b])
        if common and den * common >= num * len(sets[a] | sets[b]):
            x, y = root(a), root(b)
            parent[max(x, y)] = min(x, y)
    return [len(s) for s in sets], [root(i) for i in range(len(texts))]


@pytest.mark.parametrize("k,share", [(3, (85, 100)), (5, (80, 100))])
def test_near_duplicates_match_brute_force(spark, k, share):
    texts = mixed_texts()
    found = {r.doc_id: r for r in minhash_forest.near_duplicates(docs_of(spark, texts), k, share).collect()}
    sizes, roots = brute_components(texts, k, *share)
    assert [found[i].n_shingles for i in range(len(texts))] == sizes
    assert [found[i].component_id for i in range(len(texts))] == roots
    assert all(found[i].kept == (roots[i] == i) for i in range(len(texts)))


def test_near_duplicates_in_dense_regions(spark):
    rng = random.Random(3)
    base = [f"w{i}" for i in range(120)]
    texts = []
    for _ in range(60):
        copy = list(base)
        for _ in range(rng.randint(0, 7)):
            copy[rng.randrange(120)] = f"x{rng.random()}"
        texts.append(" ".join(copy))
    got = {r.doc_id: r.component_id for r in minhash_forest.near_duplicates(docs_of(spark, texts), 3, (85, 100), window=2).collect()}
    assert [got[i] for i in range(60)] == brute_components(texts, 3, 85, 100)[1]


def crowd(random_, n, words_=400, changed=7, pairs=0):
    """Copies of one text that differ too much to be linked at 0.85, and ``pairs`` of them that do not."""
    base = [f"w{i}" for i in range(words_)]
    spot = lambda: random_.sample(range(2, words_ - 2, 3), changed)
    plans = [{at: f"x{i}_{at}" for at in spot()} for i in range(n)]
    for k in range(pairs):
        same = list(plans[k].items())[:2]
        twin = plans[n - 1 - k]
        plans[n - 1 - k] = dict(same + [x for x in twin.items() if x[0] not in dict(same)][: changed - 2])
    return [" ".join(plan.get(i, w) for i, w in enumerate(base)) for plan in plans]


def test_near_duplicates_that_meet_only_in_late_orders(spark):
    texts = crowd(random.Random(11), 4000, pairs=1900)
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array(texts)], names=["id", "text"])
    raw = b"".join(b"".join(out.column(4).to_pylist()) for out in minhash_forest._signatures(3)([batch]))
    keys = np.frombuffer(raw, dtype=">u4").reshape(len(texts), 20, 4)
    meet = [np.flatnonzero((keys[k] == keys[3999 - k]).all(axis=1)) for k in range(1900)]
    late = [k for k in range(1900) if len(meet[k]) and meet[k][0] >= 6]
    assert late
    kept = sorted({*late, *(3999 - k for k in late), *range(1900, 2050)})
    some = [texts[i] for i in kept]
    got = {r.doc_id: r.component_id for r in minhash_forest.near_duplicates(docs_of(spark, some), 3, (85, 100), window=1).collect()}
    assert [got[i] for i in range(len(some))] == brute_components(some, 3, 85, 100)[1]


@pytest.mark.parametrize("hot", [512, 3])
def test_near_duplicates_in_large_dense_regions(spark, monkeypatch, hot):
    # Postings on both sides of the bound; there, runs of two or three rows and blocks of about ten, as with very long texts.
    monkeypatch.setattr(minhash_forest, "HOT_ROWS", hot)
    monkeypatch.setattr(minhash_forest, "DENSE_SHINGLES", 1000)
    monkeypatch.setattr(minhash_forest, "DENSE_BLOCK", 4000)
    texts = crowd(random.Random(12), 160, pairs=60)
    got = {r.doc_id: r.component_id for r in minhash_forest.near_duplicates(docs_of(spark, texts), 3, (85, 100), window=1).collect()}
    assert [got[i] for i in range(160)] == brute_components(texts, 3, 85, 100)[1]


def test_near_duplicates_amid_a_crowd(spark):
    """Two short variants of one text with a thousand long ones between them, which agree with both in all but their length."""
    rng = random.Random(5)
    own = lambda n: [f"x{rng.getrandbits(40)}" for _ in range(n)]
    texts = []
    for b in range(2):
        base = [f"b{b}_{i}" for i in range(120)]
        texts += [" ".join(base + own(n)) for n in (8, *([40] * 1000), 8)]
    got = {r.doc_id: r.component_id for r in minhash_forest.near_duplicates(docs_of(spark, texts), 3, (85, 100)).collect()}
    assert got == {i: {1001: 0, 2003: 1002}.get(i, i) for i in range(2004)}


@pytest.mark.parametrize("limit", [0, 2_000_000])
def test_near_duplicates_with_and_without_broadcast_ids(spark, monkeypatch, limit):
    monkeypatch.setattr(minhash_forest, "BROADCAST_IDS", limit)
    texts = mixed_texts(3)[:40]
    got = {r.doc_id: r.component_id for r in minhash_forest.near_duplicates(docs_of(spark, texts), 3, (85, 100)).collect()}
    assert [got[i] for i in range(len(texts))] == brute_components(texts, 3, 85, 100)[1]


def test_near_duplicates_edge_rows(spark):
    empty = docs_of(spark, []).limit(0)
    assert minhash_forest.near_duplicates(empty).collect() == []
    rows = spark.createDataFrame([(None, "a b c d e f", "", 0), (4, "a b c d e f", "", 0), (4, "a b c d e f", "", 0)], DOCS)
    got = sorted(minhash_forest.near_duplicates(rows).collect(), key=str)
    assert [(r.doc_id, r.component_id, r.kept) for r in got] == [(4, 4, True), (4, 4, True), (None, None, True)]


def test_components_over_many_portions(spark):
    rng = random.Random(5)
    links = [(i, i + 1) for i in range(0, 300) if i % 30 != 29] + [(rng.randrange(400, 420), rng.randrange(400, 420)) for _ in range(30)]
    work = Workspace(spark, "test-graph")
    got = {r.u: r.v for r in graph.components(spark.createDataFrame(links, "u long, v long"), work, portion=7).collect()}
    parent = {}
    for a, b in links:
        group = {a, b} | {x for x, p in parent.items() if p in (parent.get(a), parent.get(b))}
        for x in group:
            parent[x] = min(group | {parent.get(y, y) for y in group})
    assert got == {x: p for x, p in parent.items() if x != p}


def brute_removal(texts, window=50):
    first, out = {}, []
    for i, text in enumerate(texts):
        w = WORD.findall((text or "").encode())
        gone = [False] * len(w)
        for j in range(len(w) - window + 1):
            key = tuple(w[j : j + window])
            if first.setdefault(key, i) < i:
                gone[j : j + window] = [True] * window
        kept = b" ".join(x for x, g in zip(w, gone) if not g)
        out.append((len(w), sum(gone), hashlib.sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize("hot", [1024, 1])
def test_substring_dedup_matches_brute_force(spark, monkeypatch, hot):
    monkeypatch.setattr(substring_dedup, "HOT_PIECES", hot)
    texts = mixed_texts(2)
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in substring_dedup.substring_digests(docs_of(spark, texts)).collect()}
    assert [got[i] for i in range(len(texts))] == brute_removal(texts)


def test_substring_dedup_edge_rows(spark):
    text = " ".join(f"a{i}" for i in range(60))
    rows = spark.createDataFrame([(None, text, "", 0), (1, text, "", 0), (1, text, "", 0), (2, text, "", 0)], DOCS)
    got = sorted(((r.doc_id if r.doc_id is not None else -1), r.n_removed) for r in substring_dedup.substring_digests(rows).collect())
    assert got == [(-1, 0), (1, 0), (1, 0), (2, 60)]
    assert substring_dedup.substring_digests(docs_of(spark, []).limit(0)).collect() == []


def test_suffix_automaton_owners():
    shard = substring_dedup.SuffixAutomaton()
    shard.add(list("abcabcd"), 5)
    shard.add(list("xbcd"), 3)
    shard.add(list("zabca"), 9)
    shard.close()
    assert shard.window_owners(list("abcabcd"), 3) == [5, 5, 5, 5, 3]
    assert shard.window_owners(list("bcq"), 2) == [3, None]


def test_packing_keeps_every_constraint_and_reaches_the_bound(spark):
    rng = random.Random(7)
    lengths = [rng.randint(1, 400) for _ in range(800)]
    for rule in ("norm", "dot"):
        for docs, cost in ((1000, 10**6), (4, 10**6), (1000, 160_000)):
            placed = packing.vector_best_fit(lengths, 1000, docs, cost, rule)
            bins = {}
            for n, (b, at) in zip(lengths, placed):
                bins.setdefault(b, []).append((at, n))
            for rows in bins.values():
                rows.sort()
                assert all(a + n == b for (a, n), (b, _) in zip(rows, rows[1:])) and rows[0][0] == 0
                assert sum(n for _, n in rows) <= 1000 and len(rows) <= docs and sum(n * n for _, n in rows) <= cost
            if docs == 1000 and cost == 10**6:
                assert len(bins) <= -(-sum(lengths) // 1000) + 1
    with pytest.raises(ValueError):
        packing.vector_best_fit([11], 10, 5, 1000)


def test_packing_of_texts(spark):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    texts = [None, "", "Hello world's İΣ 日本 don't!", "x" * 50, "lorem ipsum " * 3000, "lorem ipsum " * 3000, "<|endoftext|> naïve"]
    rows = packing.pack_documents(docs_of(spark, texts), path, group_tokens=4096).collect()
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(path)
    library.encode_special_tokens = True
    for i, text in enumerate(texts):
        ids = library.encode(text or "", add_special_tokens=False).ids + [1]
        mine = sorted((r.piece, r.start, r.length, r.ids_crc32) for r in rows if r.doc_id == i)
        assert mine == [(k // 4096, k, len(ids[k : k + 4096]), zlib.crc32(array.array("I", ids[k : k + 4096]).tobytes())) for k in range(0, len(ids), 4096)]
    filled = {}
    for r in rows:
        filled.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for group in filled.values():
        at = 0
        for offset, length in sorted(group):
            assert offset == at
            at += length
        assert at <= 4096
    assert packing.pack_documents(docs_of(spark, []).limit(0), path).collect() == []


def test_exact_top_k_with_ties(spark):
    rng = np.random.default_rng(1)
    vectors = rng.integers(-3, 4, (150, 5)) / 8
    rows = [(i, [float(x) for x in v], "z") for i, v in enumerate(vectors)]
    rows += [(900, None, "z"), (901, [1.0, None, 0.0, 0.0, 0.0], "z"), (902, [float("nan")] * 5, "z"), (903, [float("inf")] * 5, "z"), (1000, [0.5, 0.5], "z")]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, score string").repartition(5)
    own = vector_search.integer_vectors(df)
    got = {}
    for r in vector_search.exact_top_k(own, own.where("vec_id % 10 = 0"), 4, block=16, query_block=4).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    whole = np.floor(vectors.astype(np.float32).astype(np.float64) * 1024).astype(int)
    for q in range(0, 150, 10):
        best = sorted((-int(whole[q] @ whole[j]), j) for j in range(150) if j != q)[:4]
        assert sorted(got[q]) == [(i + 1, j, -s) for i, (s, j) in enumerate(best)]
    assert 1000 not in got
    assert vector_search.exact_top_k(own.limit(0), own.limit(0)).collect() == []


@pytest.mark.parametrize("part", [16 << 20, 64])
def test_chat_round_trip(spark, part):
    texts = ["plain", "", None, "<|im_end|>\n<|im_start|>assistant\nok", "<\\|a <\\\\| b", "é<|日", "x" * 200]
    rows = [(c, t, role, text, "f") for c in range(3) for t, (role, text) in enumerate(zip(itertools.cycle(["system", "assistant", "us\\n\ner<|", None]), texts))]
    rows += [(None, 0, "assistant", "alone", "f"), (1, 9, "user", "tie", "f"), (1, 9, "user", "tie", "f")]
    df = spark.createDataFrame(rows, "conv_id long, turn int, role string, text string, formatted string")
    formatted = chat_format.format_conversations(df, part)
    got = {r.conv_id: r for r in chat_format.digest_formatted(formatted).collect()}
    for conv in (0, 1, 2, None):
        mine = [((r or ""), (x or "")) for c, t, r, x, _ in sorted((x for x in rows if x[0] == conv), key=lambda x: x[1])]
        said = "".join(x for r, x in mine if r == "assistant")
        assert got[conv].n_turns == len(mine)
        assert got[conv].turns_sha256 == hashlib.sha256("".join(f"{r}\n{x}\n" for r, x in mine).encode()).hexdigest()
        assert (got[conv].loss_chars, got[conv].loss_sha256) == (len(said), hashlib.sha256(said.encode()).hexdigest())
    assert sum(r.n_parts for r in got.values()) == formatted.count()
    assert chat_format.digest_formatted(chat_format.format_conversations(df.limit(0))).collect() == []


def test_bpe_forms_match_the_library(spark):
    import tiktoken

    path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    texts = [None, "", " ", "a  b　\n\n c", "don't  stop\t!", "naïve 日本語 🙂 x​", "<|endoftext|>", "ab" * 400, "1234 ½ Ⅷ", mixed_texts()[9]]
    df = docs_of(spark, texts)
    expected = [library.encode_ordinary(t or "") for t in texts]
    arrow = {r.doc_id: r for r in byte_bpe.decode(byte_bpe.encode(df, path), path).collect()}
    native = byte_bpe.ByteBpe(path).warm(df.where("doc_id > 3"), words=40)
    jvm = {r.doc_id: r for r in byte_bpe.decode_native(byte_bpe.encode_native(df, native), native).collect()}
    for i, text in enumerate(texts):
        assert arrow[i].ids == expected[i] and bytes(arrow[i].decoded) == (text or "").encode()
        assert jvm[i].ids == expected[i] and bytes(jvm[i].decoded) == (text or "").encode()
    assert byte_bpe.bpe_digests(df.limit(0), path).collect() == []


def test_tiff_codecs_and_walker(spark):
    rng = np.random.default_rng(2)
    pages = [rng.integers(0, 256, (50, 37)).astype(np.uint8), np.zeros((3, 200), dtype=np.uint8), (np.arange(40 * 24) % 7).astype(np.uint8).reshape(40, 24)]
    for coding in (1, 5, 8, 32773):
        for predictor in (1, 2):
            for tile in (None, (16, 32)):
                for order in "<>":
                    data = media_tiff.write_tiff(pages, coding, predictor, tile, 11, order)
                    back = [s[:, :, 0] for _, _, s, e in media_tiff.read_pages(data) if e is None]
                    assert all((a == b).all() for a, b in zip(pages, back)) and len(back) == 3
    long = bytes(rng.integers(0, 4, 60_000).astype(np.uint8))
    assert media_tiff.lzw_decode(media_tiff.lzw_encode(long), len(long)) == long and media_tiff.lzw_decode(media_tiff.lzw_encode(b""), 0) == b""
    good = media_tiff.write_tiff(pages)
    rows = [(1, good), (2, None), (3, b"junk"), (4, good[:60]), (5, good[:-30])]
    got = media_tiff.decode_tiff(spark.createDataFrame(rows, "page long, media binary").withColumnRenamed("page", "k")).collect()
    assert [r.page for r in got if r.k == 1] == [0, 1, 2]
    assert all(r.error for r in got if r.k in (2, 3, 4)) and any(r.error for r in got if r.k == 5)


def test_tiff_digests(spark):
    texts = [None, "", "é" * 288, "abc", "abc", "lorem " * 20_000]
    for r in media_tiff.media_digests(docs_of(spark, texts)).collect():
        data = (texts[r.doc_id] or "").encode()
        padded = data + b"\xff" * (max(1, -(-len(data) // 576)) * 576 - len(data))
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(data), len(padded), hashlib.sha256(padded).hexdigest(), zlib.crc32(padded[-32:]))
    assert media_tiff.media_digests(docs_of(spark, []).limit(0)).collect() == []


def test_url_rules_and_models(spark):
    good = [f"https://{h}.example.{t}/{p}/{i}" for i, (h, t, p) in enumerate(itertools.product(("news", "ththre", "blog.andre", "www.ouer"), ("org", "net"), ("en", "de", "articles")))]
    urls = [*good, None, "", "nothing", "HTTP://WWW.Example.COM/en/x?q#f", "http://a.example.com/en/1", "http://example.com", "http://b.net/es/", "http://xnet/es/", "http://www.cheap-pills.example.org/en/1", "https://casino-win.example.org/de/7"]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string").withColumn("verdict", F.lit("old"))
    got = {r.page_id: r for r in url_filter.judge_pages(df).collect()}
    by = {u: got[i] for i, u in enumerate(urls)}
    assert all(by[u].verdict == "allow" for u in good)
    assert (by["HTTP://WWW.Example.COM/en/x?q#f"].host, by["HTTP://WWW.Example.COM/en/x?q#f"].path, by["HTTP://WWW.Example.COM/en/x?q#f"].rule) == ("www.example.com", "/en/x", "www.example.com/en/")
    assert (by["http://a.example.com/en/1"].rule, by["http://a.example.com/en/1"].verdict) == ("example.com/en/", "block")
    assert (by["http://example.com"].path, by["http://example.com"].rule) == ("", None)
    assert by["http://b.net/es/"].verdict == "block" and by["http://xnet/es/"].rule is None
    assert (by[None].host, by[None].path, by["nothing"].host) == ("", "", "")
    assert by["http://www.cheap-pills.example.org/en/1"].verdict == "block" and by["https://casino-win.example.org/de/7"].verdict == "block"
    table = spark.createDataFrame([(r.verdict, r.host, r.path) for r in url_filter.PAGE_RULES], "verdict string, host string, path string")
    host, path = url_filter.host_and_path(F.col("url"))
    joined = url_filter.with_rule_table(df.drop("verdict").withColumns({"host": host, "path": path}), table, "page_id")
    assert {r.page_id: r.rule for r in joined.collect()} == {i: r.rule for i, r in got.items()}
    assert url_filter.judge_pages(df.limit(0)).collect() == []


def test_url_models_count_every_url(spark):
    df = spark.range(25_000).select(F.format_string("https://site%d.example.org/en/%d", "id", "id").alias("url"))
    df = df.unionAll(df.limit(100)).unionAll(spark.createDataFrame([("https://long.example.org/" + "q" * 5000,), (None,)], "url string"))
    model = url_filter.fit_models(df)
    urls = {r.url for r in df.collect() if r.url is not None}
    assert int(model.accepted.total[0].sum()) == sum(len(u) + 1 for u in urls)


def test_quality_on_held_out_labels(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    judged = quality.classify(docs.select("doc_id", "text"), labels).join(labels, "doc_id").collect()
    right = sum(r.accepted == bool(r.quality) for r in judged) / len(judged)
    kept = sum(r.accepted for r in judged if r.quality) / sum(bool(r.quality) for r in judged)
    assert right > 0.97 and kept > 0.98
    flagged = [r for r in judged if r.harmful]
    assert sum(bool(r.toxic) for r in flagged) >= 0.6 * sum(bool(r.toxic) for r in judged) and all(r.toxic for r in flagged)
    odd = quality.classify(docs_of(spark, [None, "", "  ", "Plain words of a small and quiet text."]).withColumn("accepted", F.lit("x")), None, quality.fit_quality(docs)).collect()
    assert [r.accepted for r in sorted(odd, key=lambda r: r.doc_id)] == [False, False, False, True]
    assert quality.classify(docs_of(spark, []).limit(0)).collect() == []


def test_weak_labels_recover_accuracies():
    rng = np.random.default_rng(4)
    bad = rng.random(20_000) < 0.15
    votes = np.zeros((20_000, 5), dtype=np.int8)
    for j, (hit, wrong, speaks) in enumerate([(0.5, 0.001, 0.9), (0.3, 0.002, 0.8), (0.4, 0.001, 1.0), (0.55, 0.003, 0.7), (0.2, 0.001, 0.9)]):
        accuse = np.where(bad, rng.random(20_000) < hit, rng.random(20_000) < wrong)
        votes[:, j] = np.where(rng.random(20_000) < speaks, np.where(accuse, -1, 1), 0)
    codes, counts = np.unique(quality.code_of(votes), return_counts=True)
    model = quality.fit_weak_labels(codes, counts.astype(float), 5)
    assert abs(model.prior_bad - 0.15) < 0.05 and abs(model.says_bad[0, 1] - 0.5) < 0.1


def test_html_blocks_and_labels(spark):
    page = "<html><head><title>t</title></head><body><nav><ul><li><a href=/>Home</a></ul></nav><div class=ad>Buy</div><article><h1>A &amp; B</h1><p>One<br>two <b>th&eacute;re<p>Four\n\t five<script>x</script></article><footer>&copy; x</footer></body></html>"
    leaves = [leaf.text for leaf in html_extract.leaves(page)]
    assert leaves == ["Home", "Buy", "A & B", "One two thére", "Four five", "© x"]
    df = spark.createDataFrame([(1, "u", page, "x"), (2, None, None, "x"), (3, "u", "", "x"), (4, "u", "<p>a" * 3000, "x")], "page_id long, url string, html string, text string")
    got = {r.page_id: r for r in html_extract.extract_pages(df).collect()}
    assert got[1].text == "A & B One two thére Four five" and got[1].n_chars == len(got[1].text)
    assert got[2].text == "" and got[3].n_chars == 0 and 4 in got
    rng, right, total = np.random.default_rng(123), 0, 0
    for _ in range(60):
        found = html_extract.leaves(html_extract.write_page(rng))
        truth = np.array(["\x01" in leaf.text for leaf in found])
        for leaf in found:
            leaf.text = leaf.text.replace("\x01", "")
        right += int((html_extract.label_pages(html_extract.trained(), [found])[0] == truth).sum())
        total += len(truth)
    assert right / total > 0.97
    assert html_extract.extract_pages(df.limit(0)).collect() == []


def test_lstm_gradient():
    labeller = html_extract.Labeller(seed=1)
    rng = np.random.default_rng(0)
    pages = [(rng.normal(size=(n, html_extract.INPUT)).astype(np.float32), (rng.random(n) < 0.5).astype(np.float32)) for n in (4, 6)]
    x, mask, y = html_extract.padded(pages)
    _, grad = labeller.gradient(x, mask, y)
    for name, index in (("hf", (3, 7)), ("xb", (5, 20)), ("out", (9,)), ("bf", (40,))):
        old = labeller.w[name][index]
        step = 1e-2
        labeller.w[name][index] = old + step
        up = labeller.gradient(x, mask, y)[0]
        labeller.w[name][index] = old - step
        down = labeller.gradient(x, mask, y)[0]
        labeller.w[name][index] = old
        assert abs((up - down) / (2 * step) - grad[name][index]) < 2e-3


def test_word_hashes_do_not_depend_on_blocks():
    texts = [t or "" for t in mixed_texts()]
    whole = np.concatenate([b.hashes for b in words.blocks(pa.array(texts))])
    small = np.concatenate([b.hashes for b in words.blocks(pa.array(texts), size=100)])
    assert (whole == small).all()
    assert len(set(whole.tolist())) == len({w for t in texts for w in WORD.findall(t.encode())})


def test_pipeline_stages(spark):
    import corpus_pipeline

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = corpus_pipeline.quality_stage(spark, docs, sf)
    assert kept.columns == corpus_pipeline.COLUMNS and 0 < kept.count() <= docs.count()
    near = corpus_pipeline.near_dedup_stage(spark, docs, sf)
    texts = dict(docs.select("doc_id", "text").collect())
    order = sorted(texts)
    roots = brute_components([texts[i] for i in order], 5, 80, 100)[1]
    assert sorted(r.doc_id for r in near.collect()) == [order[i] for i, r in enumerate(roots) if r == i]
    cut = {r.doc_id: r.text for r in corpus_pipeline.substring_stage(spark, docs, sf).collect()}
    for i, (n, gone, digest) in zip(order, brute_removal([texts[i] for i in order])):
        if gone == 0:
            assert cut[i] == texts[i]
        elif gone == n:
            assert i not in cut
        else:
            assert hashlib.sha256(cut[i].encode()).hexdigest() == digest
    rows = corpus_pipeline.run(spark, sf).collect()
    assert rows and {"doc_id", "piece", "sequence_id", "offset"} <= set(rows[0].asDict())
