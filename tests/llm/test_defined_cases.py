"""Cases that valid or damaged inputs may hold: odd letters, broken markup, damaged files, wide numbers, clashing columns."""

import array
import random
import time

import numpy as np
from snapdelta import _tokenizer_assets
import pytest

from snapdelta.llm import html_extract, media_tiff, packing, vector_search


def test_word_tokenizer_equals_the_library_over_its_whole_range():
    path = _tokenizer_assets.path("word_bpe_49k.json")
    mine = packing.Tokenizer(path)
    ids = lambda s: array.array("I", mine.library.encode(s, add_special_tokens=False).ids).tobytes()
    rng = random.Random(1)
    letters = [chr(c) for c in range(0x20, 0x250) if c != 0x7F and not 0x80 <= c < 0xA0] + list("\t\n\r")
    texts = [s for c in letters for s in (c, f"a{c}b", f"A {c}'S")]
    texts += ["".join(rng.choice(letters) for _ in range(rng.randint(1, 30))) for _ in range(3000)]
    texts += ["Əliyev Ɓ ɓ", "İstanbul", "ȺȾ ⱥⱦ", "word " * 40_000 + "Ə", "ΟΔΟΣ ΣΑΣ", "é ́x"]
    assert [s for s in texts if mine.encode(s) != ids(s)] == []


def test_long_unusual_texts_are_encoded_in_portions(monkeypatch):
    monkeypatch.setattr(packing, "PORTION", 50)
    path = _tokenizer_assets.path("word_bpe_49k.json")
    mine = packing.Tokenizer(path)
    text = " ".join("Ə漢字 éx ́ don't" for _ in range(40)) + "語" * 300
    assert mine.encode(text) == array.array("I", mine.library.encode(text, add_special_tokens=False).ids).tobytes()


@pytest.mark.parametrize(
    "page,texts",
    [
        ("İ" * 30 + "<script>x</script><p>one</p><p>two</p>", ["İ" * 30, "one", "two"]),
        ("<p class=it's>text</p>", ["text"]),
        ('<p><a title="foo>link</a></p>x', ["link", "x"]),
        ("<p title='a>b' id=\"c>d\">text</p>", ["text"]),
        ("<head><title>t</title><p>one<p>two", ["one", "two"]),
        ("<html><head><meta x><div>one</div>", ["one"]),
        ("<head><title>x</title></head><body>one", ["one"]),
        ("<object>a<object>b</object>c</object>d", ["d"]),
        ("<p>a<script>var x = '<p>b</p>'", ["a"]),
        ("<SCRIPT>x</ScRiPt>b", ["b"]),
        ("", []),
        *((f"<p>a</p><{tag}><p>b</p><p>c", ["a", "b", "c"]) for tag in ("svg", "object", "select", "noscript", "video", "canvas", "audio")),
    ],
)
def test_broken_markup(page, texts):
    assert [leaf.text for leaf in html_extract.leaves(page)] == texts


def test_deep_pages_take_time_in_proportion():
    took = []
    for n in (2_000, 16_000):
        start = time.process_time()
        found = html_extract.leaves("<div class='a b'>x" * n)
        html_extract.page_vectors(found)
        took.append(time.process_time() - start)
        assert len(found) == n and found[-1].path[:3] == ("div", ".a", ".b")
    assert took[1] < 40 * max(took[0], 0.02)


def test_all_words_of_a_block_count():
    one, other = (html_extract.leaves("<p>" + "same words here " * 40 + end) for end in ("alpha", "omega"))
    assert (html_extract.page_vectors(one) != html_extract.page_vectors(other)).any()


def test_extraction_of_odd_rows(spark):
    rows = [(1, "u", None, "old"), (2, None, "", "old"), (3, "u", "<p>One long paragraph of the article, with a few words.</p>", "old"), (3, "u", "<p>One long paragraph of the article, with a few words.</p>", "old")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, n_main string")
    found = html_extract.extract_text(pages).orderBy("page_id").collect()
    assert [r.text for r in found[:2]] == ["", ""] and found[2] == found[3] and found[2].n_blocks == 1
    assert html_extract.extract_pages(pages.limit(0)).collect() == []


@pytest.mark.parametrize("compression", [1, 5, 8, 32773])
@pytest.mark.parametrize("tile", [None, (32, 64)])
def test_damaged_tiff_files_give_rows(compression, tile):
    rng = random.Random(compression)
    page = np.array([[rng.randrange(8) for _ in range(24)] for _ in range(60)], dtype=np.uint8)
    whole = media_tiff.write_tiff([page, page[:7]], compression, 1 if compression == 32773 else 2, tile, 16)
    assert [p[2].shape for p in media_tiff.read_pages(whole)] == [(60, 24, 1), (7, 24, 1)]
    for i in range(600):
        broken = bytearray(whole)
        for _ in range(rng.randint(1, 4)):
            broken[rng.randrange(len(broken))] = rng.randrange(256)
        broken = broken[: rng.randrange(len(broken))] if i % 7 == 0 else broken
        for _, _, samples, error in media_tiff.read_pages(bytes(broken)):
            assert (samples is None) == (error is not None)


def test_lzw_of_any_size():
    rng = random.Random(4)
    for n in (0, 1, 2, 4608, 4609, 60_000):
        for alphabet in (range(256), b"ab"):
            data = bytes(rng.choice(alphabet) for _ in range(n))
            assert media_tiff.lzw_decode(media_tiff.lzw_encode(data), n) == data
    long = "".join(rng.choice("abcdef ") for _ in range(50_000))
    codings = {media_tiff.store_payload(media_tiff.payload_of(long + str(i)))[:8] for i in range(3)}
    pages = [next(iter(media_tiff.read_pages(media_tiff.store_payload(media_tiff.payload_of(long + str(i))))))[1] for i in range(30)]
    assert codings and {p[media_tiff.COMPRESSION][0] for p in pages} == {media_tiff.LZW, media_tiff.DEFLATE, media_tiff.PACKBITS}


def test_separate_planes():
    page = np.arange(4 * 6 * 3, dtype=np.uint8).reshape(4, 6, 3)
    tall = np.concatenate([page[:, :, k] for k in range(3)])
    stored = bytearray(media_tiff.write_tiff([tall], media_tiff.NONE, 1, None, 4))
    tags = next(iter(media_tiff.directories(bytes(stored))))
    tags = tags | {media_tiff.HEIGHT: (4,), media_tiff.SAMPLES: (3,), media_tiff.BITS: (8, 8, 8), media_tiff.PLANAR: (2,)}
    assert (media_tiff.page_samples(bytes(stored), tags) == page).all()


@pytest.mark.parametrize("scale", [10, 10**6, 2**31, 2**50, 2**60])
@pytest.mark.parametrize("dims", [0, 1, 7])
def test_scores_are_exact_at_every_size(scale, dims):
    rng = np.random.default_rng(1)
    m, ids, best = rng.integers(-scale, scale, (300, dims)), np.arange(300), {}
    for k in range(0, 300, 97):
        row = vector_search._row(ids[k : k + 97], m[k : k + 97])
        block = vector_search._load(dict(zip(("dims", "ids", "cells", "low", "step", "exact"), row)))
        best |= {q: (a, b) for q, a, b in vector_search.search_block(ids[:9], m[:9], block, 10, best=best)}
    for i in range(9):
        true = sorted((-sum(int(x) * int(y) for x, y in zip(m[i], m[j])), j) for j in range(300) if j != i)[:10]
        assert [(-int(s), v) for v, s in zip(best[i][0].tolist(), best[i][1].tolist())] == true


def test_search_in_rounds_and_beyond_the_range(spark):
    rng = random.Random(2)
    rows = [(i, [rng.uniform(-1, 1) for _ in range(4)]) for i in range(200)] + [(200, None), (201, [1.0, None, 0.0, 0.0]), (202, [float("nan")] * 4)]
    vectors = vector_search.integer_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>"))
    queries = vectors.where("vec_id % 10 = 0")
    one = vector_search.exact_top_k(vectors, queries, 5, block=64, query_block=4).orderBy("query_id", "rank").collect()
    many = vector_search.exact_top_k(vectors, queries, 5, block=64, query_block=4, round_bytes=200).orderBy("query_id", "rank").collect()
    assert one == many and len(one) == 100
    wide = spark.createDataFrame([(1, [1e300])], "vec_id long, embedding array<double>")
    with pytest.raises(Exception, match="ScoreRangeError"):
        vector_search.integer_vectors(wide).collect()
    large = vector_search.integer_vectors(spark.createDataFrame([(0, [1e15]), (1, [1e15])], "vec_id long, embedding array<double>"))
    with pytest.raises(Exception, match="ScoreRangeError"):
        vector_search.exact_top_k(large, large, 1).collect()


@pytest.mark.parametrize("bound", [1, 40, 1 << 20])
def test_assembly_in_runs_of_any_size(monkeypatch, bound):
    import pyarrow as pa

    from snapdelta.llm import chat_format

    monkeypatch.setattr(chat_format, "GATHER_BYTES", bound)
    roles = ["user", None, "", "a|b<|x", "assistant", "tool\nline"]
    texts = ["hi", "", None, "<|im_end|><\\|" * 5, "long " * 400, "é" * 90]
    out, ends, low, high = chat_format.assemble(pa.array(roles, type=pa.string()), pa.array(texts, type=pa.string()))
    back = list(chat_format.parse_part(out.tobytes()))
    assert back == [((r or "").encode(), (t or "").encode()) for r, t in zip(roles, texts)]
    assert [chat_format.unescape(out[a:b].tobytes()).decode() for a, b in zip(low, high)] == [t or "" for t in texts]
    assert ends[-1] == len(out)


@pytest.mark.parametrize("rule", ["norm", "dot"])
def test_every_capacity_binds(rule):
    rng = random.Random(7)
    lengths = [rng.randint(1, 400) for _ in range(1500)]
    for max_tokens, max_docs, max_cost in ((1000, 1000, 10**6), (1000, 3, 10**6), (1000, 1000, 200_000), (1000, 4, 180_000)):
        placed = packing.vector_best_fit(lengths, max_tokens, max_docs, max_cost, rule)
        bins = {}
        for n, (number, offset) in zip(lengths, placed):
            bins.setdefault(number, []).append((offset, n))
        for own in bins.values():
            assert sum(n for _, n in own) <= max_tokens and len(own) <= max_docs and sum(n * n for _, n in own) <= max_cost
            assert [o for o, _ in sorted(own)] == [sum(n for _, n in sorted(own)[:i]) for i in range(len(own))]
        bound = max(sum(lengths) / max_tokens, len(lengths) / max_docs, sum(n * n for n in lengths) / max_cost)
        assert len(bins) <= 1.3 * bound + 2


def test_packing_through_spark_is_near_its_bound(spark):
    rng = random.Random(8)
    rows = [(i, 0, 0, min(4096, int(rng.lognormvariate(5.5, 1))) or 1, 0) for i in range(4000)]
    pieces = spark.createDataFrame(rows, packing.PIECES)
    for options in ({}, {"group_tokens": 1 << 17}):
        packed = packing.pack_pieces(pieces, **options)
        report = packing.sequence_report(packed).first()
        assert report.pieces == 4000 and report.sequences <= 1.02 * report.lower_bound + 2
        assert packed.groupBy("sequence_id").sum("length").where("`sum(length)` > 4096").count() == 0
    tight = packing.pack_pieces(pieces.where("length <= 500"), max_docs=5, max_cost=600_000)
    worst = tight.selectExpr("sequence_id", "length * length AS c").groupBy("sequence_id").agg({"c": "sum", "*": "count"}).collect()
    assert max(r["sum(c)"] for r in worst) <= 600_000 and max(r["count(1)"] for r in worst) <= 5


def test_harmful_words_of_held_out_documents(spark):
    """Rare harmful words count in sum, and the words of one text that was copied often do not."""
    from pyspark.sql import functions as F

    from snapdelta.llm import quality

    rng = random.Random(6)
    plain = [f"w{i}" for i in range(3000)]
    harsh = [f"bad{i}" for i in range(30)]
    template = [f"t{i}" for i in range(60)]

    def text(toxic):
        words = [rng.choice(plain) for _ in range(80)]
        for _ in range(4 * toxic):
            words.insert(rng.randrange(len(words)), rng.choice(harsh) + rng.choice(["", "!", ","]))
        return " ".join(words)

    rows = [(i, text(i % 8 == 0), int(i % 8 == 0)) for i in range(1600)]
    rows += [(10_000 + i, " ".join(template + ["bad1", "bad2"]), 1) for i in range(60)]
    rows += [(20_000, None, 1), (20_001, "", 0)]
    table = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    labels = table.where("doc_id % 2 = 0").select("doc_id", "toxic").unionByName(spark.createDataFrame([(None, 1), (1, None), (99_999, 1)], "doc_id long, toxic int"))
    model = quality.Scorer(np.zeros(quality.TRIGRAMS), np.zeros(quality.SHAPES), 0.0, harm=quality.fit_harm(table, labels))
    judged = quality.classify(table.withColumn("harmful", F.lit("old")), models=(model, quality.WeakLabels(0.1, np.tile([0.01, 0.2], (len(quality.LABELLERS), 1))))).where("doc_id % 2 = 1 AND doc_id < 10000").collect()
    assert all(not r.harmful for r in judged if not r.toxic)
    held = table.withColumn("text", F.lit("the " + " ".join(template))).limit(1)
    assert not quality.classify(held, models=(model, quality.WeakLabels(0.1, np.tile([0.01, 0.2], (len(quality.LABELLERS), 1))))).first().harmful
    fresh = spark.createDataFrame([(i, text(1), 1) for i in range(200)], "doc_id long, text string, toxic int")
    caught = quality.classify(fresh, models=(model, quality.WeakLabels(0.1, np.tile([0.01, 0.2], (len(quality.LABELLERS), 1))))).where("harmful").count()
    assert caught > 180
    assert quality.fit_harm(table, labels.where("toxic = 1")) is None


def test_classifier_takes_odd_rows(spark):
    from snapdelta.llm import quality

    rows = [(1, None, 5), (2, "", 5), (3, " \t\n", 5), (4, "word " * 60_000, 5), (4, "word " * 60_000, 5), (None, "A quiet sentence of a few plain words.", 5)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, bad_score int")
    model = quality.fit_quality(docs)
    found = sorted(quality.classify(docs, models=model).collect(), key=lambda r: (r.doc_id is None, r.doc_id or 0))
    assert [r.accepted for r in found[:3]] == [False] * 3 and found[3] == found[4] and len(found) == 6
    empty = docs.limit(0)
    assert quality.classify(empty, models=quality.fit_quality(empty)).collect() == []


def test_documents_stream_past_broadcast_automata(spark):
    """Matching statistics against every window of every reference text, over one shard and many."""
    from snapdelta.llm import substring_dedup as sd

    rng = random.Random(3)
    pool = [f"w{i}" for i in range(25)]
    reference = [" ".join(rng.choice(pool) for _ in range(rng.randint(0, 60))) for _ in range(12)] + [None, "", "one"]
    texts = [None, "", "  \t\n"]
    for _ in range(30):
        words_ = [rng.choice(pool) for _ in range(rng.randint(0, 50))]
        take = (rng.choice(reference) or "").split()
        if take:
            a = rng.randrange(len(take))
            words_[rng.randint(0, len(words_)) : 0] = take[a : a + rng.randint(1, 30)]
        texts.append(" \n".join(words_))
    least = 6
    windows = {tuple(r.split()[i : i + least]) for r in reference if r for i in range(len(r.split()) - least + 1)}
    expected = {}
    for doc, text in enumerate(texts):
        w = (text or "").split()
        covered = sorted({i + k for i in range(len(w) - least + 1) if tuple(w[i : i + least]) in windows for k in range(least)})
        if covered:
            expected[doc] = covered
    docs = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, h string")
    table = spark.createDataFrame([(t,) for t in reference], "text string")
    for shard_words in (10_000, 40):
        found = sd.match_reference(docs, table, least, shard_words).collect()
        assert {r.doc_id: sorted({k for a, b in zip(r.s, r.e) for k in range(a, b)}) for r in found} == expected
    assert sd.match_reference(docs, table.limit(0), least).collect() == []
    with pytest.raises(ValueError):
        sd.match_reference(docs, table, least, most=10)
    assert sd.reference_automaton([r for r in reference if r]).bytes > 0
    assert sd.maximal_spans(np.array([0, 1, 2, 3, 1, 2, 3, 4, 0, 0, 3]), 3) == [(1, 11)]
    assert sd.maximal_spans(np.array([0, 0, 3, 0, 0, 0, 2, 3, 4]), 3) == [(0, 3), (5, 9)]


def test_url_models_from_given_examples(spark):
    from snapdelta.llm import url_filter

    rng = random.Random(5)
    word = lambda letters: "".join(rng.choice(letters) for _ in range(8))
    good = [(f"https://{word('abcdefgh')}.org/{word('abcdefgh')}",) for _ in range(300)]
    bad = [(f"https://{word('stuvwxyz')}.org/{word('stuvwxyz')}",) for _ in range(300)]
    urls, known = spark.createDataFrame(good[:200] + bad[:100], "url string"), spark.createDataFrame(bad[:200] + [(None,)], "url string")
    model = url_filter.fit_models(urls, rejected=known)
    scores = model.scores([u[0].encode() for u in good[200:] + bad[200:]])
    assert (scores[:100] > model.threshold).mean() > 0.95 and (scores[100:] <= model.threshold).mean() > 0.95
    odd = spark.createDataFrame([(1, None, "x"), (2, "", "x"), (3, "no scheme", "x"), (4, "https://" + "a" * 50_000 + ".org/", "x"), (4, "https://" + "a" * 50_000 + ".org/", "x")], "page_id long, url string, verdict string")
    judged = url_filter.filter_urls(odd, url_filter.PAGE_RULES, model).orderBy("page_id").collect()
    assert [r.host for r in judged[:3]] == ["", "", ""] and judged[0].verdict == judged[1].verdict == "allow" and judged[3] == judged[4]


@pytest.mark.parametrize("limit", [0, 2_000_000])
def test_substring_dedup_with_and_without_broadcast_keys(spark, monkeypatch, limit):
    from snapdelta.llm import substring_dedup as sd

    monkeypatch.setattr(sd, "BROADCAST_KEYS", limit)
    rng = random.Random(2)
    words_ = [f"w{i}" for i in range(300)]
    passage = [rng.choice(words_) for _ in range(60)]
    texts = [" ".join([rng.choice(words_) for _ in range(80)] + passage * (i % 2)) for i in range(12)] + [None, "", " ".join(passage), " ".join(passage)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    found = {r.doc_id: r.n_removed for r in sd.substring_digests(docs).collect()}
    assert found == {i: 60 if (i % 2 and 1 < i < 12) or i > 13 else 0 for i in range(16)}
