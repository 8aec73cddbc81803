"""Operators on tables whose extra columns bear output names, on repeated rows, and on very long texts."""

import hashlib

from snapdelta import _tokenizer_assets
import tiktoken  # noqa: F401  the reference library of the byte-level vocabulary
from pyspark.sql import functions as F

from snapdelta.llm import byte_bpe, chat_format, html_extract, media_tiff, minhash_forest, packing, substring_dedup, url_filter

RANKS = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
LONG = "many words in one very long text, " * 60_000  # two million characters
CLASHES = ["offset", "sequence_id", "piece", "ids", "decoded", "n_tokens", "page", "pixels", "error", "media", "kept", "component_id", "n_words", "text2"]


def docs_of(spark, texts):
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    return df.withColumns({c: F.lit("clash") for c in CLASHES})


def test_packing(spark):
    docs = docs_of(spark, [LONG, "a b", "a b", None])
    rows = packing.pack_documents(docs, _tokenizer_assets.path("word_bpe_49k.json")).collect()
    library = packing.tokenizer(_tokenizer_assets.path("word_bpe_49k.json")).library
    assert sum(r.length for r in rows if r.doc_id == 0) == len(library.encode(LONG, add_special_tokens=False).ids) + 1
    assert [r.ids_crc32 for r in sorted(rows, key=lambda r: r.doc_id) if r.doc_id in (1, 2)].count(rows[-1].ids_crc32) in (0, 2)


def test_byte_level_codes(spark):
    texts = [LONG, "x" * 300_000, "a b", "a b", "", None]
    found = {r.doc_id: r for r in byte_bpe.bpe_digests(docs_of(spark, texts), RANKS).collect()}
    assert all(found[i].decoded_sha256 == hashlib.sha256((t or "").encode()).hexdigest() for i, t in enumerate(texts))
    assert found[2].ids_sha256 == found[3].ids_sha256 and found[4].n_tokens == found[5].n_tokens == 0
    encoded = byte_bpe.encode(docs_of(spark, ["a b"]), RANKS)
    assert byte_bpe.decode(encoded, RANKS).select("decoded").first()[0] == b"a b"


def test_media(spark):
    texts = [LONG, LONG + "!", LONG + "?", "a", "a", "", None]
    found = {r.doc_id: r for r in media_tiff.media_digests(docs_of(spark, texts)).collect()}
    for i, t in enumerate(texts):
        payload = media_tiff.payload_of(t)
        assert found[i].payload_sha256 == hashlib.sha256(payload).hexdigest() and found[i].payload_bytes == len(payload)
    assert found[3].media_sha256 == found[4].media_sha256 and found[5].feature == found[6].feature
    pages = media_tiff.decode_tiff(media_tiff.store_texts(docs_of(spark, ["a"])).withColumns({"page": F.lit("x"), "pixels": F.lit("y")}))
    assert pages.first().page == 0 and len(pages.first().pixels) == 576


def test_duplicates_and_repeats(spark):
    other = " ".join(f"w{i}" for i in range(200_000))
    docs = docs_of(spark, [other, other + " end", LONG, LONG, "short", None])
    found = {r.doc_id: r.component_id for r in minhash_forest.near_duplicates(docs, 5, (80, 100)).collect()}
    assert found == {0: 0, 1: 0, 2: 2, 3: 2, 4: 4, 5: 5}
    gone = {r.doc_id: (r.n_words, r.n_removed) for r in substring_dedup.substring_digests(docs).collect()}
    assert gone[0] == (200_000, 0) and gone[1] == (200_001, 200_000) and gone[2][1] == 0 and gone[3][0] == gone[3][1] and gone[4] == (1, 0)


def test_conversations(spark):
    rows = [(1, 0, "user", LONG), (1, 1, "assistant", LONG), (1, 1, "assistant", LONG), (None, 0, None, None)]
    turns = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumns({"part": F.lit("x"), "formatted": F.lit("y")})
    found = {r.conv_id: r for r in chat_format.format_digests(turns).collect()}
    whole = hashlib.sha256("".join(f"{role}\n{text}\n" for _, _, role, text in rows[:3]).encode()).hexdigest()
    assert found[1].turns_sha256 == whole and found[1].loss_chars == 2 * len(LONG) and found[None].n_turns == 1 and found[-1].n_turns == 2


def test_pages(spark):
    article = "".join(f"<p>Paragraph number {i} of a long article, with a few more words in it.</p>" for i in range(4_000))
    html = f"<html><head><title>t</title></head><body><nav><ul><li><a href=/>Home</a></li></ul></nav><article><h1>Title</h1>{article}</article></body></html>"
    pages = spark.createDataFrame([(1, "u", html), (1, "u", html), (2, "u", None)], "page_id long, url string, html string").withColumns({"text": F.lit("old"), "n_chars": F.lit("x")})
    found = sorted(html_extract.extract_pages(pages).collect(), key=lambda r: r.page_id)
    assert found[0] == found[1] and found[2].text == "" and found[2].n_chars == 0
    assert all(f"Paragraph number {i} of" in found[0].text for i in (0, 1_999, 3_999)) and found[0].n_chars == len(found[0].text)


def test_urls(spark):
    pages = spark.createDataFrame([(1, "https://a.example.com/en/x"), (1, "https://a.example.com/en/x"), (2, None)], "page_id long, url string").withColumns({"host": F.lit("x"), "path": F.lit("y"), "rule": F.lit("z")})
    found = sorted(url_filter.judge_pages(pages).collect(), key=lambda r: r.page_id)
    assert found[0] == found[1] and (found[0].host, found[0].path, found[0].rule, found[0].verdict) == ("a.example.com", "/en/x", "example.com/en/", "block")
    assert (found[2].host, found[2].rule) == ("", None)
