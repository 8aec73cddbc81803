"""Every stage of the pipeline on odd rows: nulls, empty and very long texts, ties, repeats, clashing columns, no rows."""

import random

import pytest

import corpus_pipeline

SF = "/root/testdata/sf0.001"
KIND = "doc_id long, text string, lang string, source string, n_chars long, kept string, h long, component_id string, sequence_id string, copy string"


def odd_docs(spark):
    rng = random.Random(4)
    prose = lambda n: " ".join(rng.choice(["the", "river", "of", "stone", "and", "quiet", "hills", "was", "seen", "in", "winter"]) + rng.choice(["", "", ",", "."]) for _ in range(n))
    base, passage, long_ = prose(150), prose(70), prose(60_000)
    rows = [
        (1, base), (2, base), (3, base + " end"), (4, None), (5, ""), (6, " \n\t "), (7, long_), (8, prose(90) + " " + passage), (9, passage + " " + prose(90)),
        (9, passage + " " + prose(30)), (10, base), (10, base), (None, prose(40)), (None, base), (11, "one"), (11, "one"),
    ]
    return spark.createDataFrame([(i, t, None if i == 1 else "en", "s", None if t is None else len(t), "x", 1, "c", "q", "y") for i, t in rows], KIND)


def rows_of(df):
    return sorted(((r.doc_id, r.text) for r in df.collect()), key=lambda r: (r[0] is None, r[0] or 0, r[1] or ""))


@pytest.mark.parametrize("k", range(4))
def test_stages_take_empty_tables(spark, k):
    name, stage = corpus_pipeline.STAGES[k]
    out = stage(spark, odd_docs(spark).limit(0), SF)
    assert out.collect() == [], name
    if k < 3:
        assert out.columns == corpus_pipeline.COLUMNS


def test_quality_stage_on_odd_rows(spark):
    docs = odd_docs(spark)
    kept = corpus_pipeline.quality_stage(spark, docs, SF)
    assert kept.columns == corpus_pipeline.COLUMNS
    found = rows_of(kept)
    # Texts without words go; equal rows are judged alike, so repeats stay together.
    assert not any(not (t or "").strip() for _, t in found)
    assert set(found) <= set(rows_of(docs)) and all(found.count(r) == rows_of(docs).count(r) for r in set(found))


@pytest.mark.parametrize("few", [0, 2_000_000])
def test_near_dedup_stage_on_odd_rows(spark, monkeypatch, few):
    monkeypatch.setattr(corpus_pipeline, "FEW_IDS", few)
    found = rows_of(corpus_pipeline.near_dedup_stage(spark, odd_docs(spark), SF))
    ids = [i for i, _ in found]
    # Of equal and near texts the smallest id stays; rows without words or without an id stay; equal rows of a kept id become one.
    assert {2, 3, 10}.isdisjoint(ids) and {1, 4, 5, 6, 7, 8, 9, 11} <= set(ids)
    assert ids.count(None) == 2 and ids.count(11) == 1 and ids.count(9) == 2


def test_substring_stage_on_odd_rows(spark):
    docs = odd_docs(spark).where("doc_id IS NULL OR doc_id <> 4")
    found = rows_of(corpus_pipeline.substring_stage(spark, docs, SF))
    ids = [i for i, _ in found]
    texts = dict(rows_of(docs))
    # Documents that an earlier one holds whole are gone, others lose the passage; rows without an id, or without words, stay as they are.
    assert {2, 10}.isdisjoint(ids) and {1, 5, 6, 7, 8, 11} <= set(ids) and ids.count(None) == 2
    assert dict(found)[3].split()[-1] == "end" and len(dict(found)[3].split()) < 10
    assert dict(found)[1] == texts[1] and dict(found)[7] == texts[7]
    assert [len(t.split()) for i, t in found if i == 9] == [30, 90] or sorted(len(t.split()) for i, t in found if i == 9) == [30, 90]


def test_packing_stage_on_odd_rows(spark):
    docs = odd_docs(spark)
    packed = corpus_pipeline.packing_stage(spark, docs, SF).collect()
    assert sorted({r.doc_id for r in packed}, key=lambda i: (i is None, i or 0)) == [*range(1, 12), None]
    assert sum(r.piece == 0 for r in packed) == docs.count()
    bins = {}
    for r in packed:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for own in bins.values():
        own.sort()
        assert [o for o, _ in own] == [sum(n for _, n in own[:i]) for i in range(len(own))] and sum(n for _, n in own) <= 4096
