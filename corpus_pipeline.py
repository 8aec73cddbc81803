"""Corpus pipeline: quality classifier, MinHash near-dedup, substring dedup, best-fit packing.

Each stage works on everything its predecessor kept, and its decisions take effect: rejected
documents go, one document of each near-duplicate group stays, repeated passages are cut out
of the texts, and what is left is packed into sequences.  All stages but the last return the
columns of ``documents``.

Defined cases, alike in all stages: extra columns of the input go, whatever their names;
equal rows are treated alike; rows with a null ``doc_id`` are judged and packed like others,
but neither match nor are matched by other documents; texts of any length are taken whole;
an empty table gives an empty result.  What null and empty texts mean is said at each stage.
"""

from __future__ import annotations

from snapdelta import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapdelta.llm import minhash_forest, packing, quality, substring_dedup
from snapdelta.session import Workspace, read_table

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: Ids that may be broadcast (8 bytes each).
FEW_IDS = 2_000_000


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier accepts and that hold no harmful wording stay; null texts and texts without words go."""
    judged = quality.classify(docs.select(*COLUMNS), read_table(spark, sf_dir, "labels"))
    return judged.where(F.col("accepted") & ~F.col("harmful")).select(*COLUMNS)


def near_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest id of each group at similarity 0.8 on five words stays.

    Documents without words have nothing in common and stay; of equal rows of a kept id one stays.
    """
    work = Workspace(spark, "neardup-stage")
    groups = work.put(minhash_forest.near_duplicates(docs, 5, (80, 100)), "groups", compact=True)
    left = docs.join(_small(groups.where(~F.col("kept")).select("doc_id")), "doc_id", "left_anti")
    again = groups.where(F.col("kept")).groupBy("doc_id").count().where("count > 1").select("doc_id")
    if again.limit(1).count():
        once, more = left.join(_small(again), "doc_id", "left_anti"), left.join(_small(again), "doc_id", "left_semi")
        left = once.unionByName(more.dropDuplicates(["doc_id", "text"]))
    return left.select(*COLUMNS)


def _small(ids: DataFrame) -> DataFrame:
    """Broadcast ids while they are few (16 MB at most); beyond that the join shuffles."""
    return F.broadcast(ids) if ids.count() <= FEW_IDS else ids


def substring_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words in passages of 50 words or more that an earlier document holds go; emptied documents go with them.

    Documents that had no words stay as they are, null texts too; a text that loses nothing keeps its white space.
    """
    cut = substring_dedup.remove_repeats(docs, keep=("lang", "source", "n_chars"), original=True)
    touched = F.col("n_removed") > 0
    text = F.when(touched, F.col("kept")).otherwise(F.col("text"))
    size = F.when(touched, F.length("kept").cast("long")).otherwise(F.col("n_chars"))
    left = cut.where(~touched | (F.col("n_words") > F.col("n_removed")))
    return left.select(F.col("id").alias("doc_id"), text.alias("text"), "lang", "source", size.alias("n_chars"))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the remaining documents with their sequence and offset; a null or empty text is one piece with the end id."""
    return packing.pack_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("quality classifier", quality_stage),
    ("near dedup", near_dedup_stage),
    ("substring dedup", substring_stage),
    ("best-fit packing", packing_stage),
]

#: The stages cannot be written in SQL; tests compare them with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each result written and read again as the next one's input."""
    work = Workspace(spark, "pipeline")
    docs = read_table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = work.put(docs, f"stage{k}")
    return docs
