"""Corpus preparation: five stages, each over all that its predecessor kept.

language ID -> near copies -> benchmark decontamination -> personal data -> BPE digests
"""

from __future__ import annotations

from seqclean import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqclean.llm.bpe_chunks import bpe_digests
from seqclean.llm.common import stored, table
from seqclean.llm.decontaminate import BROADCAST_IDS, decontaminate
from seqclean.llm.language_id import predict_language, train_profiles
from seqclean.llm.ngram_jaccard import ngram_jaccard_join
from seqclean.llm.pii_surrogates import replace_pii
from seqclean.llm.registry import SURROGATE_KEY

#: Near copies: words of a shingle, similarity as a fraction.
NEAR_WORDS, NEAR = 5, (80, 100)


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep texts in one of the languages that the documents' own labels teach."""
    columns = docs.columns
    return predict_language(docs, train_profiles(docs), reject=True).where("lang_pred <> 'und'").select(columns)


def near_copy_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep one document, the one of the smallest id, of each class of near copies.

    Documents whose shingle set is empty are no copies of each other; of rows that repeat a doc_id the one of the first text stays.
    """
    classes = stored(ngram_jaccard_join(docs, NEAR_WORDS, *NEAR).where("doc_id is not null"), "near-classes")
    gone = _ids(classes.where("doc_id <> component_id"), "near-copies")
    again = _ids(classes.groupBy("doc_id").count().where("count > 1"), "repeated-ids")
    # texts are dealt anew only where an id repeats or where the ids that go are too many to be sent to all
    kept = docs.join(gone, "doc_id", "left_anti").select(docs.columns)
    once = kept.join(again, "doc_id", "left_anti").select(docs.columns)
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    first = F.min_by(whole, F.struct("text", F.xxhash64(*[F.col(f"`{c}`") for c in docs.columns]))).alias("first_row")
    several = kept.join(again, "doc_id", "left_semi").select(docs.columns).groupBy("doc_id").agg(first)
    return once.unionByName(several.select("first_row.*"))


def _ids(rows: DataFrame, name: str) -> DataFrame:
    """Distinct doc_id, broadcast up to BROADCAST_IDS (8 bytes each)."""
    ids = stored(rows.select("doc_id").distinct(), name)
    return F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents that hold a benchmark item."""
    return decontaminate(docs, table(spark, sf_dir, "benchmark"))


def pii_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replace personal data; n_chars follows the new text."""
    columns = docs.columns
    rows = replace_pii(docs, SURROGATE_KEY)
    if "n_chars" in columns:
        rows = rows.withColumn("n_chars", F.length("text").cast("long"))
    return rows.select(columns)


def bpe_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids and decoded texts, as counts and digests."""
    return bpe_digests(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("language_id", language_stage),
    ("ngram_jaccard", near_copy_stage),
    ("decontaminate", decontamination_stage),
    ("pii_surrogates", pii_stage),
    ("bpe_chunks", bpe_stage),
]

#: SQL can express neither the language model nor the surrogates.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = stored(docs, name)
    return docs
