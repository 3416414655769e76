"""Five stages from raw documents to token ids, each one of the operators in pathsieve.llm.

Quality classification, exact deduplication, near-duplicate removal, mixing to target weights, byte-level BPE. Every
stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; all but the last return the columns of
``documents``. Mixing may repeat a document, so ids may repeat from there on. Null and empty texts score as the line
model says and go on as documents without words; an empty table gives an empty result; rows without an id are scored, mixed
and encoded like others and never removed as near copies; further columns of ``documents`` stay until the last stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pathsieve.llm import byte_bpe, digest_index, entry, quality_crf, simhash_texts, source_mix
from pathsieve.scratch import Scratch


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the line model rejects go; learned from labelled rows of ``docs`` outside the held-out third."""
    chain = quality_crf.train(docs.where(~entry.is_held_out()), entry.table(spark, sf_dir, "labels"))
    return quality_crf.keep_good(docs, chain)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each text stays, texts being equal but for the length of their white space; the index is this run's own."""
    return digest_index.deduplicate(docs, digest_index.DigestIndex(spark))


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of texts whose five-word shingles are similar at 0.8 or more stays."""
    return simhash_texts.keep_first(docs)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every row as often as its source's rate says: none, one or two times."""
    return source_mix.mix(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids: one row per row of the mix."""
    return byte_bpe.encode(docs, *entry.ranks())


STAGES = [("quality", quality), ("exact_dedup", exact), ("near_dedup", near), ("mix", mixed), ("encode", tokens)]

#: The stages need XXH64, a trained model and BPE, which SQL can't express; tests hold run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "pipeline")
    docs = entry.table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = scratch.keep(docs)
    return docs
