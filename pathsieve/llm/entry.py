"""The queries of this subpackage over the given tables, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathsieve.llm import (
    byte_bpe, digest_index, html_blocks, lang_zstd, multiset_hash, quality_crf, quote_threads, secret_ownership, simhash_ball, source_mix,
)
from pathsieve.scratch import Scratch
from pathsieve.session import ship

RANKS = "byte_bpe_multi_50k.tiktoken"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def is_held_out() -> F.Column:
    """crc32 of the id as text leaves 1 on division by 3; a null id is held out too, so it is never learned from."""
    return F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(3)) == 1, F.lit(True))


def op1_quality_crf(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    chain = quality_crf.train(docs.where(~is_held_out()), table(spark, sf_dir, "labels"))
    return quality_crf.score(docs, chain).select("doc_id", is_held_out().alias("held_out"), "score", "predicted", "n_lines", "n_bad_lines")


def op2_simhash_ball(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash_ball.near_duplicates(table(spark, sf_dir, "documents"))


def op3_quote_threads(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quote_threads.link(table(spark, sf_dir, "conversations"))


def op4_lang_zstd(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = lang_zstd.identify(docs, lang_zstd.train(docs.where(~is_held_out())))
    return found.select("doc_id", is_held_out().alias("held_out"), "lang_pred", "score", "margin", "accepted")


def op5_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return source_mix.mix_report(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op6_html_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_blocks.extract(table(spark, sf_dir, "pages"))


def op7_secret_ownership(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_ownership.find_secrets(table(spark, sf_dir, "documents"))


def ranks() -> tuple[dict[bytes, int], str]:
    from pathsieve import _tokenizer_assets

    return byte_bpe.load_ranks(_tokenizer_assets.path(RANKS)), _tokenizer_assets.PATTERN


def op8_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.digest(table(spark, sf_dir, "documents"), *ranks())


def op9_multiset_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return multiset_hash.edited(table(spark, sf_dir, "documents"))


def op10_digest_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = digest_index.DigestIndex(spark)
    found = Scratch(spark, "exact").keep(digest_index.classify(table(spark, sf_dir, "documents"), index, batches=2))
    index.drop()
    return found


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    ops = (
        op1_quality_crf, op2_simhash_ball, op3_quote_threads, op4_lang_zstd, op5_source_mix, op6_html_blocks, op7_secret_ownership,
        op8_byte_bpe, op9_multiset_hash, op10_digest_index, pipeline,
    )
    return {f.__name__: f for f in ops}


OP10_SQL = r"""
WITH d AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS text_sha256 FROM documents),
g AS (SELECT text_sha256, min(doc_id) AS keep_id, count(*)::BIGINT AS group_size FROM d GROUP BY 1)
SELECT doc_id, keep_id, group_size, doc_id IS NOT DISTINCT FROM keep_id AS kept, text_sha256 FROM d JOIN g USING (text_sha256)
"""


def oracle_sql() -> dict[str, str]:
    return {"op5_source_mix": source_mix.ORACLE, "op10_digest_index": OP10_SQL}
