"""Corpus pipeline: five stages, each over all rows that the one before kept.

quality rules -> near-dedup by shingles -> substring dedup -> mixing -> byte-level BPE.  Stages take
(spark, docs, sf_dir) and all but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from streamwalk.llm import mixing, near_copies, prefix_bpe, quality_rules, substring_dedup
from streamwalk.sources.scratch import Scratch

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def drop_poor(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the base rules and are no outliers of their language and source."""
    return quality_rules.keep_good(docs.select(*COLUMNS))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first document of each group of near copies (Jaccard similarity 0.8 of five-word shingles)."""
    return near_copies.keep_one(docs.select(*COLUMNS), words=5)


def cut_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the passages that a document of smaller doc_id holds too; n_chars follows."""
    return substring_dedup.RepeatedPassages(docs.select(*COLUMNS), window=13).texts("n_chars")


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them, dealt to eight shards and shuffled inside them."""
    return mixing.mix_documents(docs.select(*COLUMNS), shards=8, seed=7)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of ids and decoded bytes of every row of the mix."""
    from streamwalk import _tokenizer_assets

    return prefix_bpe.encode_documents(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [("quality_rules", drop_poor), ("simhash_near_dedup", drop_near_copies), ("substring_dedup", cut_passages), ("mixing", mix), ("byte_bpe", encode)]

#: Robust estimates, fingerprints and BPE are beyond SQL; tests hold each stage against plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each stage's rows are written and read again by the next."""
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = scratch.save(docs, name)
    return docs
