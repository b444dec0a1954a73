"""The corpus pipeline: stages over documents, each written as Parquet and read by the next.

language ID -> exact dedup -> near dedup -> mixing to target weights -> byte-level BPE.
"""

from __future__ import annotations

from vecfloat import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from vecfloat.llm._stage import discard, documents, settled
from vecfloat.llm.bpe_tree import encoded
from vecfloat.llm.langid import fit, in_a_language
from vecfloat.llm.minhash_dedup import NearConfig, near_deduplicated
from vecfloat.llm.source_mix import mixed_documents
from vecfloat.llm.stream_dedup import deduplicated

#: Fitted models and random rounding have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a language that the labelled ones among them teach.

    Null and empty texts and those without letters go; repeated rows are judged alike; nothing is kept
    where no row has both text and lang; an empty table gives an empty one; extra columns stay.
    """
    return in_a_language(docs, fit(docs))


def exact_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts (null equals empty), the document with the largest doc_id; one without an id only where no other has the text.

    Of rows that repeat id and text one stays; an empty table gives an empty one; extra columns stay.
    """
    return deduplicated(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group linked by five-word shingles at 80 %, the document with the smallest doc_id.

    Texts without words are linked with nothing and stay; rows are told apart whatever their ids; an empty
    table gives an empty one; extra columns stay.
    """
    return near_deduplicated(docs, NearConfig())


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix of sources takes it: not at all, once or twice.

    Texts without words go; a null source is one of its own; rows alike in id, source and size share their
    copies by turns; an empty table gives an empty one; extra columns stay.
    """
    return mixed_documents(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 and ids of each row, repeated ones too.

    A null or empty text has no ids; an empty table gives an empty one; other columns are left out.
    """
    return encoded(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [("language", language), ("exact_dedup", exact_dedup), ("near_dedup", near_dedup), ("mixing", mixing), ("tokens", tokens)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents. What a stage wrote on its way is deleted with it, and its result once the next is written."""
    docs, before = documents(spark, sf_dir), None
    for name, function in STAGES:
        docs = settled(spark, lambda d=docs, f=function: f(spark, d, sf_dir), f"pipeline-{name}")
        if before is not None:
            discard(before)
        before = docs
    return docs
