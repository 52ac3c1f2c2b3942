"""A five-stage corpus pipeline: quality rules, line dedup, near-duplicate removal, source mixing, BPE encoding.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, written as Parquet and read again as the next
one's ``docs``. All but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netquantiles.llm.base import DOCUMENT_COLUMNS, checkpointed
from netquantiles.llm.line_dedup import drop_common_lines
from netquantiles.llm.mixing import mix_documents
from netquantiles.llm.near_dup import drop_near_duplicates
from netquantiles.llm.quality import keep_good
from netquantiles.llm.token_ops import bpe_encode_decode


def _documents(docs: DataFrame) -> DataFrame:
    return docs.select(*DOCUMENT_COLUMNS)


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the quality rules keep."""
    return keep_good(_documents(docs))


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents without their common lines; ``n_chars`` counts the new text."""
    cut = drop_common_lines(_documents(docs))
    return cut.withColumn("n_chars", F.char_length("text").cast("long")).select(*DOCUMENT_COLUMNS)


def near_dup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates: the least doc_id."""
    return drop_near_duplicates(_documents(docs)).select(*DOCUMENT_COLUMNS)


def mix_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them."""
    return mix_documents(_documents(docs))


def encode_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document of the mix, and digests of them and of the text decoded from them."""
    return bpe_encode_decode(_documents(docs), digest=True)


STAGES = [
    ("quality_rules", quality_stage),
    ("line_dedup", line_stage),
    ("near_dup", near_dup_stage),
    ("source_mix", mix_stage),
    ("bpe_encode", encode_stage),
]

#: BPE and sketches have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply the stages to ``documents``; what lies between them is Parquet in the session's shared folder."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = checkpointed(stage(spark, docs, sf_dir))
    return docs
