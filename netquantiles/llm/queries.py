"""The registered queries of the text operators, and their DuckDB forms."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netquantiles.llm.base import read_table, spread
from netquantiles.llm.html_text import extract_pages
from netquantiles.llm.line_dedup import drop_common_lines
from netquantiles.llm.media import media_columns
from netquantiles.llm.mixing import mix_plan
from netquantiles.llm.near_dup import near_duplicates
from netquantiles.llm.quality import quality_rules
from netquantiles.llm.sharding import shard_documents
from netquantiles.llm.token_ops import bpe_encode_decode, longest_prefix, prefix_token_counts, tokens_of_prefix
from netquantiles.llm.toxicity import toxicity_scores


def op1_prefix_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spread(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    counts = prefix_token_counts(docs, store=True).withColumn("n_tokens", F.element_at("prefix_counts", -1).cast("long"))
    fits = [longest_prefix(F.col("prefix_counts"), 1024).cast("long").alias("fit_chars")]
    heads = [tokens_of_prefix(F.col("prefix_counts"), n).cast("long").alias(f"first_{n}") for n in (256, 2048)]
    return counts.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > 1024).alias("over_limit"), *fits, *heads)


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    return drop_common_lines(docs).select(
        "doc_id", "line_dedup.n_lines", "line_dedup.n_dropped", F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256")
    )


def op3_minhash_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(spread(read_table(spark, sf_dir, "documents").select("doc_id", "text")), width=2, threshold=80)


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spread(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return toxicity_scores(docs, read_table(spark, sf_dir, "labels").select("doc_id", "toxic"))


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = quality_rules(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return judged.select("doc_id", *[f"quality.{n}" for n in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "ratio", "bad_chunks")])


def op6_wav_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media_columns(spread(read_table(spark, sf_dir, "documents").select("doc_id", "text")), digest=True)


def op7_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = extract_pages(read_table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return pages.select("page_id", "url", "text", F.char_length("text").cast("long").alias("n_chars"))


def op8_ring_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    shards = shard_documents(read_table(spark, sf_dir, "documents"), n_shards=16)
    return shards.withColumns({"law": F.lit("bytes"), "grown_shard": F.lit(None).cast("int")})


def op9_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe_encode_decode(spread(read_table(spark, sf_dir, "documents").select("doc_id", "text")), digest=True)


def op10_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return mix_plan(docs).select(
        "doc_id", "mix.size", "mix.source_size", "mix.target", (F.col("mix.size") * F.col("mix.copies")).cast("long").alias("taken")
    )


def queries() -> dict:
    found = [
        op1_prefix_token_counts, op2_line_dedup, op3_minhash_near_dup, op4_toxicity, op5_quality_rules, op6_wav_fingerprints, op7_main_text,
        op8_ring_shards, op9_bpe_round_trip, op10_source_mix,
    ]
    return {f.__name__: f for f in found}


#: The white space of the contracts as a DuckDB string.
_WS = "(chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13))"

_OP2 = f"""
WITH lines AS (
  SELECT doc_id, unnest(list_zip(string_split(coalesce(text, ''), chr(10)),
         range(len(string_split(coalesce(text, ''), chr(10)))))) AS cut
  FROM documents),
keyed AS (
  SELECT doc_id, cut[1] AS line, cut[2] AS pos,
         translate(trim(cut[1], {_WS}), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k
  FROM lines),
common AS (
  SELECT k, max(doc_id) AS keeper FROM keyed WHERE length(k) >= 20
  GROUP BY k HAVING count(DISTINCT doc_id) >= 3),
marked AS (
  SELECT keyed.doc_id, line, pos, common.k IS NOT NULL AND keyed.doc_id < keeper AS lost
  FROM keyed LEFT JOIN common USING (k))
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE lost) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT lost), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""

_OP10 = r"""
WITH docs AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size FROM documents),
sizes AS (
  SELECT source, sum(size)::BIGINT AS source_size,
         [3, 1, 2][((row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 + 1)::INT] AS weight
  FROM docs GROUP BY source),
levels AS (
  SELECT a.source, (1.5::DOUBLE * (SELECT sum(source_size) FROM sizes)
            - 2 * coalesce(sum(b.source_size) FILTER (WHERE b.source_size::DOUBLE / b.weight < a.source_size::DOUBLE / a.weight), 0)::DOUBLE)
         / ((SELECT sum(weight) FROM sizes)
            - coalesce(sum(b.weight) FILTER (WHERE b.source_size::DOUBLE / b.weight < a.source_size::DOUBLE / a.weight), 0))::DOUBLE AS level,
         any_value(a.weight) AS weight, any_value(a.source_size) AS source_size
  FROM sizes a CROSS JOIN sizes b GROUP BY a.source),
settled AS (SELECT arg_min(level, source_size::DOUBLE / weight) FILTER (WHERE level * weight <= 2 * source_size) AS level FROM levels),
targets AS (
  SELECT source, source_size, least(settled.level * weight, 2.0::DOUBLE * source_size) AS target FROM levels, settled)
SELECT doc_id, size, source_size, target,
       (size * (floor(rate) + CASE WHEN u < rate - floor(rate) THEN 1 ELSE 0 END))::BIGINT AS taken
FROM (
  SELECT d.*, source_size, target, CASE WHEN source_size > 0 THEN target / source_size ELSE 0 END AS rate,
         ('0x' || substr(md5('42:' || coalesce(doc_id::VARCHAR, '')), 1, 8))::BIGINT / 4294967296.0::DOUBLE AS u
  FROM docs d JOIN targets t ON d.source IS NOT DISTINCT FROM t.source)
"""


def oracle_sql() -> dict[str, str]:
    return {"op2_line_dedup": _OP2, "op10_source_mix": _OP10}
