"""The queries of the ten operators, with production parameters, and their SQL where there is one."""

from __future__ import annotations

from collections.abc import Callable

from splitjoin import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

#: op1: sources in code-point order weigh these in turn; the budget is this share of all words.
MIX_WEIGHTS, MIX_SHARE, MIX_STOP = (5.0, 2.0, 1.0), 1.5, 2.0


def _bucket(n: int):
    return F.crc32(F.col("doc_id").cast("string")) % n


def op1_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .mixing import mix

    out = mix(table(spark, sf_dir, "documents"), (MIX_SHARE,), MIX_WEIGHTS, MIX_STOP)
    return out.select("doc_id", "size", "source_size", "target", "taken")


OP1_SQL = r"""
WITH d AS (
  SELECT doc_id, source, CAST(COALESCE(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size FROM documents
), h AS (
  SELECT *, CAST('0x' || substr(md5(COALESCE(CAST(doc_id AS VARCHAR), '') || '|' || CAST(size AS VARCHAR)), 1, 15) AS BIGINT) AS h FROM d
), s AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source
), r AS (
  SELECT *, row_number() OVER (ORDER BY source NULLS LAST) AS nth FROM s
), w AS (
  SELECT *, CASE nth % 3 WHEN 1 THEN 5.0::DOUBLE WHEN 2 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS weight, 2.0::DOUBLE * source_size AS ceiling FROM r
), f AS (
  SELECT *, ceiling / weight AS fills_at, (SELECT sum(source_size)::DOUBLE FROM s) AS all_words, (SELECT sum(weight) FROM w) AS all_weight FROM w
), l AS (
  SELECT *, (all_words * 1.5::DOUBLE - COALESCE(sum(ceiling) OVER o, 0)) / (all_weight - COALESCE(sum(weight) OVER o, 0)) AS level
  FROM f WINDOW o AS (ORDER BY fills_at, nth ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), t AS (
  SELECT source, source_size, CASE WHEN fills_at <= level THEN ceiling
    ELSE weight * (SELECT max(level) FROM l WHERE fills_at > level) END AS target FROM l
), n AS (
  SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END AS whole FROM t
), units AS (
  SELECT h.source, h.h, sum(size) AS words, max(size) AS each FROM h WHERE size > 0 GROUP BY h.source, h.h
), run AS (
  SELECT *, sum(words) OVER (PARTITION BY source ORDER BY h) AS upto FROM units
), ends AS (
  SELECT n.source, min(h) AS edge, min_by(target - whole * source_size - (upto - words), h) AS rest, min_by(each, h) AS each
  FROM run JOIN n ON run.source IS NOT DISTINCT FROM n.source WHERE upto > target - whole * source_size GROUP BY n.source
), edges AS (
  SELECT source, edge, floor(rest / each) + CASE WHEN 2 * (rest - each * floor(rest / each)) >= each THEN 1 ELSE 0 END AS of_edge FROM ends
), numbered AS (
  SELECT *, row_number() OVER (PARTITION BY source, h) AS nth FROM h
)
SELECT doc_id, size, n.source_size, n.target,
  CAST(size * (whole + CASE WHEN h < COALESCE(edge, 0) OR (h = edge AND nth <= of_edge) THEN 1 ELSE 0 END) AS BIGINT) AS taken
FROM numbered JOIN n ON numbered.source IS NOT DISTINCT FROM n.source LEFT JOIN edges ON numbered.source IS NOT DISTINCT FROM edges.source
"""


def op2_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .substring import dedup

    out = dedup(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def op3_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .token_counts import token_counts

    return token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .language_id import label_languages, train

    docs = table(spark, sf_dir, "documents")
    held = F.coalesce(_bucket(5) == 0, F.lit(False))
    net = train(docs, ~held)
    return label_languages(docs, net, ["doc_id"]).select("doc_id", held.alias("held_out"), "lang_pred", "score")


def op5_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .licenses import license_scan

    return license_scan(table(spark, sf_dir, "documents")).drop("expressions")


def op6_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .sentencepieces import encoding_report

    return encoding_report(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op7_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .embedding_dedup import near_duplicates

    return near_duplicates(table(spark, sf_dir, "embeddings"))


def op8_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .scoring import score_texts

    return score_texts(table(spark, sf_dir, "documents"), F.coalesce(_bucket(10) == 0, F.lit(False)))


def op9_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .jaccard import jaccard_groups

    out = jaccard_groups(table(spark, sf_dir, "documents"), size=3, percent=90)
    return out.select(F.col("doc").alias("doc_id"), "n_shingles", "component_id")


def op10_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .curve_search import nearest

    return nearest(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_mix": op1_mix,
        "op2_substring_dedup": op2_substring_dedup,
        "op3_token_counts": op3_token_counts,
        "op4_language_id": op4_language_id,
        "op5_licenses": op5_licenses,
        "op6_sentencepiece": op6_sentencepiece,
        "op7_embedding_dedup": op7_embedding_dedup,
        "op8_score": op8_score,
        "op9_jaccard_join": op9_jaccard_join,
        "op10_nearest": op10_nearest,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_mix": OP1_SQL}
