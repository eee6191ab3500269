"""A corpus pipeline of five stages over the table documents.

Language ID drops what it cannot read, the Jaccard join keeps one document of each group of near copies,
substring dedup removes passages that also start in an earlier document, the mix repeats or drops documents so that sources meet
their targets, and the last stage adds SentencePiece ids. Each stage works on what the one before it wrote.
"""

from __future__ import annotations

from splitjoin import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from splitjoin.llm.common import written

#: A document whose best language has less than this is no text of any learned language.
LEAST_LANGUAGE_SCORE = 0.3
#: Near copies: shingles of five words, similarity 0.8.
SHINGLE_WORDS, SHINGLE_PERCENT = 5, 80
MIX_SHARE, MIX_WEIGHTS, MIX_STOP = 1.5, (5.0, 2.0, 1.0), 2.0
#: Before names of columns that a stage adds for itself.
ADDED = "__stage_"
PIECES = "piece_bpe_32k.model"


def languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with letters in a learned language; learns from those whose crc32 of the id mod 5 is not 0."""
    from splitjoin.llm.language_id import label_languages, train

    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(False))
    labelled = label_languages(docs, train(docs, ~held), docs.columns, ADDED)
    return labelled.where((F.col(f"{ADDED}lang_pred") != "und") & (F.col(f"{ADDED}score") >= LEAST_LANGUAGE_SCORE)).select(*docs.columns)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies; of rows that repeat one id, one for each text."""
    from splitjoin.llm.jaccard import jaccard_groups

    groups = jaccard_groups(docs, SHINGLE_WORDS, SHINGLE_PERCENT)
    kept = groups.where("kept").select("doc", "row").distinct()
    row = F.xxhash64(F.col("doc_id"), F.col("text"))
    named = docs.withColumn(f"{ADDED}row", row)
    kept = kept.select(F.col("doc").alias(f"{ADDED}kept_doc"), F.col("row").alias(f"{ADDED}kept_row"))
    same = F.col("doc_id").eqNullSafe(F.col(f"{ADDED}kept_doc")) & (F.col(f"{ADDED}row") == F.col(f"{ADDED}kept_row"))
    out = named.join(kept, same, "left_semi")
    counts = docs.agg(F.count(F.lit(1)), F.count_distinct("doc_id"), F.count_if(F.col("doc_id").isNull())).collect()[0]
    if counts[0] > counts[1] + counts[2]:
        out = out.dropDuplicates(["doc_id", f"{ADDED}row"])
    return out.select(*docs.columns)


def passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the passages that also start in an earlier one; a document of which nothing is left goes."""
    from splitjoin.llm.substring import dedup

    cut = dedup(docs, carry=docs.columns, prefix=ADDED)
    n_words, n_removed, kept = (F.col(f"{ADDED}{c}") for c in ("n_words", "n_removed", "kept"))
    text = F.when(n_removed > 0, kept).otherwise(F.col("text"))
    chars = F.when(n_removed > 0, F.length(kept).cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars"))
    left = cut.where((n_removed == 0) | (n_removed < n_words))
    return left.withColumns({"text": text, "n_chars": chars}).select(*docs.columns)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as many times as the mix takes it."""
    from splitjoin.llm.mixing import mixed_documents

    return mixed_documents(docs, MIX_SHARE, MIX_WEIGHTS, MIX_STOP)


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents with their ids."""
    from splitjoin.llm.sentencepieces import encode_texts

    name = "ids" if "ids" not in docs.columns else f"{ADDED}ids"
    return encode_texts(docs, _tokenizer_assets.path(PIECES), docs.columns, name)


STAGES = [
    ("language ID", languages),
    ("n-gram Jaccard join", near_copies),
    ("substring dedup", passages),
    ("mixing sources to target weights", mixture),
    ("SentencePiece encoding", pieces),
]

#: Recurrent networks, fingerprints and pieces have no SQL form; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = written(docs, f"stage{i}")
    return docs
