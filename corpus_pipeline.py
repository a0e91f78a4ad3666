"""A training corpus from documents: language, repeated lines, near duplicates, benchmark leaks, token ids.

Each stage takes (spark, docs, sf_dir), and docs is the Parquet table that the
stage before it made. All but the last return the columns of documents. Rows
without doc_id stay unless their language is rejected; an empty table stays empty.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from provtrail.llm import bpe, language
from provtrail.llm.common import written
from provtrail.llm.decontaminate import contained_items
from provtrail.llm.line_dedup import without_repeated_lines
from provtrail.llm.near_dup import near_duplicates
from provtrail.llm.queries import table, vocabulary_path


#: The languages the corpus is for, and the least posterior probability of a document's language.
LANGUAGES, LEAST_SCORE = ("en", "de", "fr", "es"), 0.5


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep documents whose text is in one of LANGUAGES with LEAST_SCORE or more; a null ``lang`` gets the language found.

    The model learns from the documents that have a language. Null texts and
    texts without any letter go. Where nothing is labelled nothing can be
    learned, and every text with a letter stays as it is; labels that hold none of
    LANGUAGES are an error, since all documents would go.
    """
    model = language.fit(docs)
    if not model.langs:
        return docs.where(F.col("text").rlike(r"\p{L}"))
    if not set(LANGUAGES) & set(model.langs):
        raise ValueError(f"none of {LANGUAGES} among the documents' languages")
    found = docs.withColumn("__found", language.prediction_of(docs, model))
    kept = found.where(F.col("__found.lang").isin(*LANGUAGES) & (F.col("__found.score") >= LEAST_SCORE))
    return kept.withColumn("lang", F.coalesce("lang", "__found.lang")).select(*docs.columns)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Long lines that five documents hold stay in the one with the largest doc_id; n_chars follows the text."""
    kept = without_repeated_lines(docs)
    return kept.withColumn("n_chars", F.char_length("text").cast("long")) if "n_chars" in docs.columns else kept


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates (five words, 0.8) the document with the smallest doc_id stays."""
    gone = near_duplicates(docs, threshold=0.8).where("NOT kept").select("doc_id").distinct()
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that contain a benchmark item (five words, 0.8; all words of a shorter item) go."""
    leaks = contained_items(docs, table(spark, sf_dir, "benchmark"), short_inside=True).select("doc_id").distinct()
    return docs.join(leaks, "doc_id", "left_anti").select(*docs.columns)


def encode_decode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids, and the sha256 of what the ids decode to."""
    # workers still hold what earlier stages left, so the pair index gets less text at once
    both = bpe.round_trip(docs, vocabulary_path(), part_bytes=12_000_000)
    return both.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), "ids", F.sha2("decoded", 256).alias("decoded_sha256"))


STAGES = [
    ("language", known_language),
    ("line_dedup", line_dedup),
    ("near_dedup", near_dedup),
    ("decontaminate", decontaminate),
    ("bpe", encode_decode),
]

#: SQL can express neither the language model nor the token ids.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = written(docs, name)
    return docs
