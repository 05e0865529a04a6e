"""A training corpus from raw documents, in five stages.

Each stage takes the documents that its predecessor kept, as written, and returns documents with the same
columns, the last one packed pieces. The stages are the operators of ``curvewright.llm`` with their decisions put
into effect.

Defined results, for all stages: verdicts belong to a row's key and text together, so a null key, or one key on several
texts, neither drops nor keeps a document by itself; columns other than ``doc_id`` and ``text``, whatever their names,
pass through (but for ``n_chars``, which follows a cut text). Tables without rows give tables without rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from curvewright.llm import language, packing, quality, simhash, suffixdedup
from curvewright.session import settled

#: Least share of its main language that a document needs.
LEAST_SHARE = 0.5

#: Jaccard similarity of two documents' five-word shingles from which they are near-duplicates.
SIMILARITY = 0.8

#: The name that stages give to a column of their own.
ROW = "__row"


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose main language is a known one and makes up half of them at least.

    Null and empty texts have no language and go. Repeated rows share one verdict.
    """
    found = language.identify(rowed(docs), language.learn(docs, lambda key: F.lit(True)), ROW)
    return only(docs, found.where((F.col("lang_pred") != language.UNKNOWN) & (F.col("score") >= LEAST_SHARE)))


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rules and the learned posterior both keep.

    Null and empty texts fail the base rules and go. Repeated rows share one verdict.
    """
    return only(docs, quality.judged(rowed(docs), ROW).where("kept"))


def simhash_near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of near-duplicates, by shingles of five words at Jaccard 0.8 or more, one document.

    That of the least key stays (a row without key only where no other has one); of several texts of that key the one of least
    hash; of repeated rows one. Texts without words are all alike.
    """
    found = simhash.alike(rowed(docs), SIMILARITY, ROW).select(F.col("doc_id").alias(ROW), "component_id").distinct()
    ranked = rowed(docs).select(ROW, F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id").alias("key"), F.col(ROW).alias("row")).alias("place"))
    stays = ranked.join(found, ROW).groupBy("component_id").agg(F.min("place").alias("place")).select(F.col("place.row").alias(ROW))
    return rowed(docs).join(stays, ROW, "left_semi").dropDuplicates([ROW]).select(*docs.columns)


def suffix_array_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the 50-byte strings that an earlier one has; what is left empty goes, and so do null texts.

    A cut inside a character removes the rest of it, so texts stay valid. Rows of one key remove nothing from each other; a row
    without key is left whole and removes nothing.
    """
    others = [c for c in docs.columns if c not in ("doc_id", "text")]
    found = suffixdedup.remove_repeats(docs, carry=tuple(others))
    whole = F.col("kept").cast("string")
    text = F.coalesce(F.try_validate_utf8(whole), F.regexp_replace(F.make_valid_utf8(whole), "\ufffd", ""))
    held = found.select(F.col("doc_id").cast(docs.schema["doc_id"].dataType).alias("doc_id"), text.alias("text"), *(F.col(f"x{i}").alias(c) for i, c in enumerate(others)))
    if "n_chars" in others:
        held = held.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))
    return held.where(F.trim(F.col("text")) != "").select(*docs.columns)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document's tokens in sequences of 4096: one row for each piece, with its ids.

    A null or empty text is a document of the end token alone; repeated rows are documents of their own.
    """
    from curvewright import _tokenizer_assets

    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"), 2)


def rowed(docs: DataFrame) -> DataFrame:
    """Adds ``ROW``, a hash of key and text, as operators name rows by one."""
    return docs.withColumn(ROW, F.xxhash64(F.col("doc_id").cast("bigint"), "text"))


def only(docs: DataFrame, kept: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose ``ROW`` is a ``doc_id`` of ``kept``."""
    return rowed(docs).join(kept.select(F.col("doc_id").alias(ROW)).distinct(), ROW, "left_semi").select(*docs.columns)


STAGES = [
    ("language_id", language_id),
    ("quality_rules", quality_rules),
    ("simhash_near_dedup", simhash_near_dedup),
    ("suffix_array_dedup", suffix_array_dedup),
    ("packing", packed),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over a folder's ``documents``; every stage's result is written and read again, and what a stage wrote on the way is deleted."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = settled(spark, lambda: stage(spark, docs, sf_dir), f"stage-{name}")  # noqa: B023
    return STAGES[-1][1](spark, docs, sf_dir)


#: Mixtures, fingerprint components and suffix order are beyond SQL; tests hold each stage against a plain version of it.
ORACLE_SQL = None
