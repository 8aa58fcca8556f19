"""A training corpus from the documents table: language, near duplicates, secrets, mixture, packing.

Each stage takes (spark, docs, sf_dir), where docs was read from files, and returns a frame that is written and read again as
the next one's docs. All but the last return the columns of documents, for all rows that they keep.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hostrank.llm import forest, languages, mixing, packing, secrets
from hostrank.llm.common import numbered, written

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: Share of a text's n-grams that must be known to its language: below the least of held-out labelled documents (0.508 of 2,499 at
#: sf0.1), above short texts of languages that none was trained on (0.375 at most of four tried).
LEAST_SCORE = 0.45


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without a letter, null ones, and those of which no language knows ``LEAST_SCORE`` of the n-grams go. A null lang is filled in."""
    learn = docs.filter(F.col("doc_id").isNotNull() & ~languages.held_out()).select("doc_id", "text", "lang")
    told = languages.predict(docs.select(*COLUMNS), languages.train(learn), *COLUMNS)
    kept = told.filter((F.col("lang_pred") != languages.UNKNOWN) & (F.col("score") >= LEAST_SCORE))
    return kept.withColumn("lang", F.coalesce("lang", "lang_pred")).select(*COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents that links connect (five words, similarity 0.8), the one of least doc_id stays (null ids last; of equal ids the row that
    stands first in the files). Texts without words, null and empty ones, are copies of each other; a text of any length is compared as a whole."""
    rows = numbered(docs.select(*COLUMNS), "_row")
    gone = forest.join(docs.select("doc_id", "text")).filter(~F.col("keeper")).select(F.col("row").alias("_row"))
    if gone.limit(forest.SMALL + 1).count() <= forest.SMALL:
        gone = F.broadcast(gone)
    return rows.join(gone, "_row", "left_anti").select(*COLUMNS)


def linked_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets, and weak parts linked to them, are replaced in the text; n_chars follows. All rows stay, equal ones and null ids too; null and
    empty texts stay as they are (a null text keeps its n_chars), long ones are looked at as a whole."""
    out = secrets.redact(docs.select(*COLUMNS))
    return out.withColumn("n_chars", F.when(F.col("text").isNull(), F.col("n_chars")).otherwise(F.length("text"))).select(*COLUMNS)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as its source's target asks for: not at all, once or twice. Null sources are one source; null and empty texts
    have size 0 and come as often as others of their source; equal rows are counted one by one; a source without words gives nothing."""
    rows = docs.select(*COLUMNS).withColumn("size", mixing.words(F.col("text")))
    mixed = mixing.mix(rows).filter(F.col("copies") > 0)
    return mixed.withColumn("_copy", F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("copies")))).select(*COLUMNS)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of 1024 ids. A null or empty text is its end id alone; a null doc_id stays null; equal rows are separate
    documents; a text of any length is cut at the windows' edges. No document gives no piece."""
    from hostrank import _tokenizer_assets

    return packing.pack(docs.select("doc_id", "text"), _tokenizer_assets.path("byte_bpe_50k.json"))


STAGES = [("language", language), ("near_duplicates", near_duplicates), ("linked_secrets", linked_secrets), ("mixture", mixture), ("packed", packed)]
#: Hashing, a trained model and a tokenizer decide: tests hold each stage against brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = written(docs, name)
    return docs
