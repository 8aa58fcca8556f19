"""One query for each operator: (spark, folder of tables) to a frame, over the whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _vocabulary(name: str) -> str:
    from hostrank import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_multiprobe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hostrank.llm import multiprobe

    return multiprobe.search(_table(spark, sf_dir, "embeddings").select("vec_id", "embedding"), F.col("vec_id") % 100 == 0)


def op2_linked_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hostrank.llm import secrets

    found = secrets.scan(_table(spark, sf_dir, "documents").select("doc_id", "text"))
    base = F.filter("spans", lambda s: s["kind"] < 3)
    count = lambda k: F.size(F.filter("spans", lambda s: s["kind"] == k)).cast("bigint")
    return found.select(
        "doc_id", *(count(k).alias(f"n_{secrets.KINDS[k]}") for k in range(3)),
        F.sha2(secrets.named(base), 256).alias("base_sha256"), secrets.named(F.col("spans")).alias("spans"),
    )


def op3_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hostrank.llm import urlrules

    return urlrules.judge(_table(spark, sf_dir, "pages").select("page_id", "url"), urlrules.rules_frame(spark))


def op4_ngram_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hostrank.llm import forest

    return forest.join(_table(spark, sf_dir, "documents").select("doc_id", "text")).select("doc_id", "class_id", "n_links", "n_texts")


def op5_language_bitmasks(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hostrank.llm import languages

    return languages.identify(_table(spark, sf_dir, "documents").select("doc_id", "text", "lang"))


def op6_concat_and_cut(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hostrank.llm import packing

    return packing.pack(_table(spark, sf_dir, "documents").select("doc_id", "text"), _vocabulary("byte_bpe_50k.json"))


def op7_weighted_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hostrank.llm import weighted

    return weighted.compared(_table(spark, sf_dir, "documents").select("doc_id", "text"))


def op8_systematic_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hostrank.llm import mixing

    docs = _table(spark, sf_dir, "documents").select("doc_id", "source", mixing.words(F.col("text")).alias("size"))
    return mixing.mix(docs).select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"))


def op9_range_coded_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hostrank.llm import codec

    return codec.round_trip(_table(spark, sf_dir, "documents").select("doc_id", "text"), _vocabulary("word_bpe_49k.json"))


def op10_keyed_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hostrank.llm import surrogates

    return surrogates.replace(_table(spark, sf_dir, "documents").select("doc_id", "text"))


def queries() -> dict:
    return {name: f for name, f in sorted(globals().items()) if name.startswith("op")}
