"""Registered queries of the pipeline operators, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from annoprop import _tokenizer_assets
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from annoprop.llm import decontaminate, langid, licenses, mixing, ngram_join, pii, quality, sharding, tokens, warc
from annoprop.llm.oracles import ORACLES  # noqa: F401


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def held_out(doc_id: Column) -> Column:
    """Rows that language identification never learns from."""
    return F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2


def op1_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate.decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("item_ids").cast("long").alias("n_items"),
        F.sha2(F.array_join("item_ids", ",").cast("binary"), 256).alias("items_sha256"), "contaminated",
    )


def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard(table(spark, sf_dir, "documents"))


def op3_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.scan(table(spark, sf_dir, "documents"))
    base = F.filter("found", lambda s: s["kind"].isin(*pii.BASE))
    counts = [F.size(pii.only("found", k)).cast("long").alias(f"n_{k}") for k in pii.BASE]
    secrets = F.size(pii.only("found", "key")) + F.size(pii.only("found", "secret"))
    return found.select(
        "doc_id", *counts, F.sha2(pii.listed(base).cast("binary"), 256).alias("base_sha256"), pii.listed(F.col("found")).alias("spans"),
        secrets.cast("long").alias("n_secret"), pii.scored(F.col("found")).alias("scores"),
    )


def op4_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = licenses.scan(table(spark, sf_dir, "documents"))
    words, base = F.col("phrases.word"), F.array_distinct("phrases.label")
    return found.select(
        "doc_id", "n_words", F.size("phrases").cast("long").alias("n_base"),
        F.array_min(words).alias("first_word"), F.array_max(words).alias("last_word"),
        F.array_join(F.array_sort(base), ",").alias("base_labels"),
        F.array_join(F.array_sort(F.array_union(base, F.col("found.label"))), ",").alias("labels"),
        F.coalesce(F.array_max(F.concat(F.col("found.score"), F.transform("phrases", lambda _: F.lit(0.75)))), F.lit(0.0)).alias("score"),
    )


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(table(spark, sf_dir, "documents"), held_out(F.col("doc_id")))


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    book = quality.stored(table(spark, sf_dir, "documents"))
    return book.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        (~quality.passes("base-1")).alias("base_failed"), quality.passes("corpus-2").alias("kept"), F.col("failed").alias("failed_bits"),
    )


def quality_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each rule of two policies removes, from one ledger."""
    book = quality.stored(table(spark, sf_dir, "documents"))
    found = [quality.ablation(book, p).withColumn("policy", F.lit(p)) for p in ("corpus-2", "strict-1")]
    return found[0].unionByName(found[1])


def op7_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.link(table(spark, sf_dir, "documents"), width=4, percent=85).select("doc_id", "n_shingles", "component_id")


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tokens.count_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken", "source")


def op10_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archive(table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_decontaminate": op1_decontaminate,
    "op2_sharding": op2_sharding,
    "op3_pii": op3_pii,
    "op4_license_scan": op4_license_scan,
    "op5_language_id": op5_language_id,
    "op6_quality_rules": op6_quality_rules,
    "op7_ngram_join": op7_ngram_join,
    "op8_token_counts": op8_token_counts,
    "op9_mixing": op9_mixing,
    "op10_warc": op10_warc,
    "quality_ablation": quality_ablation,
}
