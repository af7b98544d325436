"""The registered queries of this folder: each derives its digest columns from its operator."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, chat_format, exact_dedup, html_extract, mixing, near_dedup, pii, quality, substring_dedup, url_filter
from .common import table


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = substring_dedup.substring_dedup(table(spark, sf_dir, "documents"), window=50)
    removed = F.aggregate("intervals", F.lit(0).cast("long"), lambda a, x: a + x["end"] - x["start"])
    return r.select("doc_id", "n_words", removed.alias("n_removed"), F.sha2("kept_text", 256).alias("kept_sha256"))


def op2_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_classes(table(spark, sf_dir, "documents"))


def op3_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = pii.find_personal_data(table(spark, sf_dir, "documents"))
    counts_of = [F.size(k) for k in pii.KINDS]
    counts = [c.cast("long").alias(f"n_{k}") for k, c in zip(pii.KINDS, counts_of)]
    return r.select("doc_id", *counts, F.sha2(pii.shown(pii.KINDS), 256).alias("base_sha256"), pii.shown([*pii.KINDS, "id"]).alias("spans"), F.size("id").cast("long").alias("n_id"), (sum(counts_of) + F.size("id")).cast("long").alias("n_spans"))


def op4_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = bpe.bpe_decode(bpe.bpe_encode(table(spark, sf_dir, "documents")))
    ids = F.array_join(F.col("ids").cast("array<string>"), ",")
    return r.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), F.sha2(ids, 256).alias("ids_sha256"), F.sha2("text", 256).alias("decoded_sha256"))


def op5_html(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = html_extract.extract(table(spark, sf_dir, "pages"))
    return r.select("page_id", "url", "text", F.char_length("text").cast("long").alias("n_chars"))


def op6_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.filter_urls(table(spark, sf_dir, "pages"))


def op7_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(table(spark, sf_dir, "documents").select("doc_id", "text", "source"), with_text=False).select("doc_id", *quality.COUNTS, "base_failed", "kept")


def op9_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = exact_dedup.exact_dedup(table(spark, sf_dir, "documents"))
    return r.select("doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256"))


def op10_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    odd = "\\### Assistant: </turn> ok"
    more = spark.range(2).select(F.lit(-7).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(odd).alias("text"))
    r = chat_format.read_back(chat_format.chat_format(c.unionByName(more)))
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    masked = F.array_join("masked", "")
    return r.select("conv_id", F.size("turns").cast("long").alias("n_turns"), F.sha2(said, 256).alias("turns_sha256"), F.char_length(masked).cast("long").alias("loss_chars"), F.sha2(masked, 256).alias("loss_sha256"), F.char_length("formatted").cast("long").alias("formatted_chars"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_substring_dedup, op2_near_dedup, op3_personal_data, op4_bpe, op5_html, op6_url_filter, op7_mixing, op8_quality, op9_exact_dedup, op10_chat_format)}
