"""The registered queries of this subpackage: thin digests of what the operators return."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, chat, decontam, line_dedup, quality, simhash, substring_dedup, suffix_dedup, url_filter, warc
from .common import load, sha256_hex, whole_text


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return line_dedup.drop_repeated_lines(docs).select("doc_id", "n_lines", "n_dropped", sha256_hex(F.col("text")).alias("kept_sha256"))


def op2_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    archive = warc.write_archive(load(spark, sf_dir, "pages"))
    return warc.read_archive(*archive).select(
        F.col("key").alias("page_id"), "payload_bytes", "payload_digest", "record_type", "refers_to"
    )


def op3_preferences(spark: SparkSession, sf_dir: str) -> DataFrame:
    convs = chat.conversations(load(spark, sf_dir, "conversations"))
    pairs = chat.shared_opening_pairs(convs).unionByName(chat.reply_swap_pairs(convs))
    spans = lambda c: F.array_join(F.transform(c, lambda s: F.concat_ws(":", s["start"].cast("string"), s["length"].cast("string"))), ",")
    return chat.format_preferences(pairs).select(
        "kind",
        "chosen_id",
        "rejected_id",
        "n_shared",
        sha256_hex(F.col("prompt")).alias("prompt_sha256"),
        sha256_hex(F.col("chosen_text")).alias("chosen_sha256"),
        sha256_hex(F.col("rejected_text")).alias("rejected_sha256"),
        spans("chosen_spans").alias("chosen_spans"),
        spans("rejected_spans").alias("rejected_spans"),
    )


def op4_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return decontam.decontaminate(docs, load(spark, sf_dir, "benchmark")).select(
        "doc_id",
        "n_words",
        "n_hit",
        F.size("hit_items").cast("long").alias("n_items"),
        sha256_hex(F.array_join("hit_items", ",")).alias("items_sha256"),
        "contaminated",
    )


def op5_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    return docs.select("doc_id", bpe.digests(whole_text("text")).alias("r")).select("doc_id", "r.*")


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(load(spark, sf_dir, "documents"))
    return found.select(F.col("id").alias("doc_id"), simhash.hex_fingerprint().alias("fingerprint"), "component_id")


def op7_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = load(spark, sf_dir, "pages").select("page_id", "url")
    labels = load(spark, sf_dir, "labels")
    labelled = pages.join(labels, F.col("page_id") == F.col("doc_id")).select(
        "url", ((F.col("toxic") == 1) | (F.col("quality") == 0)).alias("block")
    )
    return url_filter.judge_urls(pages, url_filter.mine_rules(labelled)).select("page_id", "host", "path", "rule", "verdict")


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = quality.ledger(load(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select(
        "doc_id",
        *quality.MEASURES[:5],
        quality.fails(quality.BASE).alias("base_failed"),
        (~quality.fails(quality.CURRENT)).alias("kept"),
    )


def op8_ablations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each rule of each policy does, from the ledger's bits."""
    return quality.ablations(quality.ledger(load(spark, sf_dir, "documents").select("doc_id", "text")))


def op9_phrases(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = substring_dedup.remove_repeated_phrases(load(spark, sf_dir, "documents"))
    return found.select(F.col("doc").alias("doc_id"), "n_words", "n_removed", sha256_hex(F.col("kept")).alias("kept_sha256"))


def op10_suffixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = suffix_dedup.remove_repeated_bytes(load(spark, sf_dir, "documents"))
    return found.select(
        F.col("doc").alias("doc_id"), "n_bytes", "n_removed", F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256")
    )


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (
        op1_line_dedup,
        op2_warc,
        op3_preferences,
        op4_decontaminate,
        op5_bpe,
        op6_simhash,
        op7_url_filter,
        op8_quality,
        op9_phrases,
        op10_suffixes,
        op8_ablations,
    )
}
