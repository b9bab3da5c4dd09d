"""One query for each corpus operator, over its whole table, and the SQL of those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import linededup, media, mixing, packing, pii, quality, sharding, simhash, substring, toxicity
from .common import Scratch, table


def op1_grouping_genetic_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    cut = packing.pieces(table(spark, sf_dir, "documents"), with_ids=False)
    return packing.best_fit_packing(cut, keep=("ids_crc32",)).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def op2_balanced_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    text = F.coalesce("text", F.lit(""))
    docs = docs.select("doc_id", "text", (F.octet_length(text).cast("long") + 8).alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    hub = F.unhex(F.sha2(F.coalesce("text", F.lit("null")), 256))
    out = sharding.balanced_shards(docs, F.when(F.col("text").isNull(), F.lit(b"null")).otherwise(hub), keep=("size", "text_crc32"))
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op3_factorization_machine(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    labels = table(spark, sf_dir, "labels").where(~toxicity.held_out(F.col("doc_id")))
    scored = toxicity.toxicity_scores(docs, toxicity.train(docs, labels))
    return scored.select("doc_id", F.coalesce(toxicity.held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op4_source_schedule(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mixture(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op5_gray_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lower(F.lpad(F.hex(F.element_at("words", 1)), 16, "0")).alias("fingerprint"), "component_id")


def op6_compression_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = quality.compression_bands(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op7_suffix_automata(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring.remove_repeats(table(spark, sf_dir, "documents"), keep_text=False)


def op8_payload_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark)
    lists, chunks, elsewhere = media.store(table(spark, sf_dir, "documents"), scratch)
    tail = F.crc32(F.expr("substring(bytes, length(bytes) - 15, 16)")).alias("tail_crc32")
    back = media.read_back(lists, chunks, elsewhere).select("payload", F.length("bytes").cast("long").alias("payload_bytes"), F.sha2("bytes", 256).alias("payload_sha256"), tail, "media_bytes", "media_sha256", "feature")
    return lists.select("doc_id", "n_bytes", "payload").join(back, "payload").drop("payload")


def op9_template_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linededup.drop_recurring_lines(table(spark, sf_dir, "documents")).select("doc_id", "n_lines", "n_dropped", "text")


def op10_segment_crf(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.find_spans(table(spark, sf_dir, "documents"))
    count = lambda kind: F.size(F.filter("base", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select("doc_id", *map(count, pii.KINDS), F.sha2(pii.joined("base"), 256).alias("base_sha256"), pii.joined("spans").alias("spans"))


def queries():
    found = {k: f for k, f in globals().items() if k.startswith("op") and k[2].isdigit()}
    return dict(sorted(found.items(), key=lambda kf: int(kf[0][2:].split("_")[0])))


def oracle_sql() -> dict[str, str]:
    return {}
