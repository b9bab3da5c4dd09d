"""Corpus pipeline: toxicity, line dedup, near-duplicates, mixing, packing. Every stage reads all its predecessor kept.

Stages take documents with null ids or texts, empty and very long texts, repeated rows and empty tables; what each does
with them is said in its operator's module. All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chronowalk.llm import linededup, mixing, packing, simhash, toxicity
from chronowalk.llm.common import Scratch, free_shuffles, table

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
TOXIC_FROM = 0.3
ALIKE = 0.8


def toxic_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents that the factorization machine scores as toxic. It is fitted on all the labels."""
    model = toxicity.train(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return toxicity.toxicity_scores(docs, model, COLUMNS).where(F.col("score") < TOXIC_FROM).select(*COLUMNS)


def recurring_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops lines of templates that recur across documents; every document stays, with its length told anew."""
    out = linededup.drop_recurring_lines(docs, keep=("lang", "source", "n_chars"))
    length = F.when(F.col("n_dropped") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))
    return out.select("doc_id", "text", "lang", "source", length.alias("n_chars"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group: the one with the smallest id, and of rows that repeat it, one.

    Groups are linked by pairs whose sets of five-word shingles have a Jaccard similarity of 0.8 or more.
    Documents without words have no shingles; of those with the same text, or with none, the one with the smallest id stays.
    """
    scratch = Scratch(spark)
    worded = docs.where(mixing.word_count(F.col("text")) > 0)
    found = simhash.alike_groups(worded.select("doc_id", F.xxhash64("text").alias("text_key"), "text"), ("doc_id", "text_key"), 5, ALIKE, scratch)
    order = F.struct(F.col("doc_id").isNull(), "doc_id", "text_key")
    stays = scratch.save(found.groupBy("component_id").agg(F.min(order).alias("one")).select("one.doc_id", "one.text_key"))
    scratch.keep_only(stays)
    free_shuffles(spark)
    keyed = worded.select(*COLUMNS, F.xxhash64("text").alias("text_key"))
    same = keyed["doc_id"].eqNullSafe(stays["doc_id"]) & (keyed["text_key"] == stays["text_key"])
    kept = keyed.join(stays, same).select(*[keyed[c] for c in COLUMNS], keyed["text_key"]).dropDuplicates(["doc_id", "text_key"])
    # null counts as no words here too
    bare = docs.where(F.coalesce(mixing.word_count(F.col("text")), F.lit(0)) == 0)
    order = F.struct(F.col("doc_id").isNull(), *[c for c in COLUMNS if c != "text"])
    one = bare.groupBy("text").agg(F.min(order).alias("one")).select("text", "one.*")
    return kept.select(*COLUMNS).unionByName(one.select(*COLUMNS))


def mixed_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Mixes sources to their weights: a document is there as often as the schedule takes it, to the nearest whole pass.
    A document the mix does not reach is not in it; documents without words have no share in it and pass through once."""
    mixed = mixing.mixture(docs.withColumn("text_key", F.xxhash64("text")), keep=("text_key",))
    passes = F.when(F.col("size") == 0, 1).otherwise(F.round(F.col("taken") / F.col("size"))).cast("int")
    times = mixed.select("doc_id", "text_key", passes.alias("passes")).where("passes > 0").withColumn("copy", F.explode(F.expr("sequence(1, passes)")))
    times = times.groupBy("doc_id", "text_key").agg(F.count(F.lit(1)).alias("n"))
    keyed = docs.select(*COLUMNS, F.xxhash64("text").alias("text_key"))
    rows = keyed.groupBy("doc_id", "text_key").agg(*[F.first(c).alias(c) for c in COLUMNS[1:]])
    same = rows["doc_id"].eqNullSafe(times["doc_id"]) & (rows["text_key"] == times["text_key"])
    return rows.join(times, same).select(*[rows[c] for c in COLUMNS], F.explode(F.expr("sequence(1L, n)")).alias("copy")).select(*COLUMNS)


def packed_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs what is left into sequences: one row for each piece, with its token ids."""
    scratch = Scratch(spark)
    cut = packing.pieces(docs)
    return packing.best_fit_packing(cut, keep=("ids_crc32", "ids"), scratch=scratch)


STAGES = [
    ("toxicity", toxic_documents),
    ("line dedup", recurring_lines),
    ("near-duplicates", near_duplicates),
    ("mixing", mixed_sources),
    ("packing", packed_sequences),
]
#: SQL cannot express the classifier, the index or the packing; the stages are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scratch = Scratch(spark)
    for _, stage in STAGES:
        before, docs = docs, scratch.save(stage(spark, docs, sf_dir))
        if hasattr(before, "_scratch_path"):
            scratch.drop(before)
        free_shuffles(spark)
    return docs
