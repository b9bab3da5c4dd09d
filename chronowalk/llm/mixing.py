"""Mixing sources to target weights by a low-discrepancy schedule. DataFrame functions only.

``mixture`` gives every source a share of the corpus, cuts each source's shuffled token line into equal blocks, maps
golden-ratio points through the cumulative shares to a source, ranks the slots of each source, and joins slot rank to
block. Nulls: a null text has no words, a null source is a source of its own, ordered last. Empty texts take nothing.
Repeated rows are separate documents, in the order of their ids and of the columns in ``keep``; rows equal in those are
the same row. An empty table gives an empty result. Sources without words have target 0. Other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, Scratch

#: Weights dealt to the sources in order, the most passes over one source, and 1/golden ratio.
WEIGHTS = (5, 2, 1)
MAX_PASSES = 3
GOLDEN = 0.6180339887498949
#: A source is cut into at least this many blocks (or one a word), and no block is larger than BLOCK_WORDS.
MIN_BLOCKS, BLOCK_WORDS = 1024, 65536
CELLS = 4096


def word_count(text) -> F.Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def targets(sizes: DataFrame, weights=WEIGHTS, max_passes: int = MAX_PASSES) -> DataFrame:
    """One row per source: ``ix, source, source_size, docs, weight, target``; ``sizes`` has ``source, size``.

    Water filling: with ratio r = cap / weight ascending, the sources below the common level are full and the others
    get level * weight. The windows without partitions hold one row per source.
    """
    per = sizes.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("docs"))
    deal = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("ix") % len(weights) + 1).cast("int"))
    per = per.withColumn("ix", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1)
    per = per.withColumn("weight", deal).withColumn("cap", F.col("source_size").cast("double") * max_passes)
    everything = Window.partitionBy()
    up = Window.orderBy(F.col("cap") / F.col("weight"), "ix").rowsBetween(Window.unboundedPreceding, -1)
    level = (F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(up), F.lit(0.0))) / (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(up), F.lit(0.0)))
    per = per.withColumn("level", level)
    fits = F.min(F.when(F.col("level") <= F.col("cap") / F.col("weight"), F.struct(F.col("cap") / F.col("weight"), "ix", "level"))).over(everything)
    return per.withColumn("target", F.least("cap", F.col("weight") * fits["level"])).select("ix", "source", "source_size", "docs", "weight", "target")


def plan_blocks(per: DataFrame, min_blocks: int = MIN_BLOCKS, block_words: int = BLOCK_WORDS) -> DataFrame:
    """Adds ``block`` (words a block), ``blocks`` and ``slots`` (how many slots the source gets)."""
    size = F.col("source_size")
    per = per.where("source_size > 0").withColumn("block", F.greatest(F.lit(1), F.least(F.lit(block_words), F.expr(f"source_size div {min_blocks}"))).cast("long"))
    per = per.withColumn("blocks", F.expr("(source_size + block - 1) div block"))
    full = F.floor(F.col("target") / size).cast("long")
    rest = F.round((F.col("target") - full * size) / F.col("block")).cast("long")
    slots = F.least(full * F.col("blocks") + rest, F.lit(MAX_PASSES) * F.col("blocks"))
    return per.withColumn("slots", F.when(F.col("target") > 0, F.greatest(F.lit(1).cast("long"), slots)).otherwise(F.lit(0).cast("long")))


def schedule(spark, plan: DataFrame, points: int = 1 << 14) -> DataFrame:
    """The mix in order: ``slot, ix, rank, block_no``. Slot i goes to the source whose stretch of [0, 1) holds the
    fractional part of i times the golden ratio's inverse; the join is on equal cells of [0, 1), not on a range."""
    upto = Window.orderBy("ix").rowsBetween(Window.unboundedPreceding, 0)
    line = plan.select("ix", "blocks", "slots", F.sum("slots").over(upto).alias("hi"), F.sum("slots").over(Window.partitionBy()).alias("all"))
    total, least = line.agg(F.max("all"), F.min(F.when(F.col("slots") > 0, F.col("slots")))).first()
    total = total or 0
    line = line.where("slots > 0").withColumns({"lo": (F.col("hi") - F.col("slots")) / F.col("all"), "hi": F.col("hi") / F.col("all")})
    line = line.withColumn("cell", F.explode(F.sequence(F.floor(F.col("lo") * CELLS), F.least(F.floor(F.col("hi") * CELLS), F.lit(CELLS - 1)))))
    spare = min(total, int((4 + total.bit_length()) * total / max(least or 1, 1)) + 1)  # points spread unevenly by a few slots
    slots = spark.range(total + spare).select(F.col("id").alias("slot"), F.expr(f"(id + 1) * {GOLDEN}D - floor((id + 1) * {GOLDEN}D)").alias("x"))
    slots = slots.withColumn("cell", F.floor(F.col("x") * CELLS)).join(line, "cell").where("x >= lo AND x < hi")
    slots = slots.select("slot", "ix", "blocks", "slots", F.expr(f"slot div {points}").alias("chunk"))
    before = Window.partitionBy("ix").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    counts = slots.groupBy("ix", "chunk").agg(F.count(F.lit(1)).alias("n")).withColumn("skip", F.coalesce(F.sum("n").over(before), F.lit(0))).drop("n")
    ranked = slots.join(counts, ["ix", "chunk"]).withColumn("rank", F.col("skip") + F.row_number().over(Window.partitionBy("ix", "chunk").orderBy("slot")) - 1)
    return ranked.where("rank < slots").select("slot", "ix", "rank", (F.col("rank") % F.col("blocks")).alias("block_no"))


def mixture(docs: DataFrame, keep=(), seed: int = 11, chunk_docs: int = 4_000, scratch: Scratch | None = None) -> DataFrame:
    """``doc_id, source, size, source_size, target, taken`` and the columns in ``keep`` for each document."""
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark)
    sized = docs.select("doc_id", "source", *keep, word_count(F.col("text")).alias("size"))
    sized = scratch.save(sized.withColumn("h", F.xxhash64(F.lit(seed), "doc_id", "size")))
    plan = scratch.save(plan_blocks(targets(sized)).unionByName(targets(sized).where("source_size = 0"), allowMissingColumns=True))
    placed = sized.join(plan.withColumnRenamed("source", "s"), F.col("source").eqNullSafe(F.col("s"))).drop("s")
    # shuffled token line of a source: documents by hash within chunks by hash, chunk after chunk
    placed = placed.withColumn("chunk", F.expr(f"pmod(shiftrightunsigned(h, 20), 1 + docs div {chunk_docs})"))
    before = Window.partitionBy("ix").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    offsets = placed.groupBy("ix", "chunk").agg(F.sum("size").alias("n")).withColumn("skip", F.coalesce(F.sum("n").over(before), F.lit(0))).drop("n")
    within = Window.partitionBy("ix", "chunk").orderBy("h", "doc_id", "size", *keep).rowsBetween(Window.unboundedPreceding, 0)
    placed = placed.join(offsets, ["ix", "chunk"]).withColumn("start", F.col("skip") + F.sum("size").over(within) - F.col("size"))
    placed = scratch.save(placed.drop("chunk", "skip", "h", "weight", "slots", "docs"))
    times = schedule(spark, plan.where("source_size > 0")).groupBy("ix", "block_no").agg(F.count(F.lit(1)).alias("times"))
    spans = placed.where("size > 0").select("ix", "doc_id", "start", "size", "block", F.explode(F.expr("sequence(start div block, (start + size - 1) div block)")).alias("block_no"))
    overlap = F.expr("(least(start + size, (block_no + 1) * block) - greatest(start, block_no * block)) * times")
    took = spans.join(times, ["ix", "block_no"]).groupBy("ix", "start").agg(F.sum(overlap).alias("taken"))
    some = placed.where("size > 0").join(took, ["ix", "start"], "left")
    out = some.unionByName(placed.where("size = 0"), allowMissingColumns=True)
    return out.select("doc_id", "source", *keep, "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"))
