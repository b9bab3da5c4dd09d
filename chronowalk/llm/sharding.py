"""Sharding by balanced label propagation. DataFrame functions only.

Documents that share a link key (here: equal texts) are tied through that key's hub, never as pairs. A hub's members
start in cells by hash; each round a cell joins to its hub's strongest label that still has room and moves there, if
the quota of that label admits it. A last pass evens the counts exactly: every shard holds floor or ceiling of rows /
shards. Hubs larger than a shard spread over several. Nulls: null texts share one hub, null ids are ordinary rows.
Repeated rows are separate rows. An empty table gives an empty result. Columns of the input are not otherwise touched.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch

CELLS_A_SHARD = 4
ROUNDS = 4


def propagate(scratch: Scratch, cells: DataFrame, shards: int, capacity: float, rounds: int = ROUNDS) -> DataFrame:
    """``cells(hub, cell, n)`` to ``(hub, cell, n, label)`` after the rounds."""
    state = scratch.save(cells.withColumn("label", (F.col("cell") % shards).cast("int")))
    for turn in range(rounds):
        load = {r["label"]: r["n"] for r in state.groupBy("label").agg(F.sum("n").alias("n")).collect()}  # one row a shard
        room = F.array(*[F.lit(float(max(0, capacity - load.get(k, 0)))) for k in range(shards)])
        strength = state.groupBy("hub", "label").agg(F.sum("n").alias("held"))
        weight = F.struct(F.col("held"), (-F.col("label")).alias("low"))
        pulls = F.max(F.when(F.element_at(room, F.col("label") + 1) > 0, weight)).alias("pull")
        best = strength.groupBy("hub").agg(pulls).where("pull is not null")
        wish = state.join(best, "hub", "left").join(strength, ["hub", "label"])
        wish = wish.withColumn("to", F.when(F.col("pull") > weight, -F.col("pull")["low"]))
        wish = scratch.save(wish.select("hub", "cell", "n", "label", "to"))
        want = {r["to"]: r["n"] for r in wish.where("to is not null").groupBy("to").agg(F.sum("n").alias("n")).collect()}
        if not want:
            break
        admit = F.array(*[F.lit(min(1.0, max(0, capacity - load.get(k, 0)) / want[k]) if k in want else 0.0) for k in range(shards)])
        luck = F.pmod(F.xxhash64("hub", "cell", F.lit(turn)), F.lit(1 << 20)) / F.lit(float(1 << 20))
        goes = F.col("to").isNotNull() & (luck < F.element_at(admit, F.coalesce("to", F.lit(0)) + 1))
        after = scratch.save(wish.select("hub", "cell", "n", F.when(goes, F.col("to")).otherwise(F.col("label")).cast("int").alias("label")))
        scratch.drop(state, wish)
        state = after
    return state.select("hub", "cell", "n", "label")


def balanced_shards(docs: DataFrame, hub, keep=(), shards: int = 24, chunk_rows: int = 5_000, scratch: Scratch | None = None) -> DataFrame:
    """The columns ``keep`` with ``shard`` and ``slot`` (gapless from 0 in its shard) for each document."""
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark)
    base = scratch.save(docs.select("doc_id", *keep, hub.alias("hub"), F.monotonically_increasing_id().alias("row")))
    base = base.withColumn("key", F.xxhash64(F.coalesce("doc_id", "row"), F.lit(5)))  # null ids spread too
    base = base.withColumn("cell", F.pmod("key", F.lit(shards * CELLS_A_SHARD)).cast("int"))
    rows = base.count()
    quota = [rows // shards + (k < rows % shards) for k in range(shards)]
    cells = base.groupBy("hub", "cell").agg(F.count(F.lit(1)).alias("n"))
    linked = cells.groupBy("hub").agg(F.sum("n").alias("all")).where("all > 1").select("hub")
    labels = propagate(scratch, scratch.save(cells.join(linked, "hub")), shards, rows / shards)
    # rank within a label: by hash chunk, then by order in the chunk, so that no task holds a whole shard; a hub's cell
    # goes to one chunk, or in the parts of a chunk's size that it needs
    chunks = 1 + rows // chunk_rows
    placed = base.join(labels, ["hub", "cell"], "left").withColumn("label", F.coalesce("label", F.lit(shards)))
    placed = placed.withColumn("chunk", F.pmod(F.xxhash64("hub", "cell", F.when(F.col("label") == shards, F.col("key")).otherwise(F.pmod(F.shiftright("key", 20), F.expr(f"1 + n div {chunk_rows}")))), F.lit(chunks)))
    placed = scratch.save(placed)
    before = Window.partitionBy("label").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    offsets = placed.groupBy("label", "chunk").agg(F.count(F.lit(1)).alias("n")).withColumn("skip", F.coalesce(F.sum("n").over(before), F.lit(0)))
    held = {r["label"]: r["n"] for r in offsets.groupBy("label").agg(F.sum("n").alias("n")).collect()}  # one row a shard
    ranked = placed.join(offsets.drop("n"), ["label", "chunk"])
    ranked = ranked.withColumn("r", F.col("skip") + F.row_number().over(Window.partitionBy("label", "chunk").orderBy("hub", "doc_id", "row")) - 1)
    # rows beyond a label's quota join the unlinked rows, which fill what is left of each shard
    kept = [min(held.get(k, 0), quota[k]) for k in range(shards)]
    over, pool = [], held.get(shards, 0)
    for k in range(shards):
        over.append(pool - kept[k])
        pool += held.get(k, 0) - kept[k]
    over.append(0)
    ends, end = [], 0
    for k in range(shards):
        end += quota[k] - kept[k]
        ends.append(end)
    arr = lambda xs: F.array(*[F.lit(x).cast("long") for x in xs])
    at = lambda xs, i: F.element_at(arr(xs), (i + 1).cast("int"))
    stays = F.col("r") < at([*kept, 0], F.col("label"))
    ranked = ranked.withColumn("q", F.when(~stays, F.col("r") + at(over, F.col("label"))))
    target = F.size(F.filter(arr(ends), lambda e: e <= F.col("q")))
    ranked = ranked.withColumn("shard", F.when(stays, F.col("label")).otherwise(target).cast("int"))
    start = at([kept[k] - (ends[k - 1] if k else 0) for k in range(shards)], F.col("shard"))
    return ranked.withColumn("slot", F.when(stays, F.col("r")).otherwise(F.col("q") + start).cast("long")).select("doc_id", *keep, "shard", "slot")
