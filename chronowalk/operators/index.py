"""Persistent alias tables over newest-first edges: flat trunks (PAT), the power-of-two hierarchy (HPAT) with its
auxiliary decomposition index, and trees of prefix sums.

An index is built once, from edges shuffled once by (vertex, run of positions), and written in buckets of its keys.
Keys are arithmetic on positions, so builders never contend for a place, and they include the position, so a hub's
tables spread over all buckets. The hierarchy has every level that a vertex has a whole trunk in. A task makes those of up
to 2^MAX_LEVEL edges; larger ones are made from pieces (``tall``), so what one task holds does not grow with the hub.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import partial

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.draws import MAX_LEVEL, TOP_LEVEL, decompose
from ..plans.lineage import cut, keep
from .alias import build_alias, build_alias_sorted, runs, sweep
from .tall import tall_slots

FANOUT = 64
#: Trunks beyond MAX_LEVEL are made from pieces of so many levels less.
PIECES = 3
#: What a hop brings to its walker: the edge taken, and what there is to choose from behind it.
CARRY = ("edge_id", "dst", "t", "m", "total", "most")


class IndexBudgetExceeded(RuntimeError):
    pass


def trunk_size(kind, deg: str = "deg") -> F.Column:
    """A number, or 'sqrt': the square root of the degree, which balances the two searches; trunks stay bounded."""
    return F.least(F.greatest(F.lit(1), F.floor(F.sqrt(deg))), F.lit(1 << MAX_LEVEL)).cast("long") if kind == "sqrt" else F.lit(int(kind)).cast("long")


def trunk_size_for_memory(n_edges: int, memory_bytes: int) -> int:
    """Least trunk size whose prefix sums (8 bytes a trunk) fit."""
    return max(1, -(-n_edges * 8 // memory_bytes))


def _shift(k) -> F.Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), k)


class SumTree:
    """Prefix sums in nodes of FANOUT, level by level: a search reads one node of each level by an equality join, so a
    walker at a hub meets log(D) / log(FANOUT) rows and a hub's nodes are as many keys."""

    def __init__(self, items: DataFrame, fanout: int = FANOUT):
        """``items(src, at, cum)``: ``at`` counts from 0 in each source, ``cum`` is the sum through it."""
        self.fanout, self.levels = fanout, []
        level = items
        while True:
            node = level.groupBy("src", F.expr(f"at div {fanout}").alias("node")).agg(F.array_sort(F.collect_list(F.struct("at", "cum"))).alias("x"))
            node = keep(node.select("src", "node", F.col("x.cum").alias("sums")), ["src", "node"])
            self.levels.append(node)
            if (node.agg(F.max("node")).first()[0] or 0) == 0:
                break
            level = node.select("src", F.col("node").alias("at"), F.element_at("sums", -1).alias("cum"))

    def search(self, frontier: DataFrame, want: str = "r") -> DataFrame:
        """Adds ``at``, the first item whose sum reaches ``want``."""
        f = frontier.withColumn("node", F.lit(0).cast("long"))
        for level in reversed(self.levels):
            f = f.join(level.withColumnRenamed("src", "cur"), ["cur", "node"])
            f = f.withColumn("node", F.col("node") * self.fanout + F.size(F.filter("sums", lambda s: s < F.col(want)))).drop("sums")
        return f.withColumnRenamed("node", "at")


def edge_table(edges: DataFrame, carry=CARRY) -> DataFrame:
    """Edges by their place: what a chosen position brings."""
    return keep(edges.select(F.col("src").alias("cur"), "pos", *carry), ["cur", "pos"])


@dataclass
class Pat:
    trunks: DataFrame  # src, trunk, start, len, w, cum_w (through this trunk)
    slots: DataFrame  # src, trunk, slot, own, total, alias_slot
    edges: DataFrame  # prepared edges with ts, trunk, trunk_cum

    @classmethod
    def build(cls, edges: DataFrame, size="sqrt", native: bool = False) -> Pat:
        edges = edges.withColumn("ts", trunk_size(size)).withColumn("trunk", F.expr("(pos - 1) div ts"))
        inside = Window.partitionBy("src", "trunk").orderBy("pos").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        edges = edges.withColumn("trunk_cum", F.sum("w").over(inside))
        trunks = edges.groupBy("src", "trunk").agg(F.min("pos").alias("start"), F.count(F.lit(1)).alias("len"), F.sum("w").alias("w"), F.max("cum_w").alias("cum_w"))
        rows = edges.select("src", "trunk", F.expr("(pos - 1) % ts").alias("slot"), "w")
        return cls(trunks, (build_alias if native else build_alias_sorted)(rows, ["src", "trunk"]), edges)


def levels(edges: DataFrame) -> DataFrame:
    """Every edge once for each level it has a whole trunk in: ``src, k, i, slot, w``."""
    k = F.explode(F.sequence(F.lit(0), F.floor(F.log2("deg")).cast("int"))).alias("k")
    out = edges.select("src", "pos", "w", "deg", k)
    out = out.withColumn("size", _shift(F.col("k"))).withColumn("i", F.expr("(pos - 1) div size"))
    return out.where("i < deg div size").select("src", "k", "i", F.expr("(pos - 1) % size").alias("slot"), "w")


def level_slots(pos: np.ndarray, w: np.ndarray, deg: np.ndarray, most: int = TOP_LEVEL):
    """Alias tables of all levels from 1 on, for runs of positions sorted by source: ``(rows, k, own, total, alias)``
    for each level, ``rows`` being those in a whole trunk. Runs of 2^``most`` positions hold no trunk beyond that level."""
    at = pos - 1
    for k in range(1, min(most, int(deg.max(initial=1)).bit_length() - 1) + 1):
        rows = np.nonzero(at >> k < deg >> k)[0]
        if not len(rows):
            break
        yield rows, k, *sweep(at[rows] & ((1 << k) - 1) == 0, w[rows])


def _hierarchy(frame: pd.DataFrame, rows_at_once: int = 1 << 17, most: int = MAX_LEVEL):
    """Tables of all levels of whole runs of 2^``most`` positions, in frames of up to ``rows_at_once``: a task holds one level
    of a run at a time."""
    src, pos = frame["src"].to_numpy(), frame["pos"].to_numpy()
    for rows, k, own, total, other in level_slots(pos, frame["w"].to_numpy(), frame["deg"].to_numpy(), most):
        for a in range(0, len(rows), rows_at_once):
            part = slice(a, a + rows_at_once)
            at = pos[rows[part]] - 1
            yield pd.DataFrame({"src": src[rows[part]], "k": np.int32(k), "i": at >> k, "slot": at & ((1 << k) - 1), "own": own[part], "total": total[part], "alias_slot": other[part]})


class Hpat:
    def __init__(self, trunks: DataFrame, slots, edges: DataFrame):
        """``trunks(src, k, i, start, len, w)`` and ``slots(src, k, i, slot, own, total, alias_slot)``, or a function that
        makes the slots when they are first asked for; one-edge trunks need none."""
        self.trunks, self._slots, self.edges = trunks, slots, edges

    @property
    def slots(self) -> DataFrame:
        if not isinstance(self._slots, DataFrame):
            self._slots = self._slots()
        return self._slots

    @classmethod
    def build(cls, edges: DataFrame, native: bool = False) -> Hpat:
        """Sorted runs make the tables of levels up to MAX_LEVEL from one shuffle of the edges, pieces those beyond;
        ``native`` makes the same ones by windows over one row an edge and level."""
        rows = levels(edges)
        trunks = rows.groupBy("src", "k", "i").agg(F.count(F.lit(1)).alias("len"), F.sum("w").alias("w"))
        trunks = trunks.select("src", "k", "i", (F.col("i") * F.col("len") + 1).alias("start"), "len", "w")
        if native:
            return cls(trunks, build_alias(rows.where("k > 0"), ["src", "k", "i"]), edges)
        return cls(trunks, partial(_slots, edges, MAX_LEVEL), edges)


def _slots(edges: DataFrame, most: int) -> DataFrame:
    """Tables of all levels, those beyond ``most`` from pieces. The edges are written first: degrees tell if there are any."""
    rows = cut(edges.select("src", "pos", "w", "deg"), compression="zstd")
    run = rows.withColumn("run", F.expr(f"shiftright(pos - 1, {most})")).repartition("src", "run").sortWithinPartitions("src", "run", "pos")
    made = partial(_hierarchy, most=most)
    slots = run.mapInPandas(lambda frames: (part for parts in runs(frames, ["src", "run"], made) for part in parts), "src long, k int, i long, slot long, own long, total long, alias_slot long")
    if (rows.agg(F.max("deg")).first()[0] or 0) < 2 << most:
        return slots
    return slots.unionAll(tall_slots(rows, most, max(0, most - PIECES)))


def aux_index(spark, most: int) -> DataFrame:
    """Decomposition of every candidate-set size up to the largest degree: ``m, pieces``."""
    return spark.range(1, most + 1).select(F.col("id").alias("m"), decompose("id", TOP_LEVEL).alias("pieces"))


def reachable(edges: DataFrame) -> DataFrame:
    """Every candidate set a walker can meet: ``src, m``."""
    return edges.select(F.col("dst").alias("src"), "m").where("m > 0").unionAll(edges.where("pos = 1").select("src", F.col("deg").alias("m"))).distinct()


def weighted_aux(hpat: Hpat) -> DataFrame:
    """Pieces of every reachable candidate set with running weights: ``src, m, pieces(k, i, cum), total``. Sums are of
    trunks, never differences of prefix sums, which cancel for exponential weights."""
    rows = reachable(hpat.edges).select("src", "m", F.posexplode(decompose("m", TOP_LEVEL)).alias("n", "p")).select("src", "m", "n", "p.k", "p.i")
    upto = Window.partitionBy("src", "m").orderBy("n").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    rows = rows.join(hpat.trunks.select("src", "k", "i", "w"), ["src", "k", "i"]).withColumn("cum", F.sum("w").over(upto))
    return rows.groupBy("src", "m").agg(F.array_sort(F.collect_list(F.struct("n", "k", "i", "cum"))).alias("pieces"), F.sum("w").alias("total"))


def alias_versions(edges: DataFrame, budget_slots: int | None = None) -> DataFrame:
    """One alias table for every reachable candidate set; quadratic in the degree. With a budget, it is checked first."""
    reach = edges.select(F.col("dst").alias("src"), "m").where("m > 0").distinct()
    return _versions(edges, reach, budget_slots)


def _versions(edges: DataFrame, reach: DataFrame, budget_slots: int | None) -> DataFrame:
    if budget_slots is not None:
        need = reach.agg(F.sum("m")).first()[0] or 0
        if need > budget_slots:
            raise IndexBudgetExceeded(f"{need} slots needed, {budget_slots} allowed")
    rows = reach.join(edges.select("src", "pos", "w"), "src").where("pos <= m")
    return build_alias_sorted(rows.select("src", "m", (F.col("pos") - 1).alias("slot"), "w"), ["src", "m"])


def low_degree_split(edges: DataFrame, most: int = 8) -> tuple[DataFrame, DataFrame]:
    """Vertices of up to ``most`` edges get one alias table for each candidate set (``src, m, slot, ...``), which is
    bounded there; the edges of the others are returned for the hierarchy."""
    small = edges.where(F.col("deg") <= most)
    reach = reachable(edges).join(small.select("src").distinct(), "src", "left_semi")
    rows = reach.join(small.select("src", "pos", "w"), "src").where("pos <= m")
    return build_alias_sorted(rows.select("src", "m", (F.col("pos") - 1).alias("slot"), "w"), ["src", "m"]), edges.where(F.col("deg") > most)


def sizes(edges: DataFrame, trunk="sqrt") -> DataFrame:
    """Logical slots of each structure: ``structure, slots``."""
    per = edges.select("src", "deg").distinct().withColumn("ts", trunk_size(trunk))
    hier = F.expr("aggregate(sequence(0, cast(floor(log2(deg)) AS int)), 0L, (a, k) -> a + deg div shiftleft(1L, k) * shiftleft(1L, k))")
    one = lambda name, e: per.agg(F.sum(e).cast("long").alias("slots")).select(F.lit(name).alias("structure"), "slots")
    reach = edges.select(F.col("dst").alias("src"), "m").where("m > 0").distinct()
    out = one("scan", F.lit(0)).unionAll(one("its", F.col("deg"))).unionAll(one("rejection", F.lit(1)))
    out = out.unionAll(one("pat", F.col("deg") + F.ceil(F.col("deg") / F.col("ts")))).unionAll(one("hpat", hier))
    return out.unionAll(reach.agg(F.sum("m").alias("slots")).select(F.lit("alias_versions").alias("structure"), "slots"))


def stored(edges: DataFrame) -> DataFrame:
    """Prepared edges, computed once for all tables of an index."""
    return cut(edges)
