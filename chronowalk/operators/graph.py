"""The temporal graph: weights, newest-first order, candidate sets.

Order within a vertex is taken in slices of time: rows are sorted by (vertex, slice), and the few totals of a vertex's
slices give what comes before. So no task sorts a whole hub, and what a vertex's window holds grows with the days it is
active, not with its edges.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.lineage import cut
from ..sources.graphs import DAY

#: Exponential weights are integers, 2 to this power for the newest edge: sums are exact in any order, and the weights
#: are off by less than 1e-12 of the newest. A vertex may have 2^(63 - BITS) edges; sums beyond raise an error.
BITS = 40
LOG2E, LN2, TERMS = 1.4426950408889634, 0.6931471805599453, 16
SLICE = DAY


def decay(x: Column, bits: int = BITS) -> Column:
    """exp(-x) for x >= 0 as an integer of scale 2^bits. Made of + * / floor and shifts alone, which every IEEE engine
    computes alike to the last bit, where library exponentials differ."""
    n = F.floor(x * F.lit(LOG2E)).cast("long")
    r = x - n * F.lit(LN2)
    y = F.lit(1.0)
    for k in range(TERMS, 0, -1):
        y = F.lit(1.0) - (r / F.lit(float(k))) * y
    return F.call_function("shiftright", F.floor(y * F.lit(float(1 << bits))).cast("long"), F.least(n, F.lit(62)).cast("int"))


def sliced(g: DataFrame, vertex: str = "src") -> DataFrame:
    return g.withColumn("slice", F.expr(f"t div {SLICE}L"))


def _before(vertex: str, newest: bool = True):
    at = F.col("slice").desc() if newest else F.col("slice")
    return Window.partitionBy(vertex).orderBy(at).rowsBetween(Window.unboundedPreceding, -1)


@dataclass(frozen=True)
class Weight:
    """``kind``: uniform, linear_time, linear_rank, exponential or custom. All are separable: the arrival time cancels
    from the ratio of two candidates, so one weight per edge serves every arrival. ``arrival`` names a custom weight as
    a function of the arrival time too (a column ``arrived``); no index can hold that, so only scans take it."""

    kind: str
    scale: int = 7 * DAY
    ties: str = "rank"
    column: Column | None = None
    arrival: Column | None = None

    @property
    def separable(self) -> bool:
        return self.arrival is None

    def on(self, g: DataFrame) -> DataFrame:
        """Adds ``w``."""
        if self.kind == "uniform":
            return g.withColumn("w", F.lit(1).cast("long"))
        if self.kind == "linear_rank":
            return self._rank(g)
        if self.kind == "linear_time":
            origin = g.agg(F.min("t")).first()[0] or 0
            return g.withColumn("w", F.expr(f"(t - {origin}L) div {DAY}L + 1"))
        if self.kind == "exponential":
            s = sliced(g)
            newest = s.groupBy("src", "slice").agg(F.max("t").alias("t")).select("src", "slice", F.max("t").over(Window.partitionBy("src")).alias("newest"))
            s = s.join(newest, ["src", "slice"]).withColumn("age", (F.col("newest") - F.col("t")) / F.lit(float(self.scale)))
            return s.withColumn("w", decay(F.col("age"))).drop("slice", "newest", "age")
        if self.kind == "custom":
            return g.withColumn("w", self.column.cast("long"))
        raise ValueError(self.kind)

    def _rank(self, g: DataFrame) -> DataFrame:
        s = sliced(g)
        n = F.count_distinct("t") if self.ties == "dense_rank" else F.count(F.lit(1))
        older = s.groupBy("src", "slice").agg(n.alias("n")).select("src", "slice", F.coalesce(F.sum("n").over(_before("src", newest=False)), F.lit(0)).alias("older"))
        inside = Window.partitionBy("src", "slice")
        rank = {"rank": F.rank().over(inside.orderBy("t")), "dense_rank": F.dense_rank().over(inside.orderBy("t")), "row_number": F.row_number().over(inside.orderBy("t", F.col("dst").desc(), F.col("edge_id").desc()))}[self.ties]
        return s.join(older, ["src", "slice"]).withColumn("w", (F.col("older") + rank).cast("long")).drop("slice", "older")


def check_edges(g: DataFrame) -> DataFrame:
    """Raises on a null end or time, when the rows are read."""
    bad = F.col("src").isNull() | F.col("dst").isNull() | F.col("t").isNull()
    return g.where(F.when(bad, F.raise_error(F.lit("an edge needs src, dst and t"))).otherwise(F.lit(True)))


def from_edges(df: DataFrame, src: str, dst: str, t: str, attrs=(), edge_id: str | None = None) -> DataFrame:
    """Any table of edges as a graph; ``attrs`` travel in a struct. Without ids, the content and a count make them."""
    g = df.select(*([F.col(edge_id).alias("edge_id")] if edge_id else []), F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"), F.col(t).cast("long").alias("t"), *([F.struct(*attrs).alias("attrs")] if attrs else []))
    if not edge_id:
        again = F.row_number().over(Window.partitionBy("src", "dst", "t").orderBy(*(["attrs"] if attrs else ["t"])))
        g = g.withColumn("edge_id", F.xxhash64("src", "dst", "t", again)).select("edge_id", "src", "dst", "t", *(["attrs"] if attrs else []))
    return check_edges(g)


def interval(g: DataFrame, start: int, end: int) -> DataFrame:
    """Edges of a closed interval; the filter reaches the scan."""
    return g.where(F.col("t").between(start, end))


def vertices(g: DataFrame) -> DataFrame:
    return g.select(F.explode(F.array("src", "dst")).alias("v")).distinct()


def stats(g: DataFrame) -> DataFrame:
    deg = g.groupBy("src").agg(F.count(F.lit(1)).alias("d"))
    ties = g.groupBy("src", "t").agg((F.count(F.lit(1)) - 1).alias("x")).agg(F.sum("x").alias("ties"))
    return deg.agg(F.sum("d").alias("e"), F.max("d").alias("max_deg"), F.count(F.lit(1)).alias("sources")).crossJoin(F.broadcast(ties)).crossJoin(F.broadcast(vertices(g).agg(F.count(F.lit(1)).alias("v"))))  # one row each


def from_snapshots(snapshots) -> DataFrame:
    """Snapshots ``[(t, DataFrame src, dst)]`` in time order to insertions: edges not in the one before."""
    out, before = None, None
    for t, edges in snapshots:
        new = edges if before is None else edges.exceptAll(before)
        new = new.withColumn("t", F.lit(t).cast("long"))
        out, before = new if out is None else out.unionAll(new), edges
    again = F.row_number().over(Window.partitionBy("src", "dst", "t").orderBy("src"))
    return out.withColumn("edge_id", F.xxhash64("src", "dst", "t", again)).select("edge_id", "src", "dst", "t")


def with_positions(g: DataFrame) -> DataFrame:
    """Adds ``pos`` (1 = newest), ``deg``, and with weights ``cum_w`` (sum up to the position) and ``top_w`` (most)."""
    weighed = "w" in g.columns
    s = sliced(g)
    sums = [F.count(F.lit(1)).alias("n"), *([F.sum("w").alias("sw"), F.max("w").alias("mw")] if weighed else [])]
    newer = _before("src")
    per = s.groupBy("src", "slice").agg(*sums)
    cols = [F.coalesce(F.sum("n").over(newer), F.lit(0)).alias("skip"), F.sum("n").over(Window.partitionBy("src")).alias("deg")]
    if weighed:
        cols += [F.coalesce(F.sum("sw").over(newer), F.lit(0)).alias("skip_w"), F.coalesce(F.max("mw").over(newer), F.lit(0)).alias("skip_top")]
    inside = Window.partitionBy("src", "slice").orderBy(F.col("t").desc(), "dst", "edge_id")
    upto = inside.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = s.join(per.select("src", "slice", *cols), ["src", "slice"]).withColumn("pos", (F.col("skip") + F.row_number().over(inside)).cast("long"))
    if weighed:
        out = out.withColumn("cum_w", (F.col("skip_w") + F.sum("w").over(upto)).cast("long"))
        out = out.withColumn("top_w", F.greatest("skip_top", F.max("w").over(upto)).cast("long")).drop("skip_w", "skip_top")
    return out.drop("slice", "skip")


def candidate_sizes(g: DataFrame) -> DataFrame:
    """``edge_id, dst, t, m`` for every in-edge: m edges leave dst strictly later, and they are the newest m. With
    weights also ``total`` and ``most``, the sum and the largest of the candidates', and ``next_deg``, the out-degree of
    dst. In-edges and out-edges of a vertex are sorted once together; an in-edge sorts before out-edges of its own time."""
    w = F.col("w") if "w" in g.columns else F.lit(1).cast("long")
    none = F.lit(None).cast("long")
    ins = g.select("edge_id", F.col("dst").alias("v"), "t", F.lit(0).alias("kind"), none.alias("w"))
    outs = g.select(none.alias("edge_id"), F.col("src").alias("v"), "t", F.lit(1).alias("kind"), w.alias("w"))
    both = sliced(ins.unionAll(outs))
    newer = _before("v")
    per = both.groupBy("v", "slice").agg(F.sum("kind").alias("n"), F.sum("w").alias("sw"), F.max("w").alias("mw"))
    per = per.select("v", "slice", F.coalesce(F.sum("n").over(newer), F.lit(0)).alias("skip"), F.coalesce(F.sum("sw").over(newer), F.lit(0)).alias("skip_w"), F.coalesce(F.max("mw").over(newer), F.lit(0)).alias("skip_top"), F.sum("n").over(Window.partitionBy("v")).alias("next_deg"))
    later = Window.partitionBy("v", "slice").orderBy(F.col("t").desc(), "kind").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = both.join(per, ["v", "slice"])
    both = both.withColumn("m", (F.col("skip") + F.sum("kind").over(later)).cast("long"))
    out = ["edge_id", F.col("v").alias("dst"), "t", "m"]
    if "w" in g.columns:
        both = both.withColumn("total", (F.col("skip_w") + F.coalesce(F.sum("w").over(later), F.lit(0))).cast("long"))
        both = both.withColumn("most", F.greatest("skip_top", F.coalesce(F.max("w").over(later), F.lit(0))).cast("long"))
        out += ["total", "most", F.col("next_deg").cast("long").alias("next_deg")]
    return both.where("kind = 0").select(*out)


def prepared(g: DataFrame, weight: Weight) -> DataFrame:
    """Edges with ``w, pos, cum_w, top_w, deg`` and, of the candidates of a walker that arrives by the edge, how many
    (``m``), their weight (``total``), the largest (``most``) and the degree they come from (``next_deg``)."""
    if not weight.separable:
        raise ValueError("a weight that depends on the arrival time has no index; use the arrival scan")
    edges = cut(weight.on(g))  # read several times below
    return with_positions(edges).join(candidate_sizes(edges).drop("dst", "t"), "edge_id")


def lazy_sizes(frontier: DataFrame, g: DataFrame) -> DataFrame:
    """``walk_id, step, trial, m``: candidates searched at each step, with nothing prepared, as engines without
    precomputed sets do. ``frontier`` has ``cur`` and ``t``, the arrival time."""
    later = g.select(F.col("src").alias("cur"), F.col("t").alias("leaves"))
    keys = ["walk_id", "step", "trial"]
    return frontier.join(later, "cur").where("t IS NULL OR leaves > t").groupBy(*keys).agg(F.count(F.lit(1)).alias("m"))


def candidate_edges(g: DataFrame) -> DataFrame:
    """Every pair of an in-edge and a later out-edge: brute force, for tests and full-scan baselines."""
    a = g.select(F.col("edge_id").alias("arrival_id"), F.col("dst").alias("v"), F.col("t").alias("t_in"))
    b = g.select("edge_id", F.col("src").alias("v"), F.col("t").alias("t_out"))
    return a.join(b, "v").where("t_out > t_in").select("arrival_id", "edge_id")


def prune_unreachable(g: DataFrame) -> DataFrame:
    """Drops edges older than every edge into their source; for walks that start from edges."""
    least = g.groupBy(F.col("dst").alias("src")).agg(F.min("t").alias("least"))
    return g.join(least, "src").where("t > least").drop("least")
