"""Walk engine: supersteps over a frontier, history-dependent acceptance, programs, and paths."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.draws import uniform
from ..plans.lineage import cut, exists, fresh, keep
from . import resident
from .graph import Weight, interval, lazy_sizes, prepared
from .samplers import SAMPLERS


@dataclass(frozen=True)
class Beta:
    """Factor of the hop before: 1/p back to the previous vertex, 1 to its neighbours, 1/q elsewhere."""

    p: float = 0.5
    q: float = 2.0
    directed: bool = True

    @property
    def most(self) -> float:
        return max(1 / self.p, 1.0, 1 / self.q)

    def neighbours(self, g: DataFrame) -> DataFrame:
        """``prev, cand`` of each edge, repeats included."""
        pairs = g.select(F.col("src").alias("prev"), F.col("dst").alias("cand"))
        return pairs if self.directed else pairs.unionAll(pairs.select(F.col("cand").alias("prev"), F.col("prev").alias("cand")))

    def adjacency(self, g: DataFrame) -> DataFrame:
        return self.neighbours(g).distinct().withColumn("near", F.lit(True))

    def on(self, rows: DataFrame, adjacency: DataFrame) -> DataFrame:
        """Adds ``beta`` to rows with ``prev`` and ``cand``; a walker without a previous vertex takes anything."""
        rows = rows.join(adjacency, ["prev", "cand"], "left")
        beta = F.when(F.col("prev").isNull(), self.most).when(F.col("prev") == F.col("cand"), 1 / self.p).when(F.col("near"), 1.0).otherwise(1 / self.q)
        return rows.withColumn("beta", beta).drop("near")


@dataclass(frozen=True)
class WalkProgram:
    """The three hooks of a walk: edge weight, factor of the history, time window; and an optional stop condition, a
    function that returns a column over ``walk_id, step, prev, cur`` of walkers about to move."""

    weight: Weight
    beta: Beta | None = None
    window: tuple[int, int] | None = None
    stop: Callable[[], F.Column] | None = field(default=None)


class WalkEngine:
    """Builds the index of a graph once, and walks on it as often as asked.

    ``mode`` is the physical form: 'superstep' joins the frontier with written tables, one job a hop; 'resident' sends the
    graph to every task, where its size is checked and allows it, and takes all hops in one job; 'auto' chooses. The walks
    are the same. ``candidates`` 'lazy' searches every candidate set at its step instead of before.
    """

    def __init__(self, g: DataFrame, program: WalkProgram, sampler: str = "hpat", temporal: bool = True, batch: int = 4, mode: str = "superstep", candidates: str = "precomputed"):
        self.g = interval(g, *program.window) if program.window else g
        self.program, self.batch, self.lazy, self.name = program, batch, candidates == "lazy", sampler
        edges = prepared(self.g, program.weight)
        if not temporal:  # every edge of the vertex is a candidate, whatever its time
            last = edges.where("pos = deg").select(F.col("src").alias("dst"), F.col("deg").alias("m"), F.col("cum_w").alias("total"), F.col("top_w").alias("most"), F.col("deg").alias("next_deg"))
            edges = edges.drop("m", "total", "most", "next_deg").join(last, "dst", "left").fillna(0, ["m", "total", "most", "next_deg"])
        self.edges = cut(edges)
        if mode == "auto":
            fits = sampler in ("its", "pat", "hpat") and program.stop is None and not self.lazy
            mode = "resident" if fits and resident.need(self.edges, sampler) <= resident.LIMIT else "superstep"
        self.mode = mode
        if mode == "resident":
            return
        self.sampler = SAMPLERS[sampler](self.edges)
        if self.lazy:
            self.out_edges = keep(self.g.select("src", "t"), ["src"])
            self.sums = keep(self.edges.select(F.col("src").alias("cur"), F.col("pos").alias("m"), F.col("cum_w").alias("total"), F.col("top_w").alias("most")), ["cur", "m"])
        self.adjacency = keep(program.beta.adjacency(self.g), ["prev", "cand"]) if program.beta else None

    def from_vertices(self, walks: int = 1) -> DataFrame:
        """``walks`` walkers on each vertex with out-edges; all of its edges are candidates."""
        v = self.edges.where("pos = deg").withColumn("r", F.explode(F.sequence(F.lit(0), F.lit(walks - 1))))
        start = v.select((F.col("src") * walks + F.col("r")).alias("walk_id"), F.lit(0).alias("step"), F.lit(None).cast("long").alias("prev"), F.col("src").alias("cur"), F.lit(None).cast("long").alias("t"), F.col("deg").alias("m"), F.col("cum_w").alias("total"), F.col("top_w").alias("most"))
        return start

    def from_edges(self, edge_ids: DataFrame) -> DataFrame:
        e = self.edges.join(edge_ids.select("edge_id"), "edge_id")
        return e.select(F.col("edge_id").alias("walk_id"), F.lit(0).alias("step"), F.col("src").alias("prev"), F.col("dst").alias("cur"), "t", "m", "total", "most")

    def _searched(self, frontier: DataFrame) -> DataFrame:
        f = frontier.drop("m", "total", "most").withColumn("trial", F.lit(0))
        found = lazy_sizes(f, self.out_edges)
        return f.join(found, ["walk_id", "step", "trial"]).join(self.sums, ["cur", "m"]).drop("trial")

    def _next(self, frontier: DataFrame) -> DataFrame:
        """Hops of the walkers that move, with what lies behind each. A history factor is met by trials: each is a draw
        of its own, and the first that its factor accepts counts."""
        live = frontier.where("m > 0").drop("t")
        if not self.program.beta:
            return self.sampler.sample(live.withColumn("trial", F.lit(0)))
        done, first, beta = [], 0, self.program.beta
        live = live.withColumn("prev", F.col("prev"))
        while True:
            tries = live.withColumn("trial", F.explode(F.sequence(F.lit(first), F.lit(first + self.batch - 1))))
            got = beta.on(self.sampler.sample(tries).withColumn("cand", F.col("dst")), self.adjacency)
            kept = got.where(uniform(F.col("walk_id"), F.col("step"), F.col("trial"), "beta") * beta.most <= F.col("beta"))
            row = [c for c in got.columns if c not in ("walk_id", "step", "trial", "cand", "beta")]
            won = kept.groupBy("walk_id", "step").agg(F.min_by(F.struct(*row), "trial").alias("won"), F.min("trial").alias("trial"))
            won = cut(won.select("walk_id", "step", "trial", "won.*"))
            done.append(won)
            live = cut(live.join(won.select("walk_id", "step"), ["walk_id", "step"], "left_anti"))
            first += self.batch
            if live.isEmpty():
                return reduce(DataFrame.unionByName, done)

    def run(self, length: int = 80, walks: int = 1, starts: DataFrame | None = None, path: str | None = None) -> DataFrame:
        """``walk_id, step, src, dst, t``, one row a hop. Supersteps are written under ``path``, one folder each, whose
        finished ones a run that begins again after a failure reads instead of making them anew."""
        spark = self.edges.sparkSession
        frontier = self.from_vertices(walks) if starts is None else self.from_edges(starts)
        if self.mode == "resident":
            return resident.walk(self.edges, frontier, length, self.name, self.program.beta)
        path = path or fresh(spark, "walks")
        frontier = self.sampler.start(frontier)
        for n in range(length):
            at = f"{path}/step={n}"
            if not exists(f"{at}/_SUCCESS"):
                if self.lazy:
                    frontier = self._searched(frontier)
                if self.program.stop is not None:
                    frontier = frontier.where(~self.program.stop())
                self._next(frontier).withColumnRenamed("step", "hop").drop("trial", "prev").write.mode("overwrite").parquet(at)
            hops = spark.read.parquet(at)
            if hops.isEmpty():
                break
            go = hops.select("walk_id", (F.col("hop") + 1).alias("step"), F.col("src").alias("prev"), F.col("dst").alias("cur"), *[c for c in hops.columns if c not in ("walk_id", "hop", "src", "dst", "edge_id")])
            frontier = go if self.lazy else go.where("m > 0")
        return read_walks(spark, path)


def read_walks(spark, path: str) -> DataFrame:
    """Hops that a run has written."""
    return spark.read.schema("walk_id long, hop int, src long, dst long, t long").option("basePath", path).parquet(path).select("walk_id", F.col("hop").alias("step"), "src", "dst", "t")


def restarts(walk_id, step, alpha: float) -> F.Column:
    """Personalised PageRank: a walk ends, to be started anew, with probability alpha at each step."""
    return uniform(walk_id, step, F.lit(0), "restart") < alpha


class MetapathEngine:
    """Walks whose n-th hop must lead to a vertex of the n-th kind of a pattern, which repeats. Each kind has an index of
    the edges that lead to it; a walker's candidates are searched there at its step, among the edges after its arrival."""

    def __init__(self, g: DataFrame, kinds: DataFrame, pattern: list[str], weight: Weight, sampler: str = "its"):
        self.pattern, self.engines = pattern, {}
        typed = cut(g.join(kinds.select(F.col("v").alias("dst"), "kind"), "dst"))
        for k in dict.fromkeys(pattern):
            self.engines[k] = WalkEngine(typed.where(F.col("kind") == k).drop("kind"), WalkProgram(weight), sampler, candidates="lazy")

    def run(self, length: int) -> DataFrame:
        spark = self.engines[self.pattern[0]].edges.sparkSession
        path = fresh(spark, "metapath")
        frontier = self.engines[self.pattern[0]].from_vertices()
        for n in range(length):
            engine = self.engines[self.pattern[n % len(self.pattern)]]
            at = f"{path}/step={n}"
            engine._next(engine._searched(frontier)).withColumnRenamed("step", "hop").drop("trial", "prev").write.parquet(at)
            hops = spark.read.parquet(at)
            frontier = hops.select("walk_id", (F.col("hop") + 1).alias("step"), F.col("src").alias("prev"), F.col("dst").alias("cur"), "t", "m", "total", "most")
        return read_walks(spark, path)


def simrank_meetings(walks: DataFrame, decay: float = 0.8) -> DataFrame:
    """Pairs of walks that stand on the same vertex at the same step: ``a, b, score`` of their first meeting. The result
    has a row for each pair that meets; where very many meet at one vertex, ``simrank_by_vertex`` says the same shorter."""
    a = walks.select("step", "dst", F.col("walk_id").alias("a"))
    b = walks.select("step", "dst", F.col("walk_id").alias("b"))
    met = a.join(b, ["step", "dst"]).where("a < b").groupBy("a", "b").agg(F.min("step").alias("met"))
    return met.select("a", "b", F.pow(F.lit(decay), F.col("met") + 1).alias("score"))


def simrank_by_vertex(walks: DataFrame, decay: float = 0.8) -> DataFrame:
    """How many pairs meet at a vertex and step, and what they score together: ``step, dst, pairs, score``; no pair is
    made, so a vertex where very many walks meet is one row."""
    n = walks.groupBy("step", "dst").agg(F.count(F.lit(1)).alias("n")).withColumn("pairs", F.expr("n * (n - 1) div 2")).where("pairs > 0")
    return n.select("step", "dst", "pairs", (F.col("pairs") * F.pow(F.lit(decay), F.col("step") + 1)).alias("score"))


def violations(walks: DataFrame) -> DataFrame:
    """Hops that do not go on from the one before, later in time."""
    w = Window.partitionBy("walk_id").orderBy("step")
    x = walks.withColumn("before", F.lag("t").over(w)).withColumn("at", F.lag("dst").over(w))
    return x.where("before IS NOT NULL AND (t <= before OR src <> at)")


def to_paths(walks: DataFrame) -> DataFrame:
    rows = F.array_sort(F.collect_list(F.struct("step", "src", "dst", "t")))
    return walks.groupBy("walk_id").agg(rows.alias("hops")).select("walk_id", F.array_join(F.concat(F.array(F.element_at("hops", 1)["src"]), F.transform("hops", lambda h: h["dst"])).cast("array<string>"), " ").alias("path"))


def context_pairs(walks: DataFrame, window: int = 2) -> DataFrame:
    """Pairs of vertices within a window on a path, with how often they occur."""
    v = walks.select("walk_id", (F.col("step") + 1).alias("at"), F.col("dst").alias("v")).unionAll(walks.where("step = 0").select("walk_id", F.lit(0).alias("at"), F.col("src").alias("v")))
    near = v.select("walk_id", F.col("v").alias("centre"), F.explode(F.array_remove(F.sequence(F.col("at") - window, F.col("at") + window), F.col("at"))).alias("at"))
    return near.join(v.withColumnRenamed("v", "context"), ["walk_id", "at"]).groupBy("centre", "context").agg(F.count(F.lit(1)).alias("n"))


def link_candidates(walks: DataFrame, g: DataFrame, window: int = 2) -> DataFrame:
    """Pairs that walks bring together and no edge joins."""
    known = g.select(F.col("src").alias("centre"), F.col("dst").alias("context")).distinct()
    return context_pairs(walks, window).where("centre <> context").join(known, ["centre", "context"], "left_anti")


def corpus(walks: DataFrame, path: str) -> None:
    """Paths as lines of vertices, as trainers of embeddings read them."""
    to_paths(walks).select("path").write.mode("overwrite").text(path)


def packed(walks: DataFrame) -> DataFrame:
    """One row a walk: ``walk_id, vertices, times``."""
    hops = walks.groupBy("walk_id").agg(F.array_sort(F.collect_list(F.struct("step", "src", "dst", "t"))).alias("h"))
    return hops.select("walk_id", F.concat(F.array(F.element_at("h", 1)["src"]), F.col("h.dst")).alias("vertices"), F.col("h.t").alias("times"))
