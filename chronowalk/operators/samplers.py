"""Samplers. Each is built once from prepared edges, which writes its index, and then takes frontiers ``walk_id, step,
trial, cur, m, total, most`` (m newest edges of cur are candidates, of weight total, the largest most). ``sample`` returns
the walker's keys with the edge taken and what lies behind it; walkers without candidates return no row. All draw the
same distribution. A sample's plan joins the frontier with written tables on all their bucket keys: only the frontier
moves, and a walker meets a bounded number of rows of a hub, but in the scans."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.draws import TOP_LEVEL, decompose, pick, uniform
from ..plans.lineage import cut, keep
from .graph import Weight, prepared
from .index import CARRY, Hpat, Pat, SumTree, _shift, _versions, edge_table, low_degree_split, reachable, stored, weighted_aux

KEYS = ("walk_id", "step", "trial", "prev")


def keys_of(frontier: DataFrame) -> list[str]:
    return [k for k in KEYS if k in frontier.columns]


def draw(salt):
    return uniform(F.col("walk_id"), F.col("step"), F.col("trial"), salt)


def salted(salt: str, number: str):
    return F.concat(F.lit(f"{salt}:"), F.col(number).cast("string"))


class Sampler:
    """``edges`` are prepared; ``carry`` names the columns that an edge brings to the walker that takes it."""

    carry = CARRY

    def __init__(self, edges: DataFrame):
        self.edges = edges

    def start(self, frontier: DataFrame) -> DataFrame:
        """Adds what this sampler needs of walkers that begin at a vertex or an edge."""
        return frontier

    def _at(self, chosen: DataFrame, keys: list[str]) -> DataFrame:
        return chosen.select(*keys, "cur", "pos").join(self.places, ["cur", "pos"]).select(*keys, F.col("cur").alias("src"), *self.carry)

    def _scanned(self, frontier: DataFrame) -> DataFrame:
        f = frontier.where("m > 0").select(*keys_of(frontier), "cur", F.col("m").alias("upto"))
        return f.join(self.edges.select(F.col("src").alias("cur"), "pos", "w", *self.carry), "cur").where("pos <= upto")


class Scan(Sampler):
    """Full scan: every step runs over the whole candidate set."""

    def sample(self, frontier: DataFrame) -> DataFrame:
        keys, rows = keys_of(frontier), self._scanned(frontier)
        walker = Window.partitionBy("walk_id", "step", "trial")
        rows = rows.withColumn("cum", F.sum("w").over(walker.orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)))
        rows = rows.withColumn("r", pick(draw("piece"), F.sum("w").over(walker)))
        return rows.where("cum >= r AND cum - w < r").select(*keys, F.col("cur").alias("src"), *self.carry)


class ScanAlias(Sampler):
    """Full scan that makes an alias table of the candidate set at every step, and draws from it once."""

    def sample(self, frontier: DataFrame) -> DataFrame:
        from .alias import build_alias_sorted

        keys, rows = keys_of(frontier), self._scanned(frontier).withColumn("slot", F.col("pos") - 1)
        walker = ["walk_id", "step", "trial"]
        slots = build_alias_sorted(rows, walker).join(frontier.select(*keys, "cur", F.col("m").alias("n")), walker)
        slots = slots.where(F.col("slot") == pick(draw("slot"), F.col("n")) - 1)
        chosen = F.when(draw("coin") * F.col("total") < F.col("own"), F.col("slot")).otherwise(F.col("alias_slot"))
        chosen = slots.select(*keys, "cur", (chosen + 1).alias("pos"))
        places = self.edges.select(F.col("src").alias("cur"), "pos", *self.carry)
        return chosen.join(places, ["cur", "pos"]).select(*keys, F.col("cur").alias("src"), *self.carry)


class Race(Sampler):
    """One-pass scan: each candidate draws an exponential time, the first wins; combines map-side, sorts nothing."""

    def sample(self, frontier: DataFrame) -> DataFrame:
        keys, rows = keys_of(frontier), self._scanned(frontier)
        time = -F.ln(draw(salted("race", "edge_id"))) / F.col("w")
        won = rows.where("w > 0").groupBy(*keys, "cur").agg(F.min_by(F.struct(*self.carry), F.struct(time, "edge_id")).alias("won"))
        return won.select(*keys, F.col("cur").alias("src"), "won.*")


class Its(Sampler):
    """Inverse transform on prefix sums, searched in a tree of them."""

    def __init__(self, edges: DataFrame):
        super().__init__(edges)
        self.tree = SumTree(edges.select("src", (F.col("pos") - 1).alias("at"), F.col("cum_w").alias("cum")))
        self.places = edge_table(edges, self.carry)

    def sample(self, frontier: DataFrame) -> DataFrame:
        f = frontier.where("m > 0").select(*keys_of(frontier), "cur", pick(draw("piece"), F.col("total")).alias("r"))
        return self._at(self.tree.search(f).withColumn("pos", F.col("at") + 1), keys_of(frontier))


class Rejection(Sampler):
    """Uniform proposals against the largest weight of the candidates. Batches of trials, from ``batch`` on ever larger;
    walkers without an accepted one go on. Those without one in ``rounds`` times ``batch`` trials, as at a hub with steep
    weights, draw by inverse transform: the same distribution, whatever the trials before were."""

    def __init__(self, edges: DataFrame, batch: int = 8, rounds: int = 64):
        super().__init__(edges)
        self.batch, self.rounds = batch, rounds
        self.weights = keep(edges.select(F.col("src").alias("cur"), "pos", "w", *self.carry), ["cur", "pos"])

    def sample(self, frontier: DataFrame, count: bool = False) -> DataFrame:
        """With ``count``, also how many trials each walker took (``trials``; null where the inverse transform drew)."""
        keys = keys_of(frontier)
        live = frontier.where("m > 0").select(*keys, "cur", F.col("m").alias("upto"), F.col("total").alias("mass"), F.col("most").alias("top"))
        done, first, most = [], 0, self.rounds * self.batch
        while first < most:
            until = min(most, max(self.batch, 2 * first))
            tries = live.withColumn("n", F.explode(F.sequence(F.lit(first), F.lit(until - 1))))
            # the planner takes the exploded trials for as few as the walkers: left to it, it sends them through the driver
            tries = tries.withColumn("pos", pick(draw(salted("slot", "n")), F.col("upto"))).hint("merge").join(self.weights, ["cur", "pos"])
            won = tries.where(draw(salted("coin", "n")) * F.col("top") < F.col("w"))
            won = won.groupBy(*keys, "cur").agg(F.min_by(F.struct(*self.carry), "n").alias("won"), (F.min("n") + 1).alias("trials"))
            won = cut(won.select(*keys, F.col("cur").alias("src"), "won.*", "trials"))
            done.append(won)
            live = cut(live.join(won.select("walk_id", "step", "trial"), ["walk_id", "step", "trial"], "left_anti"))
            first = until
            if live.isEmpty():
                break
        else:
            rest = Its(self.edges).sample(live.withColumnsRenamed({"upto": "m", "mass": "total", "top": "most"}))
            done.append(rest.withColumn("trials", F.lit(None).cast("int")))
        out = reduce(DataFrame.unionByName, done)
        return out if count else out.drop("trials")


class PatSampler(Sampler):
    """Flat trunks: inverse transform over trunks, then alias inside a whole trunk or inverse transform inside the one
    that the candidate set cuts, whose prefix sums lie in one row."""

    def __init__(self, edges: DataFrame, size="sqrt"):
        super().__init__(edges)
        self.size = size
        self.pat = pat = Pat.build(edges, size)
        self._store(pat)

    def _store(self, pat: Pat) -> None:
        self.tree = SumTree(pat.trunks.select("src", F.col("trunk").alias("at"), F.col("cum_w").alias("cum")))
        inside = pat.edges.groupBy(F.col("src").alias("cur"), "trunk").agg(F.array_sort(F.collect_list(F.struct("pos", "trunk_cum"))).alias("x"), F.min("pos").alias("start"), F.max(F.col("cum_w")).alias("hi"), F.sum("w").alias("trunk_w"))
        self.inside = keep(inside.select("cur", "trunk", "start", F.size("x").cast("long").alias("len"), "hi", "trunk_w", F.col("x.trunk_cum").alias("sums")), ["cur", "trunk"])
        self.slots = keep(pat.slots.select(F.col("src").alias("cur"), "trunk", "slot", "own", F.col("total").alias("full"), "alias_slot"), ["cur", "trunk", "slot"])
        self.places = edge_table(pat.edges, self.carry)

    def trunks_of(self, frontier: DataFrame) -> DataFrame:
        """Walkers with the trunk they drew, whether their candidates cut it, and what is left to find inside."""
        f = frontier.where("m > 0").select(*keys_of(frontier), "cur", "m", pick(draw("piece"), F.col("total")).alias("r"))
        f = self.tree.search(f).withColumnRenamed("at", "trunk").join(self.inside, ["cur", "trunk"])
        return f.withColumn("cut", F.col("start") + F.col("len") - 1 > F.col("m")).withColumn("rest", F.col("r") - (F.col("hi") - F.col("trunk_w")))

    def sample(self, frontier: DataFrame) -> DataFrame:
        keys, f = keys_of(frontier), self.trunks_of(frontier)
        f = f.withColumn("within", F.size(F.filter("sums", lambda s: s < F.col("rest")))).drop("sums")
        f = f.withColumn("slot", F.when(~F.col("cut"), pick(draw("slot"), F.col("len")) - 1))
        f = f.join(self.slots, ["cur", "trunk", "slot"], "left")
        chosen = F.when(F.col("cut"), F.col("within")).when(draw("coin") * F.col("full") < F.col("own"), F.col("slot")).otherwise(F.col("alias_slot"))
        return self._at(f.withColumn("pos", F.col("start") + chosen), keys)


class HpatSampler(Sampler):
    """Hierarchy: the candidate set is a few whole trunks. ``aux`` 'weighted': their running weights travel with the edge
    that leads to them, so a step looks nothing up to choose one; 'search' joins each piece's weight on every step."""

    def __init__(self, edges: DataFrame, aux: str = "weighted"):
        super().__init__(edges)
        self.hpat, self.aux = Hpat.build(edges), aux
        self.slots = keep(self.hpat.slots.select(F.col("src").alias("cur"), "k", "i", "slot", "own", F.col("total").alias("full"), "alias_slot"), ["cur", "k", "i", "slot"])
        if aux == "weighted":
            self.pieces = keep(weighted_aux(self.hpat).select("src", "m", F.transform("pieces", lambda p: F.struct(p["k"].alias("k"), p["i"].alias("i"), p["cum"].alias("cum"))).alias("pieces")), ["src", "m"])
            self.carry = (*CARRY, "pieces")
            edges = edges.join(self.pieces.withColumnRenamed("src", "dst"), ["dst", "m"], "left")
        else:
            self.trunks = keep(self.hpat.trunks.select(F.col("src").alias("cur"), "k", "i", "w"), ["cur", "k", "i"])
        self.places = edge_table(edges, self.carry)

    def start(self, frontier: DataFrame) -> DataFrame:
        if self.aux != "weighted":
            return frontier
        return frontier.join(self.pieces.withColumnRenamed("src", "cur"), ["cur", "m"])

    def sample(self, frontier: DataFrame) -> DataFrame:
        keys, f = keys_of(frontier), frontier.where("m > 0")
        if self.aux == "weighted":
            f = f.withColumn("r", pick(draw("piece"), F.col("total")))
            f = f.withColumn("p", F.element_at(F.filter("pieces", lambda p: p["cum"] >= F.col("r")), 1)).select(*keys, "cur", "p.k", "p.i")
        else:
            rows = f.select(*keys, "cur", F.posexplode(decompose("m", TOP_LEVEL)).alias("n", "p")).select(*keys, "cur", "n", "p.k", "p.i")
            rows = rows.join(self.trunks, ["cur", "k", "i"])
            walker = Window.partitionBy("walk_id", "step", "trial")
            rows = rows.withColumn("cum", F.sum("w").over(walker.orderBy("n").rowsBetween(Window.unboundedPreceding, 0)))
            rows = rows.withColumn("r", pick(draw("piece"), F.sum("w").over(walker)))
            f = rows.where("cum >= r AND cum - w < r").select(*keys, "cur", "k", "i")
        f = f.withColumn("size", _shift(F.col("k"))).withColumn("slot", pick(draw("slot"), F.col("size")) - 1)
        f = f.join(self.slots, ["cur", "k", "i", "slot"], "left")
        chosen = F.when(F.col("own").isNull() | (draw("coin") * F.col("full") < F.col("own")), F.col("slot")).otherwise(F.col("alias_slot"))
        return self._at(f.withColumn("pos", F.col("i") * F.col("size") + chosen + 1), keys)


class AliasPerSet(Sampler):
    """One alias table for every reachable candidate set: one lookup a step, and space quadratic in the degree, which is
    checked against ``budget_slots``, if given, before anything is built."""

    def __init__(self, edges: DataFrame, budget_slots: int | None = None):
        super().__init__(edges)
        slots = _versions(edges, reachable(edges), budget_slots)
        self.slots = keep(slots.select(F.col("src").alias("cur"), F.col("m").alias("upto"), "slot", "own", F.col("total").alias("full"), "alias_slot"), ["cur", "upto", "slot"])
        self.places = edge_table(edges, self.carry)

    def sample(self, frontier: DataFrame) -> DataFrame:
        keys = keys_of(frontier)
        f = frontier.where("m > 0").select(*keys, "cur", F.col("m").alias("upto"), (pick(draw("slot"), F.col("m")) - 1).alias("slot"))
        f = f.join(self.slots, ["cur", "upto", "slot"])
        chosen = F.when(draw("coin") * F.col("full") < F.col("own"), F.col("slot")).otherwise(F.col("alias_slot"))
        return self._at(f.withColumn("pos", chosen + 1), keys)


class LowDegreeSplit(Sampler):
    """Vertices of few edges draw from an alias table of their candidate set, the others from the hierarchy."""

    def __init__(self, edges: DataFrame, most: int = 8):
        super().__init__(edges)
        few, many = low_degree_split(edges, most)
        self.slots = keep(few.select(F.col("src").alias("cur"), F.col("m").alias("upto"), "slot", "own", F.col("total").alias("full"), "alias_slot"), ["cur", "upto", "slot"])
        self.places = edge_table(edges, self.carry)
        self.small = keep(edges.where((F.col("pos") == 1) & (F.col("deg") <= most)).select(F.col("src").alias("cur"), F.lit(True).alias("small")), ["cur"])
        self.rest = HpatSampler(edges, aux="search")

    def sample(self, frontier: DataFrame) -> DataFrame:
        keys = keys_of(frontier)
        f = frontier.where("m > 0").join(self.small, "cur", "left")
        few = f.where("small").select(*keys, "cur", F.col("m").alias("upto"), (pick(draw("slot"), F.col("m")) - 1).alias("slot")).join(self.slots, ["cur", "upto", "slot"])
        chosen = F.when(draw("coin") * F.col("full") < F.col("own"), F.col("slot")).otherwise(F.col("alias_slot"))
        return self._at(few.withColumn("pos", chosen + 1), keys).unionByName(self.rest.sample(f.where("small IS NULL").drop("small")))


SAMPLERS = {
    "scan": Scan,
    "scan_alias": ScanAlias,
    "race": Race,
    "its": Its,
    "rejection": Rejection,
    "alias": AliasPerSet,
    "pat": PatSampler,
    "hpat": HpatSampler,
    "hpat_noaux": lambda e: HpatSampler(e, aux="search"),
    "hpat_split": LowDegreeSplit,
}


def make(name: str, g: DataFrame, weight: Weight) -> Sampler:
    return SAMPLERS[name](stored(prepared(g, weight)))


def arrivals(edges: DataFrame) -> DataFrame:
    """A walker on every in-edge that has candidates."""
    return edges.where("m > 0").select(F.col("edge_id").alias("walk_id"), F.lit(0).alias("step"), F.lit(0).alias("trial"), F.col("dst").alias("cur"), "m", "total", "most")


def arrival_scan(g: DataFrame, weight: Weight) -> DataFrame:
    """One draw for every in-edge under a weight that depends on the arrival time, which only a scan can take:
    ``walk_id, edge_id``. ``weight.arrival`` reads ``t`` of the candidate and ``arrived``."""
    a = g.select(F.col("edge_id").alias("walk_id"), F.lit(0).alias("step"), F.lit(0).alias("trial"), F.col("dst").alias("cur"), F.col("t").alias("arrived"))
    rows = a.join(g.select(F.col("src").alias("cur"), "edge_id", "t"), "cur").where("t > arrived").withColumn("w", weight.arrival)
    time = -F.ln(draw(salted("race", "edge_id"))) / F.col("w")
    return rows.where("w > 0").groupBy("walk_id").agg(F.min_by("edge_id", F.struct(time, "edge_id")).alias("edge_id"))
