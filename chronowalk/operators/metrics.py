"""Cost and accuracy measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .index import Hpat, Pat, reachable, trunk_size, weighted_aux


def log_steps(x) -> F.Column:
    """ceil(log2(x + 1)): probes of a binary search over x entries, as a bit length, exact."""
    return F.length(F.conv(x.cast("string"), 10, 2)).cast("long")


def bit_count(x) -> F.Column:
    return F.call_function("bit_count", x).cast("long")


def step_costs(a: DataFrame, trunk="sqrt") -> dict[str, F.Column]:
    """Edges that each sampler evaluates for a row of prepared edges, as columns."""
    m, ts = F.col("m"), trunk_size(trunk, "next_deg")
    trunks, rest = F.floor((m + ts - 1) / ts).cast("long"), m % ts
    return {
        "scan": m.cast("double"),
        "its": log_steps(m).cast("double"),
        "rejection": m * F.col("most") / F.col("total"),
        "pat": (log_steps(trunks) + F.when(rest == 0, F.lit(1).cast("long")).otherwise(log_steps(rest))).cast("double"),
        "hpat": (log_steps(bit_count(m)) + 1).cast("double"),
        "hpat_noaux": (log_steps(bit_count(m)) + 1 + bit_count(m)).cast("double"),
    }


def _stacked(costs: dict[str, F.Column]):
    return F.explode(F.array(*[F.struct(F.lit(k).alias("sampler"), v.alias("cost")) for k, v in costs.items()])).alias("x")


def cost_edges(edges: DataFrame, trunk="sqrt") -> DataFrame:
    """Edges evaluated in a step, on average over in-edges with candidates: ``sampler, mean_cost``."""
    a = edges.where("m > 0")
    return a.select(_stacked(step_costs(a, trunk))).groupBy("x.sampler").agg(F.round(F.avg("x.cost"), 6).alias("mean_cost"))


def cost_by_degree(edges: DataFrame, trunk="sqrt") -> DataFrame:
    """How the cost grows with the degree: ``bits`` (of the degree walked from), ``sampler, mean_cost``."""
    a = edges.where("m > 0")
    rows = a.select(log_steps(F.col("next_deg")).alias("bits"), _stacked(step_costs(a, trunk)))
    return rows.groupBy("bits", "x.sampler").agg(F.round(F.avg("x.cost"), 6).alias("mean_cost"))


def cost_on_walks(walks: DataFrame, edges: DataFrame, trunk="sqrt") -> DataFrame:
    """The same over the steps that walks really took: ``sampler, mean_cost``. A hop is the in-edge of the next one."""
    a = edges.where("m > 0").select("edge_id", "src", "dst", "t", "m", "total", "most", "next_deg")
    nxt = walks.select("walk_id", (F.col("step") - 1).alias("step"), F.lit(True).alias("goes"))
    took = walks.join(nxt, ["walk_id", "step"]).select("src", "dst", "t")
    one = a.groupBy("src", "dst", "t").agg(*[F.first(c).alias(c) for c in ("m", "total", "most", "next_deg")])  # equal edges have equal candidates
    rows = took.join(one, ["src", "dst", "t"])
    return rows.select(_stacked(step_costs(rows, trunk))).groupBy("x.sampler").agg(F.round(F.avg("x.cost"), 6).alias("mean_cost"))


def acceptance(edges: DataFrame) -> DataFrame:
    """Acceptance ratio of rejection for each in-edge with candidates: ``edge_id, ratio``."""
    return edges.where("m > 0").select("edge_id", F.round(F.col("total") / (F.col("m") * F.col("most")), 9).alias("ratio"))


def pat_implied(pat: Pat) -> DataFrame:
    """Probability that flat trunks give each candidate of each reachable set: ``src, m, pos, p``; alias in whole trunks,
    inverse transform in the cut one."""
    reach = reachable(pat.edges).join(pat.edges.select("src", F.col("pos").alias("m"), F.col("cum_w").alias("total")), ["src", "m"])
    kept = pat.slots.select("src", "trunk", "slot", F.col("own").alias("x"), F.col("total").alias("full"))
    lent = pat.slots.select("src", "trunk", F.col("alias_slot").alias("slot"), (F.col("total") - F.col("own")).alias("x"), F.col("total").alias("full"))
    share = kept.unionAll(lent).groupBy("src", "trunk", "slot").agg((F.sum("x") / F.max("full")).alias("share"))
    trunks = reach.join(pat.trunks.select("src", "trunk", "start", "len", F.col("w").alias("trunk_w"), F.col("cum_w").alias("hi")), "src").where("start <= m")
    whole = trunks.where("start + len - 1 <= m").join(share, ["src", "trunk"])
    whole = whole.select("src", "m", (F.col("start") + F.col("slot")).alias("pos"), (F.col("trunk_w") / F.col("total") * F.col("share") / F.col("len")).alias("p"))
    part = trunks.where("start + len - 1 > m").join(pat.edges.select("src", "trunk", "pos", "w"), ["src", "trunk"]).where("pos <= m")
    return whole.unionAll(part.select("src", "m", "pos", (F.col("w") / F.col("total")).alias("p")))


def hpat_implied(hpat: Hpat) -> DataFrame:
    """Probability that the hierarchy gives each candidate of each reachable set: ``src, m, pos, p``."""
    aux = weighted_aux(hpat).select("src", "m", "total", F.explode("pieces").alias("x")).select("src", "m", "total", "x.k", "x.i")
    kept = hpat.slots.select("src", "k", "i", "slot", F.col("own").alias("x"), "total")
    lent = hpat.slots.select("src", "k", "i", F.col("alias_slot").alias("slot"), (F.col("total") - F.col("own")).alias("x"), "total")
    share = kept.unionAll(lent).groupBy("src", "k", "i", "slot").agg((F.sum("x") / F.max("total")).alias("share"))
    ones = hpat.trunks.where("k = 0").select("src", "k", "i", F.lit(0).cast("long").alias("slot"), F.lit(1.0).alias("share"))
    size = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("k"))
    rows = aux.join(hpat.trunks.select("src", "k", "i", "w"), ["src", "k", "i"]).join(share.unionAll(ones), ["src", "k", "i"])
    return rows.select("src", "m", (F.col("i") * size + F.col("slot") + 1).alias("pos"), (F.col("w") / F.col("total") * F.col("share") / size).alias("p"))


def exact(edges: DataFrame) -> DataFrame:
    """Probability of each candidate of each reachable set, by definition: ``src, m, pos, p``."""
    reach = edges.select(F.col("dst").alias("src"), "m").where("m > 0").unionAll(edges.select("src", F.col("deg").alias("m"))).distinct()
    totals = edges.select("src", F.col("pos").alias("m"), F.col("cum_w").alias("total"))
    return reach.join(totals, ["src", "m"]).join(edges.select("src", "pos", "w"), "src").where("pos <= m").select("src", "m", "pos", (F.col("w") / F.col("total")).alias("p"))


def tv_distance(p: DataFrame, q: DataFrame) -> DataFrame:
    """Largest total-variation distance over candidate sets."""
    keys = ["src", "m", "pos"]
    both = p.join(q.withColumnRenamed("p", "q"), keys, "full")
    per = both.groupBy("src", "m").agg((F.sum(F.abs(F.coalesce("p", F.lit(0.0)) - F.coalesce("q", F.lit(0.0)))) / 2).alias("tv"))
    return per.agg(F.round(F.max("tv"), 9).alias("max_tv"))


def _shl(k) -> F.Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), k)


def tv_of_trunks(pieces: DataFrame, slots: DataFrame, edges: DataFrame, reach: DataFrame, trunk: list[str], block: int = 12) -> DataFrame:
    """Largest total-variation distance between what trunks imply and the closed distribution over ``edges(src, pos, w,
    cum_w)``, for the sets ``reach(src, m)``. ``pieces(src, m, trunk, size, share)`` cover the sets; ``slots(src, trunk,
    slot, pos, own, full, alias_slot)`` are the trunks' tables. A trunk's shares lie in rows of 2^block slots, which meet
    the pieces that take it: no row is made for a candidate of a set."""
    keys = ["src", *trunk, "block"]
    of = lambda c: F.call_function("shiftright", F.col(c), F.lit(block))
    placed = slots.hint("merge").join(edges.select("src", "pos", "w"), ["src", "pos"], "left")
    kept = placed.select("src", *trunk, of("slot").alias("block"), "slot", F.col("own").alias("x"), "full", "pos", "w")
    none = F.lit(None).cast("long")
    lent = slots.where("own < full").select("src", *trunk, of("alias_slot").alias("block"), F.col("alias_slot").alias("slot"), (F.col("full") - F.col("own")).alias("x"), "full", none.alias("pos"), none.alias("w"))
    part = kept.unionAll(lent).repartition(*keys).groupBy(*keys, "slot").agg((F.sum("x") / F.max("full")).alias("part"), F.max("pos").alias("pos"), F.coalesce(F.max("w"), F.lit(0)).alias("w"))
    rows = part.groupBy(*keys).agg(F.collect_list(F.struct("part", "pos", "w")).alias("x"))
    totals = edges.select("src", F.col("pos").alias("m"), F.col("cum_w").alias("total"))
    pieces = pieces.hint("merge").join(totals, ["src", "m"], "left").withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.call_function("shiftright", F.col("size") - 1, F.lit(block)))))
    p = lambda x: F.col("share") * x["part"] / F.col("size")
    q = lambda x: F.when((x["pos"] <= F.col("m")) & F.col("total").isNotNull(), x["w"] / F.col("total")).otherwise(0.0)
    over = lambda f: F.aggregate("x", F.lit(0.0), lambda a, x: a + f(x))
    met = pieces.hint("merge").join(rows, keys).select("src", "m", over(lambda x: F.abs(p(x) - q(x))).alias("apart"), over(q).alias("covered"))
    per = met.groupBy("src", "m").agg(F.sum("apart").alias("apart"), F.sum("covered").alias("covered"))
    per = per.join(reach.withColumn("real", F.lit(1.0)), ["src", "m"], "full")
    lost = F.greatest(F.lit(0.0), F.coalesce("real", F.lit(0.0)) - F.coalesce("covered", F.lit(0.0)))
    return per.agg(F.round(F.max((F.coalesce("apart", F.lit(0.0)) + lost) / 2), 9).alias("max_tv"))


def hpat_tv(hpat: Hpat) -> DataFrame:
    """Largest distance of the hierarchy's choice from the closed distribution over all reachable sets."""
    aux = weighted_aux(hpat).select("src", "m", "total", F.explode("pieces").alias("x")).select("src", "m", "total", "x.k", "x.i")
    pieces = aux.join(hpat.trunks.select("src", "k", "i", "w"), ["src", "k", "i"])
    pieces = pieces.select("src", "m", "k", "i", _shl(F.col("k")).alias("size"), (F.col("w") / F.col("total")).alias("share"))
    one, first = F.lit(1).cast("long"), F.lit(0).cast("long")
    ones = hpat.trunks.where("k = 0").select("src", "k", "i", first.alias("slot"), one.alias("own"), one.alias("full"), first.alias("alias_slot"))
    slots = hpat.slots.select("src", "k", "i", "slot", "own", F.col("total").alias("full"), "alias_slot").unionAll(ones)
    slots = slots.withColumn("pos", F.col("i") * _shl(F.col("k")) + F.col("slot") + 1)
    return tv_of_trunks(pieces, slots, hpat.edges, reachable(hpat.edges), ["k", "i"])


def pat_case_mix(pat: Pat, edges: DataFrame) -> DataFrame:
    """Share of the candidate weight in whole and in cut trunks, over in-edges."""
    a = edges.where("m > 0").select("edge_id", F.col("dst").alias("src"), "m")
    t = a.join(pat.trunks.select("src", "start", "len", F.col("cum_w").alias("hi")), "src").where("start <= m")
    total = edges.select("src", F.col("pos").alias("m"), F.col("cum_w").alias("total"))
    cut = t.where("start + len - 1 > m")
    cut = cut.join(pat.trunks.select("src", F.col("start").alias("s2"), F.col("cum_w").alias("c2"), F.col("len").alias("l2")), "src").where("s2 + l2 = start").select("edge_id", "c2")
    out = a.join(total, ["src", "m"]).join(cut, "edge_id", "left").join(t.where("start = 1").select("edge_id", F.col("len").alias("len1")), "edge_id")
    whole = F.when(F.col("c2").isNotNull(), F.col("c2")).when(F.col("len1") > F.col("m"), 0).otherwise(F.col("total"))
    return out.agg(F.round(F.avg(whole / F.col("total")), 9).alias("whole_share"))
