"""Append-only maintenance of the hierarchy. Positions are signed: edges of the first load are -1 (newest), -2, ...;
appended edges are 0, 1, ... in time order. Trunk i of level k covers [i * 2^k, (i + 1) * 2^k), so neither side ever
changes; one trunk [-2^k, 2^k) may bridge them. A candidate set is a suffix [lo, n), and lo never moves."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.draws import cover, pick
from ..plans.lineage import cut, swept
from .alias import build_alias_sorted
from .graph import BITS, candidate_sizes, decay
from .metrics import tv_of_trunks
from .samplers import draw


def first_load(g: DataFrame) -> DataFrame:
    w = Window.partitionBy("src").orderBy(F.col("t").desc(), "dst", "edge_id")
    return g.withColumn("pos", -F.row_number().over(w).cast("long"))


def split_late(batch: DataFrame, state: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Rows later than all their source's edges, and the others. ``state`` is ``src, n, max_t``."""
    b = batch.join(state, "src", "left").withColumn("late", F.coalesce(F.col("t") <= F.col("max_t"), F.lit(False)))
    return b.where("NOT late").drop("late", "n", "max_t"), b.where("late").drop("late", "n", "max_t")


def assign(batch: DataFrame, state: DataFrame) -> DataFrame:
    """Positions of appended edges: after the n appended before."""
    w = Window.partitionBy("src").orderBy("t", F.col("dst").desc(), F.col("edge_id").desc())
    b = batch.join(state.select("src", "n"), "src", "left")
    return b.withColumn("pos", F.coalesce("n", F.lit(0)) + F.row_number().over(w).cast("long") - 1).drop("n")


def new_trunks(appended: DataFrame, state: DataFrame) -> DataFrame:
    """Trunks that the new positions complete: ``src, k, i``. Old ones are never touched."""
    span = appended.groupBy("src").agg(F.max("pos").alias("last")).join(state.select("src", "n"), "src", "left").withColumn("n", F.coalesce("n", F.lit(0)))
    span = span.withColumn("upto", F.col("last") + 1)
    k = F.explode(F.sequence(F.lit(0), F.floor(F.log2("upto")).cast("int"))).alias("k")
    rows = span.select("src", "n", "upto", k).withColumn("size", F.call_function("shiftleft", F.lit(1).cast("long"), F.col("k")))
    return rows.where("n div size < upto div size").select("src", "k", F.explode(F.expr("sequence(n div size, upto div size - 1)")).alias("i"))


def bridges(state: DataFrame, old: DataFrame) -> DataFrame:
    """The bridging trunk of a source: level floor(log2 n), if the first load has as many edges."""
    k = F.floor(F.log2("n")).cast("int")
    b = state.where("n > 0").join(old, "src").withColumn("k", k).withColumn("size", F.call_function("shiftleft", F.lit(1).cast("long"), F.col("k")))
    return b.where("old_n >= size").select("src", "k", "size")


def _trunk_slots(rows: DataFrame, scale: int | None) -> tuple[DataFrame, DataFrame]:
    """Trunks and slots of ``rows(src, k, i, bridge, slot, t, w)``. With a ``scale``, weights decay from the newest edge
    of the trunk itself (``ref``): no later edge changes them, and the trunk's share is told from its age when drawn."""
    keys = ["src", "k", "i", "bridge"]
    if scale is not None:
        newest = rows.groupBy(*keys).agg(F.max("t").alias("ref"))
        # rows that were exploded are more than the planner thinks, here and below: neither side is to be broadcast
        rows = rows.hint("merge").join(newest, keys).withColumn("w", decay((F.col("ref") - F.col("t")) / F.lit(float(scale))))
    trunks = rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("len"), F.sum("w").alias("w"), F.max("t").alias("ref"))
    return trunks, build_alias_sorted(rows, keys)


def _shl(k) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), k)


def _shr(x, k) -> Column:
    return F.call_function("shiftright", x, k)


def _in_trunks(edges: DataFrame, most: Column, whole) -> DataFrame:
    """Every edge once for each level up to log2 of ``most`` at which ``whole(k, i)`` says that its trunk is to be made:
    arithmetic on the edge's own position, so no position is listed and joined."""
    k = F.filter(F.sequence(F.lit(0), F.floor(F.log2(most)).cast("int")), lambda k: whole(k, _shr(F.col("pos"), k)))
    rows = edges.withColumn("k", F.explode(k)).withColumn("i", _shr(F.col("pos"), F.col("k")))
    return rows.select("src", "k", "i", F.lit(False).alias("bridge"), (F.col("pos") - F.col("i") * _shl(F.col("k"))).alias("slot"), "t", "w")


def _new_members(edges: DataFrame, appended: DataFrame, state: DataFrame) -> DataFrame:
    """Edges of the trunks that the new positions complete, those of ``new_trunks``: ``src, k, i, bridge, slot, t, w``."""
    span = appended.groupBy("src").agg((F.max("pos") + 1).alias("upto")).join(state.select("src", "n"), "src", "left").withColumn("n", F.coalesce("n", F.lit(0)))
    n, upto = F.col("n"), F.col("upto")
    return _in_trunks(edges.where("pos >= 0").join(span, "src"), upto, lambda k, i: (_shr(n, k) <= i) & (i < _shr(upto, k)))


def _bridge_members(edges: DataFrame, due: DataFrame) -> DataFrame:
    """Edges of bridging trunks ``due(src, k)``, from both sides of 0."""
    size = _shl(F.col("k"))
    rows = edges.join(due.select("src", "k"), "src").where((F.col("pos") >= -size) & (F.col("pos") < size))
    return rows.select("src", "k", F.lit(0).cast("long").alias("i"), F.lit(True).alias("bridge"), (F.col("pos") + size).alias("slot"), "t", "w")


def append(edges: DataFrame, batch: DataFrame, state: DataFrame, scale: int | None = None) -> dict[str, DataFrame]:
    """``edges`` have ``src, pos, t, w`` and need to hold only the sources of the batch; ``state`` is ``src, n, max_t`` and,
    for bridging trunks, ``old_n``. Returns the new edges, trunks, slots and state; only rows to be written."""
    on_time, late = split_late(batch, state.select("src", "n", "max_t"))
    new = cut(assign(on_time, state))  # read several times below
    both = edges.select("src", "pos", "t", "w").unionByName(new.select("src", "pos", "t", "w"))
    rows = _new_members(both, new, state)
    grown = new.groupBy("src").agg(F.count(F.lit(1)).alias("more"), F.max("t").alias("new_t"))
    has_old = "old_n" in state.columns
    after = state.join(grown, "src", "full").select("src", (F.coalesce("n", F.lit(0)) + F.coalesce("more", F.lit(0))).alias("n"), F.greatest("max_t", "new_t").alias("max_t"), *([F.coalesce("old_n", F.lit(0)).alias("old_n")] if has_old else []))
    if has_old:  # a bridge is due when the appended side reaches another power of two
        before = state.select("src", F.col("n").alias("n0"))
        due = after.join(grown.select("src"), "src", "left_semi").join(before, "src", "left").withColumn("k", F.floor(F.log2("n")).cast("int"))
        size = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("k"))
        due = due.where((F.coalesce("n0", F.lit(0)) < size) & (F.col("old_n") >= size))
        rows = rows.unionByName(_bridge_members(both, due))
    weights, slots = _trunk_slots(rows, scale)
    return {"edges": new, "trunks": weights, "slots": slots, "state": after, "late": late}


def old_members(old: DataFrame) -> DataFrame:
    """Edges of all trunks of the first load; piece -1 of a level is its newest edges."""
    n = F.col("n")
    rows = old.select("src", "pos", "t", "w").join(old.groupBy("src").agg(F.count(F.lit(1)).alias("n")), "src")
    return _in_trunks(rows, n, lambda k, i: i >= -_shr(n, k))


class IncrementalHpat:
    """A hierarchy kept in files that an append only adds to. Edges are laid out in parts by source: an append reads the
    parts of its own sources and no other, and writes rows in proportion to the batch. Batches are numbered; one that
    runs again writes its own rows anew. ``scale`` is the time scale of exponential weights, or none for weights that do
    not change as edges come (``w`` of the batches, such as ranks). Without ``tables``, only edges and state are kept,
    which are all that candidate sets are read from: no trunk is made to be left unread."""

    EDGES = "edge_id long, src long, dst long, t long, w long, pos long, lo long"

    def __init__(self, spark, path: str, scale: int | None = None, parts: int = 64, tables: tuple[str, ...] = ("trunks", "slots")):
        self.spark, self.path, self.scale, self.parts, self.tables = spark, path, scale, parts, tables
        self.batches = 0

    def _part(self, src: str = "src"):
        return F.pmod(F.xxhash64(src), F.lit(self.parts)).cast("int")

    def _put(self, name: str, df: DataFrame, number: int) -> None:
        out = df.withColumn("part", self._part()).repartition("part") if name != "state" else df
        writer = out.write.mode("overwrite")
        with swept(self.spark):
            (writer.partitionBy("part") if name != "state" else writer).parquet(f"{self.path}/{name}/batch={number}")

    def _all(self, name: str) -> DataFrame:
        return self.spark.read.option("basePath", f"{self.path}/{name}").parquet(*[f"{self.path}/{name}/batch={k}" for k in range(self.batches)])

    @property
    def state(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/state/batch={self.batches - 1}")

    def load(self, g: DataFrame) -> None:
        """The first load: ``g`` with ``w``."""
        old = cut(first_load(g))
        sizes = candidate_sizes(g.select("edge_id", "src", "dst", "t")).select("edge_id", (-F.col("m")).alias("lo"))
        self._put("edges", old.join(sizes, "edge_id").select("edge_id", "src", "dst", "t", "w", "pos", "lo"), 0)
        made = dict(zip(("trunks", "slots"), _trunk_slots(old_members(old), self.scale)))
        for name in self.tables:
            self._put(name, made[name], 0)
        ends = old.groupBy("src").agg(F.lit(0).cast("long").alias("n"), F.max("t").alias("max_t"), F.count(F.lit(1)).alias("old_n"))
        self._put("state", ends, 0)
        self.batches = 1

    def append(self, batch: DataFrame) -> dict[str, int]:
        """Adds a batch whose edges are later than all before. Returns what was written."""
        state, number = self.state, self.batches
        batch = cut(batch)
        touched = [r[0] for r in batch.select(self._part()).distinct().collect()]  # at most ``parts`` numbers
        near = self._all("edges").where(F.col("part").isin(touched)).join(batch.select("src").distinct(), "src", "left_semi")
        made = append(near, batch, state, self.scale)
        # candidates of a new in-edge begin after what its vertex had, and after what came with it until its time
        new = made["edges"]
        sizes = candidate_sizes(new.select("edge_id", "src", "dst", "t")).select("edge_id", "m")
        n = made["state"].select(F.col("src").alias("dst"), F.col("n").alias("dst_n"))
        lo = new.join(sizes, "edge_id").join(n, "dst", "left").withColumn("lo", F.coalesce("dst_n", F.lit(0)) - F.col("m"))
        self._put("edges", lo.select("edge_id", "src", "dst", "t", "w", "pos", "lo"), number)
        for name in self.tables:
            self._put(name, made[name], number)
        self._put("state", made["state"], number)
        late = made["late"].count()
        self.batches += 1
        count = lambda name: self.spark.read.parquet(f"{self.path}/{name}/batch={number}").count()
        return {"edges": count("edges"), **{name: count(name) for name in self.tables}, "late": late}

    def compact(self, path: str) -> IncrementalHpat:
        """The same index under another path with all batches in one, so a read opens fewer files; the old one is left
        for whoever still reads it."""
        out = IncrementalHpat(self.spark, path, self.scale, self.parts, self.tables)
        for name in ("edges", *self.tables):
            out._put(name, self._all(name).drop("batch", "part"), 0)
        out._put("state", self.state, 0)
        out.batches = 1
        return out

    def candidates(self) -> DataFrame:
        """``edge_id, dst, lo, n, m``: the candidates behind an edge are the positions from lo on, n of them appended."""
        n = self.state.select(F.col("src").alias("dst"), "n", "max_t")
        e = self._all("edges").join(n, "dst", "left").withColumn("n", F.coalesce("n", F.lit(0)))
        return e.select("edge_id", "dst", "lo", "n", (F.col("n") - F.col("lo")).alias("m"), F.col("max_t").alias("newest"))

    def _mass(self):
        """Weight of a trunk as drawn now: its own, times its age's decay where weights decay."""
        if self.scale is None:
            return F.col("w").cast("double")
        return F.col("w") * (decay((F.col("newest") - F.col("ref")) / F.lit(float(self.scale))) / F.lit(float(1 << BITS)))

    def pieces(self, sets: DataFrame) -> DataFrame:
        """Trunks that cover candidate sets ``..., cur, lo, n, newest``, with their ``mass``."""
        rows = sets.select("*", F.posexplode(cover("lo", "n")).alias("no", "p")).select("*", "p.k", "p.i", "p.bridge").drop("p")
        trunks = self._all("trunks").select(F.col("src").alias("cur"), "k", "i", "bridge", "w", "ref")
        return rows.hint("merge").join(trunks, ["cur", "k", "i", "bridge"]).withColumn("mass", self._mass())

    def implied(self) -> DataFrame:
        """Probability that old, new and bridging trunks give each candidate of each reachable set: ``src, m, pos, p``;
        positions count from the newest."""
        sets = self.candidates().where("m > 0").select(F.col("dst").alias("cur"), "lo", "n", "m", "newest").distinct()
        rows = self.pieces(sets)
        rows = rows.withColumn("share", F.col("mass") / F.sum("mass").over(Window.partitionBy("cur", "lo")))
        s = self._all("slots").select(F.col("src").alias("cur"), "k", "i", "bridge", "slot", "own", F.col("total").alias("full"), "alias_slot")
        keys = ["cur", "k", "i", "bridge"]
        kept = s.select(*keys, "slot", F.col("own").alias("x"), "full")
        lent = s.select(*keys, F.col("alias_slot").alias("slot"), (F.col("full") - F.col("own")).alias("x"), "full")
        size = F.when(F.col("bridge"), 2).otherwise(1) * F.call_function("shiftleft", F.lit(1).cast("long"), F.col("k"))
        part = kept.unionAll(lent).groupBy(*keys, "slot").agg((F.sum("x") / F.max("full") / F.first(size)).alias("part"))
        at = F.when(F.col("bridge"), -F.call_function("shiftleft", F.lit(1).cast("long"), F.col("k"))).otherwise(F.col("i") * F.call_function("shiftleft", F.lit(1).cast("long"), F.col("k")))
        return rows.join(part, keys).select(F.col("cur").alias("src"), "m", (F.col("n") - (at + F.col("slot"))).alias("pos"), (F.col("share") * F.col("part")).alias("p"))

    def tv(self, edges: DataFrame) -> DataFrame:
        """Largest distance of what old, new and bridging trunks imply from the closed distribution over all ``edges``,
        which are prepared: ``max_tv``."""
        keys, unit = ["k", "i", "bridge"], _shl(F.col("k"))
        sets = cut(self.candidates().where("m > 0").select(F.col("dst").alias("cur"), "lo", "n", "m", "newest").distinct())
        rows = self.pieces(sets).withColumn("share", F.col("mass") / F.sum("mass").over(Window.partitionBy("cur", "lo")))
        pieces = cut(rows.select(F.col("cur").alias("src"), "m", *keys, F.when(F.col("bridge"), 2 * unit).otherwise(unit).alias("size"), "share"))
        at = F.when(F.col("bridge"), -unit).otherwise(F.col("i") * unit)
        slots = self._all("slots").select("src", *keys, "slot", "own", F.col("total").alias("full"), "alias_slot").join(self.state.select("src", "n"), "src")
        slots = slots.withColumn("pos", F.col("n") - (at + F.col("slot"))).drop("n")
        reach = edges.where("m > 0").select(F.col("dst").alias("src"), "m").distinct()
        return cut(tv_of_trunks(pieces, slots, edges, reach, keys))

    def sample(self, frontier: DataFrame) -> DataFrame:
        """One draw for each walker ``walk_id, step, trial, cur, lo, n, newest``: ``walk_id, step, edge_id, src, dst, t, lo``."""
        walkers = Window.partitionBy("walk_id", "step")
        rows = self.pieces(frontier.where("n > lo"))
        rows = rows.withColumn("upto", F.sum("mass").over(walkers.orderBy("no").rowsBetween(Window.unboundedPreceding, 0))).withColumn("r", draw("piece") * F.sum("mass").over(walkers))
        rows = rows.where("upto > r").groupBy("walk_id", "step", "trial", "cur").agg(F.min_by(F.struct("k", "i", "bridge"), "no").alias("p")).select("walk_id", "step", "trial", "cur", "p.*")
        unit = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("k"))
        rows = rows.withColumn("slot", pick(draw("slot"), F.when(F.col("bridge"), 2 * unit).otherwise(unit)) - 1)
        slots = self._all("slots").select(F.col("src").alias("cur"), "k", "i", "bridge", "slot", "own", "total", "alias_slot")
        rows = rows.join(slots, ["cur", "k", "i", "bridge", "slot"])
        chosen = F.when(draw("coin") * F.col("total") < F.col("own"), F.col("slot")).otherwise(F.col("alias_slot"))
        rows = rows.select("walk_id", "step", "cur", (F.when(F.col("bridge"), -unit).otherwise(F.col("i") * unit) + chosen).alias("pos"))
        edges = self._all("edges").select(F.col("src").alias("cur"), "pos", "edge_id", "dst", "t", "lo")
        return rows.join(edges, ["cur", "pos"]).select("walk_id", "step", "edge_id", F.col("cur").alias("src"), "dst", "t", "lo")

    def walk(self, length: int) -> DataFrame:
        """Walks from every vertex over the appended hierarchy: ``walk_id, step, src, dst, t``."""
        n = cut(self.state.select(F.col("src").alias("cur"), "n", F.col("max_t").alias("newest"), (-F.col("old_n")).alias("lo")))
        frontier = n.withColumn("walk_id", F.col("cur")).withColumn("step", F.lit(0))
        out = []
        for _ in range(length):
            hops = cut(self.sample(frontier.withColumn("trial", F.lit(0))))
            if hops.isEmpty():
                break
            out.append(hops.select("walk_id", "step", "src", "dst", "t"))
            frontier = hops.select("walk_id", (F.col("step") + 1).alias("step"), F.col("dst").alias("cur"), "lo").join(n.drop("lo"), "cur")
        return reduce(DataFrame.unionAll, out)


def append_pat(tail: DataFrame, batch: DataFrame, state: DataFrame, size: int) -> dict[str, DataFrame]:
    """Flat trunks of ``size`` edges in order of arrival. An append fills the last trunk of a source, whose edges are
    ``tail(src, pos, w)``, and adds trunks; full ones are left alone. Returns the trunks and slots to be written, which
    replace those of the same key, the new tail and state ``src, n, max_t``."""
    on_time, late = split_late(batch, state)
    new = assign(on_time, state)
    touched = tail.join(new.select("src").distinct(), "src", "left_semi")
    rows = touched.select("src", "pos", "w").unionByName(new.select("src", "pos", "w")).withColumn("trunk", F.expr(f"pos div {size}")).withColumn("slot", F.expr(f"pos % {size}"))
    trunks = rows.groupBy("src", "trunk").agg(F.count(F.lit(1)).alias("len"), F.sum("w").alias("w"))
    grown = new.groupBy("src").agg(F.count(F.lit(1)).alias("more"), F.max("t").alias("new_t"))
    after = state.join(grown, "src", "full").select("src", (F.coalesce("n", F.lit(0)) + F.coalesce("more", F.lit(0))).alias("n"), F.greatest("max_t", "new_t").alias("max_t"))
    rest = tail.unionByName(new.select("src", "pos", "w")).join(after.select("src", "n"), "src").where(f"pos div {size} = n div {size}").select("src", "pos", "w")
    return {"trunks": trunks, "slots": build_alias_sorted(rows, ["src", "trunk"]), "tail": rest, "state": after, "late": late}


def cover_of(lo: int, n: int) -> list[tuple[int, int]]:
    """Pieces (start, length) of [lo, n): dyadic on each side, the two that meet at 0 as one if they are equal."""
    out: list[tuple[int, int]] = []

    def climb(a: int, b: int):
        while a < b:
            size = a & -a if a else 1 << (b - a).bit_length()
            while size > b - a:
                size >>= 1
            out.append((a, size))
            a += size

    if lo >= 0:
        climb(lo, n)
    else:
        left, right = -lo, n
        a, parts = 0, []
        while left:
            size = 1 << (left.bit_length() - 1)
            parts.append((-(a + size), size))
            a += size
            left -= size
        if right and parts and parts[0][1] == 1 << (right.bit_length() - 1):
            size = parts[0][1]
            out.append((-size, 2 * size))
            parts = parts[1:]
            climb(size, n)
        else:
            climb(0, n)
        out += parts
    return out


def slots_written(batches: DataFrame) -> DataFrame:
    """``src, n, batch``: sources with n appended edges that get ``batch`` more. Adds how many slots the append writes and
    how many a rebuild of all would, counted from the trunks that each completes."""
    def written(before) -> DataFrame:
        state = batches.select("src", before.alias("n"), F.lit(0).cast("long").alias("max_t"))
        last = batches.select("src", (F.col("n") + F.col("batch") - 1).alias("pos"))
        return new_trunks(last, state).groupBy("src").agg(F.sum(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("k"))).alias("slots"))

    added, whole = written(F.col("n")).withColumnRenamed("slots", "appended"), written(F.lit(0).cast("long")).withColumnRenamed("slots", "rebuilt")
    return batches.join(added, "src").join(whole, "src")
