"""Whole vertices in a task: what hangs on one vertex alone is made by arrays from one shuffle of its edges and of those
who arrive there, with nothing written in between, and vertices are taken part by part, so that the disk holds one
part's shuffle at a time. For graphs none of whose vertices has LOCAL edges, in and out together, which is checked
(``fits``); the others take the samplers and indexes over written tables. The results are the same to the last bit."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.draws import MAX_LEVEL
from ..plans.lineage import cut, remove
from .alias import runs, sweep
from .graph import BITS, LN2, LOG2E, TERMS, Weight
from .resident import Arrays, draws, picked

#: A vertex of fewer edges, in and out, is whole in a task; its trunks are all below the largest level.
LOCAL = 1 << MAX_LEVEL
#: A part takes about so many edges; parts are done one after the other.
PART = 16_000_000
#: Arrives before all edges: any edge of the vertex is a candidate.
EVER = -(1 << 62)
#: Stands for a vertex that is not known.
NOBODY = -(1 << 62)
SAMPLERS = ("hpat", "hpat_noaux", "rejection")
#: Pairs of who arrives and a candidate are made about so many at once; a vertex of more than WIDE pairs is not for one task.
CHUNK, WIDE = 1 << 20, 1 << 28
#: A sieve has at most so many words of 64 bits.
WORDS = 1 << 22
#: In place of ``leaves``: a row that tells of a vertex that there is an edge from ``other`` to ``id``.
LINK = 2


def store(g: DataFrame) -> DataFrame:
    """The edges, written once, to be read part by part."""
    return cut(g.select("edge_id", "src", "dst", "t"), compression="zstd")


def discard(edges: DataFrame) -> None:
    for path in {f.rsplit("/", 1)[0] for f in edges.inputFiles()}:
        remove(path)


def fits(edges: DataFrame, weight: Weight) -> bool:
    """Whether no vertex is too large, and a weight hangs on the vertex alone and is largest at its newest edge."""
    if weight.kind not in ("uniform", "exponential") or not weight.separable:
        return False
    ends = edges.select(F.explode(F.array("src", "dst")).alias("v")).groupBy("v").count()
    return (ends.agg(F.max("count")).first()[0] or 0) < LOCAL


def narrow(edges: DataFrame) -> bool:
    """Whether one task can make the pairs of any vertex."""
    end = lambda v, out: F.struct(F.col(v).alias("v"), F.lit(out).cast("long").alias("out"))
    ends = edges.select(F.explode(F.array(end("src", 1), end("dst", 0))).alias("x")).groupBy("x.v").agg(F.sum("x.out").alias("outs"), F.count(F.lit(1)).alias("n"))
    return (ends.agg(F.max(F.col("outs") * (F.col("n") - F.col("outs")))).first()[0] or 0) <= WIDE


def weights(weight: Weight, t: np.ndarray, newest: np.ndarray) -> np.ndarray:
    """``Weight.on`` for arrays, by the same operations in the same order."""
    if weight.kind == "uniform":
        return np.ones(len(t), np.int64)
    x = (newest - t) / float(weight.scale)
    n = np.floor(x * LOG2E).astype(np.int64)
    r = x - n * LN2
    y = 1.0
    for k in range(TERMS, 0, -1):
        y = 1.0 - (r / float(k)) * y
    return np.floor(y * float(1 << BITS)).astype(np.int64) >> np.minimum(n, 62)


class Vertices:
    """Out-edges of whole vertices, newest first, as ``src, t, dst, edge, pos, deg, w, cum``; and those who arrive and
    have candidates, as ``walks``, ``came`` (from where), ``m`` and the place of their first candidate, ``base``."""

    def __init__(self, frame: pd.DataFrame, weight: Weight):
        v, t, other, ids = (frame[c].to_numpy(np.int64) for c in ("v", "t", "other", "id"))
        out = frame["leaves"].to_numpy(bool)
        order = np.lexsort((ids, other, out, -t, v))  # who arrives goes before the edges of that time
        v, t, other, ids, out = (x[order] for x in (v, t, other, ids, out))
        before = np.cumsum(out) - out
        begins = np.concatenate([[True], v[1:] != v[:-1]])
        base = before[begins][np.cumsum(begins) - 1]
        m = before - base
        live = ~out & (m > 0)
        self.walks, self.came, self.m, self.base = ids[live], other[live], m[live], base[live]
        self.src, self.t, self.dst, self.edge, first = v[out], t[out], other[out], ids[out], base[out]
        self.pos = np.arange(len(self.src)) - first + 1
        self.deg = np.bincount(first, minlength=len(first))[first] if len(first) else first
        self.first = first
        self.w = weights(weight, self.t, self.t[first])
        all_w = np.cumsum(self.w)
        self.cum = all_w - (all_w - self.w)[first]

    def reachable(self) -> tuple[np.ndarray, np.ndarray]:
        """Places of the first edges, and sizes, of the candidate sets that a walker can meet, each once."""
        heads = np.nonzero(self.pos == 1)[0]
        both = np.unique(np.stack([np.concatenate([self.base, heads]), np.concatenate([self.m, self.deg[heads]])], 1), axis=0)
        return both[:, 0], both[:, 1]

    def pairs(self):
        """Every pair of who arrives and a candidate, some at a time: who, the candidate's place, and where in these arrays
        each who begins."""
        upto, at = np.cumsum(self.m), 0
        while at < len(self.m):
            end = max(at + 1, int(np.searchsorted(upto, upto[at] - self.m[at] + CHUNK, "right")))
            m = self.m[at:end]
            first = np.cumsum(m) - m
            yield np.repeat(np.arange(at, end), m), np.arange(int(m.sum())) + np.repeat(self.base[at:end] - first, m), first
            at = end

    def arrays(self, sampler: str) -> Arrays:
        none = np.zeros(len(self.src), np.int64)
        return Arrays(pd.DataFrame({"src": self.src, "dst": self.dst, "t": self.t, "m": none, "w": self.w, "cum_w": self.cum, "most": none, "pos": self.pos, "deg": self.deg}), sampler)

    def choose(self, sampler: str, step: int = 0, of=slice(None)) -> np.ndarray:
        """Places of the edges that who arrives draws."""
        made = self.arrays(sampler)
        base = self.base[of]
        return made.choose(self.walks[of], step, 0, np.searchsorted(made.vertex, self.src[base]), self.m[of])

    def accepted(self, most: int = 512) -> np.ndarray:
        """The same by rejection; who is not accepted in ``most`` trials draws by inverse transform."""
        place, live = np.zeros(len(self.walks), np.int64), np.arange(len(self.walks))
        for n in range(most):
            if not len(live):
                return place
            at = self.base[live] + picked(draws(self.walks[live], 0, 0, f"slot:{n}"), self.m[live]) - 1
            won = draws(self.walks[live], 0, 0, f"coin:{n}") * self.w[self.base[live]] < self.w[at]
            place[live[won]] = at[won]
            live = live[~won]
        if len(live):
            place[live] = self.choose("its", of=live)
        return place


def by_vertex(edges: DataFrame, walkers: DataFrame, weight: Weight, make, schema: str) -> DataFrame:
    """``make(Vertices)`` for all vertices, as one table. ``walkers`` are ``v, t, id``: where, when and who arrives."""
    outs = edges.select(F.col("src").alias("v"), "t", F.col("dst").alias("other"), F.col("edge_id").alias("id"), F.lit(True).alias("leaves"))
    both = outs.unionAll(walkers.select("v", "t", F.lit(0).cast("long"), "id", F.lit(False)))
    parts, made = max(1, -(-edges.count() // PART)), []

    def run(frames):
        for frame in runs(frames, ["v"], lambda whole: whole):
            yield make(Vertices(frame, weight))

    for p in range(parts):
        rows = both.where(F.pmod(F.xxhash64("v"), F.lit(parts)) == p) if parts > 1 else both
        made.append(cut(rows.repartition("v").sortWithinPartitions("v").mapInPandas(run, schema), compression="zstd"))
    return reduce(DataFrame.unionAll, made)


def arrivals(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("v"), "t", F.col("edge_id").alias("id"))


def sample(edges: DataFrame, weight: Weight, sampler: str) -> DataFrame:
    """One draw for every in-edge with candidates: ``edge_id, chosen_edge_id``. The hierarchy's tables are made for the
    vertices of a batch and drawn from there; running weights of pieces are read from them, with no index of pieces."""

    def make(vertices: Vertices) -> pd.DataFrame:
        some = len(vertices.walks) > 0
        place = (vertices.accepted() if sampler == "rejection" else vertices.choose("hpat")) if some else vertices.base
        return pd.DataFrame({"edge_id": vertices.walks, "chosen_edge_id": vertices.edge[place]})

    return by_vertex(edges, arrivals(edges), weight, make, "edge_id long, chosen_edge_id long")


def weighted_sets(edges: DataFrame, weight: Weight) -> DataFrame:
    """``src, m, total, pieces`` of every reachable candidate set: the sum of its trunks, and how many they are."""

    def make(vs: Vertices) -> pd.DataFrame:
        base, m = vs.reachable()
        upto, total, pieces = base.copy(), np.zeros(len(m), np.int64), np.zeros(len(m), np.int64)
        for k in range(int(m.max(initial=0)).bit_length() - 1, -1, -1):
            rows = np.nonzero((vs.pos - 1) >> k < vs.deg >> k)[0]
            begin = np.nonzero((vs.pos[rows] - 1) & ((1 << k) - 1) == 0)[0]
            trunk = np.zeros(len(vs.w), np.int64)
            trunk[rows[begin]] = np.add.reduceat(vs.w[rows], begin)
            has = (m >> k) & 1 == 1
            total[has] += trunk[upto[has]]
            pieces += has
            upto += has << k
        return pd.DataFrame({"src": vs.src[base], "m": m, "total": total, "pieces": pieces})

    return by_vertex(edges, arrivals(edges), weight, make, "src long, m long, total long, pieces long")


def low_degree_sets(edges: DataFrame, weight: Weight, most: int = 8) -> DataFrame:
    """An alias table of every reachable candidate set of vertices of up to ``most`` edges: ``src, m, slot, own, total,
    alias_slot``."""

    def make(vs: Vertices) -> pd.DataFrame:
        base, m = vs.reachable()
        few = vs.deg[base] <= most if len(base) else np.zeros(0, bool)
        base, m = base[few], m[few]
        slot = np.arange(int(m.sum())) - np.repeat(np.cumsum(m) - m, m)
        own, total, other = sweep(slot == 0, vs.w[np.repeat(base, m) + slot])
        return pd.DataFrame({"src": np.repeat(vs.src[base], m), "m": np.repeat(m, m), "slot": slot, "own": own, "total": total, "alias_slot": other})

    return by_vertex(edges, arrivals(edges), weight, make, "src long, m long, slot long, own long, total long, alias_slot long")


def metapath(edges: DataFrame, kinds: DataFrame, pattern: list[str], weight: Weight, length: int) -> DataFrame | None:
    """Walks of ``walker.MetapathEngine`` by inverse transform, ``walk_id, step, src, dst, t``: at each hop the walkers meet
    the edges of its kind at their vertices. None if more than LOCAL walkers meet at one."""
    parts, kinds = max(1, -(-edges.count() // PART)), cut(kinds.select(F.col("v").alias("dst"), "kind"))
    part = F.pmod(F.xxhash64("dst"), F.lit(parts))
    typed = [cut(edges.where(part == p).join(kinds.where(part == p), "dst"), compression="zstd") for p in range(parts)]
    typed, done = reduce(DataFrame.unionByName, typed), []
    discard(edges)
    walkers = typed.where(F.col("kind") == pattern[0]).select(F.col("src").alias("v"), F.lit(EVER).alias("t"), F.col("src").alias("id")).distinct()
    for n in range(length):

        def make(vs: Vertices, n=n) -> pd.DataFrame:
            place = vs.choose("its", n) if len(vs.walks) else vs.base
            return pd.DataFrame({"walk_id": vs.walks, "step": np.int32(n), "src": vs.src[place], "dst": vs.dst[place], "t": vs.t[place]})

        done.append(by_vertex(typed.where(F.col("kind") == pattern[n % len(pattern)]), walkers, weight, make, "walk_id long, step int, src long, dst long, t long"))
        walkers = done[-1].select(F.col("dst").alias("v"), "t", F.col("walk_id").alias("id"))
        if n + 1 < length and (walkers.groupBy("v").count().agg(F.max("count")).first()[0] or 0) >= LOCAL:
            return None
    discard(typed)
    return reduce(DataFrame.unionAll, done)


def spots(prev: np.ndarray, cand: np.ndarray, words: int) -> tuple[np.ndarray, np.ndarray]:
    """The word of a sieve that a pair of vertices falls into, and its bits there."""
    x = prev.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    x = ((x ^ (x >> np.uint64(32))) + cand.astype(np.uint64)) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(32)
    bits = np.zeros(len(x), np.uint64)
    for k in (40, 46, 52, 58):
        bits |= np.uint64(1) << ((x >> np.uint64(k)) & np.uint64(63))
    return (x & np.uint64(words - 1)).astype(np.int64), bits


def sieve(near: DataFrame, n: int) -> np.ndarray:
    """Bits of about ``n`` pairs ``prev, cand``. A pair whose bits are not all set is none of them; of the others a few in a
    hundred are not either, and more where the sieve would have to be larger than it may be."""
    words = min(WORDS, 1 << (n // 6).bit_length())

    def place(frames):
        for frame in frames:
            word, bits = spots(frame["prev"].to_numpy(np.int64), frame["cand"].to_numpy(np.int64), words)
            yield pd.DataFrame({"word": word, "bits": bits.view(np.int64)})

    made = cut(near.mapInPandas(place, "word long, bits long").groupBy("word").agg(F.expr("bit_or(bits)").alias("bits")))
    out, found = np.zeros(words, np.int64), made.toArrow()
    out[found["word"].to_numpy()] = found["bits"].to_numpy()
    discard(made)
    return out.view(np.uint64)


def meetings(edges: DataFrame) -> DataFrame:
    """``v, t, other, id, leaves``: edges at their sources, and at their ends who arrives by them, and from where."""
    known = edges.where("edge_id IS NOT NULL AND dst IS NOT NULL AND t IS NOT NULL")
    outs = known.where("src IS NOT NULL").select(F.col("src").alias("v"), "t", F.col("dst").alias("other"), F.col("edge_id").alias("id"), F.lit(1).cast("byte").alias("leaves"))
    return outs.unionAll(known.select(F.col("dst").alias("v"), "t", F.coalesce("src", F.lit(NOBODY)), "edge_id", F.lit(0).cast("byte")))


def links(edges: DataFrame, weight: Weight, beta) -> DataFrame:
    """``v, prev, cand``: who came to v from prev may go on to cand, and prev has an edge to cand itself. Pairs that a
    sieve of all edges lets through are few, and only they are moved to be compared with the edges."""
    near = beta.neighbours(edges.where("src IS NOT NULL AND dst IS NOT NULL"))
    n = edges.count()
    sent = edges.sparkSession.sparkContext.broadcast(sieve(near, n))
    parts, made = max(1, -(-n // PART)), []

    def run(frames):
        bits = sent.value
        for frame in runs(frames, ["v"], lambda whole: whole):
            vs = Vertices(frame, weight)
            for who, place, _ in vs.pairs():
                prev, cand = vs.came[who], vs.dst[place]
                word, asked = spots(prev, cand, len(bits))
                maybe = ((bits[word] & asked) == asked) & (prev != cand)
                yield pd.DataFrame({"v": vs.src[place[maybe]], "prev": prev[maybe], "cand": cand[maybe]}).drop_duplicates()

    for p in range(parts):
        rows = meetings(edges).where(F.pmod(F.xxhash64("v"), F.lit(parts)) == p) if parts > 1 else meetings(edges)
        maybe = cut(rows.repartition("v").sortWithinPartitions("v").mapInPandas(run, "v long, prev long, cand long"), compression="zstd")
        made.append(cut(maybe.join(near, ["prev", "cand"], "left_semi").select("v", "prev", "cand").distinct(), compression="zstd"))
        discard(maybe)
    sent.unpersist()
    return reduce(DataFrame.unionAll, made)


def chances(vs: Vertices, told: pd.DataFrame, beta):
    """Probability of every candidate of who arrives, weight times the factor of the hop before: ``arrival_id, edge_id, p``.
    ``told`` are the links at these vertices. Sums are of integers, so they are exact in any order."""
    heads = vs.src[vs.pos == 1]
    prev = pd.factorize(np.concatenate([vs.came, told["other"].to_numpy(np.int64)]))[0].astype(np.int64)
    cand = pd.factorize(np.concatenate([vs.dst, told["id"].to_numpy(np.int64)]))[0].astype(np.int64)
    key = lambda v, prev_, cand_: (np.searchsorted(heads, v) * (len(prev) + 1) + prev_) * (len(cand) + 1) + cand_
    known = np.sort(key(told["v"].to_numpy(np.int64), prev[len(vs.came) :], cand[len(vs.dst) :]))
    mine = key(vs.src[vs.base], prev[: len(vs.came)], 0)
    for who, place, first in vs.pairs():
        w, back = vs.w[place], vs.came[who] == vs.dst[place]
        near = np.zeros(len(who), bool)
        if len(known):
            asked = mine[who] + cand[place]
            near = (known[np.minimum(np.searchsorted(known, asked), len(known) - 1)] == asked) & ~back
        some = who[first]
        backs, nears = (np.add.reduceat(np.where(x, w, 0), first) for x in (back, near))
        total = (vs.cum[vs.base[some] + vs.m[some] - 1] - backs - nears) * (1 / beta.q) + nears + backs * (1 / beta.p)
        factor = np.where(back, 1 / beta.p, np.where(near, 1.0, 1 / beta.q))
        yield pd.DataFrame({"arrival_id": vs.walks[who], "edge_id": vs.edge[place], "p": w * factor / np.repeat(total, vs.m[some])})


def node2vec(edges: DataFrame, weight: Weight, beta) -> DataFrame:
    """``chances`` of all vertices. The pairs are made where they are returned, and neither moved nor written."""
    seen = links(edges, weight, beta).select("v", F.lit(0).cast("long"), "prev", "cand", F.lit(LINK).cast("byte"))

    def run(frames):
        for frame in runs(frames, ["v"], lambda whole: whole):
            told = frame["leaves"].to_numpy() == LINK
            yield from chances(Vertices(frame[~told], weight), frame[told], beta)

    return meetings(edges).unionAll(seen).repartition("v").sortWithinPartitions("v").mapInPandas(run, "arrival_id long, edge_id long, p double")
