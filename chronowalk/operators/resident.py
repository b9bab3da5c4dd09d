"""Walks over a graph that fits in memory: edges and alias tables as arrays, all hops of a walker in one task.

``Arrays`` makes the same draws from the same tables as the samplers over written tables, so the walks are the same to
the last hop. It serves two physical forms: a graph below a checked size is sent to every task (``walk``); a larger one
is dealt by vertex, and a task moves the walkers of its part on for as long as they stay in it (``reentry``).
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.draws import SEED, SPAN
from ..plans.lineage import cut, keep
from .index import level_slots

#: Most bytes that a graph sent to every task may take.
LIMIT = 512 << 20
HOPS = "walk_id long, step int, src long, dst long, t long"
COLUMNS = ("edge_id", "src", "dst", "t", "w", "pos", "cum_w", "deg", "m", "total", "most")


def draws(walks, step: int, trial, salt: str) -> np.ndarray:
    """The uniforms of ``functions.draws``, for whole arrays."""
    trials = np.broadcast_to(trial, len(walks)).tolist()
    md5 = hashlib.md5
    return np.array([int.from_bytes(md5(f"{SEED}|{w}|{step}|{x}|{salt}".encode()).digest()[:6], "big") for w, x in zip(walks.tolist(), trials)], np.float64) / SPAN


def picked(u: np.ndarray, total: np.ndarray) -> np.ndarray:
    return np.floor(u * total).astype(np.int64) + 1


class Arrays:
    """Edges sorted by source and position; a place is an index into them, a vertex an index into the sources."""

    def __init__(self, frame: pd.DataFrame, sampler: str = "hpat", beta=None, trunk="sqrt"):
        frame = frame.sort_values(["src", "pos"], kind="stable")
        col = lambda name: np.ascontiguousarray(frame[name].to_numpy(np.int64))
        self.sampler, self.beta = sampler, beta
        self.src, self.dst, self.t, self.m, self.w, self.cum, self.most = map(col, ("src", "dst", "t", "m", "w", "cum_w", "most"))
        pos, deg = col("pos"), col("deg")
        self.first = np.nonzero(pos == 1)[0]
        self.vertex = self.src[self.first]
        self.deg = deg[self.first]
        at = np.searchsorted(self.vertex, self.dst)
        known = at < len(self.vertex)
        known[known] = self.vertex[at[known]] == self.dst[known]
        self.next = np.where(known, at, -1)
        if sampler == "hpat":
            self.levels = {}
            for rows, k, own, total, other in level_slots(pos, self.w, deg):
                whole = np.zeros(len(pos), np.int64), np.zeros(len(pos), np.int64), np.zeros(len(pos), np.int32)
                for column, values in zip(whole, (own, total, other)):
                    column[rows] = values
                self.levels[k] = whole
        elif sampler == "pat":
            from .alias import sweep

            size = np.maximum(1, np.floor(np.sqrt(deg)).astype(np.int64)) if trunk == "sqrt" else np.full(len(pos), int(trunk))
            self.size = size[self.first]
            self.whole = sweep((pos - 1) % size == 0, self.w)
        if beta is not None:
            self.pairs = np.unique(np.stack([self.src, self.dst], 1), axis=0)
            if not beta.directed:
                self.pairs = np.unique(np.concatenate([self.pairs, self.pairs[:, ::-1]]), axis=0)
            self.row = np.searchsorted(self.pairs[:, 0], self.vertex)
            self.row_end = np.searchsorted(self.pairs[:, 0], self.vertex, side="right")

    def _first_reaching(self, lo: np.ndarray, hi: np.ndarray, want: np.ndarray) -> np.ndarray:
        """First place in [lo, hi) whose running weight reaches ``want``."""
        lo, hi = lo.copy(), hi - 1
        while (open_ := lo < hi).any():
            mid = (lo + hi) >> 1
            low = open_ & (self.cum[mid] < want)
            lo = np.where(low, mid + 1, lo)
            hi = np.where(open_ & ~low, mid, hi)
        return lo

    def choose(self, walks, step: int, trial, v: np.ndarray, m: np.ndarray) -> np.ndarray:
        """Places of the edges drawn by walkers at vertices ``v`` with ``m`` candidates each."""
        base = self.first[v]
        r = picked(draws(walks, step, trial, "piece"), self.cum[base + m - 1])
        if self.sampler == "its":
            return self._first_reaching(base, base + m, r)
        return self._by_pieces(walks, step, trial, base, m, r) if self.sampler == "hpat" else self._by_trunks(walks, step, trial, v, base, m, r)

    def _by_pieces(self, walks, step, trial, base, m, r):
        start, k, open_ = np.zeros(len(m), np.int64), np.zeros(len(m), np.int64), np.ones(len(m), bool)
        upto = np.zeros(len(m), np.int64)
        for bit in range(int(m.max()).bit_length() - 1, -1, -1):
            has = open_ & ((m >> bit) & 1 == 1)
            end = upto + (has << bit)
            took = has & (self.cum[base + np.maximum(end, 1) - 1] >= r)
            start, k, open_, upto = np.where(took, upto, start), np.where(took, bit, k), open_ & ~took, end
        slot = picked(draws(walks, step, trial, "slot"), (1 << k)) - 1
        coin = draws(walks, step, trial, "coin")
        at = base + start + slot
        for bit, (own, total, other) in self.levels.items():
            lent = np.nonzero((k == bit) & ~(coin * total[at] < own[at]))[0]
            slot[lent] = other[at[lent]]
        return base + start + slot

    def _by_trunks(self, walks, step, trial, v, base, m, r):
        own, total, other = self.whole
        place = self._first_reaching(base, base + m, r)
        size = self.size[v]
        start = (place - base) // size * size
        length = np.minimum(size, self.deg[v] - start)
        inside = np.nonzero(start + length <= m)[0]
        slot = picked(draws(walks[inside], step, np.broadcast_to(trial, len(walks))[inside], "slot"), length[inside]) - 1
        at = base[inside] + start[inside] + slot
        lent = ~(draws(walks[inside], step, np.broadcast_to(trial, len(walks))[inside], "coin") * total[at] < own[at])
        place[inside] = base[inside] + start[inside] + np.where(lent, other[at], slot)
        return place

    def _near(self, prev: np.ndarray, cand: np.ndarray) -> np.ndarray:
        """Whether there is an edge from prev to cand."""
        v = np.searchsorted(self.vertex, prev)
        v = np.minimum(v, len(self.vertex) - 1)
        lo, hi = self.row[v].copy(), self.row_end[v].copy()
        end = hi.copy()
        while (open_ := lo < hi).any():
            mid = (lo + hi) >> 1
            low = open_ & (self.pairs[np.minimum(mid, len(self.pairs) - 1), 1] < cand)
            lo, hi = np.where(low, mid + 1, lo), np.where(open_ & ~low, mid, hi)
        at = np.minimum(lo, len(self.pairs) - 1)
        return (self.vertex[v] == prev) & (lo < end) & (self.pairs[at, 1] == cand)

    def step(self, walks, step: int, v, m, prev, known) -> np.ndarray:
        """Places of the next edges; with a history factor, of the first accepted trial."""
        if self.beta is None:
            return self.choose(walks, step, 0, v, m)
        b, out, live, trial = self.beta, np.zeros(len(walks), np.int64), np.arange(len(walks)), 0
        while len(live):
            got = self.choose(walks[live], step, trial, v[live], m[live])
            cand, before = self.dst[got], prev[live]
            factor = np.where(~known[live], b.most, np.where(before == cand, 1 / b.p, np.where(self._near(before, cand), 1.0, 1 / b.q)))
            won = draws(walks[live], step, trial, "beta") * b.most <= factor
            out[live[won]] = got[won]
            live, trial = live[~won], trial + 1
        return out

    def walk(self, frame: pd.DataFrame, length: int, stay=None):
        """Hops of walkers ``walk_id, step, cur, m, prev`` until they end or, with ``stay``, leave for another part.
        Yields hops with ``m`` behind each; ``leaves`` marks a last hop that goes on elsewhere."""
        walks, steps, m = (frame[c].to_numpy(np.int64) for c in ("walk_id", "step", "m"))
        prev = frame["prev"].fillna(0).to_numpy(np.int64)
        known = frame["prev"].notna().to_numpy()
        v = np.searchsorted(self.vertex, frame["cur"].to_numpy(np.int64))
        for now in range(int(steps.min(initial=length)), length):
            here = steps == now
            go = np.nonzero(here & (m > 0))[0]
            if not len(go):
                if not (steps > now).any():
                    break
                continue
            at = self.step(walks[go], now, v[go], m[go], prev[go], known[go])
            leaves = np.zeros(len(go), bool) if stay is None else (self.m[at] > 0) & ~stay(self.dst[at])
            yield pd.DataFrame({"walk_id": walks[go], "step": np.int32(now), "src": self.src[at], "dst": self.dst[at], "t": self.t[at], "m": self.m[at], "leaves": leaves})
            prev[go], known[go], m[go], v[go] = self.src[at], True, np.where(leaves, 0, self.m[at]), np.maximum(self.next[at], 0)
            steps[go] = now + 1


def need(edges: DataFrame, sampler: str) -> int:
    """Bytes that the arrays of a graph take."""
    n, slots = edges.where("pos = 1").agg(F.sum("deg"), F.sum(F.col("deg") * F.floor(F.log2("deg")))).first()
    return 80 * (n or 0) + (20 * (slots or 0) if sampler == "hpat" else 24 * (n or 0))


def walk(edges: DataFrame, starts: DataFrame, length: int, sampler: str, beta=None) -> DataFrame:
    """All hops of all walkers in one job; ``edges`` must be below LIMIT (``need``), which is checked here too."""
    if need(edges, sampler) > LIMIT:
        raise ValueError("the graph is too large to be sent to every task")
    spark = edges.sparkSession
    graph = spark.sparkContext.broadcast(Arrays(edges.select(*COLUMNS).toArrow().to_pandas(), sampler, beta))

    def run(frames):
        for frame in frames:
            for hops in graph.value.walk(frame, length):
                yield hops[["walk_id", "step", "src", "dst", "t"]]

    begin = starts.select("walk_id", "step", "cur", "m", "prev").repartition(spark.sparkContext.defaultParallelism, "walk_id")
    return begin.mapInPandas(run, HOPS)


def reentry(edges: DataFrame, starts: DataFrame, length: int, parts: int = 16, most_edges: int = 4_000_000) -> DataFrame:
    """Walks by inverse transform over a graph dealt by vertex into ``parts``. A round loads every part once and moves
    its walkers on until they end or leave it; those that leave are dealt anew. Needs parts, and so vertices, of up to
    ``most_edges`` edges, checked first."""
    parts = max(parts, -(-edges.count() // (most_edges // 2)))
    part = lambda c: F.pmod(F.xxhash64(c), F.lit(parts))
    load = keep(edges.select(part("src").alias("part"), *COLUMNS), ["part"])
    if (load.groupBy("part").count().agg(F.max("count")).first()[0] or 0) > most_edges:
        raise ValueError("a part is too large for a task; use the samplers over written tables")
    home = keep(edges.select("dst").distinct().select("dst", part("dst").alias("home")), ["dst"])
    load = keep(load.join(home, "dst", "left"), ["part"])

    def moved(key, walkers: pd.DataFrame, rows: pd.DataFrame) -> pd.DataFrame:
        empty = pd.DataFrame({"walk_id": [], "step": [], "src": [], "dst": [], "t": [], "m": [], "leaves": []})
        if not len(walkers) or not len(rows):
            return empty
        stays = np.unique(rows.loc[rows["home"] == key[0], "dst"].to_numpy(np.int64))
        found = list(Arrays(rows, "its").walk(walkers, length, lambda dst: np.isin(dst, stays)))
        return pd.concat(found) if found else empty

    schema = f"{HOPS}, m long, leaves boolean"
    frontier = starts.select("walk_id", "step", "cur", "m", "prev")
    out = None
    while True:
        dealt = frontier.withColumn("part", part("cur"))
        hops = cut(dealt.groupBy("part").cogroup(load.groupBy("part")).applyInPandas(lambda k, a, b: moved(k, a, b), schema))
        rows = hops.select("walk_id", "step", "src", "dst", "t")
        out = rows if out is None else out.unionAll(rows)
        frontier = hops.where("leaves").select("walk_id", (F.col("step") + 1).alias("step"), F.col("dst").alias("cur"), "m", F.col("src").alias("prev")).where(F.col("step") < length)
        if frontier.isEmpty():
            return out

