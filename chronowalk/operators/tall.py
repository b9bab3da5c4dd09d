"""Alias tables of trunks larger than a task holds: the tables of ``alias.sweep``, to the last bit, from pieces.

What light slots lack and what heavy ones lend are two lines of intervals from 0 to the same end (see ``alias``). Totals
of pieces tell where each piece's stretch of both lines begins. So a slot's interval is known in its own piece, and it is
sent to the pieces of the other kind whose stretches it meets: most slots go to one place, and no place has more than a
piece of each kind. Where the lines meet is then told there. The driver holds a few numbers a piece and level.
"""

from __future__ import annotations

from collections import defaultdict

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .alias import WIDTH, runs

SCHEMA = "src long, k int, i long, slot long, own long, total long, alias_slot long"
MEETING = "src long, k int, i long, heavy_piece int, light_piece int, slot long, begins long, ends long, heavy boolean, home boolean"
PLACE = ["src", "k", "i", "heavy_piece", "light_piece"]


def _starts(*cols: np.ndarray) -> np.ndarray:
    new = np.ones(len(cols[0]), bool)
    new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in cols])
    return np.nonzero(new)[0]


class Trunk:
    """A trunk of level ``k``: by how much its weights are shifted, their total, and over its pieces the two lines and the
    first heavy slot (-1: none) of the pieces after each."""

    def __init__(self, k: int, i: int, lose: int, total: int, lacked: np.ndarray, lent: np.ndarray, heavy: np.ndarray):
        self.k, self.i, self.lose, self.total = k, i, lose, total
        self.lacked, self.lent = (np.append(0, np.cumsum(x)) for x in (lacked, lent))
        self.after, nxt = np.full(len(heavy), -1, np.int64), -1
        for p in range(len(heavy) - 1, -1, -1):
            self.after[p] = nxt
            nxt = heavy[p] if heavy[p] >= 0 else nxt

    def spread(self, piece: int, slot: np.ndarray, w: np.ndarray) -> pd.DataFrame:
        """Slots of one piece with their intervals, once for each place that needs them; ``home`` is where its own lookup is
        made."""
        s = (w >> self.lose) << self.k
        heavy = s > self.total
        size = np.abs(s - self.total)
        ends = np.where(heavy, self.lent[piece] + np.cumsum(np.where(heavy, size, 0)), self.lacked[piece] + np.cumsum(np.where(heavy, 0, size)))
        begins = ends - size
        last = len(self.after) - 1
        low = np.where(heavy, np.searchsorted(self.lacked[1:], begins, "left"), np.minimum(np.searchsorted(self.lent[1:], begins, "right"), last))
        high = np.where(heavy, np.searchsorted(self.lacked[:-1], ends, "left"), np.searchsorted(self.lent[:-1], ends, "left")) - 1
        high = np.where(size == 0, low, np.maximum(low, high))
        n = high - low + 1
        row = np.repeat(np.arange(len(s)), n)
        other = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n) + low[row]
        kind = heavy[row]
        home = other == np.where(heavy, high, low)[row]
        mine = np.full(len(row), piece)
        return pd.DataFrame({"k": np.int32(self.k), "i": self.i, "heavy_piece": np.where(kind, mine, other).astype(np.int32), "light_piece": np.where(kind, other, mine).astype(np.int32), "slot": slot[row], "begins": begins[row], "ends": ends[row], "heavy": kind, "home": home})

    def meet(self, heavy_piece: int, slot: np.ndarray, begins: np.ndarray, ends: np.ndarray, heavy: np.ndarray, home: np.ndarray) -> pd.DataFrame:
        """Tables of the slots at home in one place, from all that meet there, in slot order."""
        hs, ls = np.nonzero(heavy)[0], np.nonzero(~heavy)[0]
        own, alias = self.total - (ends - begins), slot.copy()
        at = np.searchsorted(ends[hs], begins[ls], "right")
        ok = at < len(hs)
        alias[ls[ok]] = slot[hs[at[ok]]]
        at = np.searchsorted(ends[ls], ends[hs], "left")
        reached, ok = ends[hs].copy(), at < len(ls)
        reached[ok] = ends[ls[at[ok]]]
        own[hs] = self.total + ends[hs] - reached
        after = np.append(slot[hs[1:]], self.after[heavy_piece])[: len(hs)]
        lends = (own[hs] < self.total) & (after >= 0)
        alias[hs[lends]] = after[lends]
        return pd.DataFrame({"k": np.int32(self.k), "i": self.i, "slot": slot[home], "own": own[home], "total": self.total, "alias_slot": alias[home]})


def _trunks(rows: DataFrame, above: int, piece: int) -> dict[tuple[int, int], Trunk]:
    """All trunks of levels beyond ``above``, by (src, k, i)."""
    spark, keys = rows.sparkSession, ["src", "k", "i"]
    per = rows.groupBy("src", "piece").agg(F.max("deg").alias("deg"), F.sum("w").alias("every")).toArrow().to_pandas()
    levels = []
    for k in range(above + 1, int(per["deg"].max()).bit_length()):
        i = per["piece"].to_numpy(np.int64) >> (k - piece)
        levels.append(per.assign(k=k, i=i)[i < per["deg"].to_numpy(np.int64) >> k])
    of = pd.concat(levels)
    every = of.groupby(keys)["every"].transform("sum")
    of = of.assign(lose=[max(0, k + 1 + int(x).bit_length() - WIDTH) for k, x in zip(of["k"], every)])
    of = of[["src", "piece", "k", "i", "lose"]].astype(np.int64)

    def met(of: pd.DataFrame) -> DataFrame:
        told = F.broadcast(spark.createDataFrame(of.to_dict("split")["data"], ", ".join(f"{c} long" for c in of.columns)))
        lost = F.call_function("shiftright", F.col("w"), F.col("lose").cast("int"))
        return rows.join(told, ["src", "piece"]).withColumn("w", lost)

    total = met(of).groupBy(*keys).agg(F.sum("w").alias("total")).toArrow().to_pandas()
    of = of.merge(total, on=keys)
    s = F.call_function("shiftleft", F.col("w"), F.col("k").cast("int"))
    apart = met(of).withColumn("x", s - F.col("total")).withColumn("slot", F.expr("pos - 1 - shiftleft(i, cast(k as int))"))
    sums = [F.sum(F.greatest(-F.col("x"), F.lit(0))).alias("lacked"), F.sum(F.greatest(F.col("x"), F.lit(0))).alias("lent"), F.coalesce(F.min(F.when(F.col("x") > 0, F.col("slot"))), F.lit(-1)).alias("heavy")]
    lines = apart.groupBy(*keys, "piece").agg(*sums).toArrow().to_pandas()
    of = of.merge(lines, on=[*keys, "piece"]).sort_values([*keys, "piece"])
    out = {}
    for (src, k, i), x in of.groupby(keys):
        out[int(src), int(k), int(i)] = Trunk(int(k), int(i), int(x["lose"].iloc[0]), int(x["total"].iloc[0]), *(x[c].to_numpy(np.int64) for c in ("lacked", "lent", "heavy")))
    return out


def tall_slots(rows: DataFrame, above: int, piece: int) -> DataFrame:
    """``rows(src, pos, w, deg)`` to the tables of all levels beyond ``above``, ``src, k, i, slot, own, total, alias_slot``, by
    pieces of 2^``piece`` positions, ``piece`` at most ``above``."""
    rows = rows.where(F.col("deg") >= 2 << above).select("src", F.expr(f"shiftright(pos - 1, {piece})").alias("piece"), "pos", "w", "deg")
    trunks = _trunks(rows, above, piece)
    levels = defaultdict(list)
    for src, k, _ in trunks:
        if k not in levels[src]:
            levels[src].append(k)
    sent = rows.sparkSession.sparkContext.broadcast((trunks, dict(levels)))

    def spread(frame: pd.DataFrame):
        src, at, pos, w = (frame[c].to_numpy(np.int64) for c in ("src", "piece", "pos", "w"))
        trunks, levels = sent.value
        begin = _starts(src, at)
        for a, b in zip(begin, np.append(begin[1:], len(src))):
            for k in levels[int(src[a])]:
                i = int(at[a]) >> (k - piece)
                trunk = trunks.get((int(src[a]), k, i))
                if trunk is not None:
                    yield trunk.spread(int(at[a]) - (i << (k - piece)), pos[a:b] - 1 - (i << k), w[a:b]).assign(src=src[a])[MEETING_COLUMNS]

    def meet(frame: pd.DataFrame):
        cols = [frame[c].to_numpy() for c in MEETING_COLUMNS]
        begin = _starts(*cols[: len(PLACE)])
        for a, b in zip(begin, np.append(begin[1:], len(frame))):
            src, k, i, heavy_piece = (int(c[a]) for c in cols[:4])
            if cols[-1][a:b].any():
                made = sent.value[0][src, k, i].meet(heavy_piece, *(c[a:b] for c in cols[len(PLACE) :]))
                yield made.assign(src=src)[SLOT_COLUMNS]

    flat = lambda keys, make: lambda frames: (part for parts in runs(frames, keys, make) for part in parts)
    pieces = rows.repartition("src", "piece").sortWithinPartitions("src", "piece", "pos")
    places = pieces.mapInPandas(flat(["src", "piece"], spread), MEETING).repartition(*PLACE).sortWithinPartitions(*PLACE, "slot")
    return places.mapInPandas(flat(PLACE, meet), SCHEMA)


MEETING_COLUMNS = [c.split()[0] for c in MEETING.split(", ")]
SLOT_COLUMNS = [c.split()[0] for c in SCHEMA.split(", ")]
