"""Alias tables: the same table by windows (``build_alias``), by one NumPy pass over sorted runs (``sweep``), and another
one with the same meaning by two stacks.

With n slots of total W, a slot is light if n * w <= W. Light slots pass their deficits along slot order and heavy ones
their surpluses, as two lines of intervals: a light slot borrows from the heavy one whose stretch its deficit begins in;
a heavy one that lends beyond its surplus borrows from the next. All is exact in integers; where n * W would pass 62
bits, the weights of that table alone lose their last bits.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

WIDTH = 62


def _bits(x: Column) -> Column:
    return F.length(F.conv(x.cast("string"), 10, 2))


def build_alias(df: DataFrame, groups: list[str]) -> DataFrame:
    """``groups, slot (from 0), w`` to ``groups, slot, own, total, alias_slot``: slot keeps own / total, the rest of it
    belongs to alias_slot. Lookups of the next larger key are running minima in descending order."""
    by = Window.partitionBy(*groups)
    run = lambda *order: by.orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    df = df.withColumn("n", F.count(F.lit(1)).over(by)).withColumn("total", F.sum("w").over(by))
    lose = F.greatest(F.lit(0), _bits(F.col("n")) + _bits(F.col("total")) - WIDTH).cast("int")
    df = df.withColumn("w", F.call_function("shiftright", F.col("w"), lose)).withColumn("total", F.sum("w").over(by))
    df = df.withColumn("s", F.col("n") * F.col("w")).withColumn("heavy", (F.col("s") > F.col("total")).cast("int"))
    lack = F.when(F.col("heavy") == 0, F.col("total") - F.col("s")).otherwise(0)
    more = F.when(F.col("heavy") == 1, F.col("s") - F.col("total")).otherwise(0)
    df = df.withColumn("lacked", F.sum(lack).over(run("slot"))).withColumn("lent", F.sum(more).over(run("slot")))
    starts = F.when(F.col("heavy") == 1, F.col("lent")).otherwise(F.col("lacked") - lack)
    ends = F.when(F.col("heavy") == 1, F.col("lent")).otherwise(F.col("lacked"))
    df = df.withColumn("k1", starts).withColumn("k2", ends)
    lender = F.min(F.when(F.col("heavy") == 1, F.col("slot"))).over(run(F.col("k1").desc(), "heavy", "slot"))
    reached = F.min(F.when(F.col("heavy") == 0, F.col("lacked"))).over(run(F.col("k2").desc(), "heavy", "slot"))
    after = F.min(F.when(F.col("heavy") == 1, F.col("slot"))).over(by.orderBy(F.col("slot").desc()).rowsBetween(Window.unboundedPreceding, -1))
    own = F.when(F.col("heavy") == 0, F.col("s")).otherwise(F.col("total") + F.col("lent") - F.coalesce(reached, F.col("lent")))
    df = df.withColumn("lender", lender).withColumn("own", own).withColumn("after", after)
    alias = F.when(F.col("heavy") == 0, F.col("lender")).when(F.col("own") < F.col("total"), F.col("after"))
    return df.select(*groups, "slot", F.col("own").cast("long").alias("own"), F.col("total").cast("long").alias("total"), F.coalesce(alias, F.col("slot")).cast("long").alias("alias_slot"))


def _bit_length(x: np.ndarray) -> np.ndarray:
    out = np.zeros(len(x), np.int64)
    for s in (32, 16, 8, 4, 2, 1):
        big = (x >> s) > 0
        out += np.where(big, s, 0)
        x = np.where(big, x >> s, x)
    return out + (x > 0)


def sweep(first: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``own, total, alias_slot`` for many tables that lie one after the other; ``first`` marks where each begins.

    Running sums go on over all tables and are read as differences, which integers that wrap around leave exact. Where
    the two lines of a table meet is told by one sort of both lines of all tables.
    """
    n = len(w)
    if not n:
        return w, w, w
    begin = np.nonzero(first)[0]
    size = np.diff(np.append(begin, n))
    g = np.repeat(np.arange(len(begin)), size)
    slot = np.arange(n) - begin[g]
    lose = np.maximum(0, _bit_length(size) + _bit_length(np.add.reduceat(w, begin)) - WIDTH)
    w = w >> lose[g]
    total = np.add.reduceat(w, begin)[g]
    s = size[g] * w
    heavy = s > total
    lack, more = np.where(heavy, 0, total - s), np.where(heavy, s - total, 0)
    within = lambda x: (c := np.cumsum(x)) - (c - x)[begin][g]
    lacked, lent = within(lack), within(more)
    hs, ls = np.nonzero(heavy)[0], np.nonzero(~heavy)[0]
    own, alias = np.where(heavy, total, s), slot.copy()
    if len(hs):
        # the first heavy slot that has lent more than what lacked before a light one
        key, kind, of = np.concatenate([lent[hs], lacked[ls] - lack[ls]]), np.repeat([0, 1], [len(hs), len(ls)]), np.concatenate([g[hs], g[ls]])
        order = np.lexsort((kind, key, of))
        passed = np.cumsum(kind[order] == 0)
        at = np.empty(len(order), np.int64)
        at[order] = passed
        nxt = at[len(hs) :]
        ok = nxt < len(hs)
        ok[ok] = g[hs[nxt[ok]]] == g[ls[ok]]
        alias[ls[ok]] = slot[hs[nxt[ok]]]
        # what the light slots had lacked when a heavy one's surplus was used up
        key = np.concatenate([lent[hs], lacked[ls]])
        order = np.lexsort((kind, key, of))
        at[order] = np.cumsum(kind[order] == 1)
        nxt = at[: len(hs)]
        ok = nxt < len(ls)
        ok[ok] = g[ls[nxt[ok]]] == g[hs[ok]]
        reached = lent[hs].copy()
        reached[ok] = lacked[ls[nxt[ok]]]
        own[hs] = total[hs] + lent[hs] - reached
        more_to_come = np.append(g[hs[1:]] == g[hs[:-1]], False)
        lends = (own[hs] < total[hs]) & more_to_come
        alias[hs[lends]] = slot[np.append(hs[1:], 0)[lends]]
    return own, total, alias


def runs(frames, keys: list[str], make):
    """Maps over frames sorted by ``keys``; a run that ends a frame waits for the next one, so ``make`` sees whole runs."""
    held: list[pd.DataFrame] = []

    def same_run(a, b):
        return all(a[k] == b[k] for k in keys)

    for frame in frames:
        if not len(frame):
            continue
        tail = np.ones(len(frame), bool)
        for k in keys:
            x = frame[k].to_numpy()
            tail &= x == x[-1]
        start = len(frame) - int(np.argmin(tail[::-1])) if not tail.all() else 0
        if held and (start > 0 or not same_run(held[-1].iloc[-1], frame.iloc[0])):
            whole = pd.concat([*held, frame.iloc[:start]]) if start else pd.concat(held)
            held = []
            yield make(whole.reset_index(drop=True))
        elif start:
            yield make(frame.iloc[:start].reset_index(drop=True))
        held.append(frame.iloc[start:])
    if held:
        yield make(pd.concat(held).reset_index(drop=True))


def build_alias_sorted(df: DataFrame, groups: list[str]) -> DataFrame:
    """The table of ``build_alias`` by one shuffle and one pass over sorted runs."""

    def made(frame: pd.DataFrame) -> pd.DataFrame:
        first = np.zeros(len(frame), bool)
        first[0] = True
        for k in groups:
            x = frame[k].to_numpy()
            first[1:] |= x[1:] != x[:-1]
        own, total, other = sweep(first, frame["w"].to_numpy())
        return frame[[*groups, "slot"]].assign(own=own, total=total, alias_slot=other)

    kinds = dict(df.dtypes)
    schema = ", ".join([*(f"{k} {kinds[k]}" for k in groups), "slot long, own long, total long, alias_slot long"])
    rows = df.select(*groups, "slot", "w").repartition(*groups).sortWithinPartitions(*groups, "slot")
    return rows.mapInPandas(lambda frames: runs(frames, groups, made), schema)


def build_alias_arrow(df: DataFrame, groups: list[str]) -> DataFrame:
    """The two-stack builder, one group a call. Tables may differ from the sweep's; what they imply does not."""

    def build(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("slot").reset_index(drop=True)
        n, total = len(frame), int(frame["w"].sum())
        s = (frame["w"].to_numpy(dtype=object) * n).tolist()
        own, alias = [total] * n, list(range(n))
        light, heavy = [i for i in range(n) if s[i] <= total], [i for i in range(n) if s[i] > total]
        while light and heavy:
            a, b = light.pop(), heavy[-1]
            own[a], alias[a] = s[a], b
            s[b] -= total - s[a]
            if s[b] <= total:
                light.append(heavy.pop())
        return frame[groups].assign(slot=np.arange(n), own=own, total=total, alias_slot=alias)

    kinds = dict(df.dtypes)
    schema = ", ".join([*(f"{g} {kinds[g]}" for g in groups), "slot long, own long, total long, alias_slot long"])
    return df.groupBy(*groups).applyInPandas(lambda frame: build(frame), schema)


def implied(slots: DataFrame, groups: list[str]) -> DataFrame:
    """Weight that the tables give each slot, times the number of slots: equals n * w if the table is right."""
    kept = slots.select(*groups, "slot", F.col("own").alias("x"))
    lent = slots.select(*groups, F.col("alias_slot").alias("slot"), (F.col("total") - F.col("own")).alias("x"))
    return kept.unionAll(lent).groupBy(*groups, "slot").agg(F.sum("x").alias("x"))
