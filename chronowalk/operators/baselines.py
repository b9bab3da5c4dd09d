"""The unindexed walker of an embedding model: plain Python, one vertex's edges scanned at each hop. The graph is cut
into walkers' shards, each of which gets the whole edge list, so this is for graphs one task can hold."""

from __future__ import annotations

import bisect
import hashlib

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.draws import SEED, SPAN

MOST_EDGES = 2_000_000


def embedding_walker(edges: DataFrame, length: int, seed: int = SEED) -> DataFrame:
    """Same rows as the engine with inverse transform."""
    if edges.limit(MOST_EDGES + 1).count() > MOST_EDGES:
        raise ValueError("the unindexed walker needs the graph in one task; use an indexed sampler")

    def walk(frame: pd.DataFrame) -> pd.DataFrame:
        by = {v: x.sort_values("pos") for v, x in frame.groupby("src")}
        rows = []
        for v in by:
            cur, m = v, int(by[v]["deg"].iloc[0])
            for step in range(length):
                if not m:
                    break
                e = by[cur].iloc[:m]
                cum = e["w"].cumsum().tolist()
                u = int(hashlib.md5(f"{seed}|{v}|{step}|0|piece".encode()).hexdigest()[:12], 16) / SPAN
                hop = e.iloc[bisect.bisect_left(cum, int(u * cum[-1]) + 1)]
                rows.append((v, step, cur, int(hop["dst"]), int(hop["t"])))
                cur, m = int(hop["dst"]), int(hop["m"])
        return pd.DataFrame(rows, columns=["walk_id", "step", "src", "dst", "t"])

    one = edges.select("src", "dst", "t", "w", "pos", "deg", "m").withColumn("all", F.lit(0))
    return one.groupBy("all").applyInPandas(lambda frame: walk(frame), "walk_id long, step int, src long, dst long, t long")
