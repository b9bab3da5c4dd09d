"""Best-fit packing by a grouping genetic algorithm, on islands with elite migration.

Documents become token ids and an end mark; only longer ones are cut, the first piece taking the remainder. Pieces are
dealt in order of length over blocks of a bounded size, so that every block has the length mix of the corpus. Each
block is packed by several islands. An island holds a few packings; a child takes well-filled bins of one parent, keeps
the bins of the other that share no piece with them, and best-fits what was displaced. After each epoch a join hands
every island's best packing to its neighbour. Nulls and empty texts are an end mark alone; repeated rows are packed
each; null ids are kept; an empty table gives an empty result. Texts are cut, never shortened. Other columns are read
only if named in ``keep``.
"""

from __future__ import annotations

import base64
import random
import re
import zlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, once

CAPACITY = 1024
END_ID = 2
TOKENIZER = "byte_bpe_50k"
BLOCK_PIECES = 8192
ISLANDS, EPOCHS, GENERATIONS, POPULATION = 2, 2, 3, 4

#: Text for which both libraries split alike whatever their Unicode version; any other goes to the reference library.
COMMON_TEXT = re.compile(r"[\t\n\r\x20-\x7e\xa1-ɏ‐-…€]*")


def encoder(name: str):
    """Token ids of a text under a public vocabulary file, as the reference library gives them by default: the fast
    library where both agree, else the reference. A text that holds the string of an added token goes to the reference,
    which gives that token's one id."""
    import json

    from chronowalk import _tokenizer_assets
    import tiktoken
    from tokenizers import Tokenizer

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(_tokenizer_assets.path(f"{name}.tiktoken"), "rb"))}
    fast = tiktoken.Encoding(name, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    with open(_tokenizer_assets.path(f"{name}.json"), encoding="utf-8") as f:
        added = [t["content"] for t in json.load(f)["added_tokens"]]
    slow = []

    def encode(text: str) -> list[int]:
        if COMMON_TEXT.fullmatch(text) and not any(t in text for t in added):
            return fast.encode_ordinary(text)
        if not slow:
            slow.append(Tokenizer.from_file(_tokenizer_assets.path(f"{name}.json")))
        return slow[0].encode(text, add_special_tokens=False).ids

    return encode


def cut(n: int, capacity: int = CAPACITY) -> list[tuple[int, int]]:
    """Start and length of the pieces of n ids."""
    first = (n - 1) % capacity + 1
    return [(0, first), *((s, capacity) for s in range(first, n, capacity))]


def pieces(docs: DataFrame, with_ids: bool = True, capacity: int = CAPACITY, tokenizer: str = TOKENIZER) -> DataFrame:
    """``doc_id, piece, start, length, ids_crc32`` and, if asked for, ``ids`` (little-endian unsigned 32 bits)."""
    from pyspark.sql.types import _parse_datatype_string

    schema = _parse_datatype_string("array<struct<piece:int,start:long,length:long,ids_crc32:long,ids:binary>>")

    def tokens(texts: pd.Series) -> pd.Series:
        encode, out = once(tokenizer, lambda: encoder(tokenizer)), []
        for text in texts:
            ids = np.array([*encode(text or ""), END_ID], dtype="<u4")
            rows = []
            for k, (s, n) in enumerate(cut(len(ids), capacity)):
                raw = ids[s : s + n].tobytes()
                rows.append({"piece": k, "start": s, "length": n, "ids_crc32": zlib.crc32(raw), "ids": raw if with_ids else None})
            out.append(rows)
        return pd.Series(out)

    split = docs.select("doc_id", F.explode(F.pandas_udf(tokens, schema)(F.col("text"))).alias("p"))
    return split.select("doc_id", "p.piece", "p.start", "p.length", "p.ids_crc32", *(["p.ids"] if with_ids else []))


def best_fit(bins: list[list[int]], room: list[int], items, lengths, capacity: int = CAPACITY) -> None:
    """Puts each item where it leaves the least room, opening bins as needed. Open bins stand in lists by room; a bit
    set of the rooms in use finds the tightest."""
    by_room: dict[int, list[int]] = {}
    mask = 0
    for b, r in enumerate(room):
        if r:
            by_room.setdefault(r, []).append(b)
            mask |= 1 << r
    for i in items:
        n = lengths[i]
        fits = mask >> n
        if fits:
            r = n + (fits & -fits).bit_length() - 1
            b = by_room[r].pop()
            if not by_room[r]:
                mask &= ~(1 << r)
            bins[b].append(i)
        else:
            b, r = len(bins), capacity
            bins.append([i])
            room.append(0)
        room[b] = r = r - n
        if r:
            by_room.setdefault(r, []).append(b)
            mask |= 1 << r


def pack(order, lengths, capacity: int = CAPACITY) -> list[list[int]]:
    bins: list[list[int]] = []
    best_fit(bins, [], order, lengths, capacity)
    return bins


def fitness(bins, lengths, capacity: int = CAPACITY) -> tuple[int, float]:
    """Fewer bins first, then fuller ones."""
    return -len(bins), sum((sum(lengths[i] for i in b) / capacity) ** 2 for b in bins) / max(1, len(bins))


def cross(base, donor, lengths, rng: random.Random, capacity: int = CAPACITY) -> list[list[int]]:
    """The donor's well-filled bins go in whole; bins of the base that share a piece are broken up, and their other
    pieces best-fitted, longest first, together with those of the base's emptiest bins."""
    full = [b for b in donor if sum(lengths[i] for i in b) >= capacity - 2]
    chosen = [b for b in full if rng.random() < 0.5]
    used = bytearray(len(lengths))
    for b in chosen:
        for i in b:
            used[i] = 1
    kept, displaced = [], []
    for b in base:
        if any(used[i] for i in b) or rng.random() < 0.02 + (sum(lengths[i] for i in b) < 0.97 * capacity):
            displaced += [i for i in b if not used[i]]
        else:
            kept.append(list(b))
    child = [list(b) for b in chosen] + kept
    displaced.sort(key=lambda i: (-lengths[i], i))
    best_fit(child, [capacity - sum(lengths[i] for i in b) for b in child], displaced, lengths, capacity)
    return child


def evolve(lengths: list[int], population: list[list[list[int]]], rng: random.Random, capacity: int = CAPACITY, generations: int = GENERATIONS):
    """Steady state: each child replaces the worst packing if it is better. Stops at the lower bound."""
    least = -(-sum(lengths) // capacity)
    while len(population) < POPULATION:
        spread = 0.0 if not population else 0.1 * capacity
        order = sorted(range(len(lengths)), key=lambda i: (-lengths[i] + rng.random() * spread, i))
        population.append(pack(order, lengths, capacity))
        if len(population[-1]) == least:
            break
    population.sort(key=lambda p: fitness(p, lengths, capacity), reverse=True)
    for _ in range(generations * POPULATION):
        if len(population[0]) == least or len(population) < 2:
            break
        a, b = rng.sample(range(len(population)), 2)
        child = cross(population[a], population[b], lengths, rng, capacity)
        if fitness(child, lengths, capacity) > fitness(population[-1], lengths, capacity):
            population[-1] = child
            population.sort(key=lambda p: fitness(p, lengths, capacity), reverse=True)
    return population


def _encode(bins, n: int) -> bytes:
    out = np.zeros(n, dtype="<i4")
    for k, b in enumerate(bins):
        out[b] = k
    return out.tobytes()


def _decode(raw: bytes) -> list[list[int]]:
    where = np.frombuffer(raw, dtype="<i4")
    order = np.argsort(where, kind="stable")
    return [b.tolist() for b in np.split(order, np.nonzero(np.diff(where[order]))[0] + 1)] if len(where) else []


def islands(scratch: Scratch, blocks: DataFrame, capacity: int = CAPACITY, seed: int = 23) -> DataFrame:
    """``blocks(block, lengths)`` to ``(block, bins)``: the number of the bin of each piece, by the best island."""
    schema = "block long, island int, lengths array<int>, population array<binary>, score double"

    def epoch(turn: int):
        def run(frames):
            for frame in frames:
                rows = []
                for r in frame.itertuples(index=False):
                    lengths = [int(x) for x in r.lengths]
                    rng = random.Random(f"{seed}/{r.block}/{r.island}/{turn}")
                    population = evolve(lengths, [_decode(p) for p in r.population], rng, capacity)
                    best = fitness(population[0], lengths, capacity)
                    rows.append((r.block, r.island, r.lengths, [_encode(p, len(lengths)) for p in population], best[0] + best[1] / 2))
                yield pd.DataFrame(rows, columns=["block", "island", "lengths", "population", "score"])

        return run

    state = blocks.withColumn("island", F.explode(F.sequence(F.lit(0), F.lit(ISLANDS - 1))))
    state = state.select("block", "island", "lengths", F.expr("array()").cast("array<binary>").alias("population"))
    for turn in range(EPOCHS):
        if turn:  # the neighbour's elite replaces the worst packing
            elite = state.select("block", ((F.col("island") + 1) % ISLANDS).alias("island"), F.element_at("population", 1).alias("elite"))
            state = state.join(elite, ["block", "island"])
            state = state.withColumn("population", F.concat(F.slice("population", 1, POPULATION - 1), F.array("elite")))
        state = scratch.save(state.select("block", "island", "lengths", "population").repartition(F.col("block"), F.col("island")).mapInPandas(epoch(turn), schema))
    return state.groupBy("block").agg(F.max_by(F.element_at("population", 1), F.struct("score", -F.col("island"))).alias("bins"))


def best_fit_packing(cut_docs: DataFrame, keep=(), capacity: int = CAPACITY, scratch: Scratch | None = None) -> DataFrame:
    """Adds ``sequence_id`` and ``offset`` to ``doc_id, piece, start, length`` and ``keep``."""
    scratch = scratch or Scratch(cut_docs.sparkSession)
    cols = ["doc_id", "piece", "start", "length", *keep]
    rows = scratch.save(cut_docs.select(*cols, F.xxhash64(F.lit(29), "doc_id", "piece", "start").alias("h")))
    whole = rows.where(f"length >= {capacity}").select(*cols, (-1 - F.monotonically_increasing_id()).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    part = rows.where(f"length < {capacity}")
    n = part.count()
    blocks = max(1, -(-n // BLOCK_PIECES))
    dealt = part.repartitionByRange(max(1, -(-n // 50_000)), "length", "h").sortWithinPartitions("length", "h")
    dealt = dealt.withColumn("block", F.expr(f"pmod(spark_partition_id() * 7919L + monotonically_increasing_id() % 8589934592L, {blocks}L)"))
    from pyspark.sql import Window

    dealt = scratch.save(dealt)
    dealt = scratch.save(dealt.withColumn("item", F.row_number().over(Window.partitionBy("block").orderBy(F.col("length").desc(), "h", "doc_id")) - 1))
    lengths = dealt.groupBy("block").agg(F.transform(F.array_sort(F.collect_list(F.struct("item", "length"))), lambda x: x["length"].cast("int")).alias("lengths"))
    where = islands(scratch, lengths, capacity)

    def place(frames):
        for frame in frames:
            out = []
            for r in frame.itertuples(index=False):
                bins, lens = np.frombuffer(r.bins, dtype="<i4"), np.asarray(r.lengths, dtype=np.int64)
                order = np.argsort(bins, kind="stable")
                ends = np.cumsum(lens[order])
                first = np.concatenate([[0], np.nonzero(np.diff(bins[order]))[0] + 1]).astype(int)
                begin = ends - lens[order]
                base = np.repeat(begin[first], np.diff([*first, len(order)]))
                out.append(pd.DataFrame({"block": r.block, "item": order, "bin": bins[order], "offset": begin - base}))
            yield pd.concat(out) if out else pd.DataFrame({"block": [], "item": [], "bin": [], "offset": []})

    placed = where.join(lengths, "block").mapInPandas(place, "block long, item int, bin int, offset long")
    packed = dealt.join(placed, ["block", "item"])
    return packed.select(*cols, (F.col("block") * (1 << 16) + F.col("bin")).alias("sequence_id"), "offset").unionByName(whole)
