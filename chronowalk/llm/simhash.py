"""SimHash near-duplicates found by a Gray-order hierarchical index.

A fingerprint takes the majority of each bit over the hashes of the word shingles. Candidates share one key exactly. For
64 bits and up to ``limit`` differing ones, the bits are cut into blocks of which at most ``limit`` can differ, and a key is
a choice of the others: none is lost, and as there are more fingerprints, more and longer keys keep the buckets small.
Within a bucket the fingerprints are sorted by Gray rank and indexed: a node holds the bits on which all below it agree.
Pairs of nodes are searched from the top; differences on agreed bits only add up on the way down, so a pair above the
limit is dropped with all below it, and a pair that cannot exceed it is linked whole. Buckets beyond PIECE rows are
searched as pairs of pieces. Links become components by Spark joins.

``alike_groups`` decides by Jaccard of the sets of shingles. There the index only proposes, at a wider distance, in
buckets of the sets' smallest hashes under KEYS remixings: two sets share one with the probability of their similarity,
so a pair at 0.8 is in no bucket together about once in 400,000 times. Proposed components are then compared exactly.

Nulls and texts without words have fingerprint zero and link like any other. Equal fingerprints are one node. A component
is named by its smallest id; null ids never name one unless no id is there, and an id on rows with different texts is
each row's own. Repeated rows are allowed; an empty table gives none. Other columns are read only if named in ``keep``.
"""

from __future__ import annotations

from itertools import accumulate, combinations

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, components, free_shuffles

SEED = 42
PIECE = 1024
FANOUT = 8
PAIRS = 400_000
SHINGLES = 1_000_000
LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")

#: Blocks that 64 bits are cut into, and so many bits of a key at least; the fewest blocks with few enough rows a key.
BLOCKS = ((5, 12), (6, 20), (7, 27), (8, 32))
ROWS_A_KEY = 64
#: 256 bits. Sets that are 0.8 alike differ in 39 on average, by 6; those of few shingles in up to 48.
WIDE_WORDS, WIDE_DISTANCE, FEW_DISTANCE = 4, 64, 80
#: Sets of up to so many shingles take the wider distance.
FEW = 64
KEYS = 8


def shingle_hashes(text: str | None, width: int) -> np.ndarray:
    """XXH64 of each shingle of ``width`` words (all words, if fewer) of the text with A-Z lowered."""
    words = (text or "").encode("utf-8", "surrogatepass").translate(LOWER).split()
    if not words:
        return np.zeros(0, np.uint64)
    line = b" ".join(words)
    ends = list(accumulate(len(w) + 1 for w in words))
    starts = [0, *ends]
    h = xxhash.xxh64_intdigest
    if len(words) <= width:
        return np.array([h(line, SEED)], np.uint64)
    return np.fromiter((h(line[s : e - 1], SEED) for s, e in zip(starts, ends[width - 1 :])), np.uint64, len(words) - width + 1)


def remixed(x: np.ndarray, w: int) -> np.ndarray:
    """Another hash of each; the first is the hash itself."""
    if not w:
        return x
    x = x + np.uint64((w * 0x9E3779B97F4A7C15) & (2**64 - 1))
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def majority(hashes: np.ndarray, n_words: int = 1) -> np.ndarray:
    """``n_words`` times 64 bits; words after the first come from remixed hashes."""
    out = np.zeros(n_words, np.uint64)
    n = len(hashes)
    if not n:
        return out
    for w in range(n_words):
        x = remixed(hashes, w)
        votes = np.zeros(64, np.int64)
        for at in range(0, n, 65536):
            part = x[at : at + 65536].astype(">u8").view(np.uint8).reshape(-1, 8)
            votes += np.unpackbits(part, axis=1).sum(0, dtype=np.uint32)
        out[w] = int.from_bytes(np.packbits(2 * votes > n).tobytes(), "big")
    return out


def fingerprints(docs: DataFrame, keep=("doc_id",), width: int = 4, n_words: int = 1) -> DataFrame:
    """The columns ``keep`` and ``words``: the fingerprint as longs, first word first."""

    def prints(texts: pd.Series) -> pd.Series:
        return pd.Series([majority(shingle_hashes(t, width), n_words).view(np.int64).tolist() for t in texts])

    return docs.select(*keep, F.pandas_udf(prints, "array<long>")(F.col("text")).alias("words"))


def gray_rank(x: np.ndarray) -> np.ndarray:
    for s in (1, 2, 4, 8, 16, 32):
        x = x ^ (x >> np.uint64(s))
    return x


def _distance(a1, a0, b1, b0):
    """Bits on which all below one node are set and all below the other are not."""
    return (np.bitwise_count(a1 & b0).sum(1) + np.bitwise_count(a0 & b1).sum(1)).astype(np.int64)


def _roots(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Smallest item reachable over the links."""
    root = np.arange(n)
    while True:
        low = np.minimum(root[a], root[b])
        after = root.copy()
        np.minimum.at(after, root[a], low)
        np.minimum.at(after, root[b], low)
        after = after[after]
        if (after == root).all():
            return root
        root = after


def index_links(group: np.ndarray, side: np.ndarray, bits: np.ndarray, limit: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Order of the items by group and Gray rank, and root links (item, root) in that order.

    ``group`` numbers buckets from 0; all are searched together, level by level. Items of equal ``side`` in a bucket
    that was cut in pieces need no comparison here beyond what comes for free.
    """
    order = np.lexsort([*(bits[:, w] for w in range(bits.shape[1] - 1, 0, -1)), gray_rank(bits[:, 0]), group])
    g, x = group[order], bits[order]
    n = len(g)
    levels = [(x, ~x, g, np.arange(n), np.arange(n) + 1)]  # ones, zeros, group, first item, one past the last
    kids = [None]
    while True:
        ones, zeros, gg, first, last = levels[-1]
        new = np.concatenate([[True], gg[1:] != gg[:-1]])
        begin = np.nonzero(new)[0]
        if len(begin) == len(gg):
            break
        within = np.arange(len(gg)) - np.repeat(begin, np.diff([*begin, len(gg)]))
        start = np.nonzero(within % FANOUT == 0)[0]
        stop = np.concatenate([start[1:], [len(gg)]])
        levels.append((np.bitwise_and.reduceat(ones, start, 0), np.bitwise_and.reduceat(zeros, start, 0), gg[start], first[start], last[stop - 1]))
        kids.append((start, stop - start))
    found_a, found_b = [], []

    def whole(lo, hi):  # all items of a range are linked
        size = hi - lo
        base = np.repeat(lo, size)
        found_a.append(base)
        found_b.append(np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size) + base)

    top = np.arange(len(levels[-1][2]))
    stack = [(len(levels) - 1, top[i : i + 20_000], top[i : i + 20_000]) for i in range(0, len(top), 20_000)]
    while stack:
        level, a, b = stack.pop()
        ones, zeros, _, first, last = levels[level]
        near = _distance(ones[a], zeros[a], ones[b], zeros[b]) <= limit
        a, b = a[near], b[near]
        if not len(a):
            continue
        if level == 0:
            keep = a != b
            found_a.append(a[keep])
            found_b.append(b[keep])
            continue
        most = 64 * x.shape[1] - (np.bitwise_count(ones[a] & ones[b]).sum(1) + np.bitwise_count(zeros[a] & zeros[b]).sum(1)).astype(np.int64)
        sure = most <= limit
        if sure.any():
            whole(first[a[sure]], last[a[sure]])
            whole(first[b[sure]], last[b[sure]])
            found_a.append(first[a[sure]])
            found_b.append(first[b[sure]])
            a, b = a[~sure], b[~sure]
        start, size = kids[level]
        many = size[a] * size[b]
        at, total = 0, np.cumsum(many)
        while at < len(a):  # depth first in bounded batches
            upto = max(at + 1, int(np.searchsorted(total, (total[at - 1] if at else 0) + PAIRS)))
            aa, bb, m = a[at:upto], b[at:upto], many[at:upto]
            k = np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m)
            wide = np.repeat(size[bb], m)
            ca, cb = np.repeat(start[aa], m) + k // wide, np.repeat(start[bb], m) + k % wide
            half = (np.repeat(aa, m) != np.repeat(bb, m)) | (ca <= cb)
            stack.append((level - 1, ca[half], cb[half]))
            at = upto
        if sum(map(len, found_a)) > 4_000_000:
            root = _roots(n, np.concatenate(found_a), np.concatenate(found_b))
            found_a, found_b = [np.arange(n)], [root]
    root = _roots(n, np.concatenate(found_a), np.concatenate(found_b)) if found_a else np.arange(n)
    item = np.nonzero(root != np.arange(n))[0]
    return order, item, root[item]


def _search(limit: int):
    def links(frame: pd.DataFrame) -> pd.DataFrame:
        _, group = np.unique(frame["task"].to_numpy(), return_inverse=True)
        bits = np.array(frame["words"].tolist(), dtype=np.int64).view(np.uint64).reshape(len(frame), -1)
        order, item, root = index_links(group, None, bits, limit)
        node = frame["node"].to_numpy()[order]
        return pd.DataFrame({"a": node[item], "b": node[root]})

    return _by_task(links)


def _by_task(links):
    """Map over rows sorted by task; a task that ends a batch waits for the next one."""

    def run(frames):
        rest = None
        for frame in frames:
            frame = frame if rest is None else pd.concat([rest, frame], ignore_index=True)
            last = frame["task"].iloc[-1] if len(frame) else None
            open_ = frame["task"] == last
            rest = frame[open_]
            if not open_.all():
                yield links(frame[~open_])
        if rest is not None and len(rest):
            yield links(rest)

    return run


def block_keys(n: int, limit: int = 4) -> list[list[tuple[int, int]]]:
    """For ``n`` fingerprints of 64 bits, the keys: each a list of (shift, bits) that must agree."""
    blocks = next((b for b, bits in BLOCKS if b > limit and n <= ROWS_A_KEY << bits), BLOCKS[-1][0])
    edges = [64 * k // blocks for k in range(blocks + 1)]
    parts = [(a, b - a) for a, b in zip(edges, edges[1:])]
    return [[parts[k] for k in chosen] for chosen in combinations(range(blocks), blocks - limit)]


def near_links(nodes: DataFrame, n: int, limit: int = 4) -> DataFrame:
    """``nodes(node, words)``, ``n`` distinct fingerprints of 64 bits, to links ``(a, b)`` that span every pair within
    the limit."""
    bits = lambda at, size: F.shiftrightunsigned(F.element_at("words", 1), at).bitwiseAND(F.lit((1 << size) - 1))
    keys = [F.xxhash64(F.lit(k), *[bits(*part) for part in key]) for k, key in enumerate(block_keys(n, limit))]
    return bucket_links(nodes, F.array(*keys), limit)


def bucket_links(nodes: DataFrame, keys, limit: int) -> DataFrame:
    """Links that span every pair of ``nodes(node, words)`` within the limit that shares one of the ``keys``. The planner
    takes exploded rows for as few as the nodes, so their join is by sort and nothing is sent through the driver."""
    slim = nodes.select("node", F.explode(keys).alias("bucket"))
    sizes = slim.groupBy("bucket").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    rows = nodes.select("node", "words", F.explode(keys).alias("bucket")).join(sizes.hint("merge"), "bucket")
    rows = rows.withColumn("pieces", F.expr(f"1 + (n - 1) div {PIECE}")).withColumn("piece", F.expr("pmod(xxhash64(node), pieces)"))
    both = F.expr("transform(sequence(0L, pieces - 1), p -> struct(least(p, piece) AS lo, greatest(p, piece) AS hi))")
    rows = rows.withColumn("pair", F.explode(both)).select(F.xxhash64("bucket", "pair.lo", "pair.hi").alias("task"), "node", "words")
    return rows.repartition(F.col("task")).sortWithinPartitions("task").mapInPandas(_search(limit), "a long, b long")


def near_duplicates(docs: DataFrame, keep=(), width: int = 4, limit: int = 4, scratch: Scratch | None = None) -> DataFrame:
    """``doc_id, words, component_id`` and ``keep`` of each document. No side of a join is broadcast: all grow with the
    documents, and their files are a small part of what they take in memory."""
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark)
    prints = scratch.save(fingerprints(docs, ("doc_id", *keep), width))
    nodes = scratch.save(prints.groupBy("words").agg(F.min("doc_id").alias("least")).withColumn("node", F.element_at("words", 1)))
    links = scratch.save(near_links(nodes.select("node", "words"), nodes.count(), limit))
    free_shuffles(spark)
    labels = components(spark, scratch, links)
    named = nodes.join(labels.hint("merge"), "node", "left").select("words", "least", F.coalesce("label", "node").alias("label"))
    nobody = F.xxhash64("label").bitwiseAND(F.lit((1 << 62) - 1)).bitwiseOR(F.lit(1 << 62))
    ids = named.groupBy("label").agg(F.min("least").alias("least")).select("label", F.coalesce("least", nobody).alias("component_id"))
    names = named.select("words", "label").join(ids.hint("merge"), "label")
    return prints.join(names.hint("merge"), "words").select("doc_id", *keep, "words", "component_id")


def alike_links(sets: list[np.ndarray], alike: float, known=None) -> list[tuple[int, int]]:
    """Links that, with those ``known`` (a group number for each set), span every pair of sets (sorted, distinct) whose
    Jaccard similarity is ``alike`` or more."""
    size = np.array([len(x) for x in sets])
    order = np.argsort(size, kind="stable")
    size = size[order]
    _, flat = np.unique(np.concatenate([sets[i] for i in order]), return_inverse=True)
    ends = np.cumsum(size)
    starts = ends - size
    mark, out = np.zeros(flat.max(initial=-1) + 1, dtype=bool), []
    root = np.arange(len(order)) if known is None else np.unique(np.asarray(known)[order], return_inverse=True)[1]
    for i in range(len(order)):
        low = int(np.searchsorted(size, alike * size[i] - 1e-9))
        left = low + np.nonzero(root[low:i] != root[i])[0]
        if not len(left) or not size[i]:
            continue
        mark[flat[starts[i] : ends[i]]] = True
        while len(left):  # the nearest in size first; sets that are linked by then need no comparison
            part, left = left[-64:], left[:-64]
            at = np.concatenate([flat[starts[k] : ends[k]] for k in part])
            both = np.add.reduceat(mark[at].astype(np.int64), np.cumsum(size[part]) - size[part])
            for k in part[both >= alike * (size[part] + size[i] - both) - 1e-9]:
                if root[k] != root[i]:
                    out.append((int(order[i]), int(order[k])))
                    root[root == root[k]] = root[i]
            left = left[root[left] != root[i]]
        mark[flat[starts[i] : ends[i]]] = False
    return out


def _verify(width: int, alike: float):
    def links(frame: pd.DataFrame) -> pd.DataFrame:
        node, a, b = frame["node"].to_numpy(), [], []
        _, begin = np.unique(frame["task"].to_numpy(), return_index=True)
        for rows in np.split(np.arange(len(frame)), np.sort(begin)[1:]):
            found = alike_links([np.unique(shingle_hashes(t, width)) for t in frame["text"].iloc[rows]], alike, frame["sub"].iloc[rows])
            a += [node[rows[i]] for i, _ in found]
            b += [node[rows[k]] for _, k in found]
        return pd.DataFrame({"a": np.array(a, np.int64), "b": np.array(b, np.int64)})

    return _by_task(links)


def set_prints(docs: DataFrame, keep, width: int) -> DataFrame:
    """``keep``, ``words`` (the fingerprint of the set of shingles), ``size``, ``node`` (equal for equal sets) and ``keys``,
    the smallest hash under each remixing."""

    def prints(texts: pd.Series) -> pd.DataFrame:
        rows = []
        for t in texts:
            x = np.unique(shingle_hashes(t, width))
            keys = [int(remixed(x, 100 + k).min()) for k in range(KEYS)] if len(x) else []
            node = xxhash.xxh64_intdigest(x.tobytes(), SEED)
            rows.append((majority(x, WIDE_WORDS).view(np.int64).tolist(), len(x), node - (1 << 64) if node >> 63 else node, np.array(keys, np.uint64).view(np.int64).tolist()))
        return pd.DataFrame(rows, columns=["words", "size", "node", "keys"])

    made = F.pandas_udf(prints, "words array<long>, size long, node long, keys array<long>")(F.col("text"))
    return docs.select(*keep, made.alias("made")).select(*keep, "made.*")


def _pieces(rows: DataFrame, by: list[str]) -> DataFrame:
    """Adds ``pieces`` and ``piece``: groups in bounded pieces by hash."""
    n = rows.groupBy(*by).agg(F.expr(f"1 + cast(greatest(count(1) div {PIECE}, sum(size) div {SHINGLES}) as long)").alias("pieces"))
    return rows.join(n, by).withColumn("piece", F.expr("pmod(xxhash64(node), pieces)"))


def _pairs(rows: DataFrame) -> DataFrame:
    """Each row once for every pair of pieces that its piece is in, as ``task``."""
    both = F.expr("transform(sequence(0L, pieces - 1), p -> struct(least(p, piece) AS lo, greatest(p, piece) AS hi))")
    return rows.withColumn("pair", F.explode(both)).withColumn("task", F.xxhash64("label", "pair.lo", "pair.hi"))


def exact_links(scratch: Scratch, members: DataFrame, width: int, alike: float) -> DataFrame:
    """``members(label, node, size, text)`` to links that span, within each label, every pair of sets that are alike.

    Groups of up to a piece are compared at once. A larger one is first compared piece by piece, then by one set of each
    group found there. What these leave apart is compared exactly: the sets outside the largest group with all others,
    so a group of very many near copies costs a pass or two, not the square of its size.
    """
    spark = members.sparkSession
    own = F.col("node").alias("sub")

    def compared(rows: DataFrame) -> DataFrame:
        rows = rows.select("task", "node", "sub", "text").repartition(F.col("task")).sortWithinPartitions("task")
        out = scratch.save(rows.mapInPandas(_verify(width, alike), "a long, b long"))
        free_shuffles(spark)
        return out

    dealt = scratch.save(_pieces(members, ["label"]))
    links = compared(dealt.select("*", own, F.xxhash64("label", "piece").alias("task")))
    large = dealt.where("pieces > 1").drop("pieces", "piece")
    if large.isEmpty():
        return links

    def grouped(found: DataFrame) -> DataFrame:
        subs = components(spark, scratch, found)
        return scratch.save(large.join(subs.withColumnRenamed("label", "sub"), "node", "left").withColumn("sub", F.coalesce("sub", "node")))

    subs = grouped(links)
    first = subs.groupBy("label", "sub").agg(F.min_by(F.struct("node", "size", "text"), "node").alias("one")).select("label", "one.*")
    links = links.unionAll(compared(_pairs(_pieces(first.select("*", own), ["label"]))))
    subs = grouped(links)
    per = subs.groupBy("label", "sub").agg(F.count(F.lit(1)).alias("n"))
    per = per.groupBy("label").agg(F.max_by("sub", F.struct("n", "sub")).alias("main"), F.count(F.lit(1)).alias("subs")).where("subs > 1")
    apart = subs.join(per, "label").withColumn("side", F.when(F.col("sub") == F.col("main"), 0).otherwise(1))
    apart = scratch.save(_pieces(apart, ["label", "side"]))
    if apart.isEmpty():
        return links
    outside = apart.where("side = 1")
    sides = outside.groupBy("label").agg(F.max("pieces").alias("others"))
    mains = apart.where("side = 0").groupBy("label").agg(F.max("pieces").alias("mains"))
    met = F.xxhash64("label", F.lit("main"), "at", "with").alias("task")
    cols = ["node", "sub", "text"]
    a = apart.where("side = 0").join(sides, "label").select(*cols, "label", F.col("piece").alias("at"), F.explode(F.expr("sequence(0L, others - 1)")).alias("with")).select(*cols, met)
    b = outside.join(mains, "label").select(*cols, "label", F.col("piece").alias("with"), F.explode(F.expr("sequence(0L, mains - 1)")).alias("at")).select(*cols, met)
    c = _pairs(outside).select(*cols, "task")
    return links.unionAll(compared(a.unionByName(b).unionByName(c)))


def alike_groups(docs: DataFrame, keep, width: int, alike: float, scratch: Scratch) -> DataFrame:
    """``keep`` and ``component_id`` of each document: components over pairs whose sets of ``width``-word shingles have
    Jaccard similarity ``alike`` or more. ``keep`` must name ``text_key``, a hash of the text."""
    spark = docs.sparkSession
    prints = scratch.save(set_prints(docs, keep, width))
    nodes = scratch.save(prints.groupBy("node").agg(F.first("words").alias("words"), F.first("size").alias("size"), F.first("keys").alias("keys"), F.min("text_key").alias("text_key")))
    few = scratch.save(bucket_links(nodes.where(F.col("size") * alike <= FEW), F.col("keys"), FEW_DISTANCE))
    long = scratch.save(bucket_links(nodes.where(F.col("size") > FEW), F.col("keys"), WIDE_DISTANCE))
    free_shuffles(spark)
    labels = scratch.save(components(spark, scratch, few.unionAll(long).distinct()).join(nodes.select("node", "size", "text_key"), "node"))
    texts = docs.select("text_key", "text").join(labels.select("text_key"), "text_key", "left_semi").dropDuplicates(["text_key"])
    members = scratch.save(labels.join(texts, "text_key").select("label", "node", "size", "text"))
    free_shuffles(spark)
    named = components(spark, scratch, exact_links(scratch, members, width, alike))
    return prints.join(named, "node", "left").select(*keep, F.coalesce("label", "node").alias("component_id"))
