"""Media columns by content-defined payload chunking.

A rolling gear hash over the bytes cuts a payload where its content says so, between a least and a most length. Chunks
are compressed, kept once for each digest (a Spark aggregation), and listed in order for each payload. Reading joins
the lists with the stored chunks, checks every chunk's digest and length, and concatenates them. Nulls are empty
payloads of padding; equal payloads share all chunks; payloads of any length are cut whole; rows that repeat are kept
as rows; an empty table gives an empty store. Other columns are not read.
"""

from __future__ import annotations

import hashlib
import json
import struct
from functools import reduce

import numpy as np
import pandas as pd
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, free_shuffles

LEAST, MOST, MASK_BITS = 2048, 65536, 13
UNIT = 192
#: The data move to the store in so many waves, by payload, so that only one wave's shuffle is on disk at a time.
WAVES = 3
MAGIC = b"CHNK1"


def gear() -> np.ndarray:
    return np.random.default_rng(1).integers(0, 1 << 32, 256, dtype=np.uint32)


def cut_points(payload: bytes, table: np.ndarray, least: int = LEAST, most: int = MOST, bits: int = MASK_BITS) -> list[int]:
    """Ends of the chunks. The gear hash at a byte depends on the 32 bytes up to it, so it is computed for all bytes at
    once, doubling the bytes it covers; then cuts are taken from the left."""
    n = len(payload)
    if n <= least:
        return [n]
    h = table[np.frombuffer(payload, np.uint8)]
    for k in (1, 2, 4, 8, 16):
        h[k:] += h[:-k] << np.uint32(k)
    marks = np.nonzero(h >> np.uint32(32 - bits) == 0)[0] + 1
    ends, start = [], 0
    while n - start > least:
        i = int(np.searchsorted(marks, start + least))
        end = min(int(marks[i]) if i < len(marks) else n, start + most, n)
        ends.append(end)
        start = end
    if start < n:
        ends.append(n)
    return ends


def padded(text: str | None) -> bytes:
    raw = (text or "").encode("utf-8", "surrogatepass")
    return raw + b" " * (-len(raw) % UNIT if raw else UNIT)


def manifest(digests: list[bytes], lengths: list[int]) -> bytes:
    """The stored form of a payload: its ordered list of chunks."""
    return MAGIC + struct.pack("<I", len(digests)) + b"".join(d + struct.pack("<I", n) for d, n in zip(digests, lengths))


def describe(payload: bytes) -> str:
    """Features of the samples read back."""
    x = np.frombuffer(payload, np.uint8)
    count = np.bincount(x, minlength=256)
    p = count[count > 0] / len(x)
    return json.dumps({"mean": round(float(x.mean()), 4), "std": round(float(x.std()), 4), "entropy": round(float(-(p * np.log2(p)).sum()), 4), "distinct": int((count > 0).sum())}, separators=(",", ":"))


def _lists(frames):
    """Scan one: where each payload is cut, and the chunks' digests; no data."""
    table = gear()
    for frame in frames:
        rows = []
        for r in frame.itertuples(index=False):
            payload = padded(r.text)
            ends = cut_points(payload, table)
            parts = [payload[s:e] for s, e in zip([0, *ends], ends)]
            rows.append((None if pd.isna(r.doc_id) else int(r.doc_id), len((r.text or "").encode("utf-8", "surrogatepass")), hashlib.sha256(payload).digest(), [hashlib.sha256(x).digest() for x in parts], [len(x) for x in parts]))
        out = pd.DataFrame(rows, columns=["doc_id", "n_bytes", "payload", "digests", "lengths"])
        out["doc_id"] = out["doc_id"].astype("Int64")
        yield out


def _data(wave: int):
    """Scan two: the compressed chunks of each payload of a wave, once in a batch, with the payload's list."""

    def run(frames):
        table, pack = gear(), zstandard.ZstdCompressor(level=9)
        for frame in frames:
            rows, seen = [], set()
            for text in frame["text"]:
                payload = padded(text)
                key = hashlib.sha256(payload).digest()
                if key[-1] % WAVES == wave and key not in seen:
                    seen.add(key)
                    ends = cut_points(payload, table)
                    parts = [payload[s:e] for s, e in zip([0, *ends], ends)]
                    rows.append((key, [hashlib.sha256(x).digest() for x in parts], [len(x) for x in parts], [pack.compress(x) for x in parts]))
            yield pd.DataFrame(rows, columns=["payload", "digests", "lengths", "data"])

    return run


def store(docs: DataFrame, scratch: Scratch) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Writes the payloads of ``text``. Returns

    - lists: ``doc_id, n_bytes, payload`` (SHA-256), and the ordered ``digests`` and ``lengths`` of its chunks;
    - chunks: ``payload``, its list, ``chunks`` (number, data, shared): of a digest that several payloads have, only the
      payload with the least key holds the data; ``away`` counts the chunks that a payload has elsewhere;
    - elsewhere: ``payload, no, digest`` of those.
    """
    lists = scratch.save(docs.select("doc_id", "text").mapInPandas(_lists, "doc_id long, n_bytes long, payload binary, digests array<binary>, lengths array<int>"))
    refs = lists.select("payload", "digests").dropDuplicates(["payload"]).select("payload", F.posexplode("digests").alias("no", "digest"))
    at = F.struct("payload", "no")
    shared = scratch.save(refs.groupBy("digest").agg(F.min(at).alias("holder"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n"))
    marked = refs.join(shared, "digest").withColumn("held", F.col("holder") == at)
    elsewhere = scratch.save(marked.where("NOT held").select("payload", "no", "digest"))
    lent = scratch.save(marked.where("held").groupBy("payload").agg(F.collect_list("no").alias("lent")))
    gone = scratch.save(elsewhere.groupBy("payload").agg(F.collect_list("no").alias("gone")))
    free_shuffles(docs.sparkSession)  # those of the digests, before the data move
    none = F.expr("CAST(array() AS array<int>)")
    kept = F.expr("transform(filter(transform(data, (d, i) -> struct(i AS no, d AS data)), x -> NOT array_contains(gone, x.no)), x -> struct(x.no AS no, x.data AS data, array_contains(lent, x.no) AS shared))")

    def moved(wave: int) -> DataFrame:
        data = docs.select("text").mapInPandas(_data(wave), "payload binary, digests array<binary>, lengths array<int>, data array<binary>").dropDuplicates(["payload"])
        rows = data.join(gone, "payload", "left").join(lent, "payload", "left").select("payload", "digests", "lengths", "data", F.coalesce("gone", none).alias("gone"), F.coalesce("lent", none).alias("lent"))
        return scratch.save(rows.select("payload", "digests", "lengths", kept.alias("chunks"), F.size("gone").alias("away")))

    waves = []
    for wave in range(WAVES):
        waves.append(moved(wave))
        free_shuffles(docs.sparkSession)
    chunks = reduce(DataFrame.unionByName, waves)
    return lists, chunks, elsewhere


def _facts(frames):
    """Reads payloads back: chunks in the order of the list, each checked against its digest and length."""
    unpack = zstandard.ZstdDecompressor()
    for frame in frames:
        rows = []
        for r in frame.itertuples(index=False):
            held = {c["no"]: c["data"] for c in r.chunks}
            parts = [unpack.decompress(held[i], max_output_size=n) for i, n in enumerate(r.lengths)]
            for part, digest, n in zip(parts, r.digests, r.lengths):
                if len(part) != n or hashlib.sha256(part).digest() != digest:
                    raise ValueError("a stored chunk does not match its digest")
            payload = b"".join(parts)
            if hashlib.sha256(payload).digest() != r.payload:
                raise ValueError("a payload does not match its list of chunks")
            form = manifest(list(r.digests), list(r.lengths))
            rows.append((r.payload, payload, len(form), hashlib.sha256(form).hexdigest(), describe(payload)))
        yield pd.DataFrame(rows, columns=["payload", "bytes", "media_bytes", "media_sha256", "feature"])


def read_back(lists: DataFrame, chunks: DataFrame, elsewhere: DataFrame) -> DataFrame:
    """``payload, bytes, media_bytes, media_sha256, feature`` of each stored payload. Only payloads with chunks that
    another one holds, and those chunks, are moved."""
    slim = F.transform("chunks", lambda c: F.struct(c["no"].alias("no"), c["data"].alias("data"))).alias("chunks")
    plan = ("payload", "digests", "lengths")
    alone = chunks.where("away = 0").select(*plan, slim)
    named = chunks.where("exists(chunks, c -> c.shared)").select("digests", F.explode("chunks").alias("c")).where("c.shared").select(F.expr("digests[c.no]").alias("digest"), "c.data")
    fetched = elsewhere.join(named, "digest").groupBy("payload").agg(F.collect_list(F.struct("no", "data")).alias("fetched"))
    joined = chunks.where("away > 0").select(*plan, slim).join(fetched, "payload").select(*plan, F.concat("chunks", "fetched").alias("chunks"))
    return alone.unionByName(joined).mapInPandas(_facts, "payload binary, bytes binary, media_bytes long, media_sha256 string, feature string")
