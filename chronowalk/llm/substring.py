"""Substring dedup by suffix automata of reference shards.

A window of WINDOW words is a repeat if it also starts in a document with a smaller id. Matching every document against
automata of all others would grow with the square of the corpus, so the reference is first narrowed, exactly: each
window is represented by its anchor, the run of ANCHOR words with the least hash in it, and equal windows have equal
anchors. Windows whose anchor occurs in one text only cannot repeat. The others travel as short word sequences
(contexts) to the shard of their anchor. There a suffix automaton is built over the shard's distinct contexts, each
state knowing the smallest document id below it; contexts stream through it, their matching statistics are followed
down to the state of each window, and that state's id decides. Every window is judged once; the maximal spans they cover
are removed. Hashes of words only choose anchors; contexts travel as their words, and each automaton numbers the words
of its shard, so equal means equal. Contexts are told apart by 128-bit digests of their words.

Nulls and texts of fewer words have no windows and stay. Equal texts are one reference; rows that repeat an id never
remove each other. Null ids come after all others. Very common anchors are split by window, so no shard holds one whole.
Other columns are not read; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from itertools import accumulate
from zlib import crc32

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WORD_RE, Scratch, free_shuffles

WINDOW, ANCHOR = 13, 5
LAST = (1 << 63) - 1
#: Anchors of more occurrences are split by window; a shard holds about so many contexts.
HOT, SHARD = 5_000, 20_000


#: Rows of contexts that a task hands over at once.
HANDED = 50_000
#: An odd factor for each place in a run.
PLACES = np.random.default_rng(13).integers(0, 1 << 64, ANCHOR, dtype=np.uint64) | np.uint64(1)


def word_numbers(words: list[bytes]) -> np.ndarray:
    """A 32-bit number for each word, to choose anchors by."""
    return np.fromiter(map(crc32, words), np.uint64, len(words))


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def anchors(numbers: np.ndarray, window: int = WINDOW) -> tuple[np.ndarray, np.ndarray]:
    """For every window, the hash of its anchor, the least of its runs of ANCHOR words, and the first place that has it."""
    if len(numbers) < window:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    n = len(numbers) - ANCHOR + 1
    least = _mix(sum(numbers[k : k + n] * place for k, place in enumerate(PLACES)))
    at, span, wide = np.arange(n), window - ANCHOR + 1, 1
    while wide < span:  # the least of twice as many runs each time
        step = min(wide, span - wide)
        later = least[step:] < least[:-step]
        at = np.where(later, at[step:], at[:-step])
        least = np.minimum(least[:-step], least[step:])
        wide += step
    return least, at


class SuffixAutomaton:
    """Over many sequences of integers; each state keeps the smallest id of the sequences its strings occur in."""

    def __init__(self):
        self.next, self.link, self.length, self.least = [{}], [-1], [0], [LAST]

    def _state(self, length: int, nxt: dict, link: int, least: int) -> int:
        self.next.append(nxt)
        self.link.append(link)
        self.length.append(length)
        self.least.append(least)
        return len(self.next) - 1

    def add(self, sequence, owner: int) -> None:
        nxt, link, length = self.next, self.link, self.length
        last = 0
        for c in sequence:
            q = nxt[last].get(c)
            if q is not None:
                if length[q] != length[last] + 1:
                    q = self._split(last, c, q)
                last = q
            else:
                cur = self._state(length[last] + 1, {}, 0, LAST)
                p = last
                while p >= 0 and c not in nxt[p]:
                    nxt[p][c] = cur
                    p = link[p]
                if p >= 0:
                    q = nxt[p][c]
                    link[cur] = q if length[q] == length[p] + 1 else self._split(p, c, q)
                last = cur
            if owner < self.least[last]:
                self.least[last] = owner

    def _split(self, p: int, c: int, q: int) -> int:
        clone = self._state(self.length[p] + 1, dict(self.next[q]), self.link[q], LAST)
        self.link[q] = clone
        while p >= 0 and self.next[p].get(c) == q:
            self.next[p][c] = clone
            p = self.link[p]
        return clone

    def finish(self) -> None:
        """Hands the smallest ids to all suffixes, longest strings first."""
        for s in sorted(range(1, len(self.length)), key=self.length.__getitem__, reverse=True):
            up = self.link[s]
            if up >= 0 and self.least[s] < self.least[up]:
                self.least[up] = self.least[s]

    def window_owners(self, sequence, window: int) -> list[int]:
        """For every window of the sequence, the smallest id whose text holds it. Streams the sequence, keeping the
        longest match that ends at each word, and cuts it to the window."""
        out, state, matched = [], 0, 0
        nxt, link, length = self.next, self.link, self.length
        for i, c in enumerate(sequence):
            while state and c not in nxt[state]:
                state = link[state]
                matched = length[state]
            state = nxt[state].get(c, 0)
            matched = matched + 1 if state else 0
            while state and length[link[state]] >= window:
                state = link[state]
                matched = min(matched, length[state])
            if i >= window - 1:
                out.append(self.least[state] if matched >= window else LAST)
        return out


def scan(docs: DataFrame) -> DataFrame:
    """Per document: ``id, text_key, n_words, words_sha256`` and its distinct anchors ``places`` (hash)."""

    def run(frames):
        for frame in frames:
            rows = []
            for r in frame.itertuples(index=False):
                words = r.text.encode("utf-8", "surrogatepass").split()
                least, _ = anchors(word_numbers(words))
                rows.append((r.id, r.text_key, len(words), hashlib.sha256(b" ".join(words)).hexdigest(), np.unique(least).view(np.int64)))
            yield pd.DataFrame(rows, columns=["id", "text_key", "n_words", "words_sha256", "places"])

    return docs.mapInPandas(run, "id long, text_key long, n_words long, words_sha256 string, places array<long>")


def _contexts(frames):
    """Contexts of live anchors, ``id, text_key, at, shard_key, c1, c2, words``, from ``id, text_key, text, hashes, hot``."""

    def flat(rows):
        ids, keys, at, shards, words, digests = zip(*rows)
        c = np.frombuffer(b"".join(digests), "<i8").reshape(-1, 2)
        return pd.DataFrame({"id": ids, "text_key": keys, "at": np.asarray(at, np.int32), "shard_key": shards, "c1": c[:, 0], "c2": c[:, 1], "words": words})

    rows = []
    for frame in frames:
        for doc, key, text, live, hots in zip(frame["id"].tolist(), frame["text_key"].tolist(), frame["text"], frame["hashes"], frame["hot"]):
            spoken = text.encode("utf-8", "surrogatepass").split()
            least, at = anchors(word_numbers(spoken))
            if not len(at):
                continue
            line = b" ".join(spoken)
            starts = [0, *accumulate(len(w) + 1 for w in spoken)]
            h = least.view(np.int64)
            new = at[1:] != at[:-1]
            if len(hots):
                new |= np.isin(h[1:], np.asarray(hots, np.int64))
            begin = np.concatenate([[0], np.nonzero(new)[0] + 1])
            live, hots = set(live.tolist()), set(hots.tolist())
            for b, e, anchor in zip(begin.tolist(), [*begin[1:].tolist(), len(h)], h[begin].tolist()):
                if anchor in live:
                    raw = line[starts[b] : starts[e + WINDOW - 1] - 1]
                    rows.append((doc, key, b, xxhash.xxh64_intdigest(raw) - (1 << 63) if anchor in hots else anchor, raw, xxhash.xxh128_digest(raw)))
            if len(rows) >= HANDED:
                yield flat(rows)
                rows = []
    if rows:
        yield flat(rows)


def _owners(frames):
    """Rows sorted by shard: one automaton a shard; the last shard of a batch waits for the next batch."""

    def shard(frame):
        number: dict[bytes, int] = {}
        sequences = [[number.setdefault(w, len(number)) for w in context.split(b" ")] for context in frame["words"]]
        automaton = SuffixAutomaton()
        for s, owner in zip(sequences, frame["owner"]):
            automaton.add(s, int(owner))
        automaton.finish()
        return pd.DataFrame({"shard_key": frame["shard_key"].to_numpy(), "c1": frame["c1"].to_numpy(), "c2": frame["c2"].to_numpy(), "owners": [automaton.window_owners(s, WINDOW) for s in sequences]})

    rest = None
    for frame in frames:
        frame = frame if rest is None else pd.concat([rest, frame], ignore_index=True)
        if not len(frame):
            continue
        last = frame["shard"].iloc[-1]
        for key, part in frame[frame["shard"] != last].groupby("shard", sort=False):
            yield shard(part)
        rest = frame[frame["shard"] == last]
    if rest is not None and len(rest):
        yield shard(rest)


def remove_repeats(docs: DataFrame, keep_text: bool = True, scratch: Scratch | None = None) -> DataFrame:
    """``doc_id, n_words, n_removed, kept_sha256`` and, if asked for, ``text``: the kept words by one space."""
    spark = docs.sparkSession
    scratch = scratch or Scratch(spark)
    body = docs.select("doc_id", F.coalesce("doc_id", F.lit(LAST)).alias("id"), F.coalesce("text", F.lit("")).alias("text"))
    body = body.withColumn("text_key", F.xxhash64("text"))
    seen = scratch.save(scan(body.select("id", "text_key", "text")))
    placed = seen.select("id", "text_key", F.explode("places").alias("h"))
    live = placed.groupBy("h").agg(F.min("text_key").alias("lo"), F.max("text_key").alias("hi"), F.count(F.lit(1)).alias("n"))
    # one text, whatever its copies, cannot repeat another by this anchor; copies of a text are dealt with below
    live = scratch.save(live.where("lo <> hi").select("h", (F.col("n") > HOT).alias("hot")))
    found = placed.join(live, "h").groupBy("id", "text_key").agg(F.collect_set("h").alias("hashes"), F.collect_set(F.when(F.col("hot"), F.col("h"))).alias("hot"))
    found = scratch.save(found)
    free_shuffles(spark)
    # only the copy with the smallest id stands for a text
    first = seen.groupBy("text_key", "n_words", "words_sha256").agg(F.min("id").alias("first_id"))
    firsts = first.select(F.col("first_id").alias("id"), "text_key").distinct()
    rows = found.join(firsts, ["id", "text_key"]).join(body.select("id", "text_key", "text"), ["id", "text_key"])
    made = rows.select("id", "text_key", "text", "hashes", "hot").mapInPandas(_contexts, "id long, text_key long, at int, shard_key long, c1 long, c2 long, words binary")
    contexts = scratch.save(made)
    free_shuffles(spark)
    distinct = contexts.groupBy("shard_key", "c1", "c2").agg(F.first("words").alias("words"), F.min("id").alias("owner"))
    distinct = scratch.save(distinct)
    shards = max(1, distinct.count() // SHARD)
    owners = distinct.withColumn("shard", F.expr(f"pmod(xxhash64(shard_key), {shards})")).repartition(F.col("shard")).sortWithinPartitions("shard", "owner")
    owners = scratch.save(owners.select("shard", "shard_key", "c1", "c2", "words", "owner").mapInPandas(_owners, "shard_key long, c1 long, c2 long, owners array<long>"))
    hits = contexts.select("id", "text_key", "at", "shard_key", "c1", "c2").join(owners, ["shard_key", "c1", "c2"])
    hits = hits.select("id", "text_key", F.expr("transform(filter(transform(owners, (o, k) -> struct(o, at + k AS s)), x -> x.o < id), x -> x.s)").alias("starts")).where("size(starts) > 0")
    spans = scratch.save(hits.groupBy("id", "text_key").agg(F.flatten(F.collect_list("starts")).alias("starts")))
    free_shuffles(spark)

    def kept(frames):
        for frame in frames:
            rows = []
            for r in frame.itertuples(index=False):
                words = WORD_RE.findall(r.text)
                gone = np.zeros(len(words) + 1, np.int64)
                starts = np.asarray(r.starts, np.int64)
                np.add.at(gone, starts, 1)
                np.add.at(gone, starts + WINDOW, -1)
                left = " ".join(w for w, g in zip(words, np.cumsum(gone)) if not g)
                n = int((np.cumsum(gone)[:-1] > 0).sum())
                rows.append((r.id, r.text_key, n, hashlib.sha256(left.encode("utf-8", "surrogatepass")).hexdigest(), left if keep_text else None))
            yield pd.DataFrame(rows, columns=["id", "text_key", "n_removed", "kept_sha256", "kept_text"])

    changed = spans.join(body.select("id", "text_key", "text"), ["id", "text_key"]).mapInPandas(kept, "id long, text_key long, n_removed long, kept_sha256 string, kept_text string")
    changed = scratch.save(changed.dropDuplicates(["id", "text_key"]))
    facts = seen.select("id", "text_key", "n_words", "words_sha256").join(first, ["text_key", "n_words", "words_sha256"])
    copy = F.expr(f"id > first_id AND n_words >= {WINDOW}")
    out = facts.join(changed, ["id", "text_key"], "left")
    cols = [
        F.when(F.col("id") != LAST, F.col("id")).alias("doc_id"),
        "n_words",
        F.when(copy, F.col("n_words")).otherwise(F.coalesce("n_removed", F.lit(0))).cast("long").alias("n_removed"),
        F.when(copy, F.sha2(F.lit(""), 256)).otherwise(F.coalesce("kept_sha256", "words_sha256")).alias("kept_sha256"),
    ]
    if keep_text:
        text = body.select("id", "text_key", F.array_join(F.regexp_extract_all("text", F.lit(r"([^\x20\x09-\x0D]+)")), " ").alias("all_text")).dropDuplicates(["id", "text_key"])
        out = out.join(text, ["id", "text_key"])
        cols.append(F.when(copy, F.lit("")).otherwise(F.coalesce("kept_text", "all_text")).alias("text"))
    return out.select(*cols)
