"""Toxicity by a factorization machine over hashed terms.

Score = sigmoid(bias + sum of term weights + sum over pairs of terms of the dot product of their vectors), so a pair
such as an insult beside a group's name can count for more than its parts. The machine is fitted on the driver from
at most ``max_rows`` labelled documents (a bounded sample by hash of the id, the one bound here), over the terms that tell
the label alone or in a pair; scoring streams whole texts through Arrow. Nulls and empty texts have no terms and get the bias alone; null ids or labels never train.
Repeated rows score alike; without any labels every score is 0; an empty table gives an empty result. Other columns are
read only if named in ``keep``.
"""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass
from itertools import groupby

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

TERM_RE = re.compile(r"\w+")
BUCKETS = 1 << 20
#: Rows of a dense array that the fit holds at once.
AT_ONCE = 512


@dataclass
class FactorizationMachine:
    slots: dict[int, int]  # hash bucket of a screened term -> row of weights
    bias: float
    weights: np.ndarray
    vectors: np.ndarray

    def score(self, rows: list[int]) -> float:
        v = self.vectors[rows]
        pairs = 0.5 * float((v.sum(0) ** 2 - (v**2).sum(0)).sum())
        return float(1.0 / (1.0 + np.exp(-np.clip(self.bias + float(self.weights[rows].sum()) + pairs, -30, 30))))


def buckets(text: str | None) -> set[int]:
    return {zlib.crc32(t.encode("utf-8", "surrogatepass")) % BUCKETS for t in set(TERM_RE.findall((text or "").lower()))}


def _buckets(texts: pd.Series) -> pd.Series:
    return texts.map(lambda t: sorted(buckets(t)))


def sample(docs: DataFrame, labels: DataFrame, max_rows: int) -> tuple[list, np.ndarray]:
    """Terms and labels of at most ``max_rows`` labelled documents, by hash of the id and then of the text."""
    marked = labels.where("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    n = marked.count()
    part = min(1.0, 0.95 * max_rows / max(n, 1))
    marked = marked.where(F.pmod(F.xxhash64("doc_id", F.lit(3)), F.lit(1 << 24)) < int(part * (1 << 24)))
    found = docs.select("doc_id", "text").join(F.broadcast(marked), "doc_id")
    found = found.select("doc_id", "toxic", F.xxhash64("doc_id", F.lit(3)).alias("h"), F.xxhash64("text").alias("h2"), F.pandas_udf(_buckets, "array<int>")("text").alias("terms"))
    # the bound also where documents repeat, and the same rows each time; terms come as arrays, not as objects one by one
    got = found.orderBy("h", "h2").limit(max_rows).select("doc_id", "toxic", "terms").toArrow().combine_chunks()
    flat = got["terms"].combine_chunks()
    ends, values = flat.offsets.to_numpy(), flat.values.to_numpy(zero_copy_only=False)
    terms = [values[a:b] for a, b in zip(ends, ends[1:])]
    ids, y, order = got["doc_id"].to_pylist(), got["toxic"].to_numpy().astype(float), []
    for _, rows in groupby(sorted(range(len(ids)), key=ids.__getitem__), key=ids.__getitem__):
        rows = list(rows)
        order += sorted(rows, key=lambda r: terms[r].tolist()) if len(rows) > 1 else rows
    return [terms[r].astype(np.int64) for r in order], y[order]


def screened(terms: list, y: np.ndarray, rate: float, features: int, least_docs: int, common: int, pair_z: float) -> np.ndarray:
    """Buckets worth a weight: those that tell the label alone, and those that do in a pair. For each pair among the
    ``common`` most frequent, the label's count where both are is held against what the two would say if their log odds
    added up; a pair far from that keeps both its terms, however little each says alone."""
    n, pos = np.zeros(BUCKETS), np.zeros(BUCKETS)
    for t, label in zip(terms, y):
        n[t] += 1
        pos[t] += label
    z = np.where(n >= least_docs, (pos - n * rate) / np.sqrt(n * rate * (1 - rate) + 1e-9), 0.0)
    alone = np.argsort(-np.abs(z), kind="stable")[:features]
    alone = alone[np.abs(z[alone]) > 1.5]
    often = np.argsort(-n, kind="stable")[:common]
    often = often[n[often] >= least_docs]
    at = np.full(BUCKETS, -1)
    at[often] = np.arange(len(often))
    both, toxic = np.zeros((len(often), len(often)), np.float32), np.zeros((len(often), len(often)), np.float32)
    for a in range(0, len(y), AT_ONCE):
        x = np.zeros((len(terms[a : a + AT_ONCE]), len(often)), np.float32)
        for row, t in enumerate(terms[a : a + AT_ONCE]):
            k = at[t]
            x[row, k[k >= 0]] = 1
        both += x.T @ x
        toxic += x.T @ (x * y[a : a + AT_ONCE, None].astype(np.float32))
    odds, best = np.log((pos[often] + rate) / (n[often] - pos[often] + 1 - rate)), np.zeros(len(often))
    for a in range(0, len(often), AT_ONCE):
        b, some = both[a : a + AT_ONCE], np.arange(len(odds[a : a + AT_ONCE]))
        expected = 1 / (1 + np.exp(-(odds[a : a + AT_ONCE, None] + odds[None, :] - np.log(rate / (1 - rate)))))
        far = np.abs(toxic[a : a + AT_ONCE] - b * expected) / np.sqrt(b * expected * (1 - expected) + 0.25)
        far[some, a + some] = 0
        far[b < least_docs] = 0
        best[a : a + AT_ONCE] = far.max(1, initial=0)
    paired = often[np.argsort(-best, kind="stable")[:features]]
    paired = paired[best[at[paired]] > pair_z]
    return np.union1d(alone, paired)


def fit(terms: list, y: np.ndarray, features: int = 1024, factors: int = 8, least_docs: int = 4, epochs: int = 150, l2: float = 2e-3, seed: int = 7, common: int = 2048, pair_z: float = 5.0) -> FactorizationMachine:
    """At most ``features`` terms that tell the label alone and as many that tell it in pairs, those among the ``common``
    most frequent terms, get a weight and a vector."""
    if not len(y):
        return FactorizationMachine({}, -30.0, np.zeros(1), np.zeros((1, factors)))
    rate = float(np.clip(y.mean(), 1e-3, 1 - 1e-3))
    chosen = screened(terms, y, rate, features, least_docs, common, pair_z)
    slot = np.full(BUCKETS, -1)
    slot[chosen] = np.arange(len(chosen))
    rows = [slot[t][slot[t] >= 0] for t in terms]
    idx = np.concatenate(rows).astype(np.int64) if rows else np.zeros(0, np.int64)
    doc = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
    rng = np.random.default_rng(seed)
    f = max(1, len(chosen))
    bias, w, v = np.log(rate / (1 - rate)), np.zeros(f), rng.normal(0, 0.05, (f, factors))
    moments = [np.zeros(2) for _ in range(2)], [np.zeros((2, *a.shape)) for a in (w, v)]
    m_b, (m_w, m_v) = np.zeros(2), moments[1]

    def step(grad, m, t, rate=0.05):
        m[0] = 0.9 * m[0] + 0.1 * grad
        m[1] = 0.999 * m[1] + 0.001 * grad**2
        return rate * (m[0] / (1 - 0.9**t)) / (np.sqrt(m[1] / (1 - 0.999**t)) + 1e-8)

    for t in range(1, epochs + 1):
        total, squares, g_v = np.empty((len(y), factors)), np.empty((len(y), factors)), np.empty((f, factors))
        for k in range(factors):  # a factor at a time: no array has a row a term and all its factors
            e = v[idx, k]
            total[:, k], squares[:, k] = np.bincount(doc, e, len(y)), np.bincount(doc, e**2, len(y))
        logit = bias + np.bincount(doc, w[idx], len(y)) + 0.5 * (total**2 - squares).sum(1)
        err = (1 / (1 + np.exp(-np.clip(logit, -30, 30))) - y) / len(y)
        for k in range(factors):
            g_v[:, k] = np.bincount(idx, err[doc] * (total[doc, k] - v[idx, k]), f)
        g_v += l2 * v
        bias -= step(err.sum(), m_b, t)
        w = w - step(np.bincount(idx, err[doc], f) + l2 / 10 * w, m_w, t)
        v = v - step(g_v, m_v, t)
    return FactorizationMachine({int(b): i for i, b in enumerate(chosen)}, float(bias), w, v)


def train(docs: DataFrame, labels: DataFrame, max_rows: int = 12_000, **kw) -> FactorizationMachine:
    return fit(*sample(docs, labels, max_rows), **kw)


def toxicity_scores(docs: DataFrame, model: FactorizationMachine, keep=("doc_id",)) -> DataFrame:
    """The columns ``keep`` and ``score`` (0 to 1) of each document's whole text."""

    @F.pandas_udf("double")
    def score(texts: pd.Series) -> pd.Series:
        known: dict[str, int] = {}
        slots, out = model.slots, []
        for text in texts:
            rows = set()
            for term in set(TERM_RE.findall((text or "").lower())):
                row = known.get(term, -2)
                if row == -2:
                    row = slots.get(zlib.crc32(term.encode("utf-8", "surrogatepass")) % BUCKETS, -1)
                    if len(known) < 200_000:
                        known[term] = row
                if row >= 0:
                    rows.add(row)
            out.append(model.score(sorted(rows)))
        return pd.Series(out, dtype="float64")

    return docs.select(*keep, score(F.col("text")).alias("score"))


def held_out(doc_id) -> F.Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2
