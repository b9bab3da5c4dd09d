"""Each stage of the pipeline against a plain version of its decisions, on given, planted and empty documents."""

import random
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline as cp
from chronowalk.llm import mixing, packing, toxicity
from chronowalk.llm.common import table

SF = "/root/testdata/sf0.001"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
STAGE = dict(cp.STAGES)


def planted():
    """Clean documents, one with a near copy and an exact one, and a line of five digits' variety found in six."""
    rng = random.Random(5)
    vocabulary = ["".join(rng.choice("abcdefghijklmnop") for _ in range(7)) for _ in range(4000)]
    body = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    texts = {i: body(200) for i in range(1, 21)}
    words = texts[3].split()
    texts[31] = " ".join([*words[:199], "other"])
    texts[32] = texts[3]
    for i in range(41, 47):
        texts[i] = f"{body(60)}\nRequest {i} took {i * 7} ms on host\n{body(60)}"
    texts |= {51: None, 52: "", 53: "\t \n"}
    rows = [(i, t, "en", "abc"[i % 3], None if t is None else len(t)) for i, t in texts.items()]
    return rows + [(None, body(90), None, None, None), rows[0]]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(planted(), SCHEMA)


def ids(df):
    return Counter(r.doc_id for r in df.select("doc_id").collect())


@pytest.mark.parametrize("stage", [name for name, _ in cp.STAGES])
def test_empty(spark, stage):
    out = STAGE[stage](spark, spark.createDataFrame([], SCHEMA), SF)
    assert out.count() == 0
    if stage != "packing":
        assert tuple(out.columns) == cp.COLUMNS


def test_toxicity_keeps_what_scores_below(spark):
    docs = table(spark, SF, "documents")
    model = toxicity.train(docs, table(spark, SF, "labels"))
    want = Counter()
    for r in docs.collect():
        rows = sorted(model.slots[b] for b in toxicity.buckets(r.text) if b in model.slots)
        z = model.bias + model.weights[rows].sum()
        z += sum(float(np.dot(model.vectors[a], model.vectors[b])) for k, a in enumerate(rows) for b in rows[k + 1 :])
        if 1 / (1 + np.exp(-z)) < cp.TOXIC_FROM:
            want[r.doc_id] += 1
    assert ids(STAGE["toxicity"](spark, docs, SF)) == want


def test_recurring_lines_go_from_all_but_the_first(spark, docs):
    out = STAGE["line dedup"](spark, docs, SF)
    assert ids(out) == ids(docs)
    before = {r[0]: r[1] for r in planted()}
    for r in out.collect():
        lines = (before[r.doc_id] or "").split("\n")
        if r.doc_id in range(42, 47):
            assert r.text == "\n".join([lines[0], lines[2]]) and r.n_chars == len(r.text)
        else:
            assert r.text == before[r.doc_id]


def test_one_of_each_group_stays(spark, docs):
    out = STAGE["near-duplicates"](spark, docs, SF)
    assert ids(out) == Counter({k: 1 for k in ids(docs) if k not in (31, 32)})


def test_passes_follow_the_mixture(spark, docs):
    out = Counter((r.doc_id, r.text) for r in STAGE["mixing"](spark, docs, SF).collect())
    want = Counter()
    for r in mixing.mixture(docs, keep=("text",)).collect():
        want[r.doc_id, r.text] += int(np.floor(r.taken / r["size"] + 0.5)) if r["size"] else 1
    assert out == +want


def test_packing_round_trip(spark, docs):
    encode = packing.encoder(packing.TOKENIZER)
    want = Counter(tuple([*encode(r[1] or ""), packing.END_ID]) for r in planted())
    per, used = defaultdict(list), defaultdict(list)
    for r in STAGE["packing"](spark, docs, SF).collect():
        per[r.doc_id, r.ids_crc32 if r.piece == 0 and r.length < packing.CAPACITY else None].append(r)
        used[r.sequence_id].append((r.offset, r.length))
    got = Counter()
    for rows in per.values():
        for r in rows:
            got[tuple(np.frombuffer(r.ids, "<u4").tolist())] += 1
    assert got == want  # no planted document is longer than a sequence
    for spans in used.values():
        spans.sort()
        assert [s for s, _ in spans] == [sum(n for _, n in spans[:k]) for k in range(len(spans))]
        assert sum(n for _, n in spans) <= packing.CAPACITY


def test_run_applies_all_stages(spark):
    got = cp.run(spark, SF)
    docs = table(spark, SF, "documents")
    for _, stage in cp.STAGES:
        docs = stage(spark, docs, SF)
    cols = ["doc_id", "piece", "start", "length", "ids_crc32"]
    count = lambda df: Counter(tuple(r) for r in df.select(*cols).collect())
    assert got.columns == docs.columns and count(got) == count(docs)
    assert got.where(F.col("length") > packing.CAPACITY).count() == 0


def pairs_at(limit, sizes):
    """Two texts of as many five-word shingles for each size: pairs just at the similarity or just below it, by turns.
    Even ids are the first texts, the odd one after it is its pair; below the limit from 100,000 on."""
    rng, rows = random.Random(11), []
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(8))
    for i, n in enumerate(sizes):
        shared = next(s for s in range(n + 1) if s >= limit * (2 * n - s) - 1e-9)
        for start, same in ((0, shared), (100_000, shared - 1)):
            a = [word() for _ in range(n + 4)]
            b = a[: same + 4] + [word() for _ in range(n - same)]
            rows += [(start + 2 * i, " ".join(a), "en", "a", 1), (start + 2 * i + 1, " ".join(b), "en", "a", 1)]
    return rows


def test_similarity_decides(spark):
    """All pairs at 0.8 are caught, short and long texts alike, and none below it."""
    sizes = [*range(5, 125), *range(125, 525, 4)]
    rows = pairs_at(0.8, sizes)
    left = ids(STAGE["near-duplicates"](spark, spark.createDataFrame(rows, SCHEMA), SF))
    assert {i for i in left if i >= 100_000} == {r[0] for r in rows if r[0] >= 100_000}
    assert {i for i in left if i < 100_000} == {2 * i for i in range(len(sizes))}


def test_repeated_shingles_count_once(spark):
    body = " ".join(f"w{i}x" for i in range(90))
    rows = [(k, "so it goes and so it goes and " * n + body, "en", "a", 1) for k, n in ((1, 4), (2, 400))]
    assert ids(STAGE["near-duplicates"](spark, spark.createDataFrame(rows, SCHEMA), SF)) == {1: 1}


def test_one_of_equal_texts_without_words_stays(spark):
    rows = [(i, t, "en", "a", 0) for i, t in ((4, ""), (2, ""), (3, " "), (9, None), (8, None), (None, ""), (7, " "), (2, ""))]
    assert ids(STAGE["near-duplicates"](spark, spark.createDataFrame(rows, SCHEMA), SF)) == {2: 1, 3: 1, 8: 1}


@pytest.mark.parametrize("stage", [name for name, _ in cp.STAGES])
def test_long_tied_and_clashing_rows(spark, stage):
    """Very long texts, rows equal in all but one column, and columns that clash with an operator's own."""
    long = " ".join(f"w{i % 5000}" for i in range(60_000))
    rows = [(1, long, "en", "a", len(long)), (1, long, "de", "a", len(long)), (2, "tie tie tie one two three", "en", "b", 5), (2, "tie tie tie one two four", "en", "b", 5), (None, "no id at all here", None, None, None), (None, "no id at all here", None, None, None)]
    docs = spark.createDataFrame(rows, SCHEMA)
    for c in ("score", "h", "node", "label", "size", "taken", "piece", "block", "task", "leaf", "m"):
        docs = docs.withColumn(c, F.lit("clash"))
    out = STAGE[stage](spark, docs, SF)
    if stage == "packing":
        assert {r.doc_id for r in out.collect()} == {1, 2, None}
        return
    assert tuple(out.columns) == cp.COLUMNS
    got = Counter((r.doc_id, r.text) for r in out.collect())
    if stage in ("toxicity", "line dedup"):
        assert sum(got.values()) == 6
    if stage == "near-duplicates":
        assert got == Counter([(1, long), (2, rows[2][1]), (2, rows[3][1]), (None, rows[4][1])])
