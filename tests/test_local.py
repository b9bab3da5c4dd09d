"""Whole vertices in a task, part by part, against the samplers and indexes over written tables."""

import random

import pytest
from pyspark.sql import functions as F

from chronowalk import methods, workloads
from chronowalk.operators import graph, index, local, samplers, walker
from chronowalk.operators.graph import Weight
from chronowalk.sources.graphs import DAY

W = Weight("exponential", scale=20 * DAY)


@pytest.fixture(scope="module")
def edges(spark):
    rng = random.Random(5)
    rows = [(i, rng.choice([1, 1, 1, *range(2, 30)]), rng.randint(0, 30), rng.randint(0, 200) * DAY // 3 - 40 * DAY) for i in range(900)]
    return spark.createDataFrame(rows, "edge_id long, src long, dst long, t long")


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture
def small_parts(monkeypatch):
    monkeypatch.setattr(local, "PART", 250)


@pytest.mark.parametrize("sampler", ["hpat", "hpat_noaux", "rejection"])
def test_samples_are_those_of_written_tables(spark, edges, small_parts, sampler):
    made = samplers.make(sampler, edges, W)
    want = made.sample(made.start(samplers.arrivals(made.edges))).select("walk_id", "edge_id")
    assert rows(local.sample(local.store(edges), W, sampler)) == rows(want) != []


def test_rejection_ends_by_inverse_transform(spark, edges, small_parts, monkeypatch):
    monkeypatch.setattr(local.Vertices, "accepted", lambda self, most=1, plain=local.Vertices.accepted: plain(self, most))
    prepared = graph.prepared(edges, W).cache()
    want = samplers.Rejection(prepared, batch=1, rounds=1).sample(samplers.arrivals(prepared)).select("walk_id", "edge_id")
    assert rows(local.sample(local.store(edges), W, "rejection")) == rows(want)


def test_sets_are_those_of_written_tables(spark, edges, small_parts):
    for w in (W, Weight("uniform")):
        prepared = graph.prepared(edges, w).cache()
        want = index.weighted_aux(index.Hpat.build(prepared)).select("src", "m", "total", F.size("pieces").cast("long"))
        assert rows(local.weighted_sets(local.store(edges), w)) == rows(want)
        assert rows(local.low_degree_sets(local.store(edges), w, 25)) == rows(index.low_degree_split(prepared, 25)[0])


def test_metapath_walks_are_those_of_the_engine(spark, edges, small_parts):
    kinds = graph.vertices(edges).select("v", F.when(F.col("v") % 3 == 1, "a").otherwise("b").alias("kind"))
    want = walker.MetapathEngine(edges, kinds, ["b", "a"], W).run(3)
    assert rows(local.metapath(local.store(edges), kinds, ["b", "a"], W, 3)) == rows(want) != []


def test_large_vertices_take_written_tables(spark, monkeypatch):
    """A vertex too large for a task changes no result."""
    folder = "/root/testdata/sf0.001"
    made = {
        "sample": lambda: workloads._sample(spark, folder, "basket", "hpat"),
        "aux": lambda: workloads._aux_weighted(spark, folder, "basket"),
        "split": lambda: methods.low_degree(spark, folder, "basket", workloads),
        "metapath": lambda: workloads._metapath(spark, folder),
    }
    want = {k: rows(make()) for k, make in made.items()}
    monkeypatch.setattr(local, "LOCAL", 1)
    monkeypatch.setattr(local, "by_vertex", None)
    assert {k: rows(make()) for k, make in made.items()} == want


def test_only_results_stay_on_disk(spark, edges, small_parts):
    """Neither the edges nor any table between is left when a query is done."""
    from chronowalk.plans import lineage

    stored = local.store(edges)
    files = stored.inputFiles()
    out = workloads._done(stored, local.sample(stored, W, "hpat"))
    assert not any(lineage.exists(f) for f in files) and out.count() > 0


def history(edges, beta):
    """The definition by joins, nothing prepared."""
    x = beta.on(workloads._pairs(graph.prepared(edges, W)), beta.adjacency(edges)).withColumn("wb", F.col("w") * F.col("beta"))
    total = x.groupBy("arrival_id").agg(F.sum("wb").alias("total"))
    return x.join(total, "arrival_id").select("arrival_id", "edge_id", F.round(F.col("wb") / F.col("total"), 9).alias("p"))


@pytest.mark.parametrize("directed", [True, False])
@pytest.mark.parametrize("words", [1, 1 << 22])
def test_history_is_that_of_the_definition(spark, edges, small_parts, monkeypatch, directed, words):
    """Whatever the sieve lets through (at one word: nearly everything), and however many pairs are made at once."""
    monkeypatch.setattr(local, "WORDS", words)
    monkeypatch.setattr(local, "CHUNK", 50)
    beta = walker.Beta(0.5, 2.0, directed)
    got = local.node2vec(local.store(edges), W, beta).withColumn("p", F.round("p", 9))
    assert rows(got) == rows(history(edges, beta)) != []


def test_history_without_edges_or_ends(spark):
    none = spark.createDataFrame([], "edge_id long, src long, dst long, t long")
    assert rows(local.node2vec(local.store(none), W, walker.Beta())) == []
    odd = spark.createDataFrame([(1, None, 5, 0), (2, 4, 5, DAY), (3, 5, 4, 2 * DAY), (4, 5, 5, 2 * DAY), (5, 5, 6, None)], none.schema)
    got = {(a, e): p for a, e, p in rows(local.node2vec(local.store(odd), W, walker.Beta()))}
    assert got == {(1, 3): 0.5, (1, 4): 0.5, (2, 3): 2 / 3, (2, 4): 1 / 3}


def test_sieve_loses_no_pair(spark):
    rng = random.Random(9)
    there = [(rng.randint(-9, 10**12), rng.randint(0, 10**6)) for _ in range(5000)]
    bits = local.sieve(spark.createDataFrame(there, "prev long, cand long"), 5000)
    passed = lambda x: [(bits[w] & b) == b for w, b in zip(*local.spots(*map(local.np.array, zip(*x)), len(bits)))]
    assert all(passed(there)) and sum(passed([(a + 1, b) for a, b in there])) < 500


@pytest.mark.parametrize("limit", ["LOCAL", "WIDE"])
def test_large_vertices_take_the_joins(spark, monkeypatch, limit):
    folder = "/root/testdata/sf0.001"
    want = rows(workloads._node2vec(spark, folder, "contact"))
    monkeypatch.setattr(local, limit, 1)
    monkeypatch.setattr(local, "node2vec", None)
    assert rows(workloads._node2vec(spark, folder, "contact")) == want != []


def test_pairs_are_not_moved(spark):
    """The only shuffle of the result is below where pairs are made."""
    plan = workloads._node2vec(spark, "/root/testdata/sf0.001", "basket")._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and plan.count("Exchange") == 1 and plan.index("MapInPandas") < plan.index("Exchange")
