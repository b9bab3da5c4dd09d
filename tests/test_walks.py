"""Walk engine and indexes: worked example, exact distributions, and the registered queries against their SQL."""

import random

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from chronowalk import workloads
from chronowalk.functions import draws
from chronowalk.operators import alias, graph, incremental, index, metrics, resident, samplers, walker
from chronowalk.operators.graph import Weight
from chronowalk.plans import lineage
from chronowalk.sources.graphs import worked_example

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def edges(spark):
    return graph.prepared(worked_example(spark), Weight("linear_rank"))


def test_candidates_of_the_example(spark):
    m = {r.dst if r.dst != 7 else ("7", r.t): r.m for r in graph.candidate_sizes(worked_example(spark)).collect()}
    assert m["7", 0] == 7 and m["7", 3] == 4 and m["7", 4] == 3 and m[0] == 1


def test_decomposition(spark):
    got = {r.m: [(p["k"], p["i"]) for p in r.pieces] for r in index.aux_index(spark, 7).collect()}
    assert got[7] == [(2, 0), (1, 2), (0, 6)] and got[4] == [(2, 0)]


def test_hierarchy_is_exact(edges):
    assert metrics.tv_distance(metrics.hpat_implied(index.Hpat.build(edges)), metrics.exact(edges)).first()[0] == 0


def test_last_trunk_is_short(edges):
    trunks = {r.trunk: r.len for r in index.Pat.build(edges, 2).trunks.where("src = 7").collect()}
    assert trunks == {0: 2, 1: 2, 2: 2, 3: 1}


def test_both_auxiliary_forms_draw_alike(edges):
    rows = []
    for aux in ("weighted", "search"):
        made = samplers.HpatSampler(edges, aux)
        rows.append(sorted(map(tuple, made.sample(made.start(samplers.arrivals(edges))).select("walk_id", "edge_id").collect())))
    assert rows[0] == rows[1] and rows[0]


def test_walks_move_forward(spark):
    g = workloads.load(spark, SF, "contact")
    for sampler in ("its", "pat", "hpat"):
        walks = walker.WalkEngine(g, walker.WalkProgram(Weight("exponential")), sampler).run(4)
        assert walks.count() > 0 and walker.violations(walks).count() == 0


def test_trial_batches_do_not_change_walks(spark):
    g, program = workloads.load(spark, SF, "contact"), walker.WalkProgram(Weight("exponential"), walker.Beta())
    runs = [sorted(map(tuple, walker.WalkEngine(g, program, batch=b).run(2).collect())) for b in (2, 6)]
    assert runs[0] == runs[1]


def test_alias_budget(spark):
    with pytest.raises(index.IndexBudgetExceeded):
        index.alias_versions(graph.prepared(workloads.load(spark, SF, "trade"), Weight("uniform")), budget_slots=1000)


def test_covers():
    for lo in range(-40, 40):
        for n in range(max(lo, 0) + 1, 40):
            pieces = sorted(incremental.cover_of(lo, n))
            assert pieces[0][0] == lo and all(a + s == b for (a, s), (b, _) in zip(pieces, pieces[1:])) and sum(pieces[-1]) == n


NAMES = [n for n in workloads.oracle_sql() if n in {"candidates_contact", "positions_basket", "pat_slots_contact", "hpat_slots_contact", "alias_versions_contact", "sample_hpat_contact", "sample_rejection_contact", "walk_hpat_exp_contact", "prob_node2vec_contact", "cost_edges_contact", "stream_tumbling", "stream_positions", "stream_late_events", "incr_candidates_contact", "incr_pat_trunks_basket", "incr_implied_exponential_contact", "incr_straddle_contact", "rebuild_hpat_contact", "walk_resident_pat_basket", "walk_resident_node2vec_contact", "walk_its_lazy_contact", "walk_recursive_contact", "walk_long_its_exp_trade", "walk_static_contact", "program_stop_contact", "ooc_walk_contact", "sample_alias_contact", "sample_scan_alias_contact", "sample_scan_node2vec_contact", "lowdegree_split_trade", "rejection_trials_contact", "cost_vs_degree_activity", "app_metapath_trade", "op_recursive_reach", "op_partition_prune", "op_edge_source", "op_bucketed_join", "fn_cover_udtf", "fn_sql_twins_contact", "incr_hpat_slots_contact", "op_win_range_interval", "op_join_asof"}]


@pytest.mark.parametrize("name", NAMES)
def test_query_against_sql(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    df = workloads.queries()[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted((tuple(r[c] for c in cols) for r in df.collect()), key=repr)
    r = con.execute(workloads.oracle_sql()[name])
    names = [d[0] for d in r.description]
    assert sorted(names) == cols
    assert got == sorted((tuple(x[names.index(c)] for c in cols) for x in r.fetchall()), key=repr)


def test_rejection_loses_no_walker_at_a_hub(spark):
    """Old edges of weight 1 each beside a recent one that has as much as all of them: hardly a trial is accepted."""
    old, walkers = 3000, 400
    rows = [(0, 0, 1, 1, old + 1, 1, old, old, 0, 0, 0)] + [(k, 0, k, 1, old + 1, k + 1, 1, old + k, 0, 0, 0) for k in range(1, old + 1)]
    edges = spark.createDataFrame(rows, "edge_id long, src long, dst long, t long, deg long, pos long, w long, cum_w long, m long, total long, most long")
    frontier = spark.range(walkers).selectExpr("id AS walk_id", "0 AS step", "0 AS trial", "0L AS cur", f"{old + 1}L AS m", f"{2 * old}L AS total", f"{old}L AS most")
    got = {r.walk_id: r.edge_id for r in samplers.Rejection(edges).sample(frontier).collect()}
    assert set(got) == set(range(walkers))
    assert abs(sum(e == 0 for e in got.values()) / walkers - 0.5) < 0.1


def test_rejection_is_registered_for_hubs(spark):
    edges = workloads.prepared(spark, SF, "activity")
    assert workloads.queries()["sample_rejection_activity"](spark, SF).count() == edges.where("m > 0").count()


def hub(spark, n: int, scale: float):
    """A vertex with ``n`` edges a time scale apart, and one edge into it before them all."""
    g = spark.range(n).selectExpr("id AS edge_id", "0L AS src", "id + 1 AS dst", f"CAST((id + 1) * {scale} AS LONG) AS t")
    return g.unionAll(spark.range(1).selectExpr(f"{n}L AS edge_id", "9999999L AS src", "0L AS dst", "0L AS t"))


def test_exponential_weights_of_a_million_edges(spark):
    """Against unrounded exponentials, of steep and of flat weights."""
    for far in (1.0, 2e-5, 1e-7):
        rows = spark.range(1_000_000).select(F.col("id"), graph.decay(F.col("id") * F.lit(far)).alias("w")).toArrow().to_pandas()
        w, exact = rows["w"].to_numpy() / rows["w"].sum(), np.exp(-rows["id"].to_numpy() * far)
        assert 0.5 * np.abs(w - exact / exact.sum()).sum() < 1e-6


def test_order_in_slices_is_the_plain_order(spark):
    g = workloads.load(spark, SF, "activity")
    w = Weight("linear_rank").on(g)
    plain = Window.partitionBy("src").orderBy(F.col("t").desc(), "dst", "edge_id")
    want = w.select("edge_id", F.row_number().over(plain).cast("long").alias("pos"), F.sum("w").over(plain.rowsBetween(Window.unboundedPreceding, 0)).alias("cum_w"), F.max("w").over(plain.rowsBetween(Window.unboundedPreceding, 0)).alias("top_w"))
    got = graph.with_positions(w).select("edge_id", "pos", "cum_w", "top_w")
    assert got.exceptAll(want).count() == 0 == want.exceptAll(got).count()


@pytest.mark.parametrize("ties", ["rank", "dense_rank", "row_number"])
def test_ranks_in_slices(spark, ties):
    g = workloads.load(spark, SF, "nation")
    order = Window.partitionBy("src").orderBy("t", F.col("dst").desc(), F.col("edge_id").desc()) if ties == "row_number" else Window.partitionBy("src").orderBy("t")
    want = g.select("edge_id", getattr(F, ties)().over(order).cast("long").alias("w"))
    got = Weight("linear_rank", ties=ties).on(g).select("edge_id", "w")
    assert got.exceptAll(want).count() == 0


def test_one_sweep_makes_the_tables_of_the_windows(spark):
    rng, rows = random.Random(6), []
    for group in range(60):
        for slot in range(rng.randint(1, 40)):
            rows.append((group, slot, rng.choice([0, 1, rng.randint(1, 9), rng.randint(1, 1 << 40)])))
    df = spark.createDataFrame(rows, "g long, slot long, w long")
    df = df.join(df.groupBy("g").agg(F.sum("w").alias("s")).where("s > 0").select("g"), "g")
    a, b = alias.build_alias(df, ["g"]), alias.build_alias_sorted(df, ["g"])
    assert a.exceptAll(b).count() == 0 == b.exceptAll(a).count()
    exact = df.select("g", "slot", (F.col("w") * F.count(F.lit(1)).over(Window.partitionBy("g"))).alias("x"))
    assert alias.implied(b, ["g"]).join(exact.withColumnRenamed("x", "y"), ["g", "slot"]).where("x <> y").count() == 0


def test_tables_of_large_sums_keep_their_meaning():
    """Weights whose sums times their number pass 62 bits lose last bits, and no more."""
    rng = np.random.default_rng(3)
    w = rng.integers(1, 1 << 40, 1 << 14)
    own, total, other = alias.sweep(np.arange(len(w)) == 0, w)
    p = own / total
    np.add.at(p, other, 1 - own / total)
    assert np.abs(p / len(w) - w / w.sum()).sum() < 1e-9 and (own >= 0).all() and (own <= total).all()


def test_runs_are_whole_however_frames_are_cut():
    import pandas as pd

    frame = pd.DataFrame({"k": np.repeat([1, 2, 3, 4], [5, 1, 9, 2]), "x": range(17)})
    for size in (1, 2, 3, 7, 17):
        seen = [part for part in alias.runs([frame.iloc[i : i + size] for i in range(0, 17, size)], ["k"], lambda f: f)]
        assert sum(map(len, seen)) == 17
        ends = [set(p["k"]) for p in seen]
        assert all(not a & b for i, a in enumerate(ends) for b in ends[:i])


def test_hierarchy_by_runs_and_by_windows(spark):
    edges = graph.prepared(workloads.load(spark, SF, "basket"), Weight("exponential"))
    a, b = index.Hpat.build(edges).slots, index.Hpat.build(edges, native=True).slots
    assert a.exceptAll(b).count() == 0 == b.exceptAll(a).count()


def test_flat_trunks_are_one_level_of_the_hierarchy(edges):
    for k in (1, 2):
        flat = {(r.src, r.trunk, r.w) for r in index.Pat.build(edges, 1 << k).trunks.where(f"len = {1 << k}").collect()}
        assert flat == {(r.src, r.i, r.w) for r in index.Hpat.build(edges).trunks.where(f"k = {k}").collect()}


def test_sets_beyond_the_largest_trunk(spark):
    m = 3 * (1 << draws.MAX_LEVEL) + 5
    pieces = spark.range(1).select(draws.decompose(F.lit(m).cast("long")).alias("p")).first().p
    assert [(p.k, p.i) for p in pieces] == [(20, 0), (20, 1), (20, 2), (2, (m - 5) // 4), (0, m - 1)]


def test_cover_expression(spark):
    rows = spark.range(-40, 40).selectExpr("id AS lo", "explode(sequence(greatest(id, 0L) + 1, 41L)) AS n").select("lo", "n", draws.cover("lo", "n").alias("p"))
    for r in rows.collect():
        spans = [((-(1 << p.k), 1 << p.k) if p.bridge else (p.i << p.k, (p.i + 1) << p.k)) for p in r.p]
        spans.sort()
        assert spans[0][0] == r.lo and spans[-1][1] == r.n and all(a[1] == b[0] for a, b in zip(spans, spans[1:]))


def test_a_sample_reads_written_tables_by_their_keys(spark):
    """No window, and no table of the index is moved: only the walkers are."""
    edges = workloads.prepared(spark, SF, "contact")
    made = samplers.HpatSampler(samplers.stored(edges))
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = made.sample(made.start(samplers.arrivals(made.edges)))._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert "Window" not in plan and plan.count("Exchange hashpartitioning") == 3 and plan.count("Bucketed: true") == 3


def test_long_walks_keep_their_steps(spark):
    """A chain of 1,600 edges, walked with a history factor to its end; far steps draw alike in both forms."""
    n = 1600
    g = spark.range(n).selectExpr("id AS edge_id", "id AS src", "id + 1 AS dst", "id AS t")
    program = walker.WalkProgram(Weight("uniform"), walker.Beta())
    walks = walker.WalkEngine(g, program, mode="auto").run(n)
    assert walks.where("walk_id = 0").count() == n and walker.violations(walks).count() == 0
    stepped = walker.WalkEngine(g, program, "its")
    frontier = stepped.edges.where("m > 0").selectExpr("edge_id AS walk_id", "1500 AS step", "src AS prev", "dst AS cur", "t", "m", "total", "most")
    hops = stepped._next(frontier)
    assert hops.where("step = 1500").count() == hops.count() == n - 1
    made = resident.Arrays(stepped.edges.select(*resident.COLUMNS).toPandas(), "its", program.beta)
    again = next(iter(made.walk(frontier.toPandas(), 1501)))
    assert sorted((r.walk_id, r.dst) for r in hops.collect()) == sorted(zip(again["walk_id"].tolist(), again["dst"].tolist()))


def test_long_walks_against_brute_force(spark):
    """Eighty hops over the hierarchy in memory: no hop goes back in time, and where a walk ends nothing lies ahead."""
    g = workloads.load(spark, SF, "trade")
    walks = walker.WalkEngine(g, walker.WalkProgram(Weight("linear_rank")), mode="auto").run(80)
    assert walker.violations(walks).count() == 0
    last = walks.groupBy("walk_id").agg(F.max_by(F.struct("step", "dst", "t"), "step").alias("x")).select("x.*").where("step < 79")
    ahead = last.join(g.select(F.col("src").alias("dst"), F.col("t").alias("later")), "dst").where("later > t")
    assert ahead.count() == 0


def test_a_run_begun_again_reads_what_is_finished(spark, tmp_path):
    engine = walker.WalkEngine(workloads.load(spark, SF, "contact"), walker.WalkProgram(Weight("exponential")))
    first = sorted(map(tuple, engine.run(4, path=str(tmp_path / "walks")).collect()))
    import shutil

    shutil.rmtree(tmp_path / "walks" / "step=3")
    kept = (tmp_path / "walks" / "step=2" / "_SUCCESS").stat().st_mtime_ns
    assert sorted(map(tuple, engine.run(4, path=str(tmp_path / "walks")).collect())) == first
    assert (tmp_path / "walks" / "step=2" / "_SUCCESS").stat().st_mtime_ns == kept


def test_reentry_walks_alike_for_any_number_of_parts(spark):
    engine = walker.WalkEngine(workloads.load(spark, SF, "contact"), walker.WalkProgram(Weight("exponential")), "its", mode="resident")
    rows = [sorted(map(tuple, resident.reentry(engine.edges, engine.from_vertices(), 6, parts=p).collect())) for p in (1, 5)]
    assert rows[0] == rows[1] == sorted(map(tuple, engine.run(6).collect()))


def test_samples_follow_the_weights(spark):
    """Draws at a hub under steep weights, by every sampler: the newest edge has its share."""
    n = 400
    edges = samplers.stored(graph.prepared(hub(spark, n, 1.0), Weight("exponential", scale=2)))
    into = edges.where("m > 0")
    share = into.selectExpr("most / total").first()[0]
    frontier = samplers.arrivals(edges).drop("walk_id").join(spark.range(600).withColumnRenamed("id", "walk_id"))
    for name in ("scan", "scan_alias", "race", "its", "rejection", "alias", "pat", "hpat", "hpat_noaux", "hpat_split", "out_of_core"):
        made = samplers.SAMPLERS[name](edges)
        got = made.sample(made.start(frontier)).select("walk_id", "edge_id").collect()
        assert len(got) == 600, name
        assert abs(sum(r.edge_id == n - 1 for r in got) / 600 - share) < 0.09, name


def test_appends_take_new_vertices_and_put_late_rows_aside(spark, tmp_path):
    made = incremental.IncrementalHpat(spark, str(tmp_path / "index"), parts=4)
    cols = "edge_id long, src long, dst long, t long, w long"
    made.load(spark.createDataFrame([(i, 1, 2, i, i + 1) for i in range(5)], cols))
    wrote = made.append(spark.createDataFrame([(10, 1, 3, 10, 6), (11, 7, 1, 11, 1), (12, 1, 4, 2, 9)], cols))
    assert wrote["late"] == 1 and wrote["edges"] == 2
    state = {r.src: (r.n, r.max_t, r.old_n) for r in made.state.collect()}
    assert state == {1: (1, 10, 5), 7: (1, 11, 0)}
    assert {r.edge_id for r in made._all("edges").collect()} == {0, 1, 2, 3, 4, 10, 11}
    rows = lambda x: sorted((r.src, r.m, r.pos, round(r.p, 12)) for r in x.implied().collect())
    assert rows(made.compact(str(tmp_path / "compacted"))) == rows(made)


def test_edges_are_checked(spark):
    good = spark.createDataFrame([(1, 2, 5, "x"), (1, 2, 5, "x"), (2, 3, 6, "y")], "a int, b int, c int, note string")
    g = graph.from_edges(good, "a", "b", "c", attrs=("note",))
    assert g.select("edge_id").distinct().count() == 3 and g.first().attrs.note == "x"
    with pytest.raises(Exception, match="an edge needs src, dst and t"):
        graph.from_edges(spark.createDataFrame([(1, None, 5)], "a int, b int, c int"), "a", "b", "c").collect()


def test_alias_per_set_has_no_limit_of_its_own(spark):
    """More than five million slots: no budget was asked for, so all tables are made."""
    n = 3200
    ins = spark.range(n).select(F.col("id").alias("edge_id"), (F.col("id") + 10).alias("src"), F.lit(1).cast("long").alias("dst"), (F.col("id") * 2).alias("t"))
    outs = spark.range(n).select((F.col("id") + n).alias("edge_id"), F.lit(1).cast("long").alias("src"), (F.col("id") + 100_000).alias("dst"), (F.col("id") * 2 + 1).alias("t"))
    made = index.alias_versions(graph.prepared(ins.unionAll(outs), Weight("linear_rank")))
    assert made.count() == n * (n + 1) // 2 > 5_000_000


def test_hierarchy_comes_in_bounded_frames():
    """A run of a hub is not held as one frame of all levels."""
    n = 5000
    frame = pd.DataFrame({"src": 1, "pos": np.arange(1, n + 1), "w": np.arange(n, 0, -1), "deg": n})
    parts = list(index._hierarchy(frame, 1000))
    assert max(map(len, parts)) <= 1000
    rows, whole = pd.concat(parts, ignore_index=True), pd.concat(index._hierarchy(frame), ignore_index=True)
    assert rows.equals(whole) and len(rows) == sum(n >> k << k for k in range(1, 13))


@pytest.mark.parametrize("name, table", [("decompose_sizes", "part"), ("fn_cover_udtf", "lineitem"), ("incr_hub_work", "events")])
def test_functions_run_over_given_tables(spark, name, table):
    con = duckdb.connect()
    con.execute(f"create view {table} as select * from '{SF}/{table}.parquet'")
    df = workloads.queries()[name](spark, SF)
    sql = workloads.oracle_sql()[name]
    assert table in sql
    r = con.execute(sql)
    names = [d[0] for d in r.description]
    assert sorted(map(tuple, df.select(*names).collect())) == sorted(r.fetchall())


def test_appends_list_no_positions(spark):
    """Members of trunks come from the positions the edges have."""
    cols = "edge_id long, src long, dst long, t long, w long"
    old = incremental.first_load(spark.createDataFrame([(i, 1, 2, i, 1) for i in range(5)], cols))
    state = spark.createDataFrame([(1, 0, 4, 5)], "src long, n long, max_t long, old_n long")
    made = incremental.append(old, spark.createDataFrame([(10 + i, 1, 3, 10 + i, 1) for i in range(3)], cols), state)
    plan = made["slots"]._jdf.queryExecution().analyzed().toString()
    assert "explode(sequence(first" not in plan
    got = sorted((r.k, r.i, r.bridge, r.len) for r in made["trunks"].collect())
    assert got == [(0, 0, False, 1), (0, 1, False, 1), (0, 2, False, 1), (1, 0, False, 2), (1, 0, True, 4)]


def test_trunks_for_a_memory_budget():
    assert index.trunk_size_for_memory(1000, 800) == 10 and index.trunk_size_for_memory(10, 1 << 30) == 1


def test_weights_of_the_arrival_have_no_index(spark):
    with pytest.raises(ValueError, match="arrival"):
        graph.prepared(worked_example(spark), Weight("custom", arrival=F.col("t") - F.col("arrived")))


def test_fast_draws_are_uniform(spark):
    u = spark.range(20_000).select(draws.uniform_fast(F.col("id"), F.lit(0), F.lit(0), "x").alias("u")).agg(F.min("u"), F.max("u"), F.avg("u")).first()
    assert 0 <= u[0] and u[1] < 1 and abs(u[2] - 0.5) < 0.02


def test_written_tables_leave_no_shuffles(spark):
    def shuffles():
        files = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
        return {name for n in range(files.size()) if (name := files.apply(n).getName()).startswith("shuffle")}

    before = shuffles()
    made = lineage.cut(spark.range(1000).repartition(4).groupBy(F.col("id") % 7).count())
    assert shuffles() - before == set() and spark.conf.get(lineage.SWEEP) != "true" and made.count() == 7


def test_candidates_of_appends_make_no_trunks(spark, monkeypatch):
    put, names = incremental.IncrementalHpat._put, []
    monkeypatch.setattr(incremental.IncrementalHpat, "_put", lambda self, name, df, number: (names.append(name), put(self, name, df, number)))
    assert workloads.queries()["incr_candidates_contact"](spark, SF).count() > 0
    assert set(names) == {"edges", "state"}


@pytest.mark.parametrize("block", [1, 12])
def test_distance_by_trunks_is_that_of_all_candidates(spark, edges, block):
    """Also of tables that are wrong, or that lack slots."""
    hpat = index.Hpat.build(lineage.cut(edges))
    slots = lineage.cut(hpat.slots)
    for bad in (slots, slots.withColumn("own", F.when(F.col("slot") == 0, F.col("own") * 3 / 4).otherwise(F.col("own")).cast("long")), slots.where("k < 2")):
        made = index.Hpat(hpat.trunks, bad, hpat.edges)
        plain = metrics.tv_distance(metrics.hpat_implied(made), metrics.exact(hpat.edges)).first()[0]
        real, metrics.tv_of_trunks.__defaults__ = metrics.tv_of_trunks.__defaults__, (block,)
        try:
            assert metrics.hpat_tv(made).first()[0] == pytest.approx(plain, abs=2e-9)
        finally:
            metrics.tv_of_trunks.__defaults__ = real
        assert (plain > 0.01) == (bad is not slots)


def test_distance_of_an_appended_index(spark, tmp_path):
    g = workloads.prepared(spark, SF, "contact", "linear_rank").select("edge_id", "src", "dst", "t", "w", "pos", "cum_w", "m", "deg").where("src < 20 AND dst < 20")
    g = lineage.cut(graph.prepared(g.select("edge_id", "src", "dst", "t"), Weight("linear_rank")))
    lo, hi = g.agg(F.min("t"), F.max("t")).first()
    made = incremental.IncrementalHpat(spark, str(tmp_path / "index"), parts=2)
    rows = g.select("edge_id", "src", "dst", "t", "w")
    made.load(rows.where(F.col("t") <= (lo + hi) // 2))
    made.append(rows.where(F.col("t") > (lo + hi) // 2))
    assert made.tv(g).first()[0] < 1e-8
    wrong = g.withColumn("w", F.when(F.col("pos") == 2, F.col("w") * 2).otherwise(F.col("w")))
    reach = g.where("m > 0").select(F.col("dst").alias("src"), "m").distinct()
    plain = metrics.tv_distance(made.implied(), metrics.exact(wrong).join(reach, ["src", "m"], "left_semi")).first()[0]
    assert plain > 0.001 and made.tv(wrong).first()[0] == pytest.approx(plain, abs=2e-9)


def test_written_tables_are_made_with_small_broadcasts(spark):
    """A join inside a write sends at most MOST_SENT through the driver, or less where the session says less."""
    for given, inside in (("10MB", str(lineage.MOST_SENT)), ("256k", "262144"), ("-1", "-1")):
        spark.conf.set(lineage.BROADCAST, given)
        try:
            with lineage.swept(spark):
                assert spark.conf.get(lineage.BROADCAST) == inside
            assert spark.conf.get(lineage.BROADCAST) == given
        finally:
            spark.conf.unset(lineage.BROADCAST)


def test_trials_of_rejection_are_not_broadcast(spark, monkeypatch):
    plans = []
    monkeypatch.setattr(samplers, "cut", lambda df: (plans.append(df._jdf.queryExecution().executedPlan().toString()), lineage.cut(df))[1])
    made = samplers.Rejection(samplers.stored(graph.prepared(worked_example(spark), Weight("linear_rank"))))
    plans.clear()
    assert made.sample(samplers.arrivals(made.edges)).count() == made.edges.where("m > 0").count()
    assert "SortMergeJoin" in plans[0] and "BroadcastHashJoin" not in plans[0]


@pytest.mark.parametrize("name", ["hpat_slots_nation", "hpat_trunks_nation"])
def test_hierarchy_has_every_level(spark, monkeypatch, name):
    """Vertices of trunks beyond the largest that a task holds, against the SQL, which has all levels."""
    monkeypatch.setattr(index, "MAX_LEVEL", 5)
    monkeypatch.setattr(index, "PIECES", 1, raising=False)
    test_query_against_sql(spark, name)


def test_large_trunks_from_pieces(spark):
    """Random, equal, sparse and steep weights: the tables of one sweep, from pieces; no place has more than a piece of each
    kind."""
    from chronowalk.operators import tall

    rng, k, piece = np.random.default_rng(5), 6, 2
    n = 1 << k
    for w in (rng.integers(0, 4, n), rng.integers(1, 1 << 58, n) >> 8, np.full(n, 7), (rng.random(n) < 0.1) * rng.integers(1, 99, n), (1 << 40) >> np.arange(n), np.zeros(n, np.int64), np.repeat(rng.integers(0, 3, n >> 2), 4)):
        w = w.astype(np.int64)
        lose = max(0, n.bit_length() + int(w.sum()).bit_length() - alias.WIDTH)
        x = (((w >> lose) << k) - (w >> lose).sum()).reshape(-1, 1 << piece)
        first = np.array([p * 4 + np.argmax(row > 0) if (row > 0).any() else -1 for p, row in enumerate(x)])
        trunk = tall.Trunk(k, 0, lose, int((w >> lose).sum()), np.maximum(-x, 0).sum(1), np.maximum(x, 0).sum(1), first)
        sent = pd.concat([trunk.spread(p, np.arange(4) + 4 * p, w[4 * p : 4 * p + 4]) for p in range(n >> piece)])
        made = []
        for (heavy_piece, _), rows in sent.sort_values("slot").groupby(["heavy_piece", "light_piece"]):
            assert rows["heavy"].sum() <= 4 >= (~rows["heavy"]).sum()
            made.append(trunk.meet(heavy_piece, *(rows[c].to_numpy() for c in ("slot", "begins", "ends", "heavy", "home"))))
        got = pd.concat(made).sort_values("slot")
        for column, want in zip(("slot", "own", "total", "alias_slot"), (np.arange(n), *alias.sweep(np.arange(n) == 0, w))):
            assert (got[column].to_numpy() == want).all()


def test_levels_of_a_large_vertex():
    """The last level is that of the degree, whatever a task of the hierarchy holds."""
    n = 1 << (draws.MAX_LEVEL + 1)
    made = {k: len(rows) for rows, k, *_ in index.level_slots(np.arange(1, n + 1), np.ones(n, np.int64), np.full(n, n))}
    assert made == {k: n for k in range(1, draws.MAX_LEVEL + 2)}


def test_draws_from_large_trunks(spark, edges, monkeypatch):
    """A sampler draws alike whether its trunks are made in one task or from pieces."""
    def drawn():
        made = samplers.make("hpat", workloads.load(spark, SF, "nation"), Weight("exponential", scale=workloads.SCALE["nation"]))
        return made.sample(made.start(samplers.arrivals(made.edges))).select("walk_id", "edge_id").collect()

    want, prepared = sorted(drawn()), workloads.prepared(spark, SF, "nation")
    monkeypatch.setattr(index, "MAX_LEVEL", 5)
    monkeypatch.setattr(index, "PIECES", 1, raising=False)
    assert sorted(drawn()) == want
    slots = {r.structure: r.slots for r in index.sizes(prepared).collect()}
    assert slots["hpat"] == prepared.count() + index.Hpat.build(prepared).slots.count()
