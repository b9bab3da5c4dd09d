"""More registered queries: variants and baselines of sampling, walks in other physical forms, and cost measures."""

from __future__ import annotations

import uuid
from functools import partial

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .functions import tables as table_functions
from .functions.draws import pick, register_sql, uniform
from .operators import graph, index, local, metrics, outofcore, resident, samplers, walker
from .operators.graph import Weight
from .plans import oracle as O
from .plans.lineage import cut, fresh
from .plans.recursive import recursive_walk
from .sources.graphs import DAY, GRAPHS, table
from .sources.graphs import graph as load

BETA_SQL = "CASE WHEN o.dst = i.src THEN 2.0 WHEN EXISTS (SELECT 1 FROM edges n WHERE n.src = i.src AND n.dst = o.dst) THEN 1.0 ELSE 0.5 END"
LONG = 80
#: From this day on, lines count as appended to those before.
APPENDED = "2000-01-01 00:00:00"


def _implied_sql(g: str) -> str:
    return f"WITH {O.prepared(g, 'exponential')}, reach AS (SELECT dst AS src, m FROM pr WHERE m > 0 UNION SELECT src, deg FROM pr) SELECT r.src, r.m, e.pos, round(e.w / (SELECT cum_w FROM pr x WHERE x.src = r.src AND x.pos = r.m), 9) AS p FROM reach r JOIN (SELECT src, pos, w FROM pr) e ON e.src = r.src AND e.pos <= r.m"


def low_degree(spark, sf_dir, g, W):
    edges, w = local.store(load(spark, sf_dir, g)), W.weight("exponential", g)
    if local.fits(edges, w):
        return W._done(edges, local.low_degree_sets(edges, w))
    return index.low_degree_split(cut(graph.prepared(edges, w)))[0]


def split_agrees(spark, sf_dir, W):
    """Walkers of the degree split that got another edge than the hierarchy gives, at vertices above the threshold."""
    edges = cut(W.prepared(spark, sf_dir, "contact"))
    a, b = samplers.LowDegreeSplit(edges), samplers.HpatSampler(edges)
    big = edges.where("m > 0 AND next_deg > 8").select(F.col("edge_id").alias("walk_id"))
    x = a.sample(samplers.arrivals(edges)).select("walk_id", F.col("edge_id").alias("x"))
    y = b.sample(b.start(samplers.arrivals(edges))).select("walk_id", F.col("edge_id").alias("y"))
    return big.join(x, "walk_id", "left").join(y, "walk_id", "left").agg(F.count_if(~F.col("x").eqNullSafe(F.col("y"))).alias("other"))


def beta_pairs(spark, sf_dir, g, W):
    return W._with_beta(spark, sf_dir, g).select("arrival_id", "edge_id", "beta")


def scan_node2vec(spark, sf_dir, W):
    """Exact draws of the history-dependent walk by a scan over the candidates' modulated weights."""
    x = W._with_beta(spark, sf_dir, "contact").withColumn("wb", F.col("w") * F.col("beta"))
    walker_ = Window.partitionBy("arrival_id")
    x = x.withColumn("cum", F.sum("wb").over(walker_.orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)))
    x = x.withColumn("r", uniform(F.col("arrival_id"), F.lit(0), F.lit(0), "piece") * F.sum("wb").over(walker_))
    return x.where("cum > r AND cum - wb <= r").select(F.col("arrival_id").alias("edge_id"), F.col("edge_id").alias("chosen_edge_id"))


def rejection_trials(spark, sf_dir, W):
    made = samplers.make("rejection", load(spark, sf_dir, "contact"), W.weight("exponential", "contact"))
    return made.sample(samplers.arrivals(made.edges), count=True).select(F.col("walk_id").alias("edge_id"), F.col("trials").cast("long").alias("trials"))


def arrival_weight(spark, sf_dir):
    w = Weight("custom", arrival=F.expr(f"1 + (t - arrived) div {DAY}L"))
    return samplers.arrival_scan(load(spark, sf_dir, "contact"), w).select(F.col("walk_id").alias("edge_id"), F.col("edge_id").alias("chosen_edge_id"))


def static_walk(spark, sf_dir, W):
    program = walker.WalkProgram(W.weight("exponential", "contact"))
    return walker.WalkEngine(load(spark, sf_dir, "contact"), program, "its", temporal=False).run(W.LENGTH)


def all_hooks(spark, sf_dir, W):
    program = walker.WalkProgram(W.weight("exponential", "trade"), walker.Beta(), W.WINDOW)
    return walker.WalkEngine(load(spark, sf_dir, "trade"), program).run(2)


def stopped(spark, sf_dir, W):
    stop = lambda: (F.col("step") > 0) & (F.col("cur") % 5 == 0)
    return walker.WalkEngine(load(spark, sf_dir, "contact"), walker.WalkProgram(W.weight("exponential", "contact"), stop=stop)).run(W.LENGTH)


def sink_roundtrip(spark, sf_dir, W):
    """Hops read back from where a run has written them, the second time without walking anew."""
    path = fresh(spark, "sink")
    made = W.engine(spark, sf_dir, "contact", "exponential", "hpat")
    made.run(W.LENGTH, path=path)
    return made.run(W.LENGTH, path=path)


def corpus_lines(spark, sf_dir, W):
    path = fresh(spark, "corpus")
    walker.corpus(W.walk(spark, sf_dir, "contact", "exponential", "hpat"), path)
    return spark.read.text(path).select(F.col("value").alias("path"))


def packed_rows(spark, sf_dir, W):
    path = fresh(spark, "packed")
    walker.packed(W.walk(spark, sf_dir, "contact", "exponential", "hpat")).write.parquet(path)
    back = spark.read.parquet(path)
    text = lambda c: F.array_join(F.col(c).cast("array<string>"), " ").alias(c)
    return back.select("walk_id", text("vertices"), text("times"))


def reentered(spark, sf_dir, W):
    made = W.engine(spark, sf_dir, "contact", "exponential", "its", mode="resident")
    return resident.reentry(made.edges, made.from_vertices(), W.LENGTH, parts=4)


def out_of_core(spark, sf_dir, g, W):
    return walker.WalkEngine(load(spark, sf_dir, g), walker.WalkProgram(W.weight("exponential", g)), "out_of_core").run(W.LENGTH)


def out_of_core_io(spark, sf_dir, g, W):
    """Edges read in a step, on average: one trunk, against all candidates for a scan."""
    made = outofcore.OutOfCorePat(cut(W.prepared(spark, sf_dir, g)))
    return made.loaded(samplers.arrivals(made.edges)).agg(F.round(F.avg("pat"), 6).alias("pat"), F.round(F.avg("scan"), 6).alias("scan"))


def library_exponential(spark, sf_dir, g, W):
    """Largest difference of a weight from the library's exponential, as a share of the newest edge's."""
    e = W.weight("exponential", g).on(load(spark, sf_dir, g))
    newest = e.groupBy("src").agg(F.max("t").alias("newest"))
    exact = F.exp((F.col("t") - F.col("newest")) / F.lit(float(W.SCALE[g])))
    return e.join(newest, "src").agg(F.round(F.max(F.abs(F.col("w") / F.lit(float(1 << graph.BITS)) - exact)), 11).alias("difference"))


def walk_costs(spark, sf_dir, W):
    made = W.engine(spark, sf_dir, "contact", "exponential", mode="auto")
    return metrics.cost_on_walks(made.run(W.LENGTH), made.edges)


def sql_functions(spark, sf_dir):
    """The SQL twins of draws, alias picks and history factors."""
    register_sql(spark)
    load(spark, sf_dir, "contact").createOrReplaceTempView("cw_edges")
    return spark.sql("SELECT edge_id, round(walk_uniform(42L, edge_id, 0, 0, 'coin'), 12) AS u, alias_pick(3L, edge_id, 9929L, 7L, 0.5D) AS slot, beta_factor(src, dst, src % 2 = 0, 0.5D, 2D) AS beta FROM cw_edges")


def pieces_udtf(spark, sf_dir):
    """Pieces of the lists of each part, cut into a first load and what was appended from a day on, by the table function."""
    table_functions.register(spark)
    day = F.lit(APPENDED).cast("timestamp_ntz")
    sides = table(spark, sf_dir, "lineitem").groupBy("l_partkey").agg((-F.count_if(F.col("l_shipdate") < day)).alias("lo"), F.count_if(F.col("l_shipdate") >= day).alias("n"))
    sides.createOrReplaceTempView(name := f"sides_{uuid.uuid4().hex}")
    pieces = spark.sql(f"SELECT l_partkey, lo, n, start, size FROM {name}, LATERAL cover_pieces(lo, n)")
    return pieces.groupBy("l_partkey", "lo", "n").agg(F.sum("size").cast("long").alias("covered"))


def weighted_pick(spark, sf_dir, W):
    """Sampling as a grouped aggregate, in pandas: the edge that wins the race of each source."""
    made = table_functions.race_pick()
    e = W.weight("linear_rank", "contact").on(load(spark, sf_dir, "contact"))
    return e.groupBy("src").agg(made(F.col("src"), F.col("edge_id"), F.col("w")).alias("edge_id"))


def register(reg) -> None:
    from . import workloads as W

    rows, L = " SELECT * FROM walks", W.LENGTH
    exp_walk = lambda g, sampler, **how: O.walk_ctes(g, "exponential", sampler, L, tail=rows, **how)
    reach = "reach AS (SELECT dst AS src, m FROM pr WHERE m > 0 UNION SELECT src, deg FROM pr)"
    for g in GRAPHS:
        few = f"(SELECT r.src, r.m, pos - 1 AS slot, w FROM reach r JOIN (SELECT src, pos, w FROM pr WHERE deg <= 8) e ON e.src = r.src AND pos <= r.m)"
        reg.add(f"lowdegree_split_{g}", partial(low_degree, g=g, W=W), f"WITH {O.prepared(g, 'exponential')}, {reach} SELECT * FROM {O.alias(few, 'src, m')}")
        reg.add(f"exp_against_library_{g}", partial(library_exponential, g=g, W=W), "SELECT CAST(0 AS DOUBLE) AS difference")
        for app, kind in (("linear", "linear_rank"), ("exp", "exponential")):
            reg.add(f"walk_long_its_{app}_{g}", lambda s, d, g=g, k=kind: W.walk(s, d, g, k, "its", LONG, mode="auto"), O.long_walk(g, kind, LONG))
            reg.add(f"walk_long_{app}_{g}", lambda s, d, g=g, k=kind: W.walk(s, d, g, k, "hpat", LONG, mode="auto"))
        reg.add(f"walk_long_node2vec_{g}", lambda s, d, g=g: W.walk(s, d, g, "exponential", "hpat", LONG, beta=walker.Beta(), mode="auto"))
        reg.add(f"ooc_io_{g}", partial(out_of_core_io, g=g, W=W), f"WITH {O.prepared(g, 'exponential')}, {O.pat(10)}, {O.ARRIVALS}, a AS (SELECT f.*, {O.pick(O.u('piece'), 'pr.cum_w')} AS r FROM arr f JOIN pr ON pr.src = cur AND pr.pos = f.m) SELECT round(avg(t.len), 6) AS pat, round(avg(a.m), 6) AS scan FROM a JOIN pt t ON t.src = cur AND r > t.cum_w - t.w AND r <= t.cum_w")
    for g in W.SMALL:
        reg.add(f"beta_{g}", partial(beta_pairs, g=g, W=W), f"WITH {O.prepared(g, 'exponential')} SELECT i.edge_id AS arrival_id, o.edge_id, CAST({BETA_SQL} AS DOUBLE) AS beta FROM pr i JOIN pr o ON o.src = i.dst AND o.t > i.t")
        reg.add(f"pat_implied_{g}", lambda s, d, g=g: metrics.pat_implied(index.Pat.build(cut(W.prepared(s, d, g)))).withColumn("p", F.round("p", 9)), _implied_sql(g))
        reg.add(f"tv_implied_pat_{g}", lambda s, d, g=g: (lambda e: metrics.tv_distance(metrics.pat_implied(index.Pat.build(e)), metrics.exact(e)))(cut(W.prepared(s, d, g))), "SELECT CAST(0 AS DOUBLE) AS max_tv")
        reg.add(f"walk_its_lazy_{g}", lambda s, d, g=g: W.walk(s, d, g, "exponential", "its", candidates="lazy"), exp_walk(g, "its"))
        reg.add(f"ooc_walk_{g}", partial(out_of_core, g=g, W=W), exp_walk(g, "pat", size=10))
        for sampler in ("its", "pat", "hpat"):
            reg.add(f"walk_resident_{sampler}_{g}", lambda s, d, g=g, x=sampler: W.walk(s, d, g, "exponential", x, mode="resident"), exp_walk(g, sampler))
    reg.add("walk_alias_exp_contact", lambda s, d: W.walk(s, d, "contact", "exponential", "alias"), exp_walk("contact", "alias"))
    reg.add("sample_scan_alias_contact", partial(W._sample, g="contact", sampler="scan_alias"), O.sample_query("contact", "exponential", "alias"))
    wb = f"x AS (SELECT i.edge_id AS walk_id, 0 AS step, o.edge_id, o.pos, o.w * {BETA_SQL} AS wb FROM pr i JOIN pr o ON o.src = i.dst AND o.t > i.t), y AS (SELECT *, sum(wb::DOUBLE) OVER (PARTITION BY walk_id ORDER BY pos ROWS UNBOUNDED PRECEDING) AS cum, sum(wb::DOUBLE) OVER (PARTITION BY walk_id) AS total FROM x)"
    reg.add("sample_scan_node2vec_contact", partial(scan_node2vec, W=W), f"WITH {O.prepared('contact', 'exponential')}, {wb} SELECT walk_id AS edge_id, edge_id AS chosen_edge_id FROM y WHERE cum > {O.u('piece')} * total AND cum - wb <= {O.u('piece')} * total")
    reg.add("split_agreement_contact", partial(split_agrees, W=W), "SELECT CAST(0 AS BIGINT) AS other")
    tries = f"(SELECT f.*, most, trial, {O.pick(O.u(O.Salt('slot', 'trial')), 'f.m')} AS spot FROM (SELECT *, unnest(range(0, 500)) AS trial FROM arr) f JOIN (SELECT src, w AS most FROM pr WHERE pos = 1) t ON t.src = cur)"
    reg.add("rejection_trials_contact", partial(rejection_trials, W=W), f"WITH {O.prepared('contact', 'exponential')}, {O.ARRIVALS} SELECT walk_id AS edge_id, min(trial) + 1 AS trials FROM {tries} f JOIN (SELECT src, pos, w FROM pr) e ON e.src = cur AND e.pos = spot WHERE {O.u(O.Salt('coin', 'trial'))} * most < w GROUP BY 1")
    reg.add("sample_arrival_weight_contact", arrival_weight, f"WITH {O.edges('contact')} SELECT walk_id AS edge_id, min_by(edge_id, (-ln({O.u(O.Salt('race', 'edge_id'))}) / w, edge_id)) AS chosen_edge_id FROM (SELECT i.edge_id AS walk_id, 0 AS step, o.edge_id, 1 + (o.t - i.t) // {DAY} AS w FROM edges i JOIN edges o ON o.src = i.dst AND o.t > i.t) GROUP BY 1")
    untimed = O.walk_ctes("contact", "exponential", "its", L, tail=rows).replace("coalesce(m, 0) AS m FROM placed LEFT JOIN later USING (edge_id)", "coalesce(d.all, 0) AS m FROM placed LEFT JOIN (SELECT src AS v, count(*) AS all FROM edges GROUP BY 1) d ON v = placed.dst").replace("d.all", 'd."all"').replace("AS all FROM edges", 'AS "all" FROM edges')
    reg.add("walk_static_contact", partial(static_walk, W=W), untimed)
    reg.add("program_node2vec_interval_trade", partial(all_hooks, W=W), W._in_window(O.node2vec_walk("trade", 2, 0.5, 2.0)))
    reg.add("program_stop_contact", partial(stopped, W=W), exp_walk("contact", "hpat", go="(step = 0 OR cur % 5 <> 0)"))
    reg.add("walk_sink_roundtrip", partial(sink_roundtrip, W=W), exp_walk("contact", "hpat"))
    paths = " SELECT min_by(src, step)::VARCHAR || ' ' || string_agg(dst::VARCHAR, ' ' ORDER BY step) AS path FROM walks GROUP BY walk_id"
    reg.add("walk_corpus_contact", partial(corpus_lines, W=W), O.walk_ctes("contact", "exponential", "hpat", L, tail=paths))
    reg.add("walk_packed_contact", partial(packed_rows, W=W), O.walk_ctes("contact", "exponential", "hpat", L, tail=" SELECT walk_id, min_by(src, step)::VARCHAR || ' ' || string_agg(dst::VARCHAR, ' ' ORDER BY step) AS vertices, string_agg(t::VARCHAR, ' ' ORDER BY step) AS times FROM walks GROUP BY walk_id"))
    reg.add("walk_reentry_contact", partial(reentered, W=W), exp_walk("contact", "its"))
    reg.add("walk_recursive_contact", lambda s, d: recursive_walk(cut(W.prepared(s, d, "contact")), L), exp_walk("contact", "its"))
    reg.add("cost_walk_contact", partial(walk_costs, W=W), O.walk_ctes("contact", "exponential", "hpat", L, tail=", " + W._cost_rows("SELECT p.m, b.cum_w AS total, v.most, v.ts FROM walks w JOIN walks n ON n.walk_id = w.walk_id AND n.step = w.step + 1 JOIN (SELECT DISTINCT src, dst, t, m FROM pr) p ON p.src = w.src AND p.dst = w.dst AND p.t = w.t JOIN (SELECT src, pos, cum_w FROM pr) b ON b.src = w.dst AND b.pos = p.m", "v.src = w.dst")))
    reg.add("cost_vs_degree_activity", lambda s, d: metrics.cost_by_degree(cut(W.prepared(s, d, "activity"))), f"WITH {O.prepared('activity', 'exponential')}, " + W._cost_rows("SELECT i.m, b.cum_w AS total, v.most, v.ts, v.deg FROM pr i JOIN pr b ON b.src = i.dst AND b.pos = i.m", "v.src = i.dst", by="length(ltrim(format('{:b}', deg), '0'))"))
    reg.add("fn_sql_twins_contact", sql_functions, f"WITH {O.edges('contact')} SELECT edge_id, round({O.u('coin', 'edge_id', '0')}, 12) AS u, CASE WHEN 0.5 * 9929 < edge_id THEN 3::BIGINT ELSE 7::BIGINT END AS slot, CASE WHEN src = dst THEN 2.0::DOUBLE WHEN src % 2 = 0 THEN 1.0::DOUBLE ELSE 0.5::DOUBLE END AS beta FROM edges")
    reg.add("fn_cover_udtf", pieces_udtf, f"SELECT l_partkey, -count(*) FILTER (l_shipdate < TIMESTAMP '{APPENDED}') AS lo, count(*) FILTER (l_shipdate >= TIMESTAMP '{APPENDED}') AS n, count(l_shipdate) AS covered FROM lineitem GROUP BY 1")
    reg.add("fn_weighted_pick_contact", partial(weighted_pick, W=W), f"WITH {O.edges('contact')}, x AS (SELECT *, src AS walk_id, 0 AS step, {O.weight('linear_rank', 'contact')} AS w FROM edges) SELECT src, min_by(edge_id, (-ln({O.u(O.Salt('race', 'edge_id'))}) / w, edge_id)) AS edge_id FROM x GROUP BY 1")
