"""Registered queries, one for each method, variant, baseline, measure and operator, and the SQL they are checked by."""

from __future__ import annotations

from functools import cache, partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import methods
from .functions.draws import TOP_LEVEL, decompose
from .operators import alias, graph, index, local, metrics, samplers, walker
from .operators.baselines import embedding_walker
from .operators.graph import Weight
from .plans import oracle as O
from .plans import relational
from .plans.lineage import cut
from .sources import formats
from .sources.graphs import DAY, GRAPHS, SCALE, lines, table
from .sources.graphs import graph as load
from .streaming import queries as streams

SMALL = ("contact", "basket")
LENGTH = 5
KINDS = {"linear_time": "linear_time", "linear_rank": "linear_rank", "exp": "exponential", "uniform": "uniform"}


def weight(kind: str, g: str) -> Weight:
    return Weight(kind, scale=SCALE[g])


def prepared(spark, sf_dir, g, kind="exponential") -> DataFrame:
    return graph.prepared(load(spark, sf_dir, g), weight(kind, g))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return walk(spark, sf_dir, "contact", "exponential", "hpat", 10)


def engine(spark, sf_dir, g, kind, sampler="hpat", beta=None, **how) -> walker.WalkEngine:
    return walker.WalkEngine(load(spark, sf_dir, g), walker.WalkProgram(weight(kind, g), beta), sampler, **how)


def walk(spark, sf_dir, g, kind, sampler, length=LENGTH, walks=1, beta=None, **how) -> DataFrame:
    return engine(spark, sf_dir, g, kind, sampler, beta, **how).run(length, walks)


class Registry:
    def __init__(self):
        self.made: dict[str, object] = {}
        self.sql: dict[str, str] = {}

    def add(self, name: str, build, sql: str | None = None):
        self.made[name] = build
        if sql:
            self.sql[name] = sql


def _round(df: DataFrame, *cols: str) -> DataFrame:
    return df.withColumns({c: F.round(c, 9) for c in cols})


def _probabilities(reg: Registry):
    for g in GRAPHS:
        reg.add(f"prob_static_{g}", lambda s, d, g=g: weight("linear_rank", g).on(load(s, d, g)).groupBy("src", "dst", "t").agg(F.sum("w").alias("w")).join(weight("linear_rank", g).on(load(s, d, g)).groupBy("src").agg(F.sum("w").alias("all")), "src").select("src", "dst", "t", F.round(F.col("w") / F.col("all"), 9).alias("p")), f"WITH {O.edges(g)}, x AS (SELECT *, {O.weight('linear_rank', g)} AS w FROM edges) SELECT src, dst, t, round(sum(w) / (SELECT sum(w) FROM x y WHERE y.src = x.src), 9) AS p FROM x GROUP BY 1, 2, 3")
        for kind in KINDS.values():
            reg.add(f"weight_{kind}_{g}", lambda s, d, g=g, k=kind: weight(k, g).on(load(s, d, g)).select("edge_id", "w"), f"WITH {O.edges(g)} SELECT edge_id, CAST({O.weight(kind, g)} AS BIGINT) AS w FROM edges")
        reg.add(f"interval_{g}", lambda s, d, g=g: _middle(load(s, d, g)), f"WITH {O.edges(g)} SELECT * FROM edges WHERE t BETWEEN 1704931200000000 AND 1705795200000000 OR t BETWEEN 883612800000000 AND 946684800000000")
        reg.add(f"positions_{g}", lambda s, d, g=g: graph.with_positions(load(s, d, g)).select("edge_id", "pos", "deg"), f"WITH {O.edges(g)} SELECT edge_id, row_number() OVER (PARTITION BY src ORDER BY t DESC, dst, edge_id) AS pos, count(*) OVER (PARTITION BY src) AS deg FROM edges")
        reg.add(f"candidates_{g}", lambda s, d, g=g: graph.candidate_sizes(load(s, d, g)).select("edge_id", "m"), f"WITH {O.edges(g)} SELECT i.edge_id, count(o.edge_id) AS m FROM edges i LEFT JOIN edges o ON o.src = i.dst AND o.t > i.t GROUP BY 1")
        reg.add(f"prune_{g}", lambda s, d, g=g: graph.prune_unreachable(load(s, d, g)).select("edge_id", "src", "dst", "t"), f"WITH {O.edges(g)} SELECT * FROM edges e WHERE t > (SELECT min(t) FROM edges i WHERE i.dst = e.src)")
        reg.add(f"graph_stats_{g}", lambda s, d, g=g: graph.stats(load(s, d, g)), f"WITH {O.edges(g)} SELECT (SELECT count(*) FROM edges) AS e, (SELECT max(c) FROM (SELECT count(*) c FROM edges GROUP BY src)) AS max_deg, (SELECT count(DISTINCT src) FROM edges) AS sources, (SELECT CAST(sum(c - 1) AS BIGINT) FROM (SELECT count(*) c FROM edges GROUP BY src, t)) AS ties, (SELECT count(*) FROM (SELECT src FROM edges UNION SELECT dst FROM edges)) AS v")
        reg.add(f"its_cdf_{g}", lambda s, d, g=g: prepared(s, d, g).select("edge_id", "pos", "cum_w"), f"WITH {O.prepared(g, 'exponential')} SELECT edge_id, pos, cum_w FROM pr")
        reg.add(f"acceptance_ratio_{g}", lambda s, d, g=g: metrics.acceptance(prepared(s, d, g)), f"WITH {O.prepared(g, 'exponential')} SELECT a.edge_id, round(b.cum_w / (a.m * (SELECT max(w) FROM pr x WHERE x.src = a.dst)), 9) AS ratio FROM pr a JOIN pr b ON b.src = a.dst AND b.pos = a.m")
        reg.add(f"adjacency_{g}", lambda s, d, g=g: walker.Beta().adjacency(load(s, d, g)).select("prev", "cand"), f"WITH {O.edges(g)} SELECT DISTINCT src AS prev, dst AS cand FROM edges")
        reg.add(f"static_vs_temporal_paths_{g}", partial(_two_hops, g=g), f"WITH {O.edges(g)}, x AS (SELECT i.t AS a, o.t AS b FROM edges i JOIN edges o ON o.src = i.dst) SELECT count(*) FILTER (b > a) AS temporal, count(*) AS every FROM x")
    for g in SMALL:
        for name, kind in (("linear", "linear_rank"), ("exp", "exponential")):
            reg.add(f"prob_{name}_{g}", lambda s, d, g=g, k=kind: _temporal(prepared(s, d, g, k)), f"WITH {O.prepared(g, kind)}, x AS (SELECT i.edge_id AS arrival_id, o.edge_id, o.w FROM pr i JOIN pr o ON o.src = i.dst AND o.t > i.t) SELECT arrival_id, edge_id, round(w / sum(w) OVER (PARTITION BY arrival_id), 9) AS p FROM x")
        reg.add(f"gamma_bruteforce_{g}", lambda s, d, g=g: graph.candidate_edges(load(s, d, g)), f"WITH {O.edges(g)} SELECT i.edge_id AS arrival_id, o.edge_id FROM edges i JOIN edges o ON o.src = i.dst AND o.t > i.t")
        beta = f"CASE WHEN o.dst = i.src THEN 2.0 WHEN EXISTS (SELECT 1 FROM edges n WHERE n.src = i.src AND n.dst = o.dst) THEN 1.0 ELSE 0.5 END"
        reg.add(f"prob_node2vec_{g}", partial(_node2vec, g=g), f"WITH {O.prepared(g, 'exponential')}, x AS (SELECT i.edge_id AS arrival_id, o.edge_id, o.w * {beta} AS w FROM pr i JOIN pr o ON o.src = i.dst AND o.t > i.t) SELECT arrival_id, edge_id, round(w / sum(w) OVER (PARTITION BY arrival_id), 9) AS p FROM x")
        reg.add(f"beta_trials_{g}", partial(_beta_trials, g=g), f"WITH {O.prepared(g, 'exponential')}, x AS (SELECT i.edge_id AS arrival_id, o.w, o.w * {beta} AS wb FROM pr i JOIN pr o ON o.src = i.dst AND o.t > i.t) SELECT arrival_id, round(2.0 * sum(w) / sum(wb), 9) AS trials FROM x GROUP BY 1")
    custom = "CAST(floor(l_extendedprice * exp((t - max(t) OVER (PARTITION BY src)) / %d::DOUBLE)) AS BIGINT) + 1" % SCALE["trade"]
    reg.add("weight_custom_trade", _custom, f"WITH {O.edges('trade')} SELECT edge_id, {custom} AS w FROM edges JOIN {O.LINE} ON line_id = edge_id // 2")
    reg.add("exp_shift_invariance_contact", _shift, "SELECT CAST(0 AS DOUBLE) AS max_difference")


def _middle(g: DataFrame) -> DataFrame:
    return graph.interval(g, 1704931200000000, 1705795200000000).unionByName(graph.interval(g, 883612800000000, 946684800000000))


def _two_hops(spark, sf_dir, g):
    """How many pairs of edges follow each other, in time and without; told by counts, no pair is made."""
    sizes = graph.candidate_sizes(Weight("uniform").on(load(spark, sf_dir, g)))
    return sizes.agg(F.sum("m").alias("temporal"), F.sum("next_deg").alias("every"))


def _pairs(edges: DataFrame) -> DataFrame:
    a = edges.select(F.col("edge_id").alias("arrival_id"), F.col("src").alias("prev"), F.col("dst").alias("v"), "m")
    return a.join(edges.select(F.col("src").alias("v"), "edge_id", F.col("dst").alias("cand"), "pos", "w", "t"), "v").where("pos <= m")


def _temporal(edges: DataFrame) -> DataFrame:
    from pyspark.sql import Window

    return _pairs(edges).select("arrival_id", "edge_id", F.round(F.col("w") / F.sum("w").over(Window.partitionBy("arrival_id")), 9).alias("p"))


def _with_beta(spark, sf_dir, g):
    return walker.Beta().on(_pairs(prepared(spark, sf_dir, g)), walker.Beta().adjacency(load(spark, sf_dir, g)))


def _node2vec(spark, sf_dir, g):
    from pyspark.sql import Window

    edges, w = local.store(load(spark, sf_dir, g)), weight("exponential", g)
    if local.fits(edges, w) and local.narrow(edges):
        return _round(local.node2vec(edges, w, walker.Beta()), "p")
    local.discard(edges)
    x = _with_beta(spark, sf_dir, g).withColumn("wb", F.col("w") * F.col("beta"))
    return x.select("arrival_id", "edge_id", F.round(F.col("wb") / F.sum("wb").over(Window.partitionBy("arrival_id")), 9).alias("p"))


def _beta_trials(spark, sf_dir, g):
    x = _with_beta(spark, sf_dir, g)
    return x.groupBy("arrival_id").agg(F.round(2.0 * F.sum("w") / F.sum(F.col("w") * F.col("beta")), 9).alias("trials"))


def _custom(spark, sf_dir):
    from pyspark.sql import Window

    line = lines(spark, sf_dir).select(F.explode(F.expr("array(line_id * 2, line_id * 2 + 1)")).alias("edge_id"), "l_extendedprice")
    newest = F.max("t").over(Window.partitionBy("src"))
    w = F.floor(F.col("l_extendedprice") * F.exp((F.col("t") - newest) / F.lit(float(SCALE["trade"])))) + 1
    return Weight("custom", column=w).on(load(spark, sf_dir, "trade").join(line, "edge_id")).select("edge_id", "w")


def _shift(spark, sf_dir):
    """Probabilities with weights shifted by the arrival time, against those without."""
    from pyspark.sql import Window

    g = load(spark, sf_dir, "contact")
    a = g.select(F.col("edge_id").alias("arrival_id"), F.col("dst").alias("v"), F.col("t").alias("t_in"))
    x = a.join(g.select(F.col("src").alias("v"), "edge_id", "t"), "v").where("t > t_in")
    by = Window.partitionBy("arrival_id")
    w1, w2 = F.exp((F.col("t") - F.col("t_in")) / float(7 * DAY)), F.exp((F.col("t") - F.max("t").over(by)) / float(7 * DAY))
    x = x.withColumn("w1", w1).withColumn("w2", w2)
    diff = F.abs(F.col("w1") / F.sum("w1").over(by) - F.col("w2") / F.sum("w2").over(by))
    return x.select(diff.alias("d")).agg(F.round(F.max("d"), 9).alias("max_difference"))


def _indexes(reg: Registry):
    for g in GRAPHS:
        for label, size in (("", "sqrt"), ("_fixed10", 10)):
            reg.add(f"pat_trunks{label}_{g}", lambda s, d, g=g, z=size: index.Pat.build(prepared(s, d, g), z).trunks, f"WITH {O.prepared(g, 'exponential')}, {O.pat(size)} SELECT * FROM pt")
        reg.add(f"pat_slots_{g}", lambda s, d, g=g: index.Pat.build(prepared(s, d, g)).slots, f"WITH {O.prepared(g, 'exponential')}, {O.pat()} SELECT * FROM ps")
        reg.add(f"hpat_trunks_{g}", lambda s, d, g=g: index.Hpat.build(prepared(s, d, g)).trunks, f"WITH {O.prepared(g, 'exponential')}, {O.hpat()} SELECT * FROM ht")
        reg.add(f"hpat_slots_{g}", lambda s, d, g=g: index.Hpat.build(prepared(s, d, g)).slots, f"WITH {O.prepared(g, 'exponential')}, {O.hpat()} SELECT * FROM hs")
        reg.add(f"aux_index_{g}", partial(_aux, g=g), f"WITH {O.edges(g)}, s AS (SELECT unnest(range(1, (SELECT max(c) FROM (SELECT count(*) c FROM edges GROUP BY src)) + 1)) AS m) SELECT m, string_agg(k || ':' || i, ',' ORDER BY k DESC) AS pieces FROM {O.PIECES.format('s')} GROUP BY 1")
        reg.add(f"aux_weighted_{g}", partial(_aux_weighted, g=g), f"WITH {O.prepared(g, 'exponential')}, {O.hpat()}, reach AS (SELECT dst AS src, m FROM pr WHERE m > 0 UNION SELECT src, deg FROM pr) SELECT r.src, r.m, CAST(sum(t.w) AS BIGINT) AS total, count(*) AS pieces FROM reach r JOIN {O.PIECES.format('(SELECT DISTINCT m FROM reach)')} p USING (m) JOIN ht t ON t.src = r.src AND t.k = p.k AND t.i = p.i GROUP BY 1, 2")
        cost = _cost_sql(g)
        reg.add(f"cost_edges_{g}", lambda s, d, g=g: metrics.cost_edges(prepared(s, d, g)), cost)
        reg.add(f"index_size_{g}", lambda s, d, g=g: index.sizes(prepared(s, d, g, "uniform")), f"WITH {O.prepared(g, 'uniform')}, v AS (SELECT DISTINCT src, deg, {O.ts('sqrt')} AS ts FROM pr) SELECT 'scan' AS structure, 0 AS slots UNION ALL SELECT 'its', count(*) FROM pr UNION ALL SELECT 'rejection', count(*) FROM v UNION ALL SELECT 'pat', CAST(sum(deg + ceil(deg / ts)) AS BIGINT) FROM v UNION ALL SELECT 'hpat', CAST(sum((deg >> k) << k) AS BIGINT) FROM (SELECT deg, unnest(range(0, 40)) AS k FROM v) UNION ALL SELECT 'alias_versions', CAST(sum(m) AS BIGINT) FROM (SELECT DISTINCT dst, m FROM pr)")
    for g in SMALL:
        reg.add(f"alias_versions_{g}", lambda s, d, g=g: index.alias_versions(prepared(s, d, g)), f"WITH {O.prepared(g, 'exponential')}, av AS (SELECT r.src, r.m, pos - 1 AS slot, w FROM (SELECT DISTINCT dst AS src, m FROM pr WHERE m > 0) r JOIN (SELECT src, pos, w FROM pr) e ON e.src = r.src AND pos <= r.m) SELECT * FROM {O.alias('av', 'src, m')}")
        reg.add(f"tv_implied_hpat_{g}", lambda s, d, g=g: _tv(prepared(s, d, g)), "SELECT CAST(0 AS DOUBLE) AS max_tv")
        reg.add(f"hpat_implied_{g}", lambda s, d, g=g: metrics.hpat_implied(index.Hpat.build(prepared(s, d, g))).withColumn("p", F.round("p", 9)), f"WITH {O.prepared(g, 'exponential')}, reach AS (SELECT dst AS src, m FROM pr WHERE m > 0 UNION SELECT src, deg FROM pr) SELECT r.src, r.m, e.pos, round(e.w / (SELECT cum_w FROM pr x WHERE x.src = r.src AND x.pos = r.m), 9) AS p FROM reach r JOIN (SELECT src, pos, w FROM pr) e ON e.src = r.src AND e.pos <= r.m")
        mix = f"WITH {O.prepared(g, 'exponential')}, {O.pat()}, a AS (SELECT edge_id, dst, m FROM pr WHERE m > 0) SELECT round(avg(whole / total), 9) AS whole_share FROM (SELECT a.edge_id, sum(e.w) AS total, sum(CASE WHEN t.start + t.len - 1 <= a.m THEN e.w ELSE 0 END) AS whole FROM a JOIN (SELECT src, pos, trunk, w FROM pe) e ON e.src = a.dst AND e.pos <= a.m JOIN pt t ON t.src = e.src AND t.trunk = e.trunk GROUP BY 1)"
        reg.add(f"pat_case_mix_{g}", lambda s, d, g=g: metrics.pat_case_mix(index.Pat.build(prepared(s, d, g)), prepared(s, d, g)), mix)
    reg.add("alias_static_trade", lambda s, d: alias.build_alias(prepared(s, d, "trade").select("src", (F.col("pos") - 1).alias("slot"), "w"), ["src"]), f"WITH {O.prepared('trade', 'exponential')} SELECT * FROM {O.alias('(SELECT src, pos - 1 AS slot, w FROM pr)', 'src')}")
    implied = "SELECT src, slot, CAST(w * count(*) OVER (PARTITION BY src) AS BIGINT) AS x FROM (SELECT src, pos - 1 AS slot, w FROM pr)"
    for name, build in (("sweep", alias.build_alias), ("arrow", alias.build_alias_arrow)):
        reg.add(f"alias_implied_{name}_contact", lambda s, d, b=build: alias.implied(b(prepared(s, d, "contact").select("src", (F.col("pos") - 1).alias("slot"), "w"), ["src"]), ["src"]), f"WITH {O.prepared('contact', 'exponential')} {implied}")
    reg.add("decompose_sizes", _decomposed, f"SELECT m, k, i FROM {O.PIECES.format('(SELECT DISTINCT p_partkey AS m FROM part)')}")


def _decomposed(spark, sf_dir):
    """Every key of the parts as the size of a candidate set, from 1 on, and its pieces."""
    sizes = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("m")).distinct()
    return sizes.select("m", F.explode(decompose("m", TOP_LEVEL)).alias("p")).select("m", "p.k", "p.i")


def _cost_rows(rows: str, on: str, by: str | None = None) -> str:
    """The closed costs of ``rows`` of ``m, total`` and, from the vertex joined ``on``, ``most, ts, deg``."""
    lg = lambda x: f"length(ltrim(format('{{:b}}', CAST({x} AS BIGINT)), '0'))"
    pop = "bit_count(m)"
    costs = {
        "scan": "m",
        "its": lg("m"),
        "rejection": "m * most / total",
        "pat": f"{lg('(m + ts - 1) // ts')} + CASE WHEN m % ts = 0 THEN 1 ELSE {lg('m % ts')} END",
        "hpat": f"{lg(pop)} + 1",
        "hpat_noaux": f"{lg(pop)} + 1 + {pop}",
    }
    vertex = f" JOIN (SELECT src, max(w) AS most, any_value(deg) AS deg, any_value({O.ts('sqrt')}) AS ts FROM pr GROUP BY 1) v ON {on}"
    key, group = (f"{by} AS bits, ", f" GROUP BY {by}") if by else ("", "")
    each = " UNION ALL ".join(f"SELECT {key}'{k}' AS sampler, round(avg(CAST({v} AS DOUBLE)), 6) AS mean_cost FROM a{group}" for k, v in costs.items())
    return f"a AS MATERIALIZED ({rows}{vertex}) {each}"


def _cost_sql(g: str) -> str:
    return f"WITH {O.prepared(g, 'exponential')}, " + _cost_rows("SELECT i.m, b.cum_w AS total, v.most, v.ts FROM pr i JOIN pr b ON b.src = i.dst AND b.pos = i.m", "v.src = i.dst")


def _aux(spark, sf_dir, g):
    most = load(spark, sf_dir, g).groupBy("src").count().agg(F.max("count")).first()[0]
    return index.aux_index(spark, most).select("m", F.array_join(F.transform("pieces", lambda p: F.concat_ws(":", p["k"], p["i"])), ",").alias("pieces"))


def _aux_weighted(spark, sf_dir, g):
    edges, w = local.store(load(spark, sf_dir, g)), weight("exponential", g)
    if local.fits(edges, w):
        return _done(edges, local.weighted_sets(edges, w))
    return index.weighted_aux(index.Hpat.build(graph.prepared(edges, w))).select("src", "m", "total", F.size("pieces").cast("long").alias("pieces"))


def _done(edges: DataFrame, out: DataFrame) -> DataFrame:
    """``out`` is written; the edges it was made from are not needed any more."""
    local.discard(edges)
    return out


def _tv(edges):
    return cut(metrics.hpat_tv(index.Hpat.build(cut(edges))))


def _sample(spark, sf_dir, g, sampler, kind="exponential"):
    edges, w = load(spark, sf_dir, g), weight(kind, g)
    if sampler in local.SAMPLERS:
        edges = local.store(edges)
        if local.fits(edges, w):
            return _done(edges, local.sample(edges, w, sampler))
    made = samplers.make(sampler, edges, w)
    out = made.sample(made.start(samplers.arrivals(made.edges)))
    return out.select(F.col("walk_id").alias("edge_id"), F.col("edge_id").alias("chosen_edge_id"))


def _samples_and_walks(reg: Registry):
    for sampler in ("its", "pat", "hpat", "hpat_noaux"):
        for g in GRAPHS:
            reg.add(f"sample_{sampler}_{g}", partial(_sample, g=g, sampler=sampler), O.sample_query(g, "exponential", sampler))
    for sampler in ("scan", "race", "rejection", "alias"):
        for g in SMALL:
            reg.add(f"sample_{sampler}_{g}", partial(_sample, g=g, sampler=sampler), O.sample_query(g, "exponential", sampler))
    for g in GRAPHS:  # the trials of the SQL do not suffice at hubs
        if g not in SMALL:
            reg.add(f"sample_rejection_{g}", partial(_sample, g=g, sampler="rejection"))
    rows = " SELECT * FROM walks"
    for app, kind in KINDS.items():
        for sampler in ("its", "pat", "hpat"):
            for g in SMALL:
                reg.add(f"walk_{sampler}_{app}_{g}", partial(walk, g=g, kind=kind, sampler=sampler), O.walk_ctes(g, kind, sampler, LENGTH, tail=rows))
    for g in ("trade", "activity"):
        reg.add(f"walk_hpat_exp_{g}", partial(walk, g=g, kind="exponential", sampler="hpat"), O.walk_ctes(g, "exponential", "hpat", LENGTH, tail=rows))
    reg.add("walk_scan_exp_contact", partial(walk, g="contact", kind="exponential", sampler="scan"), O.walk_ctes("contact", "exponential", "scan", LENGTH, tail=rows))
    reg.add("walk_rejection_exp_contact", partial(walk, g="contact", kind="exponential", sampler="rejection"), O.walk_ctes("contact", "exponential", "rejection", LENGTH, tail=rows))
    reg.add("walk_hpat_node2vec_contact", lambda s, d: walk(s, d, "contact", "exponential", "hpat", 3, beta=walker.Beta()), O.node2vec_walk("contact", 3, 0.5, 2.0))
    reg.add("walk_resident_node2vec_contact", lambda s, d: walk(s, d, "contact", "exponential", "hpat", 3, beta=walker.Beta(), mode="resident"), O.node2vec_walk("contact", 3, 0.5, 2.0))
    reg.add("walk_embedding_baseline_contact", lambda s, d: embedding_walker(prepared(s, d, "contact"), LENGTH), O.walk_ctes("contact", "exponential", "its", LENGTH, tail=rows))
    reg.add("walk_two_per_vertex_contact", lambda s, d: walk(s, d, "contact", "exponential", "hpat", walks=2), O.walk_ctes("contact", "exponential", "hpat", LENGTH, walks=2, tail=rows))
    reg.add("walk_from_edges_contact", _from_edges, O.walk_ctes("contact", "exponential", "hpat", LENGTH, starts="t < (SELECT min(t) FROM edges) + 86400000000", tail=rows))
    reg.add("program_interval_trade", _program, _in_window(O.walk_ctes("trade", "exponential", "hpat", 3, tail=rows)))
    base = lambda tail: O.walk_ctes("contact", "exponential", "hpat", LENGTH, tail=tail)
    w = lambda s, d: walk(s, d, "contact", "exponential", "hpat")
    reg.add("path_violations_contact", lambda s, d: walker.violations(w(s, d)).agg(F.count(F.lit(1)).alias("n")), "SELECT CAST(0 AS BIGINT) AS n")
    reg.add("walk_lengths_contact", lambda s, d: w(s, d).groupBy("walk_id").agg(F.count(F.lit(1)).alias("hops")).groupBy("hops").agg(F.count(F.lit(1)).alias("walks")), base(" SELECT hops, count(*) AS walks FROM (SELECT walk_id, count(*) AS hops FROM walks GROUP BY 1) GROUP BY 1"))
    reg.add("walk_paths_contact", lambda s, d: walker.to_paths(w(s, d)), base(" SELECT walk_id, min_by(src, step)::VARCHAR || ' ' || string_agg(dst::VARCHAR, ' ' ORDER BY step) AS path FROM walks GROUP BY 1"))
    reg.add("walk_visits_contact", lambda s, d: w(s, d).groupBy("dst").agg(F.count(F.lit(1)).alias("visits")), base(" SELECT dst, count(*) AS visits FROM walks GROUP BY 1"))
    reg.add("walk_span_contact", lambda s, d: w(s, d).groupBy("walk_id").agg((F.max("t") - F.min("t")).alias("span"), F.count(F.lit(1)).alias("hops")), base(" SELECT walk_id, max(t) - min(t) AS span, count(*) AS hops FROM walks GROUP BY 1"))
    ctx = ", v AS (SELECT walk_id, step + 1 AS spot, dst AS v FROM walks UNION ALL SELECT walk_id, 0, src FROM walks WHERE step = 0), cp AS (SELECT a.v AS centre, b.v AS context, count(*) AS n FROM v a JOIN v b ON a.walk_id = b.walk_id AND a.spot <> b.spot AND abs(a.spot - b.spot) <= 2 GROUP BY 1, 2)"
    reg.add("walk_pairs_contact", lambda s, d: walker.context_pairs(w(s, d)), base(ctx + " SELECT * FROM cp"))
    reg.add("walk_linkpred_contact", lambda s, d: walker.link_candidates(w(s, d), load(s, d, "contact")), base(ctx + " SELECT * FROM cp WHERE centre <> context AND NOT EXISTS (SELECT 1 FROM edges WHERE src = centre AND dst = context)"))
    reg.add("app_simrank_basket", lambda s, d: _round(walker.simrank_meetings(walk(s, d, "basket", "exponential", "hpat", 3)), "score"), O.walk_ctes("basket", "exponential", "hpat", 3, tail=" SELECT a.walk_id AS a, b.walk_id AS b, round(pow(0.8, min(a.step) + 1), 9) AS score FROM walks a JOIN walks b ON a.step = b.step AND a.dst = b.dst AND a.walk_id < b.walk_id GROUP BY 1, 2"))
    reg.add("app_ppr_trade", _ppr, O.walk_ctes("trade", "exponential", "its", LENGTH, tail=f", e AS (SELECT *, {O.u('restart')} < 0.15 AS stop FROM walks), k AS (SELECT *, coalesce(max(CAST(stop AS INT)) OVER (PARTITION BY walk_id ORDER BY step ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS gone FROM e) SELECT dst, count(*) AS visits FROM k WHERE gone = 0 GROUP BY 1"))
    reg.add("app_metapath_trade", _metapath, O.walk_ctes("trade", "exponential", "its", 3, tail=rows, only="src % 2 = 0"))
    reg.add("app_simrank_vertices_basket", lambda s, d: _round(walker.simrank_by_vertex(walk(s, d, "basket", "exponential", "hpat", 3)), "score"), O.walk_ctes("basket", "exponential", "hpat", 3, tail=" SELECT step, dst, n * (n - 1) // 2 AS pairs, round(n * (n - 1) // 2 * pow(0.8, step + 1), 9) AS score FROM (SELECT step, dst, count(*) AS n FROM walks GROUP BY 1, 2) WHERE n > 1"))
    reg.add("walk_rollup_trade", _rollup, O.walk_ctes("trade", "exponential", "hpat", LENGTH, tail=" SELECT n_name, count(*) AS visits FROM walks JOIN supplier ON dst = s_suppkey * 2 + 1 JOIN nation ON n_nationkey = s_nationkey GROUP BY 1"))


def _from_edges(spark, sf_dir):
    g = load(spark, sf_dir, "contact")
    first = g.agg(F.min("t")).first()[0]
    return walker.WalkEngine(g, walker.WalkProgram(weight("exponential", "contact"))).run(LENGTH, starts=g.where(F.col("t") < first + DAY))


WINDOW = (883612800000000, 946684800000000)


def _program(spark, sf_dir):
    return walker.WalkEngine(load(spark, sf_dir, "trade"), walker.WalkProgram(weight("exponential", "trade"), window=WINDOW)).run(3)


def _in_window(sql: str) -> str:
    body = O.EDGES["trade"]
    return sql.replace(f"edges AS ({body})", f"edges AS (SELECT * FROM ({body}) WHERE t BETWEEN {WINDOW[0]} AND {WINDOW[1]})")


def _ppr(spark, sf_dir):
    """Visits of walks that end with probability 0.15 after each hop."""
    from pyspark.sql import Window

    hops = walk(spark, sf_dir, "trade", "exponential", "its")
    ends = walker.restarts(F.col("walk_id"), F.col("step"), 0.15).cast("int")
    gone = F.coalesce(F.max("ends").over(Window.partitionBy("walk_id").orderBy("step").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return hops.withColumn("ends", ends).withColumn("gone", gone).where("gone = 0").groupBy("dst").agg(F.count(F.lit(1)).alias("visits"))


def _metapath(spark, sf_dir):
    """Customer to supplier to customer to supplier."""
    g = local.store(load(spark, sf_dir, "trade"))
    kinds, w, pattern = _kinds(g), weight("exponential", "trade"), ["supplier", "customer"]
    out = local.metapath(g, kinds, pattern, w, 3) if local.fits(g, w) else None
    if out is None:
        g = load(spark, sf_dir, "trade")
        out = walker.MetapathEngine(g, _kinds(g), pattern, w).run(3)
    return out


def _kinds(g: DataFrame) -> DataFrame:
    return graph.vertices(g).select("v", F.when(F.col("v") % 2 == 1, "supplier").otherwise("customer").alias("kind"))


def _rollup(spark, sf_dir):
    supp = spark.read.parquet(f"{sf_dir}/supplier.parquet").select((F.col("s_suppkey") * 2 + 1).alias("dst"), F.col("s_nationkey").alias("n_nationkey"))
    names = spark.read.parquet(f"{sf_dir}/nation.parquet").select("n_nationkey", "n_name")
    return walk(spark, sf_dir, "trade", "exponential", "hpat").join(supp, "dst").join(names, "n_nationkey").groupBy("n_name").agg(F.count(F.lit(1)).alias("visits"))


@cache
def _registry() -> Registry:
    reg = Registry()
    _probabilities(reg)
    _indexes(reg)
    _samples_and_walks(reg)
    methods.register(reg)
    for part in (relational, formats, streams):
        for name, (build, sql) in part.queries().items():
            reg.add(name, build, sql)
    return reg


def queries():
    return dict(_registry().made)


def oracle_sql() -> dict[str, str]:
    return dict(_registry().sql)
