"""Times the headline workloads at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line. Builds, draws and walks are
timed apart; ``ratios`` hold the comparisons: engines against each other, samplers, walks and lengths, appends."""

import json
import os
import time

GRAPHS = ("contact", "basket", "trade", "activity")
APPS = {"linear": ("linear_rank", False), "exp": ("exponential", False), "node2vec": ("exponential", True)}


def main() -> None:
    from pyspark.sql import SparkSession

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "12g").config("spark.sql.shuffle.partitions", "16").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.warehouse.dir", "/tmp/chronowalk-warehouse").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from pyspark.sql import functions as F

    from chronowalk import workloads as w
    from chronowalk.operators import graph, index, metrics, outofcore, samplers, walker
    from chronowalk.plans.lineage import cut
    from chronowalk.sources.graphs import graph as load
    from chronowalk.streaming import queries as streams

    took: dict[str, float] = {}
    facts: dict[str, float] = {}

    def timed(name, build):
        t = time.time()
        out = build()
        if hasattr(out, "write"):
            out.write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - t, 3)
        return out

    timed("warm_up", lambda: w.walk(spark, sf_dir, "contact", "linear_rank", "its", 2, mode="auto"))
    took.clear()

    # preparation: candidate sets, hierarchy, auxiliary index
    edges = {}
    for g in GRAPHS:
        edges[g] = timed(f"candidates_{g}", lambda: cut(graph.prepared(load(spark, sf_dir, g), w.weight("exponential", g))))
        hpat = index.Hpat.build(edges[g])
        timed(f"hpat_build_{g}", lambda: hpat.slots)
        timed(f"aux_index_{g}", lambda: index.weighted_aux(hpat))

    # applications over all graphs, walks of 80 steps with what they need before
    for app, (kind, beta) in APPS.items():
        for g in GRAPHS:
            timed(f"walk_hpat_{app}_{g}_L80", lambda: w.walk(spark, sf_dir, g, kind, "hpat", 80, beta=walker.Beta() if beta else None, mode="auto"))

    # samplers: what is built before, and one draw behind every edge
    made = {}
    for sampler in ("its", "pat", "hpat", "hpat_noaux"):
        made[sampler] = timed(f"build_{sampler}_trade", lambda: samplers.SAMPLERS[sampler](edges["trade"]))
    arrivals = cut(made["hpat"].start(samplers.arrivals(edges["trade"])))
    for sampler in made:
        timed(f"draw_{sampler}_trade", lambda: made[sampler].sample(arrivals))
    small = {s: samplers.SAMPLERS[s](edges["contact"]) for s in ("scan", "rejection", "alias", "hpat")}
    start = cut(small["hpat"].start(samplers.arrivals(edges["contact"])))
    for sampler in small:
        timed(f"draw_{sampler}_contact", lambda: small[sampler].sample(start))

    # walks by supersteps over the written index, which graphs of any size take
    engine = w.engine(spark, sf_dir, "contact", "exponential")
    timed("walk_superstep_exp_contact_L10", lambda: engine.run(10))
    baseline = w.engine(spark, sf_dir, "contact", "exponential", "scan")
    timed("walk_scan_exp_contact_L10", lambda: baseline.run(10))
    timed("walk_embedding_exp_contact_L80", lambda: w.embedding_walker(edges["contact"], 80))

    # how time moves with walks and lengths
    resident = w.engine(spark, sf_dir, "contact", "exponential", mode="auto")
    for walks, length in ((1, 10), (1, 80), (2, 80), (3, 80)):
        timed(f"walk_contact_R{walks}_L{length}", lambda: resident.run(length, walks))

    # out of core, and appends against rebuilds
    ooc = outofcore.OutOfCorePat(edges["activity"])
    timed("draw_out_of_core_activity", lambda: ooc.sample(samplers.arrivals(edges["activity"])))
    loaded = ooc.loaded(samplers.arrivals(edges["activity"])).agg(F.avg("pat"), F.avg("scan")).first()
    timed("rebuild_hpat_trade", lambda: streams.rebuilt(spark, sf_dir, "trade"))
    timed("append_hpat_trade", lambda: streams.appended(spark, sf_dir, "trade", "slots"))
    for r in metrics.cost_edges(edges["activity"]).collect():
        facts[f"edges_a_step_{r['sampler']}_activity"] = r["mean_cost"]
    for r in index.sizes(edges["trade"]).collect():
        facts[f"slots_{r['structure']}_trade"] = r["slots"]
    facts |= {
        "edges_read_out_of_core_activity": round(loaded[0], 2),
        "edges_read_by_scan_activity": round(loaded[1], 2),
        "draw_scan_over_hpat_contact": round(took["draw_scan_contact"] / took["draw_hpat_contact"], 2),
        "draw_rejection_over_hpat_contact": round(took["draw_rejection_contact"] / took["draw_hpat_contact"], 2),
        "draw_pat_over_hpat_trade": round(took["draw_pat_trade"] / took["draw_hpat_trade"], 2),
        "draw_its_over_hpat_trade": round(took["draw_its_trade"] / took["draw_hpat_trade"], 2),
        "draw_without_aux_over_hpat_trade": round(took["draw_hpat_noaux_trade"] / took["draw_hpat_trade"], 2),
        "R2_over_R1": round(took["walk_contact_R2_L80"] / took["walk_contact_R1_L80"], 2),
        "L80_over_L10": round(took["walk_contact_R1_L80"] / took["walk_contact_R1_L10"], 2),
        "preparation_share_exp_contact": round((took["candidates_contact"]) / max(took["walk_hpat_exp_contact_L80"], 1e-9), 2),
    }
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "ratios": facts, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf")}))


if __name__ == "__main__":
    main()
