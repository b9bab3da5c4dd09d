"""Structured Streaming over the event table, and incremental maintenance by micro-batch. Each query drains its source
(available-now), and returns the table its sink wrote in the shared folder."""

from __future__ import annotations

from functools import partial

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from ..operators import graph, incremental, index, walker
from ..plans import lineage
from ..plans import oracle as O
from ..sources.graphs import DAY, SCALE, micros
from ..sources.graphs import graph as load

HOUR = DAY // 24


def folder(spark: SparkSession) -> str:
    return lineage.fresh(spark, "stream")


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return stream.withColumn("t", micros("ts")).withColumn("at", F.timestamp_micros("t")).drop("ts")


def drain(stream: DataFrame, mode: str) -> DataFrame:
    """Runs to the end of the source; complete results overwrite, appended ones add up."""
    spark = stream.sparkSession
    path = folder(spark)

    def put(batch: DataFrame, number: int) -> None:
        where = f"{path}/out" if mode == "complete" else f"{path}/out/batch={number}"
        batch.write.mode("overwrite").parquet(where)

    q = stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    schema = stream.schema
    return spark.read.schema(schema).parquet(f"{path}/out").select(*schema.names)


def tumbling(spark, sf_dir):
    w = events(spark, sf_dir).groupBy(F.window("at", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drain(w.select(F.unix_micros("w.start").alias("start"), "event_type", "n"), "complete")


def sliding(spark, sf_dir):
    w = events(spark, sf_dir).groupBy(F.window("at", "2 days", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drain(w.select(F.unix_micros("w.start").alias("start"), "n"), "complete")


def session(spark, sf_dir):
    w = events(spark, sf_dir).groupBy(F.session_window("at", "6 hours").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drain(w.select("user_id", F.unix_micros("w.start").alias("start"), "n"), "complete")


def dedup(spark, sf_dir):
    e = events(spark, sf_dir).withColumn("hour", F.expr(f"t div {HOUR}L")).withWatermark("at", "60 days")
    return drain(e.dropDuplicatesWithinWatermark(["user_id", "hour"]).select("user_id", "hour"), "append")


def static_join(spark, sf_dir):
    users = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return drain(events(spark, sf_dir).join(users, "user_id").select("event_id", "c_mktsegment"), "append")


def interval_join(spark, sf_dir):
    e = events(spark, sf_dir).withWatermark("at", "60 days")
    v = e.where("event_type = 'view'").select(F.col("user_id").alias("u1"), F.col("event_id").alias("viewed"), F.col("at").alias("a"))
    p = events(spark, sf_dir).withWatermark("at", "60 days").where("event_type = 'purchase'").select(F.col("user_id").alias("u2"), F.col("event_id").alias("bought"), F.col("at").alias("b"))
    near = F.expr("u1 = u2 AND b > a AND b <= a + INTERVAL 1 HOUR")
    return drain(v.join(p, near).select("viewed", "bought"), "append")


def _in_batches(edges: DataFrame, bounds: list[int], path: str) -> DataFrame:
    """A stream of edges, one file for each stretch of time between the bounds."""
    for a, b in zip(bounds, bounds[1:]):
        edges.where((F.col("t") >= a) & (F.col("t") < b)).coalesce(1).write.mode("append").parquet(f"{path}/in")
    return edges.sparkSession.readStream.schema(edges.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in")


def _by_source(stream: DataFrame, step, out: str, state: str) -> DataFrame:
    """Keeps a state for each source over the batches of a stream; ``step(rows, state)`` gives its rows and new state."""

    def run(key, frames, held):
        rows = pd.concat(list(frames)).sort_values(["t", "dst", "edge_id"], ascending=[True, False, False])
        made, after = step(rows, held.get if held.exists else None)
        held.update(after)
        yield made

    return stream.groupBy("src").applyInPandasWithState(run, out, state, "append", GroupStateTimeout.NoTimeout)


def late(spark, sf_dir):
    """Edges that are not later than what their source already had in an earlier batch."""
    g, cut = load(spark, sf_dir, "contact"), 1705276800000000
    seen = g.where(F.col("t") < cut).withColumn("batch", F.lit(0))
    again = g.where((F.col("t") >= cut - DAY) & (F.col("t") < cut + DAY)).withColumn("batch", F.lit(1))
    path = folder(spark)
    for part in (seen, again):
        part.coalesce(1).write.mode("append").parquet(f"{path}/in")
    stream = spark.readStream.schema(seen.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in")

    def step(rows, held):
        old = held[0] if held else None
        behind = rows[rows["t"] <= old] if old is not None else rows.iloc[:0]
        return behind[["edge_id"]], (max(int(rows["t"].max()), old if old is not None else 0),)

    return drain(_by_source(stream, step, "edge_id long", "max_t long"), "append")


def positions(spark, sf_dir):
    """Places in order of arrival, from a counter kept for each source."""
    g = load(spark, sf_dir, "contact")
    lo, hi = g.agg(F.min("t"), F.max("t")).first()

    def step(rows, held):
        n = held[0] if held else 0
        return pd.DataFrame({"edge_id": rows["edge_id"].to_numpy(), "pos": np.arange(n, n + len(rows))}), (n + len(rows),)

    stream = _in_batches(g, [lo + (hi + 1 - lo) * k // 3 for k in range(4)], folder(spark))
    return drain(_by_source(stream, step, "edge_id long, pos long", "n long"), "append")


def _old_new(spark, sf_dir, g):
    edges = lineage.cut(graph.Weight("linear_rank").on(load(spark, sf_dir, g)))
    lo, hi = edges.agg(F.min("t"), F.max("t")).first()
    cut = lo + (hi - lo) // 2
    old = incremental.first_load(edges.where(F.col("t") <= cut))
    new = edges.where(F.col("t") > cut)
    state = old.groupBy("src").agg(F.lit(0).cast("long").alias("n"), F.max("t").alias("max_t"), F.count(F.lit(1)).alias("old_n"))
    return old, new, state, cut


TRUNKS, SLOTS = ("src", "k", "i", "len", "w"), ("src", "k", "i", "slot", "own", "total", "alias_slot")


def appended(spark, sf_dir, g, what="trunks"):
    """New trunks (or slots) of two appends, which equal those of one closed form over the appended edges."""
    old, new, state, cut = _old_new(spark, sf_dir, g)
    hi = new.agg(F.max("t")).first()[0] or cut
    mid = cut + (hi - cut) // 2
    first = incremental.append(old, new.where(F.col("t") <= mid), state.drop("old_n"))
    edges = old.select("src", "pos", "t", "w").unionByName(first["edges"].select("src", "pos", "t", "w"))
    second = incremental.append(edges, new.where(F.col("t") > mid), lineage.cut(first["state"]))
    cols = TRUNKS if what == "trunks" else SLOTS
    return first[what].select(*cols).unionByName(second[what].select(*cols))


def rebuilt(spark, sf_dir, g):
    """All slots of all edges made anew, as without an index that can be added to."""
    return index.Hpat.build(lineage.cut(graph.prepared(load(spark, sf_dir, g), graph.Weight("linear_rank")))).slots


def bridge(spark, sf_dir, g, what=None):
    """Bridging trunks after one append: their sources and levels, or their slots."""
    old, new, state, _ = _old_new(spark, sf_dir, g)
    made = incremental.append(old, new, state)
    if what == "slots":
        return made["slots"].where("bridge").select("src", "k", "slot", "own", "total", "alias_slot")
    if what == "weights":
        return made["trunks"].where("bridge").select("src", "k", "len", "w")
    return incremental.bridges(made["state"].drop("old_n"), old.groupBy("src").agg(F.count(F.lit(1)).alias("old_n")))


def grown_index(spark, sf_dir, g, scale=None, appends=2, **how) -> incremental.IncrementalHpat:
    """A hierarchy of the first half of a graph's time, and the other half appended in batches."""
    edges = lineage.cut(graph.Weight("linear_rank").on(load(spark, sf_dir, g)))  # read by the load and every append
    lo, hi = edges.agg(F.min("t"), F.max("t")).first()
    cut = lo + (hi - lo) // 2
    made = incremental.IncrementalHpat(spark, folder(spark), scale, parts=8, **how)
    made.load(edges.where(F.col("t") <= cut))
    for k in range(appends):
        a, b = cut + (hi - cut) * k // appends, cut + (hi - cut) * (k + 1) // appends
        made.append(edges.where((F.col("t") > a) & (F.col("t") <= b)))
    return made


def grown_candidates(spark, sf_dir, g):
    return grown_index(spark, sf_dir, g, tables=()).candidates().select("edge_id", "m")


def grown_accuracy(spark, sf_dir, g, kind):
    """Largest distance of what old, new and bridging trunks imply from the closed distribution over all edges."""
    w = graph.Weight(kind, scale=SCALE[g])
    made = grown_index(spark, sf_dir, g, SCALE[g] if kind == "exponential" else None)
    edges = lineage.cut(graph.prepared(load(spark, sf_dir, g), w))
    return made.tv(edges).select(F.round("max_tv", 8).alias("max_tv"))


def grown_walks(spark, sf_dir, g):
    """Hops of walks over an appended hierarchy that are no edge after the one before: none, of some."""
    walks = grown_index(spark, sf_dir, g).walk(4)
    edges = load(spark, sf_dir, g).select("src", "dst", "t").distinct()
    bad = walker.violations(walks).count() + walks.join(edges, ["src", "dst", "t"], "left_anti").count()
    return spark.range(1).select(F.lit(bad).cast("long").alias("bad"), F.lit(walks.where("step = 0").count()).cast("long").alias("walks"))


def grown_pat(spark, sf_dir, g, size=10):
    """Flat trunks after two appends to nothing: those written last count."""
    edges = graph.Weight("linear_rank").on(load(spark, sf_dir, g))
    lo, hi = edges.agg(F.min("t"), F.max("t")).first()
    mid = lo + (hi - lo) // 2
    tail = spark.createDataFrame([], "src long, pos long, w long")
    state = spark.createDataFrame([], "src long, n long, max_t long")
    out = None
    for k, part in enumerate((edges.where(F.col("t") <= mid), edges.where(F.col("t") > mid))):
        made = incremental.append_pat(tail, lineage.cut(part), state, size)
        tail, state = lineage.cut(made["tail"]), lineage.cut(made["state"])
        rows = made["trunks"].withColumn("batch", F.lit(k))
        out = rows if out is None else out.unionAll(rows)
    return out.groupBy("src", "trunk").agg(F.max_by("len", "batch").alias("len"), F.max_by("w", "batch").alias("w"))


def stream_hpat(spark, sf_dir):
    """Slots appended by micro-batches of a stream of edges, one file a batch, in time order. Every batch adds rows
    under its own number, so a batch that runs again replaces its own rows and nothing else."""
    path = folder(spark)
    edges = graph.Weight("linear_rank").on(load(spark, sf_dir, "contact"))
    lo, hi = edges.agg(F.min("t"), F.max("t")).first()
    stream = _in_batches(edges, [lo + (hi + 1 - lo) * k // 3 for k in range(4)], path)
    empty = spark.createDataFrame([], "src long, n long, max_t long")

    def so_far(name: str, number: int, schema) -> DataFrame:
        done = [f"{path}/{name}/batch={k}" for k in range(number)]
        return spark.read.schema(schema).parquet(*done) if done else spark.createDataFrame([], schema)

    def put(batch: DataFrame, number: int) -> None:
        state = spark.read.schema("src long, n long, max_t long").parquet(f"{path}/state-{number - 1}") if number else empty
        near = so_far("edges", number, "src long, pos long, t long, w long").join(batch.select("src").distinct(), "src", "left_semi")
        out = incremental.append(near, batch, state)
        out["edges"].select("src", "pos", "t", "w").write.mode("overwrite").parquet(f"{path}/edges/batch={number}")
        out["slots"].select(*SLOTS).write.mode("overwrite").parquet(f"{path}/slots/batch={number}")
        out["state"].write.mode("overwrite").parquet(f"{path}/state-{number}")

    stream.writeStream.foreachBatch(put).option("checkpointLocation", f"{path}/ckpt").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("src long, k int, i long, slot long, own long, total long, alias_slot long").parquet(f"{path}/slots").drop("batch")


def work(spark, sf_dir):
    """Slots that the second of two appends wrote for each source, against those that a rebuild of its appended side
    would write; counted from the tables."""
    old, new, state, cut = _old_new(spark, sf_dir, "trade")
    hi = new.agg(F.max("t")).first()[0] or cut
    mid = cut + (hi - cut) // 2
    first = incremental.append(old, new.where(F.col("t") <= mid), state.drop("old_n"))
    edges = lineage.cut(old.select("src", "pos", "t", "w").unionByName(first["edges"].select("src", "pos", "t", "w")))
    second = incremental.append(edges, new.where(F.col("t") > mid), lineage.cut(first["state"]))
    whole = incremental.append(old, new, state.drop("old_n"))
    wrote = second["trunks"].groupBy("src").agg(F.sum("len").alias("appended"))
    return whole["trunks"].groupBy("src").agg(F.sum("len").alias("rebuilt")).join(wrote, "src").select("src", "appended", "rebuilt")


def hub_work(spark, sf_dir):
    """Slots written by batches of 100 and 10,000 edges at vertices of every degree of the activity graph, whose event
    types are hubs, against a rebuild."""
    degrees = load(spark, sf_dir, "activity").groupBy("src").agg(F.count(F.lit(1)).alias("n")).select("n").distinct()
    sizes = degrees.select("n", F.explode(F.array(F.lit(100).cast("long"), F.lit(10_000).cast("long"))).alias("batch"))
    sizes = lineage.cut(sizes.withColumn("src", F.col("n") * 2 + F.when(F.col("batch") == 100, 0).otherwise(1)))
    return incremental.slots_written(sizes).select("n", "batch", "appended", "rebuilt")


def _closed(g: str, rows: str) -> str:
    """Trunks or slots of the appended side, from the definition."""
    cut = "(SELECT min(t) + (max(t) - min(t)) // 2 FROM edges)"
    size = "(1::BIGINT << k)"
    return (
        f"WITH {O.edges(g)}, x AS (SELECT *, rank() OVER (PARTITION BY src ORDER BY t) AS w FROM edges), "
        f"a AS (SELECT src, w, row_number() OVER (PARTITION BY src ORDER BY t, dst DESC, edge_id DESC) - 1 AS pos, count(*) OVER (PARTITION BY src) AS n FROM x WHERE t > {cut}), "
        f"lv AS (SELECT src, k, pos // {size} AS i, pos % {size} AS slot, w FROM (SELECT *, unnest(range(0, CAST(floor(log2(n)) AS INT) + 1))::INT AS k FROM a) WHERE pos // {size} < n // {size}) {rows}"
    )


def queries():
    day = f"t // {DAY} * {DAY}"
    ev = "(SELECT *, epoch_us(ts) AS t FROM events)"
    cut = "(SELECT min(t) + (max(t) - min(t)) // 2 FROM edges)"
    slots = f"SELECT * FROM {O.alias('lv', 'src, k, i')}"
    out = {
        "stream_tumbling": (tumbling, f"SELECT {day} AS start, event_type, count(*) AS n FROM {ev} GROUP BY 1, 2"),
        "stream_sliding": (sliding, f"SELECT start, count(*) AS n FROM (SELECT unnest([{day}, {day} - {DAY}]) AS start FROM {ev}) GROUP BY 1"),
        "stream_session": (session, f"SELECT user_id, min(t) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY t, event_id ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT *, CAST(coalesce(t - lag(t) OVER (PARTITION BY user_id ORDER BY t, event_id) >= {6 * HOUR}, TRUE) AS INT) AS fresh FROM {ev})) GROUP BY user_id, s"),
        "stream_dedup": (dedup, f"SELECT DISTINCT user_id, t // {HOUR} AS hour FROM {ev}"),
        "stream_static_join": (static_join, "SELECT event_id, c_mktsegment FROM events JOIN customer ON c_custkey = user_id"),
        "stream_interval_join": (interval_join, "SELECT v.event_id AS viewed, p.event_id AS bought FROM events v JOIN events p ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts > v.ts AND p.ts <= v.ts + INTERVAL 1 HOUR"),
        "stream_late_events": (late, f"WITH {O.edges('contact')} SELECT edge_id FROM edges e WHERE t >= {1705276800000000 - DAY} AND t < {1705276800000000 + DAY} AND t <= (SELECT max(t) FROM edges o WHERE o.src = e.src AND o.t < 1705276800000000)"),
        "stream_positions": (positions, f"WITH {O.edges('contact')} SELECT edge_id, row_number() OVER (PARTITION BY src ORDER BY t, dst DESC, edge_id DESC) - 1 AS pos FROM edges"),
        "stream_hpat": (stream_hpat, _closed("contact", slots).replace(f"WHERE t > {cut}", "")),
        "incr_hub_work": (hub_work, f"WITH {O.edges('activity')} SELECT n, batch, CAST(sum((((n + batch) >> k) - (n >> k)) << k) AS BIGINT) AS appended, CAST(sum(((n + batch) >> k) << k) AS BIGINT) AS rebuilt FROM (SELECT n, batch, unnest(range(0, 40)) AS k FROM (SELECT DISTINCT count(*) AS n FROM edges GROUP BY src), (SELECT unnest([100, 10000])::BIGINT AS batch)) GROUP BY 1, 2"),
        "incr_work_ratio": (work, f"WITH {O.edges('trade')}, c AS (SELECT {cut} AS c, max(t) AS hi FROM edges), x AS (SELECT src, count(*) FILTER (t > c) AS n, count(*) FILTER (t > c AND t <= c + (hi - c) // 2) AS n1 FROM edges, c GROUP BY 1), y AS (SELECT *, unnest(range(0, 40)) AS k FROM x WHERE n > n1) SELECT src, CAST(sum(((n >> k) - (n1 >> k)) << k) AS BIGINT) AS appended, CAST(sum((n >> k) << k) AS BIGINT) AS rebuilt FROM y GROUP BY 1"),
    }
    for g in ("contact", "basket"):
        for kind in ("linear_rank", "exponential"):
            out[f"incr_implied_{kind}_{g}"] = (partial(grown_accuracy, g=g, kind=kind), "SELECT CAST(0 AS DOUBLE) AS max_tv")
        out[f"incr_walk_{g}"] = (partial(grown_walks, g=g), f"WITH {O.edges(g)} SELECT CAST(0 AS BIGINT) AS bad, count(DISTINCT src) AS walks FROM edges")
    for g in ("contact", "basket", "trade"):
        out[f"incr_hpat_trunks_{g}"] = (partial(appended, g=g), _closed(g, "SELECT src, k, i, count(*) AS len, CAST(sum(w) AS BIGINT) AS w FROM lv GROUP BY 1, 2, 3"))
        out[f"incr_hpat_slots_{g}"] = (partial(appended, g=g, what="slots"), _closed(g, slots))
        out[f"rebuild_hpat_{g}"] = (partial(rebuilt, g=g), f"WITH {O.prepared(g, 'linear_rank')}, {O.hpat()} SELECT * FROM hs")
        out[f"incr_candidates_{g}"] = (partial(grown_candidates, g=g), f"WITH {O.edges(g)} SELECT i.edge_id, count(o.edge_id) AS m FROM edges i LEFT JOIN edges o ON o.src = i.dst AND o.t > i.t GROUP BY 1")
        out[f"incr_pat_trunks_{g}"] = (partial(grown_pat, g=g), f"WITH {O.edges(g)}, x AS (SELECT src, rank() OVER (PARTITION BY src ORDER BY t) AS w, row_number() OVER (PARTITION BY src ORDER BY t, dst DESC, edge_id DESC) - 1 AS pos FROM edges) SELECT src, pos // 10 AS trunk, count(*) AS len, CAST(sum(w) AS BIGINT) AS w FROM x GROUP BY 1, 2")
        sides = f"x AS (SELECT *, rank() OVER (PARTITION BY src ORDER BY t) AS w, t > {cut} AS late FROM edges), s AS (SELECT *, CASE WHEN late THEN row_number() OVER (PARTITION BY src, late ORDER BY t, dst DESC, edge_id DESC) - 1 ELSE -row_number() OVER (PARTITION BY src, late ORDER BY t DESC, dst, edge_id) END AS pos, count(*) FILTER (late) OVER (PARTITION BY src) AS n, count(*) FILTER (NOT late) OVER (PARTITION BY src) AS o FROM x), b AS (SELECT src, k, pos + (1::BIGINT << k) AS slot, w FROM (SELECT *, CAST(floor(log2(n)) AS INT) AS k FROM s WHERE n > 0) WHERE o >= (1::BIGINT << k) AND pos >= -(1::BIGINT << k) AND pos < (1::BIGINT << k))"
        out[f"incr_straddle_{g}"] = (partial(bridge, g=g, what="weights"), f"WITH {O.edges(g)}, {sides} SELECT src, k, count(*) AS len, CAST(sum(w) AS BIGINT) AS w FROM b GROUP BY 1, 2")
        out[f"incr_bridge_slots_{g}"] = (partial(bridge, g=g, what="slots"), f"WITH {O.edges(g)}, {sides} SELECT * FROM {O.alias('b', 'src, k')}")
        out[f"incr_bridges_{g}"] = (partial(bridge, g=g), f"WITH {O.edges(g)}, x AS (SELECT src, count(*) FILTER (t > {cut}) AS n, count(*) FILTER (t <= {cut}) AS o FROM edges GROUP BY 1) SELECT src, CAST(floor(log2(n)) AS INT) AS k, 1::BIGINT << CAST(floor(log2(n)) AS INT) AS size FROM x WHERE n > 0 AND o >= (1::BIGINT << CAST(floor(log2(n)) AS INT))")
    return out
