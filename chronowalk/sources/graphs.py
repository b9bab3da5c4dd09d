"""Temporal graphs from the given tables, and readers for edge streams.

A graph is a DataFrame ``edge_id, src, dst, t`` (all BIGINT, t in UTC microseconds). Ids are arithmetic on the source
keys, so no graph needs a global row number.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

GRAPHS = ("contact", "basket", "trade", "activity", "nation")
DAY = 86_400_000_000
#: Time scale of the exponential weight, in microseconds.
SCALE = {"contact": 7 * DAY, "activity": 7 * DAY, "basket": 365 * DAY, "trade": 365 * DAY, "nation": 365 * DAY}
EVENT_TYPES = ("click", "error", "purchase", "signup", "view")
#: Worked example: (source, destination, time).
WORKED = ((7, 0, 1), (7, 1, 2), (7, 2, 3), (7, 3, 4), (7, 4, 5), (7, 5, 6), (7, 6, 7), (8, 7, 0), (0, 7, 3), (9, 7, 4))


def micros(col: str):
    return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', {col})")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def worked_example(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(i, *e) for i, e in enumerate(WORKED)], "edge_id long, src long, dst long, t long")


def contact(spark, sf_dir):
    """User of an event to the user of the next event. Order is taken within hours; the first user of the next hour that
    has events closes each hour, so no task sorts all events, and the one window over all has a row an hour."""
    hour = F.expr("timestampdiff(HOUR, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts)").alias("hour")
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", hour)
    by_time = Window.partitionBy("hour").orderBy("ts", "event_id")
    firsts = e.groupBy("hour").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first"))
    firsts = firsts.select("hour", F.lead("first").over(Window.orderBy("hour")).alias("after"))
    e = e.join(firsts, "hour").withColumn("nxt", F.coalesce(F.lead("user_id").over(by_time), F.col("after")))
    return e.where("nxt IS NOT NULL AND nxt <> user_id").select(F.col("event_id").alias("edge_id"), F.col("user_id").alias("src"), F.col("nxt").alias("dst"), micros("ts").alias("t"))


#: Order and line number do not identify a line, so lines are numbered within their order.
LINE_ORDER = ("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice")


def lines(spark, sf_dir) -> DataFrame:
    """Lines with ``line_id``, unique."""
    number = F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*LINE_ORDER))
    return table(spark, sf_dir, "lineitem").withColumn("line_id", F.col("l_orderkey") * 1024 + number)


def basket(spark, sf_dir):
    """Part to the next part of the same order."""
    nxt = F.lead("l_partkey").over(Window.partitionBy("l_orderkey").orderBy("l_shipdate", "line_id"))
    line = lines(spark, sf_dir).withColumn("nxt", nxt).where("nxt IS NOT NULL")
    return line.select(F.col("line_id").alias("edge_id"), F.col("l_partkey").alias("src"), F.col("nxt").alias("dst"), micros("l_shipdate").alias("t"))


def both_ways(df: DataFrame) -> DataFrame:
    """Adds the opposite of each edge; ids become 2n and 2n + 1."""
    ends = F.explode(F.array(F.struct((F.col("edge_id") * 2).alias("edge_id"), "src", "dst", "t"), F.struct((F.col("edge_id") * 2 + 1).alias("edge_id"), F.col("dst").alias("src"), F.col("src").alias("dst"), "t")))
    return df.select(ends.alias("e")).select("e.*")


def trade(spark, sf_dir):
    """Customer (even ids) and supplier (odd ids), both ways."""
    line = lines(spark, sf_dir).join(table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    return both_ways(line.select(F.col("line_id").alias("edge_id"), (F.col("o_custkey") * 2).alias("src"), (F.col("l_suppkey") * 2 + 1).alias("dst"), micros("l_shipdate").alias("t")))


def activity(spark, sf_dir):
    """User (even ids) and event type (odd ids), both ways: a few very large hubs."""
    rank = F.array_position(F.array(*map(F.lit, EVENT_TYPES)), F.col("event_type")) - 1
    e = table(spark, sf_dir, "events")
    return both_ways(e.select(F.col("event_id").alias("edge_id"), (F.col("user_id") * 2).alias("src"), (rank * 2 + 1).alias("dst"), micros("ts").alias("t")))


def nation(spark, sf_dir):
    """Customer nation to supplier nation: few vertices, many edges, many equal times."""
    line = lines(spark, sf_dir).join(table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    cust = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").cast("long").alias("src"))
    supp = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").cast("long").alias("dst"))
    return line.join(cust, "o_custkey").join(supp, "l_suppkey").select(F.col("line_id").alias("edge_id"), "src", "dst", micros("l_shipdate").alias("t"))


def graph(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return {"contact": contact, "basket": basket, "trade": trade, "activity": activity, "nation": nation}[name](spark, sf_dir)


def read_edge_stream(spark: SparkSession, path: str, sep: str = "\t", columns=("src", "dst", "w", "t")) -> DataFrame:
    """Public edge-stream text: one edge a line, with a weight column some files have; ids follow the content."""
    schema = ", ".join(f"{c} bigint" for c in columns)
    df = spark.read.csv(path, sep=sep, schema=schema, comment="%")
    return df.select(F.xxhash64("src", "dst", "t").alias("edge_id"), "src", "dst", "t")


def write_edge_stream(df: DataFrame, path: str, sep: str = "\t") -> None:
    df.select("src", "dst", F.lit(1).alias("w"), "t").write.csv(path, sep=sep)
