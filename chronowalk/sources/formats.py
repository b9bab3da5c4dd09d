"""Round trips of edges and tables through file formats and layouts, and a Python data source for edge-stream text."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..plans.lineage import fresh, keep
from .graphs import DAY, graph, read_edge_stream, table, write_edge_stream


class EdgeStream(DataSource):
    """``spark.read.format("edge_stream").load(path)``: files of "src dst weight t" lines, one task a file. Options: ``sep``
    (a tab), ``comment`` (%). The path may lie in any store that Arrow's file systems reach."""

    @classmethod
    def name(cls) -> str:
        return "edge_stream"

    def schema(self) -> str:
        return "src bigint, dst bigint, w bigint, t bigint"

    def reader(self, schema):
        return _EdgeReader(self.options)


class _Part(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _EdgeReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.sep, self.comment = options["path"], options.get("sep", "\t"), options.get("comment", "%")

    def _store(self):
        from pyarrow import fs

        return fs.FileSystem.from_uri(self.path)

    def partitions(self):
        from pyarrow import fs

        store, at = self._store()
        info = store.get_file_info(fs.FileSelector(at, recursive=True))
        return [_Part(f.path) for f in info if f.is_file and not f.base_name.startswith(("_", "."))]

    def read(self, partition) -> Iterator[tuple]:
        store, _ = self._store()
        with store.open_input_stream(partition.path) as f:
            rest = b""
            while True:
                block = f.read(1 << 20)
                lines = (rest + block).split(b"\n")
                rest = lines.pop() if block else b""
                for line in lines:
                    if line.strip() and not line.startswith(self.comment.encode()):
                        yield tuple(int(x) for x in line.split(self.sep.encode()))
                if not block:
                    return


def csv_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = fresh(spark, "csv")
    write_edge_stream(graph(spark, sf_dir, "basket"), path)
    return read_edge_stream(spark, path).select("src", "dst", "t")


def source_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = fresh(spark, "edges")
    write_edge_stream(graph(spark, sf_dir, "contact"), path)
    spark.dataSource.register(EdgeStream)
    return spark.read.format("edge_stream").load(path if "://" in path or path.startswith("file:") else f"file://{path}").select("src", "dst", "t")


def json_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    path, nations = fresh(spark, "json"), table(spark, sf_dir, "nation")
    nations.write.json(path)
    return spark.read.schema(nations.schema).json(path)


def orc_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = fresh(spark, "orc")
    table(spark, sf_dir, "customer").write.orc(path)
    return spark.read.orc(path)


def bucketed_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders and customers written in equal buckets of the customer: the join moves neither."""
    o = keep(table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("k"), "o_orderkey"), ["k"])
    c = keep(table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("k"), "c_mktsegment"), ["k"])
    return o.join(c, "k").select("o_orderkey", "c_mktsegment")


def by_day(g: DataFrame, path: str) -> DataFrame:
    """Edges in a folder for each day; a filter on ``day`` reads only those."""
    g.withColumn("day", F.expr(f"t div {DAY}L")).repartition("day").write.partitionBy("day").parquet(path)
    return g.sparkSession.read.parquet(path)


def pruned_interval(spark: SparkSession, sf_dir: str, start: int = 1704931200000000, end: int = 1705795200000000) -> DataFrame:
    """Edges of a closed interval from days' folders."""
    days = by_day(graph(spark, sf_dir, "contact"), fresh(spark, "days"))
    return days.where(F.col("day").between(start // DAY, end // DAY) & F.col("t").between(start, end)).select("edge_id", "src", "dst", "t")


def snapshot_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trade between nations up to two dates, as insertions of the pairs that are new in each."""
    from ..operators.graph import from_snapshots

    g = graph(spark, sf_dir, "nation")
    upto = lambda t: g.where(F.col("t") < t).select("src", "dst").distinct()
    return from_snapshots([(t, upto(t)) for t in (790000000000000, 800000000000000)]).select("src", "dst", "t")


def sort_within(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders dealt by customer and sorted in each part, with no order over all."""
    return table(spark, sf_dir, "orders").select("o_custkey", "o_orderkey").repartition("o_custkey").sortWithinPartitions("o_custkey", "o_orderkey")


def queries():
    from ..plans import oracle as O

    edges = lambda g: f"WITH {O.edges(g)} "
    snap = lambda t: f"SELECT DISTINCT src, dst FROM edges WHERE t < {t}"
    return {
        "op_csv_roundtrip": (csv_roundtrip, edges("basket") + "SELECT src, dst, t FROM edges"),
        "op_edge_source": (source_roundtrip, edges("contact") + "SELECT src, dst, t FROM edges"),
        "op_json_roundtrip": (json_roundtrip, "SELECT * FROM nation"),
        "op_orc_roundtrip": (orc_roundtrip, "SELECT * FROM customer"),
        "op_bucketed_join": (bucketed_join, "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON c_custkey = o_custkey"),
        "op_partition_prune": (pruned_interval, edges("contact") + "SELECT edge_id, src, dst, t FROM edges WHERE t BETWEEN 1704931200000000 AND 1705795200000000"),
        "op_snapshot_edges": (snapshot_edges, edges("nation") + f"SELECT src, dst, 790000000000000 AS t FROM ({snap(790000000000000)}) UNION ALL SELECT src, dst, 800000000000000 AS t FROM ({snap(800000000000000)} EXCEPT {snap(790000000000000)})"),
        "op_sort_within": (sort_within, "SELECT o_custkey, o_orderkey FROM orders"),
    }
