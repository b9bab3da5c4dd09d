"""Helpers shared by the corpus operators: table access, scratch tables, word rule, connected components."""

from __future__ import annotations

import atexit
import re
import sys
import tempfile
import types
import uuid

from pyspark import SparkContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a maximal run of characters other than space and the ASCII controls 9 to 13.
WORD = r"[^\x20\x09-\x0D]+"
WORD_RE = re.compile(WORD)


def once(key: str, make):
    """A value made once in a Python worker, whichever task asks first; functions that travel by value share it."""
    cache = sys.modules.setdefault("_chronowalk_once", types.ModuleType("_chronowalk_once")).__dict__
    if key not in cache:
        cache[key] = make()
    return cache[key]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; only Spark opens the path, so any store that Spark reads will do."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder the cluster names in ``spark.checkpoint.dir``; a temporary one only where that is unset (tests)."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        path = tempfile.mkdtemp(prefix="chronowalk-")
        spark.conf.set("spark.checkpoint.dir", path)
    return path.rstrip("/")


_roots: set[str] = set()


def _remove(path: str) -> None:
    jvm, sc = SparkContext._gateway.jvm, SparkContext._active_spark_context
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(sc._jsc.hadoopConfiguration() if sc else jvm.org.apache.hadoop.conf.Configuration()).delete(at, True)


def _clear() -> None:
    for root in _roots:
        try:
            _remove(root)
        except Exception:  # the driver ends; a store that is gone by then keeps its files
            return


class Scratch:
    """Written tables that cut lineage: they survive lost executors, are columnar, and give the planner true sizes."""

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/scratch-{uuid.uuid4().hex}"
        self.n, self.paths = 0, []
        if not _roots:
            atexit.register(_clear)
        _roots.add(self.root)

    def save(self, df: DataFrame) -> DataFrame:
        path = f"{self.root}/{self.n}"
        self.n += 1
        self.paths.append(path)
        df.write.option("compression", "zstd").parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._scratch_path = path
        return out

    def drop(self, *frames: DataFrame) -> None:
        """Removes tables no later step reads; the driver's garbage goes too, so that Spark frees their shuffle files."""
        for frame in frames:
            self.paths.remove(frame._scratch_path)
            _remove(frame._scratch_path)

    def keep_only(self, *frames: DataFrame) -> None:
        """Removes all tables but these."""
        kept = [f._scratch_path for f in frames]
        for path in self.paths:
            if path not in kept:
                _remove(path)
        self.paths = kept


def free_shuffles(spark: SparkSession) -> None:
    """Spark drops the files of a finished shuffle once the driver's JVM has collected its handle; this asks for it."""
    import gc

    gc.collect()
    spark.sparkContext._jvm.System.gc()


def components(spark: SparkSession, scratch: Scratch, edges: DataFrame) -> DataFrame:
    """Connected components of ``edges(a, b)`` (longs) as ``(node, label)``, label = smallest node; isolated nodes are absent.

    Alternates two contractions: every node hands its larger neighbours, then its smaller ones, to its smallest
    neighbour. Rows stay at most the number of edges, rounds grow with the logarithm of the longest path, and a hot
    node's neighbours are a plain join side that adaptive execution may split. Joins are by sort: a written table is a
    small part of what its rows take when broadcast through the driver.
    """
    pairs = scratch.save(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    before = None
    while True:
        both = pairs.select(F.col("a").alias("u"), F.col("b").alias("v")).unionAll(pairs.select(F.col("b").alias("u"), F.col("a").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.where("v > u").join(low.hint("merge"), "u").select(F.col("v").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        moved = large.join(low.hint("merge"), "a")
        small = moved.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionAll(moved.select("a", F.col("m").alias("b"))).distinct()
        after = scratch.save(small)
        scratch.drop(pairs)
        pairs = after
        state = pairs.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if state == before:
            break
        before = state
    return pairs.select(F.col("a").alias("node"), F.col("b").alias("label")).unionAll(pairs.select(F.col("b").alias("node"), F.col("b").alias("label")).distinct())
