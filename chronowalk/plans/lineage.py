"""Written tables in the folder the cluster shares: they cut lineage, survive lost executors, and are computed once."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from contextlib import contextmanager

from pyspark import SparkContext
from pyspark.sql import DataFrame, SparkSession

_roots: set[str] = set()
SWEEP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
BROADCAST, MOST_SENT = "spark.sql.autoBroadcastJoinThreshold", 1 << 20


def shared(spark: SparkSession) -> str:
    """A folder of this application's own under ``spark.checkpoint.dir``, or under a temporary one where that is unset
    (tests); removed when the driver ends."""
    sc = spark.sparkContext
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        base = tempfile.mkdtemp(prefix="chronowalk-")
        spark.conf.set("spark.checkpoint.dir", base)
    root = f"{base.rstrip('/')}/chronowalk-{sc.applicationId}"
    if not _roots:
        atexit.register(_clear)
    _roots.add(root)
    return root


def fresh(spark: SparkSession, name: str = "t") -> str:
    return f"{shared(spark)}/{name}-{uuid.uuid4().hex}"


def _at(path: str):
    jvm, sc = SparkContext._gateway.jvm, SparkContext._active_spark_context
    at = jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(sc._jsc.hadoopConfiguration() if sc else jvm.org.apache.hadoop.conf.Configuration()), at


def remove(path: str) -> None:
    store, at = _at(path)
    store.delete(at, True)


def exists(path: str) -> bool:
    store, at = _at(path)
    return store.exists(at)


def _clear() -> None:
    for root in _roots:
        try:
            remove(root)
        except Exception:  # the driver ends; a store that is gone by then keeps its files
            return


def _bytes(size: str) -> int:
    units = {"": 0, "b": 0, "k": 10, "m": 20, "g": 30}
    number = size.lower().rstrip("kmgb")
    return int(number) << units[size.lower()[len(number) :][:1]]


@contextmanager
def swept(spark: SparkSession):
    """Shuffles of the writes inside are removed as each write ends: what it has written is read instead. Nor does a join
    inside send more than a small table to all tasks through the driver: files of numbers are a tenth of their rows in
    memory, and the planner goes by the files."""
    limit = spark.conf.get(BROADCAST)
    most = {BROADCAST: str(min(_bytes(limit), MOST_SENT))} if not limit.startswith("-") else {}
    held = {k: spark.conf.get(k, None) for k in (SWEEP, *most)}
    for k, v in ({SWEEP: "true"} | most).items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in held.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def cut(df: DataFrame, compression: str | None = None) -> DataFrame:
    """The rows, written and read again."""
    path = fresh(df.sparkSession)
    with swept(df.sparkSession):
        df.write.parquet(path, compression=compression)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def keep(df: DataFrame, keys: list[str]) -> DataFrame:
    """The rows, written once in buckets of ``keys``: a join on all of them later moves the other side only. Keys that
    include a position inside a vertex spread a hub over all buckets."""
    spark = df.sparkSession
    name, n = f"cw_{uuid.uuid4().hex}", int(spark.conf.get("spark.sql.shuffle.partitions"))
    with swept(spark):
        df.repartition(n, *keys).write.bucketBy(n, *keys).option("path", fresh(spark, "index")).format("parquet").saveAsTable(name)
    return spark.table(name)
