"""Storage-resident trunks: prefix sums of trunks stay in memory, alias slots and edges stay in bucketed files, and a
step reads the rows of one trunk of its vertex: all of a cut trunk's prefix sums, or one slot of a whole one."""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .index import Pat, trunk_size_for_memory
from .samplers import SAMPLERS, PatSampler, keys_of


class OutOfCorePat(PatSampler):
    """``size`` is the trunk size, or none to take the least for which the sums fit ``memory_bytes``."""

    def __init__(self, edges: DataFrame, size: int | None = 10, memory_bytes: int = 1 << 30):
        super().__init__(edges, size or trunk_size_for_memory(edges.count(), memory_bytes))

    def _store(self, pat: Pat) -> None:
        super()._store(pat)
        self.tree.levels = [level.persist(StorageLevel.MEMORY_AND_DISK) for level in self.tree.levels]

    def loaded(self, frontier: DataFrame) -> DataFrame:
        """Edges read a step: the rows of the chosen trunk, against all candidates for a full scan."""
        return self.trunks_of(frontier).select(*keys_of(frontier), F.col("len").alias("pat"), F.col("m").alias("scan"))

    def close(self) -> None:
        for level in self.tree.levels:
            level.unpersist()


SAMPLERS["out_of_core"] = OutOfCorePat
