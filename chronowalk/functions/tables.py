"""Table functions and grouped functions in Python, for users of SQL and pandas; no operator depends on them."""

from __future__ import annotations

import hashlib
import math

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from .draws import SEED, SPAN


@udtf(returnType="start: bigint, size: bigint")
class CoverPieces:
    """Pieces (start, size) of the positions lo <= p < n of an appended edge list."""

    def eval(self, lo: int, n: int):
        from ..operators.incremental import cover_of

        for start, size in cover_of(lo, n):
            yield start, size


def register(spark) -> None:
    spark.udtf.register("cover_pieces", CoverPieces)


def race_pick():
    """A grouped aggregate: of the rows of a group, the edge that wins the exponential race of walk ``src``."""

    @F.pandas_udf("bigint")
    def pick(src: pd.Series, edge_id: pd.Series, w: pd.Series) -> int:
        def time(v, e, x):
            u = int.from_bytes(hashlib.md5(f"{SEED}|{v}|0|0|race:{e}".encode()).digest()[:6], "big") / SPAN
            return (-math.log(u) / x if u else math.inf, e)

        return int(min(time(v, e, x) for v, e, x in zip(src, edge_id, w) if x > 0)[1])

    return pick
