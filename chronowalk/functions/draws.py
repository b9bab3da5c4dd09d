"""Counter-based randomness: a draw is a function of seed, walk, step, trial and salt, so walks do not depend on
partitioning, retries or batch sizes, and another engine can repeat them."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SEED = 42
SPAN = float(1 << 48)
#: A task holds trunks of at most 2 to this power edges.
MAX_LEVEL = 20
#: The hierarchy has levels up to this one.
TOP_LEVEL = 40


def uniform(walk, step, trial, salt, seed: int = SEED) -> Column:
    """In [0, 1), 48 bits of MD5."""
    key = F.concat_ws("|", F.lit(seed), walk, step, trial, F.lit(salt) if isinstance(salt, str) else salt)
    return F.conv(F.substring(F.md5(key), 1, 12), 16, 10).cast("long") / F.lit(SPAN)


def uniform_fast(walk, step, trial, salt: str, seed: int = SEED) -> Column:
    """In [0, 1), 53 bits of XXH64; cheaper, for runs no other engine has to repeat."""
    return F.shiftrightunsigned(F.xxhash64(F.lit(seed), walk, step, trial, F.lit(salt)), 11) / F.lit(float(1 << 53))


def pick(u: Column, total: Column) -> Column:
    """1 .. total."""
    return F.floor(u * total).cast("long") + 1


def decompose(m, most: int = MAX_LEVEL) -> Column:
    """Binary decomposition of the newest m edges: pieces (k, i), largest first, piece i of level k holding the
    positions i * 2^k + 1 to (i + 1) * 2^k, with as many of level ``most`` as fit. Bit arithmetic inside one expression."""
    m = F.col(m) if isinstance(m, str) else m
    piece = lambda k, i: F.struct(k.cast("int").alias("k"), i.cast("long").alias("i"))
    bits = F.filter(F.sequence(F.lit(most - 1), F.lit(0), F.lit(-1)), lambda k: F.expr("1L").bitwiseAND(F.call_function("shiftright", m, k)) == 1)
    top = F.call_function("shiftright", m, F.lit(most))
    whole = F.when(top > 0, F.sequence(F.lit(0).cast("long"), top - 1)).otherwise(F.expr("cast(array() as array<long>)"))
    return F.concat(F.transform(whole, lambda i: piece(F.lit(most), i)), F.transform(bits, lambda k: piece(k, F.call_function("shiftright", m, k + 1) * 2)))


def cover(lo, n) -> Column:
    """Pieces (k, i) of the positions lo <= p < n of an appended edge list, piece i of level k holding i * 2^k to
    (i + 1) * 2^k - 1; i is negative for the first load, whose positions are -1, -2, ... A piece with ``bridge`` is the
    trunk [-2^k, 2^k) across both, taken when both sides begin with one of that size."""
    lo = F.col(lo) if isinstance(lo, str) else lo
    n = F.col(n) if isinstance(n, str) else n
    shr = lambda x, k: F.call_function("shiftright", x, k)
    one = lambda x: x.bitwiseAND(F.lit(1).cast("long")) == 1
    up = lambda x, k: shr(x + _size(k) - 1, k)
    piece = lambda k, i, b=False: F.struct(k.cast("int").alias("k"), i.cast("long").alias("i"), F.lit(b).alias("bridge"))
    down = F.sequence(F.lit(40), F.lit(0), F.lit(-1))
    climb = F.filter(F.sequence(F.lit(0), F.lit(40)), lambda k: one(up(lo, k)) & (up(lo, k) < shr(n, k)))
    fall = F.filter(down, lambda k: one(shr(n, k)) & (up(lo, k) + up(lo, k).bitwiseAND(F.lit(1).cast("long")) < shr(n, k)))
    ahead = F.concat(F.transform(climb, lambda k: piece(k, up(lo, k))), F.transform(fall, lambda k: piece(k, shr(n, k) - 1)))
    old = -lo
    left = F.transform(F.filter(down, lambda k: one(shr(old, k))), lambda k: piece(k, -(shr(old, k + 1) * 2) - 1))
    right = F.transform(F.filter(down, lambda k: one(shr(n, k))), lambda k: piece(k, shr(n, k + 1) * 2))
    meet = (F.size(left) > 0) & (F.size(right) > 0) & (F.element_at(left, 1)["k"] == F.element_at(right, 1)["k"])
    bridged = F.concat(F.array(piece(F.element_at(left, 1)["k"], F.lit(0), True)), F.slice(left, 2, 64), F.slice(right, 2, 64))
    return F.when(lo >= 0, ahead).when(F.coalesce(meet, F.lit(False)), bridged).otherwise(F.concat(left, right))


def _size(k) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), k)


def register_sql(spark) -> None:
    """SQL twins of the column functions."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION walk_uniform(seed BIGINT, walk BIGINT, step INT, trial INT, salt STRING) RETURNS DOUBLE RETURN CAST(conv(substr(md5(concat_ws('|', seed, walk, step, trial, salt)), 1, 12), 16, 10) AS BIGINT) / 281474976710656D")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION alias_pick(slot BIGINT, own BIGINT, total BIGINT, alias_slot BIGINT, u DOUBLE) RETURNS BIGINT RETURN CASE WHEN u * total < own THEN slot ELSE alias_slot END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION beta_factor(prev BIGINT, cand BIGINT, near BOOLEAN, p DOUBLE, q DOUBLE) RETURNS DOUBLE RETURN CASE WHEN prev IS NULL THEN greatest(1 / p, 1D, 1 / q) WHEN prev = cand THEN 1 / p WHEN near THEN 1D ELSE 1 / q END")
