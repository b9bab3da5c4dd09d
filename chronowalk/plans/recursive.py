"""Walks as one SQL statement: a recursive query over the prefix sums. For graphs and lengths within the engine's
recursion limits; the walk engine has none."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame

from ..functions.draws import register_sql


def recursive_walk(edges: DataFrame, length: int) -> DataFrame:
    """``walk_id, step, src, dst, t`` from every vertex, by inverse transform over prepared edges."""
    spark = edges.sparkSession
    register_sql(spark)
    view = f"cw_sums_{uuid.uuid4().hex}"
    edges.select("src", "dst", "t", "pos", "deg", "cum_w", "w", "m", "total").createOrReplaceTempView(view)
    draw = "CAST(floor(walk_uniform(42L, {walk}, {step}, 0, 'piece') * {total}) AS BIGINT) + 1"
    return spark.sql(f"""
        WITH RECURSIVE hops(walk_id, step, src, dst, t, m, total) AS (
            SELECT e.src, 0, e.src, e.dst, e.t, e.m, e.total
            FROM (SELECT src AS v, {draw.format(walk='src', step='0', total='cum_w')} AS r FROM {view} WHERE pos = deg) s
            JOIN {view} e ON e.src = s.v AND e.cum_w - e.w < s.r AND s.r <= e.cum_w
            UNION ALL
            SELECT h.walk_id, h.step + 1, e.src, e.dst, e.t, e.m, e.total
            FROM (SELECT walk_id, step, dst AS v, {draw.format(walk='walk_id', step='step + 1', total='total')} AS r FROM hops WHERE m > 0 AND step < {length - 1}) h
            JOIN {view} e ON e.src = h.v AND e.cum_w - e.w < h.r AND h.r <= e.cum_w
        )
        SELECT walk_id, step, src, dst, t FROM hops""")
