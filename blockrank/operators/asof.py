"""As-of look-ups without an inequality join."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..scratch import settle


def time_positions(queries: DataFrame, rows: DataFrame) -> DataFrame:
    """(qid, t, pos): of ``queries(qid, t)`` the last position of ``rows(pos, t)``
    whose time is not after t; 0 where there is none. Times must not fall with the position.

    The first times of about root-n blocks are one sorted array; a query finds its
    block there and is then joined to the rows of that block alone."""
    n = rows.agg(F.max("pos")).first()[0] or 0
    m = max(1, math.isqrt(n))
    laid = settle(rows.select("pos", F.col("t").alias("_t"), F.expr(f"(pos - 1) div {m}").alias("block_id")), "clock")
    first = laid.groupBy("block_id").agg(F.min("_t").alias("low"))
    table = first.groupBy().agg(F.array_sort(F.collect_list(F.struct("block_id", "low"))).alias("a")).select(F.expr("transform(a, x -> x.low)").alias("starts"))
    asked = queries.select("qid", "t").crossJoin(F.broadcast(table)).withColumn("block_id", F.expr("cast(size(filter(starts, s -> s <= t)) - 1 as bigint)")).drop("starts")
    got = asked.join(laid, ["block_id"], "left").where("_t is null or _t <= t").groupBy("qid", "t").agg(F.max("pos").alias("pos"))
    return got.select("qid", "t", F.coalesce("pos", F.lit(0)).cast("long").alias("pos"))


def as_of(left: DataFrame, right: DataFrame, by: str, at: str, value: str, tie: str) -> DataFrame:
    """``left`` with the ``value`` of the last row of ``right`` that has the same
    ``by`` and is not later by ``at``: one sort of both by key and time.
    Of rows at one time the last by ``tie`` counts; keys spread the work."""
    both = left.select(by, at, F.col(tie).alias("_tie"), F.lit(1).alias("_side"), F.lit(None).cast(right.schema[value].dataType).alias("_v")).unionByName(
        right.select(by, at, F.col(tie).alias("_tie"), F.lit(0).alias("_side"), F.col(value).alias("_v")))
    w = Window.partitionBy(by).orderBy(at, "_side", "_tie").rowsBetween(Window.unboundedPreceding, 0)
    last: Column = F.last(F.when(F.col("_side") == 0, F.struct("_v")), ignorenulls=True).over(w)
    return both.withColumn("_found", last).where("_side = 1").select(by, at, F.col("_tie").alias(tie), F.col("_found._v").alias(value))
