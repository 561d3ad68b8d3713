"""Connected components of a link table, by alternating star contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import settle


def components(links: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component): the smallest node reachable from each node of ``links(a, b)``.

    Each round hangs every neighbour of a node on the smallest node around it,
    first from larger nodes, then from smaller ones, until nothing moves. All
    work is joins and minima, so a hub is split like any skewed join; no node's
    neighbours are ever gathered. Self links and repeated links are allowed;
    a null end drops the link; no links give no rows.
    """
    real = links.where(F.col("a").isNotNull() & F.col("b").isNotNull() & (F.col("a") != F.col("b")))
    ends = settle(real.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "links")
    before = None
    for _ in range(max_rounds):
        both = ends.select("u", "v").union(ends.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = settle(both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m")), "low")
        hung = both.join(low, "u").where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = settle(hung.where(F.col("u") != F.col("v")).distinct(), "large")
        low = settle(large.groupBy("u").agg(F.min("v").alias("m")), "low")
        moved = large.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).union(low.select("u", F.col("m").alias("v")))
        ends = settle(moved.where(F.col("u") != F.col("v")).distinct(), "links")
        state = ends.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if state == before:
            break
        before = state
    else:
        raise RuntimeError("components did not settle")
    return ends.select(F.col("u").alias("node"), F.col("v").alias("component")).union(
        ends.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
