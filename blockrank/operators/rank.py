"""Global positions and ranks without a window over the whole table.

Rows are range-partitioned by the order and written once with the number of
their partition; one count for each partition gives the offsets, and rows are
numbered inside their partitions.
"""

from __future__ import annotations

from itertools import accumulate

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..scratch import settle


def positions(df: DataFrame, order: list, name: str = "pos") -> DataFrame:
    """``df`` with 1-based places in ``order``; ties get any order."""
    spark = df.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    ranged = settle(df.repartitionByRange(parts, *order).withColumn("_part", F.spark_partition_id()), "ranged")
    counts = sorted((r["_part"], r["count"]) for r in ranged.groupBy("_part").count().collect())  # a row for each partition
    before = [0, *accumulate(c for _, c in counts)]
    offsets = spark.createDataFrame([(p, o) for (p, _), o in zip(counts, before, strict=False)], "_part int, _before long")
    local = F.row_number().over(Window.partitionBy("_part").orderBy(*order)).cast("long")
    return ranged.join(F.broadcast(offsets), "_part").withColumn(name, local + F.col("_before")).drop("_part", "_before")


def composite_rank(elements: DataFrame) -> DataFrame:
    """``elements(pos, code)`` with ``rho``: 0-based rank, worst first. Of equal codes the later position is the worse."""
    return positions(elements, [F.col("code").asc(), F.col("pos").desc()], "rho").withColumn("rho", F.col("rho") - 1)
