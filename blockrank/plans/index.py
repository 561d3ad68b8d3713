"""The block and interval index of an array.

Positions are cut into blocks, the composite order (code, then earlier
position better) into intervals of equal depth. Kept are: elements with block
and interval, cuts, block-by-interval counts, and counts running over both.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators.rank import composite_rank
from ..scratch import settle


def choose_shape(n: int, policy: str = "sqrt", budget_bytes: int = 1 << 30, task_rows: int = 1 << 20) -> tuple[int, int]:
    """Rows of a block and number of intervals. ``sqrt``: both the square root;
    ``cost``: the block size of least modelled search cost; ``budget``: the
    smallest block whose count table fits."""
    if n <= 0:
        return 1, 1
    root = max(1, math.isqrt(n))
    if policy == "sqrt":
        return root, root
    if policy == "cost":
        sizes = {max(1, round(root * 2 ** (e / 2))) for e in range(-6, 13)}
        return min(sizes, key=lambda m: (search_cost(n, m), m)), root
    intervals = max(1, min(4096, -(-n // task_rows) * 64))
    m = max(1, -(-n * intervals * 8 // budget_bytes))
    return min(n, max(root, m)), intervals


def state_cost(n: float, family: str) -> tuple[float, float]:
    """Modelled steps and space of the three families of methods, for one query over n elements."""
    log = math.log2(max(n, 2))
    return {"partial sort": (n * log * log, n), "radix": (n, n), "index": (math.sqrt(n) * log, math.sqrt(n))}[family]


def search_cost(n: float, m: float) -> float:
    """Modelled steps of one search: two ragged edges sorted, and every probe of
    the value domain looked up in every block."""
    return 2 * m * math.log2(max(m, 2)) + n / m * math.log2(max(n, 2)) * math.log2(max(m, 2))


def layout(n: int) -> BlockIndex:
    """The blocks of an array of ``n`` elements by the square root: a handle without tables."""
    m, intervals = choose_shape(n)
    return BlockIndex(None, n, m, intervals, None, None, None, last_block=(n - 1) // m)


def cut_intervals(elements: DataFrame, n: int, intervals: int, kind: str = "depth", ties: str = "split") -> DataFrame:
    """``elements(pos, code)`` with ``interval_id``: equal depth (ties split or
    whole), equal width, or the depth of a sketch."""
    if kind == "width":
        low, high = elements.agg(F.min("code"), F.max("code")).first()
        span = high - low + 1
        return elements.withColumn("interval_id", F.expr(f"cast((cast(code as decimal(38, 0)) - {low}) * {intervals} div {span} as bigint)"))
    if kind == "sample":  # approximate cuts by value; what is found stays exact, only the depths vary
        shares = [i / intervals for i in range(1, intervals)]
        cuts = sorted(set(elements.agg(F.percentile_approx("code", shares, 10 * intervals)).first()[0])) if shares else []
        listed = ", ".join(f"{c}L" for c in cuts)
        return elements.withColumn("interval_id", F.expr(f"cast(size(filter(array({listed}), c -> c < code)) as bigint)") if cuts else F.lit(0).cast("long"))
    ranked = composite_rank(elements).withColumn("interval_id", F.expr(f"least(rho * {intervals} div {n}, {intervals - 1})"))
    if ties == "split":
        return ranked
    whole = ranked.groupBy("code").agg(F.max("interval_id").alias("interval_id"))  # a code goes to the last cut at or below it
    starts = ranked.groupBy("interval_id").agg(F.min(F.struct("rho", "code")).alias("s")).select(F.col("s.code").alias("code")).distinct()
    cuts = starts.withColumn("interval_id", F.row_number().over(Window.orderBy("code")).cast("long") - 1)  # one row for each interval
    placed = whole.select("code").join(F.broadcast(cuts.withColumnRenamed("code", "from")), F.col("code") >= F.col("from")).groupBy("code").agg(F.max("interval_id").alias("interval_id"))
    return ranked.drop("interval_id").join(placed, "code")


#: Elements of one interval that a packed row holds at most.
CHUNK = 1 << 16


@dataclass
class BlockIndex:
    """Handle of a built index; every table is written once and read many times.

    Two copies of the array are kept: ``elements`` by block, and ``chunks`` by
    interval, packed and in partitions of interval groups, so that a search
    reads only the groups its intervals lie in. ``segments`` are the (first
    position, first block) of each stretch of equal blocks: one when built,
    and one more for each append."""

    elements: DataFrame  # pos, code, block_id, interval_id, rho
    n: int  # last position
    m: int
    intervals: int
    running: DataFrame  # block_id, run ARRAY: elements of blocks 0..block in intervals 0..i
    cells: DataFrame  # interval_id, block_id, len
    chunks: DataFrame  # igroup, interval_id, low, high, pos ARRAY, codes ARRAY: of an interval, by position
    per_group: int = 1  # intervals in a group
    first: int = 1  # first live position
    segments: tuple = ((1, 0),)
    last_block: int = -1
    stages: dict = field(default_factory=dict)

    @property
    def blocks(self) -> int:
        return self.last_block + 1

    def _at(self, key: str, by: int) -> str:
        starts = ", ".join(f"{x[by]}L" for x in self.segments)
        return f"size(filter(array({starts}), x -> x <= {key})) - 1"

    def _list(self, which: int) -> str:
        return f"array({', '.join(f'{x[which]}L' for x in self.segments)})"

    def block_sql(self, pos: str) -> str:
        """SQL: the block of a position."""
        if len(self.segments) == 1:
            return f"({pos} - {self.segments[0][0]}) div {self.m}"
        at = self._at(pos, 0)
        return f"(get({self._list(1)}, {at}) + ({pos} - get({self._list(0)}, {at})) div {self.m})"

    def start_sql(self, block: str) -> str:
        """SQL: the first position of a block."""
        if len(self.segments) == 1:
            return f"({block} * {self.m} + {self.segments[0][0]})"
        at = self._at(block, 1)
        return f"(get({self._list(0)}, {at}) + ({block} - get({self._list(1)}, {at})) * {self.m})"

    def end_sql(self, block: str) -> str:
        """SQL: the last position of a block; the last block of a segment may be short."""
        if len(self.segments) == 1:
            return f"least({self.start_sql(block)} + {self.m - 1}, {self.n})"
        ends = [x[0] - 1 for x in self.segments[1:]] + [self.n]
        return f"least({self.start_sql(block)} + {self.m - 1}, get(array({', '.join(f'{x}L' for x in ends)}), {self._at(block, 1)}))"


def packed(tagged: DataFrame, per_group: int, chunk: int = CHUNK) -> DataFrame:
    """Elements by interval, in rows of about ``chunk`` elements at most, each ordered by position."""
    size = tagged.groupBy("interval_id").count().select("interval_id", F.expr(f"1 + count div {chunk}").alias("parts"))
    span = tagged.agg(F.min("pos").alias("a"), F.max("pos").alias("z"))
    rows = tagged.join(size, "interval_id").crossJoin(F.broadcast(span)).withColumn("part", F.expr("(pos - a) * parts div (z - a + 1)"))
    got = rows.groupBy("interval_id", "part").agg(F.array_sort(F.collect_list(F.struct("pos", "code"))).alias("x"))
    return got.select("interval_id", F.element_at("x.pos", 1).alias("low"), F.element_at("x.pos", -1).alias("high"), F.col("x.pos").alias("pos"), F.col("x.code").alias("codes"), F.expr(f"interval_id div {per_group}").alias("igroup"))


def build(elements: DataFrame, policy: str = "sqrt", m: int | None = None, intervals: int | None = None, kind: str = "depth") -> BlockIndex:
    """An index of ``elements(pos, code)``. Elements without a code are left out; an empty array gives an empty index."""
    import time

    t0 = time.time()
    elements = settle(elements.select("pos", "code").where("code is not null"), "array")
    n = elements.agg(F.max("pos")).first()[0] or 0
    own_m, own_i = choose_shape(n, policy)
    m, intervals = m or own_m, intervals or own_i
    groups = min(64, max(4, n >> 20))
    per_group = -(-intervals // groups)
    t1 = time.time()
    tagged = settle(cut_intervals(elements, max(n, 1), intervals, kind).withColumn("block_id", F.expr(f"(pos - 1) div {m}")).repartitionByRange("block_id").sortWithinPartitions("block_id", "code"), "elements")
    chunks = settle(packed(tagged, per_group), "chunks", ["igroup"])
    t2 = time.time()
    cells = settle(tagged.groupBy("interval_id", "block_id").agg(F.count("*").alias("len")), "cells")
    running = settle(running_counts(cells, intervals, -(-n // m)), "running")
    stages = {"blocks": t1 - t0, "intervals": t2 - t1, "index": time.time() - t2}
    return BlockIndex(tagged, n, m, intervals, running, cells, chunks, per_group, last_block=-(-n // m) - 1, stages=stages)


def block_prefix(cells: DataFrame, intervals: int, blocks: int) -> DataFrame:
    """(block_id, interval_id, within): elements of the block in intervals up to this one; dense."""
    spark = cells.sparkSession
    grid = spark.range(blocks).select(F.col("id").alias("block_id"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(max(intervals - 1, 0)).cast("long"))).alias("interval_id"))
    full = grid.join(cells, ["block_id", "interval_id"], "left").select("block_id", "interval_id", F.coalesce("len", F.lit(0)).alias("len"))
    w = Window.partitionBy("block_id").orderBy("interval_id")
    return full.select("block_id", "interval_id", "len", F.sum("len").over(w).alias("within"))


def accumulated(cells: DataFrame, intervals: int, blocks: int) -> DataFrame:
    """``block_prefix`` with ``upto``: summed over blocks, interval by interval."""
    w = Window.partitionBy("interval_id").orderBy("block_id")
    return block_prefix(cells, intervals, blocks).withColumn("upto", F.sum("within").over(w))


def running_counts(cells: DataFrame, intervals: int, blocks: int) -> DataFrame:
    rows = accumulated(cells, intervals, blocks).groupBy("block_id").agg(F.array_sort(F.collect_list(F.struct("interval_id", "upto"))).alias("a"))
    return rows.select("block_id", F.col("a.upto").alias("run"))


def slices(idx: BlockIndex) -> DataFrame:
    """(interval_id, block_id, offset, len) of every non-empty slice of a sorted block, from the running counts."""
    acc = accumulated(idx.cells, idx.intervals, idx.blocks)
    w = Window.partitionBy("interval_id").orderBy("block_id")
    own = acc.withColumn("before", F.coalesce(F.lag("upto").over(w), F.lit(0)))
    own = own.withColumn("mine", F.col("upto") - F.col("before"))
    v = Window.partitionBy("block_id").orderBy("interval_id")
    out = own.withColumn("offset", F.coalesce(F.lag("mine").over(v), F.lit(0)))
    return out.select("interval_id", "block_id", "offset", (F.col("mine") - F.col("offset")).alias("len")).where("len > 0")
