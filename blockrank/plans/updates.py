"""Appends on the right, trims on the left, deletions, skew and rebuild, on an index that stays fit for queries.

An append writes its own rows only: they are tagged by the old cuts (the first
and last interval are open), laid out in blocks of their own after the last
one, and the running counts go on from the last row. A trim moves the first
live position; whole blocks before it are dropped, and the block it cuts
becomes an edge of every range, so what is dead in it is never counted. The
running counts of the window are the stored ones less a base row (that of the
cut block), plus a patch (what lives on in that block): subtracted when read
(lazy) or rewritten (eager). Deletions leave holes; cells and running counts
are corrected. When the largest interval of the window outgrows the smallest
by ``alpha``, the window is indexed anew.

Defined results: an empty append or deletion changes nothing; a trim beyond
the end leaves an empty window; positions of an append must follow the window.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators.workload import normalise
from ..scratch import settle
from ..shipping import ship
from . import engine
from .index import BlockIndex, build, packed, running_counts

#: Cuts up to this many go to every task as one sorted array (8 bytes each).
CUTS = 1 << 22


@dataclass
class LiveWindow:
    """A live window: an index whose ``first``..``n`` are alive, and the least code of each interval."""

    index: BlockIndex
    cuts: DataFrame  # interval_id, code: the code of the worst element of each interval

    @property
    def lo(self) -> int:
        return self.index.first

    @property
    def hi(self) -> int:
        return self.index.n


def open_window(idx: BlockIndex) -> LiveWindow:
    cuts = idx.elements.groupBy("interval_id").agg(F.min("code").alias("code"))
    return LiveWindow(idx, settle(cuts, "cuts"))


def tag(rows: DataFrame, cuts: DataFrame) -> DataFrame:
    """Intervals of new rows by the old cuts, by binary search. A new row comes
    after all old ones, so of equal codes it is the worse: it belongs below every
    cut of its own code, and below all cuts to the first interval."""
    spark = rows.sparkSession
    ship(spark)
    found = cuts.orderBy("interval_id").limit(CUTS + 1).toPandas()
    if len(found) > CUTS:
        raise ValueError(f"more than {CUTS} cuts: build with fewer intervals")
    shared = spark.sparkContext.broadcast((found["code"].to_numpy(np.int64), found["interval_id"].to_numpy(np.int64)))

    @F.pandas_udf("long")
    def interval(code):
        import pandas as pd

        codes, ids = shared.value
        return pd.Series(ids[np.maximum(np.searchsorted(codes, code.to_numpy(np.int64)) - 1, 0)])

    return rows.withColumn("interval_id", interval("code"))


def append(win: LiveWindow, codes: DataFrame) -> LiveWindow:
    """``codes(pos, code)`` with positions that follow the window; only they are written."""
    idx = win.index
    codes = codes.select("pos", "code").where("code is not null")
    start = win.hi + 1
    last = idx.last_block
    new = tag(codes, win.cuts).withColumn("block_id", F.expr(f"{last + 1} + (pos - {start}) div {idx.m}"))
    new = settle(new.select("pos", "code", "block_id", "interval_id").repartitionByRange("block_id").sortWithinPartitions("block_id", "code"), "appended")
    low, hi = new.agg(F.min("pos"), F.max("pos")).first()
    if hi is None:
        return win
    if low < start:
        raise ValueError(f"position {low} does not follow {win.hi}")
    more = (hi - start) // idx.m + 1
    cells = settle(new.groupBy("interval_id", "block_id").agg(F.count("*").alias("len")), "cells")
    own = running_counts(cells.withColumn("block_id", F.col("block_id") - (last + 1)), idx.intervals, more)
    before = idx.running.where(F.col("block_id") == last).select(F.col("run").alias("before"))  # one row
    running = own.join(F.broadcast(before), how="left").select((F.col("block_id") + last + 1).alias("block_id"), F.expr("case when before is null then run else zip_with(run, before, (x, y) -> x + y) end").alias("run"))
    return LiveWindow(replace(
        idx, elements=idx.elements.select("pos", "code", "block_id", "interval_id").union(new), n=hi, cells=idx.cells.select("interval_id", "block_id", "len").union(cells),
        running=idx.running.select("block_id", "run").union(settle(running, "running")), chunks=idx.chunks.unionByName(settle(packed(new, idx.per_group), "chunks", ["igroup"])),
        segments=(*idx.segments, (start, last + 1)), last_block=last + more), win.cuts)


def trim(win: LiveWindow, lo: int) -> LiveWindow:
    """The window from position ``lo`` on. Nothing is rewritten: readers leave out
    what lies before, and blocks that are dead as a whole are never met."""
    return replace(win, index=replace(win.index, first=min(max(lo, win.lo), win.hi + 1)))


def live(win: LiveWindow) -> DataFrame:
    return win.index.elements.where(F.col("pos").between(win.lo, win.hi))


def cut_block(win: LiveWindow) -> DataFrame:
    """(pos, code, interval_id, block_id, place): what lives on of the block that a trim cuts, ranked anew."""
    idx = win.index
    own = idx.elements.where(F.expr(f"block_id = {idx.block_sql(f'{idx.first}L')} and pos between {idx.first} and {idx.n}"))
    place = F.row_number().over(Window.partitionBy("block_id").orderBy("code", F.col("pos").desc()))  # one block
    return own.select("pos", "code", "interval_id", "block_id", (place - 1).cast("long").alias("place"))


def lazy_running(win: LiveWindow) -> DataFrame:
    """(block_id, run) of the window: the stored rows less the base row, plus the patch of the cut block."""
    idx, spark = win.index, win.cuts.sparkSession
    p = spark.sql(f"select {idx.block_sql(f'{idx.first}L')}").first()[0]
    base = idx.running.where(F.col("block_id") == p).select(F.col("run").alias("base"))
    patch = cut_block(win).groupBy("interval_id").agg(F.count("*").alias("c"))
    full = spark.range(idx.intervals).select(F.col("id").alias("interval_id")).join(patch, "interval_id", "left").select("interval_id", F.coalesce("c", F.lit(0)).alias("c"))
    upto = full.withColumn("c", F.sum("c").over(Window.orderBy("interval_id")))  # one row for each interval
    patch = upto.groupBy().agg(F.array_sort(F.collect_list(F.struct("interval_id", "c"))).alias("a")).select(F.col("a.c").alias("patch"))
    rows = idx.running.where(F.col("block_id") >= p).join(F.broadcast(base)).join(F.broadcast(patch))
    return rows.select("block_id", F.expr("zip_with(zip_with(run, base, (x, y) -> x - y), patch, (x, y) -> x + y)").alias("run"))


def eager_running(win: LiveWindow) -> DataFrame:
    """The same rows counted anew from the live elements."""
    idx, spark = win.index, win.cuts.sparkSession
    p = spark.sql(f"select {idx.block_sql(f'{idx.first}L')}").first()[0]
    cells = live(win).groupBy("interval_id", (F.col("block_id") - p).alias("block_id")).agg(F.count("*").alias("len"))
    return running_counts(cells, idx.intervals, idx.last_block - p + 1).select((F.col("block_id") + p).alias("block_id"), "run")


def delete(win: LiveWindow, positions: DataFrame) -> LiveWindow:
    """The window without the elements at ``positions(pos)``; other positions stay as they are."""
    idx = win.index
    dead = settle(positions.select("pos").distinct(), "dead")
    kept = settle(idx.elements.select("pos", "code", "block_id", "interval_id").join(dead, "pos", "left_anti"), "kept")
    less = idx.elements.select("pos", "block_id", "interval_id").join(dead, "pos", "left_semi").groupBy("interval_id", "block_id").agg(F.count("*").alias("gone"))
    cells = idx.cells.join(less, ["interval_id", "block_id"], "left").select("interval_id", "block_id", (F.col("len") - F.coalesce("gone", F.lit(0))).alias("len")).where("len > 0")
    cells = settle(cells, "cells")
    running = settle(running_counts(cells, idx.intervals, idx.blocks), "running")
    return LiveWindow(replace(idx, elements=kept, cells=cells, running=running, chunks=settle(packed(kept, idx.per_group), "chunks", ["igroup"])), win.cuts)


def interval_counts(win: LiveWindow) -> DataFrame:
    """(interval_id, n_rows) of the window, an interval without rows with 0."""
    idx, spark = win.index, win.cuts.sparkSession
    found = live(win).groupBy("interval_id").agg(F.count("*").alias("n_rows"))
    return spark.range(idx.intervals).select(F.col("id").alias("interval_id")).join(found, "interval_id", "left").select("interval_id", F.coalesce("n_rows", F.lit(0)).cast("long").alias("n_rows"))


def skew(win: LiveWindow) -> tuple[int, int]:
    """Rows of the smallest and of the largest live interval."""
    low, high = interval_counts(win).agg(F.min("n_rows"), F.max("n_rows")).first()
    return low or 0, high or 0


def needs_rebuild(win: LiveWindow, alpha: float = 1.5) -> bool:
    """Whether the largest live interval exceeds ``alpha`` times the smallest; an empty one always does."""
    low, high = skew(win)
    return low == 0 or high > alpha * low


def rebuild(win: LiveWindow) -> LiveWindow:
    """The window indexed anew, with the same positions."""
    shift = win.lo - 1
    fresh = build(live(win).select((F.col("pos") - shift).alias("pos"), "code"))
    moved = replace(
        fresh, elements=fresh.elements.withColumn("pos", F.col("pos") + shift), n=fresh.n + shift, first=win.lo, segments=((win.lo, 0),),
        chunks=fresh.chunks.withColumn("low", F.col("low") + shift).withColumn("high", F.col("high") + shift).withColumn("pos", F.transform("pos", lambda x: x + shift)))
    return open_window(moved)


def maintained(win: LiveWindow, alpha: float = 1.5) -> LiveWindow:
    """The window, indexed anew where its skew asks for that."""
    return rebuild(win) if needs_rebuild(win, alpha) else win


def on_window(win: LiveWindow, queries: DataFrame) -> DataFrame:
    """Queries relative to the window, in its own positions."""
    moved = queries.selectExpr("qid", f"l + {win.lo - 1} as l", f"r + {win.lo - 1} as r", "k")
    return normalise(moved, win.hi - win.lo + 1, win.lo)


def topk_live(win: LiveWindow, queries: DataFrame) -> DataFrame:
    """(qid, rnk, pos, code) of window-relative queries, by the engine's own plan."""
    return engine.topk_rows(on_window(win, queries), win.index)


def kth_live(win: LiveWindow, queries: DataFrame) -> DataFrame:
    """(qid, kth, probes, touched) of window-relative queries."""
    return engine.kth_values(on_window(win, queries), win.index)
