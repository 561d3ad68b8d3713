"""Answering batches of range top-k queries over the index."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators.workload import normalise
from ..scratch import settle
from ..shipping import ship
from .index import BlockIndex


#: Queries of one interval that a task answers together; more are dealt to several tasks.
QUERY_BATCH = 512


def cover(queries: DataFrame, idx: BlockIndex) -> DataFrame:
    """Queries with the full blocks they cover: b_lo..b_hi, empty if b_lo > b_hi.
    A short block is full when the range reaches its end."""
    out = queries.selectExpr("*", f"{idx.block_sql('l')} as _a", f"{idx.block_sql('r')} as _z")
    return out.selectExpr("*", f"case when {idx.start_sql('_a')} = l then _a else _a + 1 end as b_lo", f"case when {idx.end_sql('_z')} = r then _z else _z - 1 end as b_hi").drop("_a", "_z")


def edge_rows(covered: DataFrame, idx: BlockIndex) -> DataFrame:
    """Rows of the at most two ragged blocks of each query, by an equi-join on the block."""
    ends = covered.selectExpr("qid", "l", "r", "b_lo", "b_hi", f"explode(array_distinct(array({idx.block_sql('l')}, {idx.block_sql('r')}))) as block_id")
    ends = ends.where("block_id < b_lo or block_id > b_hi")
    return ends.join(idx.elements, "block_id").where("pos between l and r").select("qid", "pos", "code", "interval_id")


def _sides(queries: DataFrame, idx: BlockIndex) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Queries with their cover; (qid, interval_id, c) of their edges; and their size in live elements, none of size 0."""
    covered = settle(cover(queries, idx), "covered")
    edges = settle(edge_rows(covered, idx).groupBy("qid", "interval_id").agg(F.count("*").alias("c")), "edges")
    ends = idx.running.select("block_id", F.element_at("run", -1).alias("upto"))
    size = covered.join(ends.select(F.col("block_id").alias("b_hi"), F.col("upto").alias("_hi")), "b_hi", "left").join(ends.select((F.col("block_id") + 1).alias("b_lo"), F.col("upto").alias("_lo")), "b_lo", "left")
    size = size.join(edges.groupBy("qid").agg(F.sum("c").alias("_e")), "qid", "left")
    inner = "case when b_lo <= b_hi then coalesce(_hi, 0) - coalesce(_lo, 0) else 0 end + coalesce(_e, 0)"
    return covered, edges, size.selectExpr("qid", f"{inner} as total").where("total > 0")


def find_two_level(queries: DataFrame, idx: BlockIndex) -> DataFrame:
    """(qid, l, r, k, b_lo, b_hi, interval_id, k_left): as ``find_interval``, in
    two steps. First among groups of about the root of all intervals, then among
    the intervals of one group: two look-ups of a short row each, no row of all
    intervals ever travels."""
    width = max(1, math.isqrt(idx.intervals))
    covered, edges, size = _sides(queries, idx)
    covered = settle(covered.join(size, "qid").withColumn("k", F.least("k", "total")), "asked")
    wide = idx.running.selectExpr("block_id", f"posexplode(transform(sequence(0, {(idx.intervals - 1) // width}), g -> slice(run, g * {width} + 1, {width}))) as (grp, part)")
    wide = wide.select("block_id", F.col("grp").cast("long").alias("grp"), "part")
    tops = wide.groupBy("block_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("grp", F.element_at("part", -1).alias("upto")))), lambda x: x["upto"]).alias("part"))

    def step(asked, rows, keys, part_of, base):
        """The first entry, from the top, with k elements in it and above; ``part_of`` numbers the edge rows."""
        hi = rows.select(F.col("block_id").alias("b_hi"), *keys, F.col("part").alias("hi"))
        lo = rows.select((F.col("block_id") + 1).alias("b_lo"), *keys, F.col("part").alias("lo"))
        got = asked.join(hi, ["b_hi", *keys], "left").join(lo, ["b_lo", *keys], "left")
        edge = part_of.groupBy("qid", "at").agg(F.sum("c").alias("c")).groupBy("qid").agg(F.map_from_entries(F.collect_list(F.struct("at", "c"))).alias("edge"))
        got = got.join(edge, "qid", "left")
        size = f"{width if keys else (idx.intervals - 1) // width + 1}"
        inner = "case when b_lo <= b_hi then coalesce(get(hi, i), get(hi, size(hi) - 1), 0) - coalesce(get(lo, i), get(lo, size(lo) - 1), 0) else 0 end"
        got = got.withColumn("inner", F.expr(f"transform(sequence(0, {size} - 1), i -> {inner})")).withColumn("own", F.expr(f"transform(sequence(0, {size} - 1), i -> coalesce(try_element_at(edge, cast(i as bigint)), 0))"))
        run = "aggregate(own, named_struct('s', 0L, 'a', cast(array() as array<bigint>)), (x, e) -> named_struct('s', x.s + e, 'a', concat(x.a, array(x.s + e)))).a"
        got = got.withColumn("upto", F.expr(f"zip_with(inner, {run}, (x, y) -> x + y)"))
        got = got.withColumn("at", F.expr(f"least(size(filter(upto, x -> x <= {base} - k)), {size} - 1)"))
        return got.drop("hi", "lo", "edge", "inner", "own")

    coarse = step(covered, tops, [], edges.select("qid", F.expr(f"interval_id div {width}").alias("at"), "c"), "total")
    coarse = coarse.select("qid", "l", "r", "k", "b_lo", "b_hi", "total", F.col("at").cast("long").alias("grp"), F.expr("coalesce(get(upto, at - 1), 0)").alias("below"))
    coarse = settle(coarse, "coarse")
    inside = edges.join(coarse.select("qid", "grp"), "qid").where(f"interval_id div {width} = grp").select("qid", F.expr(f"interval_id % {width}").alias("at"), "c")
    # run counts are over all intervals, so what lies below the group is in them already; the edges' part below it is added
    under = edges.join(coarse.select("qid", "grp"), "qid").where(f"interval_id div {width} < grp").groupBy("qid").agg(F.sum("c").alias("under"))
    fine = step(coarse.join(under, "qid", "left").withColumn("rest", F.expr("total - coalesce(under, 0)")), wide, ["grp"], inside, "rest")
    out = fine.withColumn("interval_id", F.expr(f"least(grp * {width} + at, {idx.intervals - 1})"))
    return out.selectExpr("qid", "l", "r", "k", "b_lo", "b_hi", "interval_id", "k - (rest - get(upto, at)) as k_left")


def find_interval(queries: DataFrame, idx: BlockIndex, probe: str = "binary") -> DataFrame:
    """(…, interval_id, k_left, probes): the interval that holds the k-th
    element, from two running rows and the edges' histogram."""
    spark = queries.sparkSession
    ship(spark)
    covered, edges, _ = _sides(queries, idx)
    edges = edges.groupBy("qid").agg(F.collect_list(F.struct("interval_id", "c")).alias("edge"))
    run = idx.running
    rows = covered.join(run.select(F.col("block_id").alias("b_hi"), F.col("run").alias("run_hi")), "b_hi", "left")
    rows = rows.join(run.select((F.col("block_id") + 1).alias("b_lo"), F.col("run").alias("run_lo")), "b_lo", "left").join(edges, "qid", "left")
    size = idx.intervals

    def found(batches):
        for pdf in batches:
            out = []
            for q in pdf.itertuples():
                g = np.zeros(size, np.int64)
                if q.b_lo <= q.b_hi:
                    g += np.asarray(q.run_hi, np.int64)
                    if q.run_lo is not None:
                        g -= np.asarray(q.run_lo, np.int64)
                if q.edge is not None:
                    e = np.zeros(size, np.int64)
                    for cell in q.edge:
                        e[cell["interval_id"]] += cell["c"]
                    g += np.cumsum(e)
                total, steps = int(g[-1]), 0
                k = min(q.k, total)
                if not k:  # no element in the range
                    out.append((-1, 0, 0))
                    continue
                if probe == "linear":
                    i = size - 1
                    while i > 0 and total - g[i - 1] < k:
                        i, steps = i - 1, steps + 1
                else:
                    lo, hi = 0, size - 1  # the largest interval with at least k elements in it and above
                    while lo < hi:
                        mid = lo + (hi - lo + 1) // 2
                        steps += 1
                        if total - g[mid - 1] >= k:
                            lo = mid
                        else:
                            hi = mid - 1
                    i = lo
                out.append((i, int(k - (total - g[i])), steps))
            pdf = pdf[["qid", "l", "r", "k", "b_lo", "b_hi"]].copy()
            pdf["interval_id"], pdf["k_left"], pdf["probes"] = (zip(*out, strict=True) if out else ([], [], []))
            yield pdf[pdf["interval_id"] >= 0]

    return rows.select("qid", "l", "r", "k", "b_lo", "b_hi", "run_hi", "run_lo", "edge").mapInPandas(
        found, "qid long, l long, r long, k long, b_lo long, b_hi long, interval_id long, k_left long, probes int")


def bisect_runs(runs: list[np.ndarray], k: int, lo: int, hi: int) -> tuple[int, int]:
    """The k-th largest code over sorted runs by bisection of the code domain, and the probes used."""
    probes = 0
    while lo < hi:
        mid = lo + (hi - lo + 1) // 2
        probes += 1
        count = sum(len(x) - int(np.searchsorted(x, mid)) for x in runs)
        if count >= k:
            lo = mid
        else:
            hi = mid - 1
    return lo, probes


def fetched(found: DataFrame, idx: BlockIndex) -> DataFrame:
    """The packed rows that ``found(interval_id, l, r)`` asks for. Only the
    partitions of their interval groups are read: at most 64 numbers reach the driver."""
    groups = [r[0] for r in found.select(F.expr(f"interval_id div {idx.per_group}").alias("g")).distinct().collect()]
    wanted = found.groupBy("interval_id").agg(F.min("l").alias("from"), F.max("r").alias("to"))
    return idx.chunks.where(F.col("igroup").isin(groups)).join(wanted, "interval_id").where("low <= to and high >= from").drop("from", "to", "igroup")


def kth_values(queries: DataFrame, idx: BlockIndex, found: DataFrame | None = None) -> DataFrame:
    """(qid, kth, probes, touched): the exact k-th code of each query; ranges
    without an element have no row.

    Queries are grouped by interval; an interval's slices are fetched once for
    its group and the whole bisection stays inside its task. An interval that
    very many queries ask for is dealt to several tasks."""
    ship((queries if found is None else found).sparkSession)
    if found is None:
        found = find_two_level(normalise(queries, idx.n - idx.first + 1, idx.first), idx)
    found = settle(found, "found")
    many = found.groupBy("interval_id").agg(F.expr(f"1 + count(*) div {QUERY_BATCH}").alias("parts"))
    asked = found.join(many, "interval_id").withColumn("part", F.expr("pmod(xxhash64(qid), parts)"))
    copies = fetched(found, idx).join(many, "interval_id").withColumn("part", F.explode(F.expr("sequence(0L, parts - 1)"))).select("interval_id", "part", "low", "pos", "codes")

    def search(asked, part):
        import pandas as pd

        part = part.sort_values("low")
        pos = np.concatenate([*part["pos"], np.empty(0, np.int64)]).astype(np.int64)
        codes = np.concatenate([*part["codes"], np.empty(0, np.int64)]).astype(np.int64)
        out = []
        for q in asked.itertuples():
            a, b = np.searchsorted(pos, q.l), np.searchsorted(pos, q.r, side="right")
            run = np.sort(codes[a:b])
            value, probes = bisect_runs([run], q.k_left, int(run[0]), int(run[-1]))
            out.append((q.qid, value, probes, b - a))
        return pd.DataFrame(out, columns=["qid", "kth", "probes", "touched"]).astype("int64")

    pairs = asked.groupBy("interval_id", "part").cogroup(copies.groupBy("interval_id", "part"))
    return pairs.applyInPandas(search, "qid long, kth long, probes long, touched long")


def binned(queries: DataFrame, idx: BlockIndex) -> DataFrame:
    """Queries by the blocks they meet: a range join as an equi-join."""
    return queries.selectExpr("*", f"explode(sequence({idx.block_sql('l')}, {idx.block_sql('r')})) as block_id")


def plan(found: DataFrame, idx: BlockIndex) -> DataFrame:
    """``found`` with ``direct``: whether reading the range's own blocks touches no
    more elements than reading the intervals from the found one up."""
    per = max(1, -(-(idx.n - idx.first + 1) // max(idx.intervals, 1)))
    return found.withColumn("direct", F.expr(f"r - l + 1 + 2 * {idx.m} <= ({idx.intervals} - interval_id) * {per}"))


def topk_rows(queries: DataFrame, idx: BlockIndex) -> DataFrame:
    """(qid, rnk, pos, code): the k largest of each range. Elements above the
    found interval are all taken, those in it up to what is left. Long ranges
    are read by interval, from the found one up, short ones by block."""
    found = find_two_level(normalise(queries, idx.n - idx.first + 1, idx.first), idx)
    found = settle(plan(found, idx).select("qid", "l", "r", "k", F.col("interval_id").alias("cut"), "direct"), "cut")
    near = binned(found.where("direct"), idx).join(idx.elements, "block_id").where("pos between l and r and interval_id >= cut").select("qid", "k", "pos", "code")
    high = found.where("not direct").selectExpr("*", f"explode(sequence(cut, {idx.intervals - 1}L)) as interval_id")
    far = high.join(idx.chunks, "interval_id").where("low <= r and high >= l").select("qid", "k", "l", "r", F.explode(F.arrays_zip("pos", "codes")).alias("x"))
    far = far.select("qid", "k", "l", "r", "x.pos", F.col("x.codes").alias("code")).where("pos between l and r").select("qid", "k", "pos", "code")
    rnk = F.row_number().over(Window.partitionBy("qid").orderBy(F.col("code").desc(), "pos"))
    return near.union(far).withColumn("rnk", rnk.cast("long")).where("rnk <= k").select("qid", "rnk", "pos", "code")
