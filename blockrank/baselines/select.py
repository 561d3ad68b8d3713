"""Baselines: sorting, partial sorting, radix selection, wavelet levels, local merge, plain SQL."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators.rank import positions
from ..scratch import settle
from ..shipping import ship

ORDER = [F.desc, F.asc]
PRIVATE_K = 2048
SCHEMA = "pos long, code long"


def _order():
    return [F.col("code").desc(), F.col("pos").asc()]


def _ranked(rows: DataFrame, k: int) -> DataFrame:
    """The few rows a merge is left with, numbered."""
    top = rows.orderBy(*_order()).limit(k)
    return top.withColumn("rnk", F.row_number().over(Window.orderBy(*_order())).cast("long")).select("rnk", "pos", "code")


def full_sort(a: DataFrame, l: int, r: int, k: int) -> DataFrame:
    """The whole range in global order; the head is taken from the numbered result."""
    return positions(a.where(f"pos between {l} and {r}"), _order(), "rnk").where(f"rnk <= {k}").select("rnk", "pos", "code")


def _best(pdf, k):
    return pdf.sort_values(["code", "pos"], ascending=[False, True]).head(k)


def private_queue(a: DataFrame, l: int, r: int, k: int) -> DataFrame:
    """Every task keeps a sorted queue of its own; the queues are merged."""
    if k > PRIVATE_K:
        raise ValueError(f"a private queue holds {PRIVATE_K} elements at most")
    ship(a.sparkSession)

    def keep(batches):
        import pandas as pd

        queue = None
        for pdf in batches:
            queue = _best(pdf if queue is None else pd.concat([queue, _best(pdf, k)]), k)
        if queue is not None:
            yield queue

    return _ranked(a.where(f"pos between {l} and {r}").select("pos", "code").mapInPandas(keep, SCHEMA), k)


def shared_queue(a: DataFrame, l: int, r: int, k: int, buffer: int = 4096) -> DataFrame:
    """A buffer admits only elements that beat the present k-th; it is flushed by a merge when full."""
    ship(a.sparkSession)

    def keep(batches):
        import pandas as pd

        queue, waiting, held = None, [], 0
        for pdf in batches:
            if queue is not None and len(queue) == k:
                pdf = pdf[pdf.code >= queue.code.iloc[-1]]
            waiting.append(pdf)
            held += len(pdf)
            if held >= buffer:
                queue = _best(pd.concat(waiting if queue is None else [queue, *waiting]), k)
                waiting, held = [], 0
        if waiting or queue is not None:
            yield _best(pd.concat(waiting if queue is None else [queue, *waiting]), k)

    return _ranked(a.where(f"pos between {l} and {r}").select("pos", "code").mapInPandas(keep, SCHEMA), k)


def bitonic(a: DataFrame, l: int, r: int, k: int) -> DataFrame:
    """Runs of k, the better half of each pair of runs kept, until one run is left."""
    rows = a.where(f"pos between {l} and {r}").select("pos", "code", F.expr(f"(pos - {l}) div {k}").alias("run"))
    runs = -(-(r - l + 1) // k)
    while True:
        w = Window.partitionBy("run").orderBy(*_order())
        rows = rows.withColumn("i", F.row_number().over(w)).where(f"i <= {k}").drop("i")
        if runs <= 1:
            return _ranked(rows.select("pos", "code"), k)
        rows = settle(rows.withColumn("run", F.expr("run div 2")), "runs")
        runs = -(-runs // 2)


def _digit(shift: int) -> str:
    return f"(shiftright(code, {shift}) + 128)" if shift == 56 else f"(shiftright(code, {shift}) & 255)"


def radix_select(a: DataFrame, l: int, r: int, k: int) -> DataFrame:
    """Digit by digit from the top, the driver choosing each digit from a histogram of 256."""
    rows = a.where(f"pos between {l} and {r}").select("pos", "code")
    live, left = rows, min(k, r - l + 1)
    low = None
    for shift in range(56, -1, -8):
        counts = sorted(((row["d"], row["count"]) for row in live.selectExpr(f"{_digit(shift)} as d").groupBy("d").count().collect()), reverse=True)
        for d, c in counts:
            if c >= left:
                break
            left -= c
        live = live.where(f"{_digit(shift)} = {d}")
        if shift == 0 or c == left:
            low = live.agg(F.min("code")).first()[0]
            break
    return _ranked(rows.where(F.col("code") >= low), k)


def radix_fused(a: DataFrame, l: int, r: int, k: int, top: int = 56) -> DataFrame:
    """The same digits in one lazy plan: every choice is a one-row table, no driver trip.
    ``top``: place of the first digit; 24 where all codes are unsigned 32-bit numbers."""
    rows = a.where(f"pos between {l} and {r}").select("pos", "code")
    live = rows.withColumn("left", F.lit(min(k, r - l + 1)).cast("long"))
    for shift in range(top, -1, -8):
        counted = live.selectExpr(f"{_digit(shift)} as d", "left").groupBy("d").agg(F.count("*").alias("c"), F.max("left").alias("left"))
        above = F.sum("c").over(Window.orderBy(F.col("d").desc()))  # 256 rows at most
        choice = counted.withColumn("upto", above).where("upto >= left").groupBy().agg(F.max(F.struct("d", (F.col("left") - F.col("upto") + F.col("c")).alias("left"))).alias("x"))
        choice = choice.select(F.col("x.d").cast("long").alias("_d"), F.col("x.left").alias("_left"))
        live = live.drop("left").withColumn("_d", F.expr(_digit(shift)).cast("long")).join(F.broadcast(choice), "_d").select("pos", "code", F.col("_left").alias("left"))
    low = live.agg(F.min("code").alias("low"))
    return _ranked(rows.join(F.broadcast(low), F.col("code") >= F.col("low")).select("pos", "code"), k)


def wavelet_levels(a: DataFrame, bits: int) -> list[DataFrame]:
    """Per bit from the top: (place, bit, ones before, code, pos) after the stable splits so far."""
    rows, out = settle(positions(a.select("pos", "code"), [F.col("pos")], "place").withColumn("place", F.col("place") - 1), "level"), []
    for b in range(bits - 1, -1, -1):
        rows = rows.withColumn("bit", F.expr(f"shiftright(code, {b}) & 1"))
        numbered = positions(rows, [F.col("bit"), F.col("place")], "next").withColumn("next", F.col("next") - 1)
        zeros = numbered.where("bit = 0").count()
        numbered = settle(numbered.withColumn("ones", F.expr(f"case when bit = 1 then next - {zeros} else place - next end")), "level")
        out.append((numbered, zeros))
        rows = numbered.select("pos", "code", F.col("next").alias("place"))
    return out


@dataclass
class WaveletTree:
    """Levels of an array, from the top bit down, written once and asked by any number of batches."""

    levels: list  # (DataFrame(place, ones, code, pos), zeros) a bit
    n: int
    base: int
    bits: int


def wavelet_tree(a: DataFrame) -> WaveletTree:
    low, high, n = a.agg(F.min("code"), F.max("code"), F.count("*")).first()
    low, high = low or 0, high or 0
    bits = max(1, int(high - low).bit_length())
    return WaveletTree(wavelet_levels(a.select("pos", (F.col("code") - low).alias("code")), bits), n, low, bits)


def wavelet_kth(queries: DataFrame, tree: WaveletTree) -> DataFrame:
    """(qid, kth) of a batch ``(qid, l, r, k)`` over positions 1..n: at each bit a
    range maps to its ones or its zeros by two rank look-ups, all queries together."""
    state = queries.where(f"k > 0 and l <= r and r >= 1 and l <= {tree.n}").selectExpr("qid", "greatest(l, 1) - 1 as x", f"least(r, {tree.n}) as y", "k").selectExpr("qid", "x", "y", "least(k, y - x) as left", "0L as value")
    for depth, (level, zeros) in enumerate(tree.levels):
        ones, total = level.select("place", "ones"), tree.n - zeros
        state = state.join(ones.select(F.col("place").alias("x"), F.col("ones").alias("rx")), "x", "left").join(ones.select(F.col("place").alias("y"), F.col("ones").alias("ry")), "y", "left")
        state = state.selectExpr("qid", "x", "y", "left", "value", f"coalesce(rx, {total}) as rx", f"coalesce(ry, {total}) as ry")
        step = 1 << (tree.bits - 1 - depth)
        state = state.selectExpr("qid", f"case when ry - rx >= left then {zeros} + rx else x - rx end as x", f"case when ry - rx >= left then {zeros} + ry else y - ry end as y",
                                 "case when ry - rx >= left then left else left - (ry - rx) end as left", f"case when ry - rx >= left then value + {step}L else value end as value")
        if depth % 4 == 3:
            state = settle(state, "descent")
    return state.select("qid", (F.col("value") + tree.base).alias("kth"))


def wavelet(a: DataFrame, l: int, r: int, k: int) -> DataFrame:
    """The k-th largest by descending the levels, then the rows from it on."""
    one = a.sparkSession.createDataFrame([(0, l, r, k)], "qid long, l long, r long, k long")
    found = wavelet_kth(one, wavelet_tree(a)).select("kth")
    return _ranked(a.where(f"pos between {l} and {r}").join(F.broadcast(found), F.col("code") >= F.col("kth")).select("pos", "code"), k)


def local_merge(a: DataFrame, l: int, r: int, k: int) -> DataFrame:
    """Each block returns its k best, the parts are merged."""
    rows = a.where(f"pos between {l} and {r}").withColumn("part", F.expr("pos % 64"))
    best = F.row_number().over(Window.partitionBy("part").orderBy(*_order()))
    return _ranked(rows.withColumn("i", best).where(f"i <= {k}").select("pos", "code"), k)


def plain_sql(a: DataFrame, l: int, r: int, k: int) -> DataFrame:
    return _ranked(a.where(f"pos between {l} and {r}"), k)


METHODS = {
    "bl_full_sort": full_sort, "bl_private_queue": private_queue, "bl_shared_queue": shared_queue, "bl_bitonic": bitonic, "bl_radix_select": radix_select,
    "bl_radix_fused": radix_fused, "bl_wavelet": wavelet, "bl_local_merge": local_merge, "topk_range_sql": plain_sql,
}
