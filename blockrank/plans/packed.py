"""The two-layer search without an interval index: sorted packed blocks, and a
bisection of the value domain whose every probe is one binary search in each
block and one reduction.

Three ways to run the outer loop: the driver starts one job for each probe;
one barrier job whose tasks exchange their counts after every probe; or, over
the interval index, inside the task that owns the slices (``engine.kth_values``).

Doubles are searched by an order-preserving whole number of their bits; every
NaN is left out, and zero has one code. Blocks hold their codes in ascending
order with the position of each. An empty array gives no rows.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.workload import normalise
from ..scratch import settle
from ..shipping import ship
from .index import BlockIndex

#: Query batches up to this many rows are sent to every task; longer ones are to be cut into several.
BATCH = 100_000


def packed_blocks(elements: DataFrame) -> DataFrame:
    """(block_id, low, high, codes ARRAY ascending, pos ARRAY) of ``elements(pos, code, block_id)``: the pre-treated array."""
    rows = elements.groupBy("block_id").agg(F.array_sort(F.collect_list(F.struct("code", "pos"))).alias("x"), F.min("pos").alias("low"), F.max("pos").alias("high"))
    return rows.select("block_id", "low", "high", F.col("x.code").alias("codes"), F.col("x.pos").alias("pos"))


def sortable(value: Column) -> Column:
    """An order-preserving whole number of a double; null for null and NaN."""

    @F.pandas_udf("long")
    def bits(values):
        import numpy as np
        import pandas as pd

        raw = (values.to_numpy(np.float64) + 0.0).view(np.int64)
        return pd.Series(np.where(raw < 0, raw ^ np.int64(0x7FFFFFFFFFFFFFFF), raw)).mask(values.isna())

    return F.when(~F.isnan(value), bits(value + F.lit(0.0)))


def doubles(codes: np.ndarray) -> np.ndarray:
    """The doubles of such whole numbers."""
    codes = np.asarray(codes, np.int64)
    return np.where(codes < 0, codes ^ np.int64(0x7FFFFFFFFFFFFFFF), codes).view(np.float64)


def _sorted_run(q, low: int, high: int, codes: np.ndarray, pos: np.ndarray) -> np.ndarray:
    """What a query takes of a block: all its sorted codes, or at an edge those in range, still sorted."""
    if q[0] <= low and high <= q[1]:
        return codes
    return codes[(pos >= q[0]) & (pos <= q[1])]


def _asked(queries: DataFrame, n: int) -> np.ndarray:
    """The batch as rows (qid, l, r, k); its size is checked."""
    rows = normalise(queries, n).select("qid", "l", "r", "k").limit(BATCH + 1).toPandas().to_numpy(np.int64)
    if len(rows) > BATCH:
        raise ValueError(f"a batch holds {BATCH} queries at most; cut it into several")
    return rows[np.argsort(rows[:, 0])]


def _met(asked: np.ndarray, low: int, high: int) -> np.ndarray:
    return np.flatnonzero((asked[:, 1] <= high) & (asked[:, 2] >= low))


def _counts(batches, asked: np.ndarray, probe: np.ndarray, live: np.ndarray) -> np.ndarray:
    """Elements at or above its probe that each live query has in these blocks: one binary search in each block."""
    total = np.zeros(len(asked), np.int64)
    for pdf in batches:
        for low, high, codes, pos in zip(pdf["low"], pdf["high"], pdf["codes"], pdf["pos"], strict=True):
            for i in _met(asked, low, high):
                if live[i]:
                    run = _sorted_run(asked[i, 1:3], low, high, codes, pos)
                    total[i] += len(run) - np.searchsorted(run, probe[i])
    return total


def count_at_least(queries: DataFrame, blocks: DataFrame, n: int) -> DataFrame:
    """(qid, n_ge): elements of the range with a code of at least ``queries.code``."""
    ship(queries.sparkSession)
    asked = normalise(queries.select("qid", "l", "r", F.lit(1).cast("long").alias("k")), n).join(queries.select("qid", "code"), "qid")
    rows = asked.select("qid", "l", "r", "code").limit(BATCH + 1).toPandas().to_numpy(np.int64)
    batch = rows[:, [0, 1, 2, 2]]

    def run(batches):
        import pandas as pd

        yield pd.DataFrame({"qid": batch[:, 0], "c": _counts(batches, batch, rows[:, 3], np.ones(len(batch), bool))})

    return blocks.mapInPandas(run, "qid long, c long").groupBy("qid").agg(F.sum("c").alias("n_ge"))


def _extent(blocks: DataFrame):
    return blocks.agg(F.min(F.element_at("codes", 1)), F.max(F.element_at("codes", -1))).first()


def _advance(lo, hi, mid, counts, k):
    enough = counts >= k
    return np.where(enough, mid, lo), np.where(enough, hi, mid - 1)


def _middle(lo, hi):
    """Upper middle; in unsigned arithmetic, as the span of two 64-bit codes may need 64 bits itself."""
    span = hi.astype(np.uint64) - lo.astype(np.uint64)
    return (lo.astype(np.uint64) + span // np.uint64(2) + (span & np.uint64(1))).astype(np.int64)


def two_layer(queries: DataFrame, blocks: DataFrame, n: int, loop: str = "driver") -> DataFrame:
    """(qid, kth, probes, reductions): ``loop`` is ``driver`` (a job for each
    probe, all queries at once) or ``barrier`` (one job, an exchange after each probe)."""
    spark = queries.sparkSession
    ship(spark)
    asked = _asked(queries, n)
    low, high = _extent(blocks)
    schema = "qid long, kth long, probes long, reductions long"
    if low is None or not len(asked):
        return spark.createDataFrame([], schema)
    if loop == "barrier":
        return _barrier(spark, blocks, asked, low, high, schema)
    lo, hi = np.full(len(asked), low), np.full(len(asked), high)
    probes = np.zeros(len(asked), np.int64)
    size = _job(blocks, asked, np.full(len(asked), np.iinfo(np.int64).min), np.ones(len(asked), bool))
    k = np.minimum(asked[:, 3], size)
    while (live := (lo < hi) & (size > 0)).any():
        mid = _middle(lo, hi)
        counts = _job(blocks, asked, mid, live)
        nlo, nhi = _advance(lo, hi, mid, counts, k)
        lo, hi = np.where(live, nlo, lo), np.where(live, nhi, hi)
        probes += live
    some = size > 0
    rows = np.stack([asked[:, 0], lo, probes, probes], 1)[some].tolist()
    return spark.createDataFrame(rows, schema)


def _job(blocks: DataFrame, asked, probe, live) -> np.ndarray:
    """One probe of every query: a partial count in each task, summed for each query."""
    numbers = np.arange(len(asked))

    def run(batches):
        import pandas as pd

        yield pd.DataFrame({"i": numbers, "c": _counts(batches, asked, probe, live)})

    got = blocks.mapInPandas(run, "i long, c long").groupBy("i").agg(F.sum("c").alias("c")).toPandas()
    out = np.zeros(len(asked), np.int64)
    out[got["i"].to_numpy(np.int64)] = got["c"].to_numpy(np.int64)
    return out


def _barrier(spark, blocks: DataFrame, asked, low, high, schema) -> DataFrame:
    """The whole loop in one barrier stage: after each probe the tasks exchange
    their counts, so all of them move their bounds alike. Blocks are dealt by a
    shuffle to as many tasks as run at once, as a barrier stage takes no
    narrowing of partitions inside it."""
    sc = spark.sparkContext._jsc.sc()
    slots = max(1, min(blocks.rdd.getNumPartitions(), sc.maxNumConcurrentTasks(sc.resourceProfileManager().defaultResourceProfile())))

    def run(batches):
        import json

        import pandas as pd
        from pyspark import BarrierTaskContext

        own, context = list(batches), BarrierTaskContext.get()

        def everyone(counts):
            return np.sum([json.loads(x) for x in context.allGather(json.dumps(counts.tolist()))], axis=0)

        lo, hi = np.full(len(asked), low), np.full(len(asked), high)
        size = everyone(_counts(own, asked, np.full(len(asked), np.iinfo(np.int64).min), np.ones(len(asked), bool)))
        k, probes, reductions = np.minimum(asked[:, 3], size), np.zeros(len(asked), np.int64), 0
        while (live := (lo < hi) & (size > 0)).any():
            mid = _middle(lo, hi)
            counts = everyone(_counts(own, asked, mid, live))
            reductions += 1
            nlo, nhi = _advance(lo, hi, mid, counts, k)
            lo, hi = np.where(live, nlo, lo), np.where(live, nhi, hi)
            probes += live
        some = (size > 0) & (context.partitionId() == 0)
        yield pd.DataFrame({"qid": asked[some, 0], "kth": lo[some], "probes": probes[some], "reductions": probes[some] * 0 + reductions})

    return settle(blocks.repartition(slots).mapInPandas(run, schema, barrier=True), "barrier")


def host_find(queries: DataFrame, idx: BlockIndex) -> DataFrame:
    """(qid, interval_id, k_left) where the index stays out of the workers: the
    running rows of the batch's own block bounds come to the driver (two for each
    query, and the batch is checked to be small), which searches them there."""
    from .engine import _sides

    spark = queries.sparkSession
    covered, edges, _ = _sides(normalise(queries, idx.n - idx.first + 1, idx.first), idx)
    asked = covered.limit(BATCH // 100 + 1).toPandas()
    if len(asked) > BATCH // 100:
        raise ValueError(f"a search on the driver takes {BATCH // 100} queries at most")
    wanted = sorted({*asked["b_hi"].tolist(), *(asked["b_lo"] - 1).tolist()})
    runs = {r["block_id"]: np.array(r["run"], np.int64) for r in idx.running.where(F.col("block_id").isin(wanted)).collect()}
    own: dict = {}
    for r in edges.collect():
        own.setdefault(r["qid"], []).append((r["interval_id"], r["c"]))
    zero, rows = np.zeros(idx.intervals, np.int64), []
    for q in asked.itertuples():
        g = runs.get(q.b_hi, zero) - runs.get(q.b_lo - 1, zero) if q.b_lo <= q.b_hi else zero.copy()
        e = zero.copy()
        for i, c in own.get(q.qid, []):
            e[i] += c
        g = g + np.cumsum(e)
        k = min(q.k, int(g[-1]))
        if k:
            i = int(np.searchsorted(g, g[-1] - k, side="right"))
            rows.append((q.qid, i, int(k - (g[-1] - g[i]))))
    return spark.createDataFrame(rows, "qid long, interval_id long, k_left long")
