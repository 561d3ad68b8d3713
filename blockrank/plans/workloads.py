"""The experiments as checked queries: answers over grids of arrays, k and lengths,
updates between queries, skew, and the uses that motivate the method.

What they measure in wall time is in ``harness.py``; here are the answers and
the logical work, each with the SQL that must agree.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import workload
from ..operators.asof import time_positions
from ..scratch import settle
from ..sources import arrays
from . import engine, index, updates
from .queries import asked, built, naive, shaped

_KTH = " select qid, min(code) as kth from x where rnk <= k group by qid"


def _union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.union, parts)


# --- grids -----------------------------------------------------------------

GRID = ("orders", "events", "lineprice")


def _grid(spark, sf_dir):
    """Three arrays, four k each, ten queries each: the answers of the latency grid."""
    parts = []
    for name in GRID:
        idx = built(spark, sf_dir, name)
        q = _union([workload.queries(spark, idx.n, 10, "random", k=k).withColumn("qid", F.col("qid") + 10 * i) for i, k in enumerate(workload.K_GRID)])
        parts.append(engine.kth_values(q, idx).select(F.lit(name).alias("array"), "qid", "kth"))
    return _union(parts)


def _grid_sql():
    parts = []
    for name in GRID:
        for i, k in enumerate(workload.K_GRID):
            parts.append(f"select '{name}' as array, qid + {10 * i} as qid, kth from ({naive(name, count=10, k=k)}{_KTH})")
    return " union all ".join(parts)


def _many(spark, sf_dir):
    """A thousand queries in one batch."""
    idx = built(spark, sf_dir, "orders")
    return engine.kth_values(asked(spark, idx, count=1000), idx).select("qid", "kth")


LENGTHS = (2, 8, 32)


def _lengths(spark, sf_dir):
    """Three query lengths over slices on storage, with the bytes fetched for each."""
    idx, parts = built(spark, sf_dir, "lineprice"), []
    for d in LENGTHS:
        found = settle(engine.find_two_level(workload.normalise(asked(spark, idx, f"fixed{d}", 40), idx.n), idx), "found")
        read = engine.fetched(found, idx).agg(F.sum(F.size("pos") * 16).alias("bytes"))
        parts.append(engine.kth_values(None, idx, found).crossJoin(read).selectExpr(f"{d}L as part", "qid", "kth", "bytes"))
    return _union(parts)


def _lengths_sql():
    parts = []
    for d in LENGTHS:
        parts.append(f"""select cast({d} as bigint) as part, qid, kth, bytes from ({shaped("lineprice")}, q as ({workload.check_sql("(select n from s)", 40, f"fixed{d}")}), x as (select q.*, f.code, f.interval_id, row_number() over (partition by qid order by code desc, pos) as rnk from q join f on pos between l and r),
y as (select qid, code as kth, interval_id from x where rnk = least(k, r - l + 1)), b as (select cast(count(*) * 16 as bigint) as bytes from f where interval_id in (select interval_id from y)) select qid, kth, bytes from y, b)""")
    return " union all ".join(parts)


def _headline(spark, sf_dir):
    """Elements that one query's search works on: by the engine, and by eight histogram passes over the range."""
    idx = built(spark, sf_dir, "lineprice")
    found = settle(engine.find_two_level(workload.normalise(asked(spark, idx), idx.n), idx), "found")
    got = engine.kth_values(None, idx, found)
    return found.join(got, "qid").selectExpr("qid", "kth", "touched as engine_rows", "8 * (r - l + 1) as radix_rows")


_HEADLINE = shaped("lineprice") + f""", q as ({workload.check_sql("(select n from s)", 100)}), x as (select q.*, f.code, f.interval_id, row_number() over (partition by qid order by code desc, pos) as rnk, count(*) over (partition by qid, interval_id) as own from q join f on pos between l and r)
select qid, code as kth, own as engine_rows, 8 * (r - l + 1) as radix_rows from x where rnk = least(k, r - l + 1)"""

# --- updates ---------------------------------------------------------------


def _split(spark, sf_dir, share: int = 8):
    """The event array, its length, and a window over its first tenths."""
    rows = settle(arrays.load(spark, sf_dir, "events"), "rows")
    n = rows.agg(F.max("pos")).first()[0]
    return rows, n, updates.open_window(index.build(rows.where(f"pos <= {n * share // 10}")))


def _grown(spark, sf_dir, trimmed: bool = True):
    """Built over eight tenths, the other two appended one by one, the first fifth trimmed away."""
    rows, n, win = _split(spark, sf_dir)
    win = updates.append(win, rows.where(f"pos > {n * 8 // 10} and pos <= {n * 9 // 10}"))
    win = updates.append(win, rows.where(f"pos > {n * 9 // 10}"))
    return (updates.trim(win, n // 5 + 1) if trimmed else win), n


def _live_sql(lo: str, hi: str, count: int, tail: str, dead: str = "false") -> str:
    """Checking SQL over the positions lo..hi of the event array; queries are relative to them."""
    return f"""with b as ({arrays.sql('events')}), t as (select count(*) as n from b), w as (select {lo} as lo, {hi} as hi from t), a as (select pos, code, lo, hi from b, w where pos between lo and hi and not ({dead})),
q as ({workload.check_sql('(select hi - lo + 1 from w)', count)}), x as (select q.qid, q.k, a.pos, a.code, row_number() over (partition by q.qid order by a.code desc, a.pos) as rnk, count(*) over (partition by q.qid) as size from q, a where a.pos between q.l + lo - 1 and q.r + lo - 1) {tail}"""


_TOP = "select qid, rnk, pos, code from x where rnk <= k"
_ONE = "select qid, code as kth from x where rnk = least(k, size)"


def _slide(spark, sf_dir):
    win, n = _grown(spark, sf_dir)
    return updates.topk_live(win, workload.queries(spark, n - n // 5, 40))


def _appended(spark, sf_dir):
    win, n = _grown(spark, sf_dir, trimmed=False)
    return updates.kth_live(win, workload.queries(spark, n, 60)).select("qid", "kth")


def _trimmed(spark, sf_dir):
    rows, n, win = _split(spark, sf_dir, 10)
    win = updates.trim(win, n // 3 + 1)
    return updates.kth_live(win, workload.queries(spark, n - n // 3, 60)).select("qid", "kth")


def _resorted(spark, sf_dir):
    rows, n, win = _split(spark, sf_dir, 10)
    return updates.cut_block(updates.trim(win, n // 3 + 1)).select("pos", "code", "place")


def _running(read):
    def run(spark, sf_dir):
        rows, n, win = _split(spark, sf_dir, 10)
        return read(updates.trim(win, n // 3 + 1)).selectExpr("block_id", "posexplode(run) as (interval_id, upto)").selectExpr("block_id", "cast(interval_id as bigint) as interval_id", "upto")

    return run


_RUNNING = shaped() + ", p as (select (n // 3) // m as p, n // 3 + 1 as lo from s), lv as (select block_id, interval_id, count(*) filter (pos >= lo) as c from f, p group by all), gr as (select grid.block_id, grid.interval_id, coalesce(c, 0) as c from grid join p on grid.block_id >= p.p left join lv using (block_id, interval_id)), w1 as (select block_id, interval_id, sum(c) over (partition by block_id order by interval_id) as c from gr) select block_id, interval_id, cast(sum(c) over (partition by interval_id order by block_id) as bigint) as upto from w1"
_RUNNING = _RUNNING.replace(", p as (select *, cast(sum(len)", ", pp as (select *, cast(sum(len)").replace("from p)", "from pp)", 1)


def _deleted(spark, sf_dir):
    rows, n, win = _split(spark, sf_dir, 10)
    win = updates.delete(win, rows.where("pos % 7 = 3").select("pos"))
    return updates.kth_live(win, workload.queries(spark, n, 60)).select("qid", "kth")


def _drifted(spark, sf_dir):
    """A window that the best tenth of its values has been appended to twice."""
    rows, n, win = _split(spark, sf_dir, 10)
    best = settle(rows.orderBy(F.col("code").desc(), "pos").limit(n // 10).select("pos", "code"), "best")
    for i in range(2):
        win = updates.append(win, _renumbered(best, win.hi))
    return win, n


def _renumbered(rows: DataFrame, after: int) -> DataFrame:
    """Rows with positions of their own, in their old order, after a position."""
    from ..operators.rank import positions

    return positions(rows.withColumnRenamed("pos", "_old"), [F.col("_old")]).select((F.col("pos") + after).alias("pos"), "code")


ALPHAS = (1.1, 1.5, 2.0, 3.0, 5.0)


def _skew(spark, sf_dir):
    win, n = _drifted(spark, sf_dir)
    low, high = updates.skew(win)
    return spark.createDataFrame([(a, low, high, updates.needs_rebuild(win, a)) for a in ALPHAS], "alpha double, smallest long, largest long, rebuild boolean")


_DRIFT = shaped() + """, best as (select code from a order by code desc, pos limit (select n // 10 from s)), cuts as (select interval_id, min(code) as cut from f group by 1),
tagged as (select code, greatest(0, (select count(*) from cuts where cut < best.code) - 1) as interval_id from best), z as (select interval_id, sum(c) as c from (select interval_id, count(*) as c from f group by 1 union all select interval_id, 2 * count(*) from tagged group by 1) y group by 1),
lim as (select cast(min(c) as bigint) as smallest, cast(max(c) as bigint) as largest from z)"""
_SKEW = _DRIFT + f" select alpha, smallest, largest, largest > alpha * smallest as rebuild from lim, (values {', '.join(f'(cast({a} as double))' for a in ALPHAS)}) t(alpha)"


def _skew_loss(spark, sf_dir):
    """Rows of the largest interval, drifted and after a rebuild: the work of a search in the worst case."""
    win, n = _drifted(spark, sf_dir)
    before = updates.skew(win)[1]
    after = updates.skew(updates.maintained(win, 1.5))[1]
    return spark.createDataFrame([(before, after)], "drifted long, fresh long")


def _rebuilt(spark, sf_dir):
    win, n = _drifted(spark, sf_dir)
    win = updates.maintained(updates.trim(win, n // 4 + 1), 1.5)
    return updates.kth_live(win, workload.queries(spark, n - n // 4 + 2 * (n // 10), 40)).select("qid", "kth")


_REBUILT = f"""with b as ({arrays.sql('events')}), t as (select count(*) as n from b), best as (select row_number() over (order by pos) as i, code from (select * from b order by code desc, pos limit (select n // 10 from t))),
al as (select pos, code from b union all select n + i, code from best, t union all select n + n // 10 + i, code from best, t), a as (select pos - n // 4 as pos, code from al, t where pos > n // 4),
q as ({workload.check_sql('(select max(pos) from a)', 40)}), x as (select q.qid, q.k, a.code, row_number() over (partition by q.qid order by a.code desc, a.pos) as rnk from q join a on a.pos between q.l and q.r) select qid, min(code) as kth from x where rnk <= k group by qid"""

UPDATE_SIZES = (1, 5, 10, 20)


def _update_work(spark, sf_dir):
    """What an append of so many percent writes: rows, blocks and index entries; nothing that was there."""
    rows, n, win = _split(spark, sf_dir)
    had, parts = win.index.cells.count(), []
    for p in UPDATE_SIZES:
        got = updates.append(win, rows.where(f"pos > {n * 8 // 10} and pos <= {n * 8 // 10 + n * p // 100}")).index
        parts.append((p, got.n - win.hi, got.last_block - win.index.last_block, (got.last_block - win.index.last_block) * got.intervals, got.running.count() - win.index.running.count()))
    return spark.createDataFrame(parts, "percent long, n_rows long, blocks long, entries long, running_rows long")


_UPDATE_WORK = f"""with s as (select count(*) as n, cast(floor(sqrt(count(*) * 8 // 10)) as bigint) as m from events) select percent, n * percent // 100 as n_rows, (n * percent // 100 + m - 1) // m as blocks, (n * percent // 100 + m - 1) // m * m as entries, (n * percent // 100 + m - 1) // m as running_rows from s, (values {', '.join(f'(cast({p} as bigint))' for p in UPDATE_SIZES)}) t(percent)"""


def _stream(spark, sf_dir):
    """Appends and trims of ten and twenty percent, queries after each."""
    rows, n, win = _split(spark, sf_dir)
    parts = []
    for step, p in enumerate((10, 20)):
        win = updates.append(win, rows.where(f"pos > {win.hi} and pos <= {n * 8 // 10 + n * p // 100}"))
        win = updates.trim(win, n * p // 100 + 1)
        parts.append(updates.kth_live(win, workload.queries(spark, win.hi - win.lo + 1, 20)).selectExpr(f"{step}L as step", "qid", "kth"))
    return _union(parts)


_STREAM = " union all ".join(f"select cast({i} as bigint) as step, qid, kth from ({_live_sql(f'n * {p} // 100 + 1', f'n * 8 // 10 + n * {p} // 100', 20, _ONE)})" for i, p in enumerate((10, 20)))


def _mixed(spark, sf_dir):
    """Half the updates insert, half delete; then batches of 10 and of 100 queries."""
    rows, n, win = _split(spark, sf_dir, 9)
    win = updates.append(win, rows.where(f"pos > {n * 9 // 10}"))
    win = updates.delete(win, rows.where("pos % 10 = 4").select("pos"))
    return _union([updates.kth_live(win, workload.queries(spark, n, c)).selectExpr(f"{c}L as batch", "qid", "kth") for c in (10, 100)])


_MIXED = " union all ".join(f"select cast({c} as bigint) as batch, qid, kth from ({_live_sql('1', 'n', c, _ONE, 'pos % 10 = 4')})" for c in (10, 100))

# --- uses ------------------------------------------------------------------

RISK_K = 1000


def _risk_windows(spark, sf_dir):
    """Target users' amounts by time, and random time windows turned into positions."""
    log = arrays.table(spark, sf_dir, "events").where("user_id % 10 = 0").selectExpr("event_id", "ts", "user_id", "cast(round(value * 100) as bigint) as code")
    from ..operators.rank import positions

    rows = settle(positions(log, [F.col("ts"), F.col("event_id")]), "risk")
    n, low, high = rows.agg(F.max("pos"), F.min(F.unix_seconds(F.col("ts").cast("timestamp"))), F.max(F.unix_seconds(F.col("ts").cast("timestamp")))).first()
    span = high - low + 1
    q = spark.range(20).selectExpr("id as qid", f"{low} + least((id * 7919 + 104729) * 86413 % {span}, (id * 15485863 + 12345) * 7 % {span}) as t0", f"{low} + greatest((id * 7919 + 104729) * 86413 % {span}, (id * 15485863 + 12345) * 7 % {span}) as t1")
    clock = rows.select("pos", F.unix_seconds(F.col("ts").cast("timestamp")).alias("t"))
    ends = time_positions(q.select("qid", F.col("t1").alias("t")), clock).withColumnRenamed("pos", "r")
    starts = time_positions(q.select("qid", (F.col("t0") - 1).alias("t")), clock).select("qid", (F.col("pos") + 1).alias("l"))
    return rows, starts.join(ends.select("qid", "r"), "qid").withColumn("k", F.lit(RISK_K).cast("long"))


def _risk(spark, sf_dir):
    rows, q = _risk_windows(spark, sf_dir)
    idx = index.build(rows.select("pos", "code"))
    return engine.topk_rows(q, idx).join(rows.select("pos", "event_id"), "pos").select("qid", "rnk", "event_id")


_RISK = f"""with e as (select event_id, user_id, cast(floor(epoch(ts)) as bigint) as t, cast(round(value * 100) as bigint) as code, row_number() over (order by ts, event_id) as pos from events where user_id % 10 = 0), s as (select min(t) as low, max(t) - min(t) + 1 as span from e),
q as (select range as qid, low + least((range * 7919 + 104729) * 86413 % span, (range * 15485863 + 12345) * 7 % span) as t0, low + greatest((range * 7919 + 104729) * 86413 % span, (range * 15485863 + 12345) * 7 % span) as t1 from range(20), s),
x as (select qid, event_id, user_id, code, row_number() over (partition by qid order by code desc, pos) as rnk from q join e on t between t0 and t1)"""


def _features(spark, sf_dir):
    """Of each target user in the top k of the windows: rows, total, mean, extremes and the share of the windows' first place."""
    rows, q = _risk_windows(spark, sf_dir)
    idx = index.build(rows.select("pos", "code"))
    top = engine.topk_rows(q, idx).join(rows.select("pos", "user_id"), "pos")
    return top.groupBy("user_id").agg(F.count("*").alias("n"), F.sum("code").alias("total"), F.max("code").alias("high"), F.min("code").alias("low"), F.expr("sum(code) div count(*)").alias("mean"), F.count_if(F.col("rnk") == 1).alias("firsts"),
                                      (F.count_if(F.col("rnk") <= 10) * 2 >= F.count("*")).alias("flag"))


def _vectors(spark, sf_dir):
    """The ten vectors of each window of ids that are nearest to the window's first, by whole-number dot products."""
    v = arrays.table(spark, sf_dir, "embeddings").selectExpr("vec_id", "transform(embedding, x -> cast(floor(x * 1000) as bigint)) as v").orderBy("vec_id")
    n = v.agg(F.max("vec_id")).first()[0] + 1
    q = workload.queries(spark, n, 10).selectExpr("qid", "l - 1 as l", "r - 1 as r")
    probe = q.join(v.withColumnRenamed("v", "p"), F.col("l") == F.col("vec_id")).select("qid", "l", "r", "p")
    rows = v.join(F.broadcast(probe), F.col("vec_id").between(F.col("l"), F.col("r")))  # ten queries against all rows
    rows = rows.withColumn("score", F.expr("aggregate(zip_with(v, p, (x, y) -> x * y), 0L, (s, x) -> s + x)"))
    rnk = F.row_number().over(Window.partitionBy("qid").orderBy(F.col("score").desc(), "vec_id"))
    return rows.select("qid", "vec_id", "score", rnk.cast("long").alias("rnk")).where("rnk <= 10")


_VECTORS = f"""with v as (select vec_id, list_transform(embedding, lambda x: cast(floor(x * 1000) as bigint)) as v from embeddings), q as (select qid, l - 1 as l, r - 1 as r from ({workload.check_sql('(select max(vec_id) + 1 from embeddings)', 10)})),
p as (select qid, l, r, v as p from q join v on l = vec_id), d as (select qid, vec_id, cast(list_sum(list_transform(range(1, len(v) + 1), lambda i: v[i] * p[i])) as bigint) as score from p join v on vec_id between l and r)
select qid, vec_id, score, rnk from (select *, row_number() over (partition by qid order by score desc, vec_id) as rnk from d) x where rnk <= 10"""


def _balance(spark, sf_dir):
    """Rows that the workers' groups hold, at three array lengths: most, least and their gap in thousandths."""
    from .measures import WORKERS

    idx, parts = built(spark, sf_dir, "events"), []
    for d in (4, 2, 1):
        own = index.build(idx.elements.where(f"pos <= {idx.n // d}").select("pos", "code"))
        found = engine.find_two_level(workload.normalise(asked(spark, own), own.n), own)
        size = own.cells.groupBy("interval_id").agg(F.sum("len").alias("len"))
        w = found.select("interval_id").distinct().join(size, "interval_id").groupBy(F.expr(f"interval_id % {WORKERS[-1]}").alias("worker")).agg(F.sum("len").alias("rows"))
        parts.append(w.agg(F.lit(own.n).cast("long").alias("n"), F.max("rows").alias("most"), F.min("rows").alias("least")))
    return _union(parts)


def _balance_sql():
    from .measures import WORKERS

    parts = []
    for d in (4, 2, 1):
        text = shaped().replace(f"with a as ({arrays.sql('events')})", f"with a as (select * from ({arrays.sql('events')}) where pos <= (select count(*) from events) // {d})")
        parts.append(f"""select n, most, least from ({text}, q as ({workload.check_sql("(select n from s)", 100)}), x as (select q.*, f.interval_id, row_number() over (partition by qid order by code desc, pos) as rnk from q join f on pos between l and r), iv as (select distinct interval_id from x where rnk = least(k, r - l + 1)),
wk as (select interval_id % {WORKERS[-1]} as worker, count(*) as rows from f join iv using (interval_id) group by 1) select any_value((select n from s)) as n, max(rows) as most, min(rows) as least from wk)""")
    return " union all ".join(parts)


PAIRS = {
    "w00_headline": (_headline, _HEADLINE), "w01_latency_grid": (_grid, _grid_sql()), "w02_throughput": (_many, naive("orders", count=1000) + _KTH),
    "w03_outofcore_latency": (_lengths, _lengths_sql()), "w04_outofcore_throughput": (lambda s, d: engine.kth_values(asked(s, i := built(s, d, "lineprice"), "fixed2", 200), i).select("qid", "kth"), naive("lineprice", "fixed2", 200) + _KTH),
    "slide_then_query": (_slide, _live_sql("n // 5 + 1", "n", 40, _TOP)), "append_index": (_appended, _live_sql("1", "n", 60, _ONE)), "trim_index": (_trimmed, _live_sql("n // 3 + 1", "n", 60, _ONE)),
    "trim_block_resorted": (_resorted, shaped() + ", c as (select (n // 3) // m as b, n // 3 + 1 as lo from s) select pos, code, row_number() over (order by code, pos desc) - 1 as place from f, c where block_id = b and pos >= lo"),
    "trim_lazy_running": (_running(updates.lazy_running), _RUNNING), "trim_eager_running": (_running(updates.eager_running), _RUNNING), "delete_tombstone": (_deleted, _live_sql("1", "n", 60, _ONE, "pos % 7 = 3")),
    "interval_skew": (_skew, _SKEW), "w08_skew": (_rebuilt, _REBUILT),
    "skew_loss": (_skew_loss, _DRIFT + ", t2 as (select n + 2 * (n // 10) as n from s), m2 as (select n, cast(floor(sqrt(n)) as bigint) as m from t2), d2 as (select least(range * m // n, m - 1) as i from range((select n from t2)), m2), z2 as (select i, count(*) as c from d2 group by 1) select largest as drifted, (select max(c) from z2) as fresh from lim"),
    "update_work": (_update_work, _UPDATE_WORK), "w11_updates": (_stream, _STREAM), "w12_mixed": (_mixed, _MIXED), "w13_balance": (_balance, _balance_sql()),
    "w15_risk_topk": (_risk, _RISK + f" select qid, rnk, event_id from x where rnk <= {RISK_K}"),
    "w15_features": (_features, _RISK + f" select user_id, count(*) as n, cast(sum(code) as bigint) as total, max(code) as high, min(code) as low, cast(sum(code) as bigint) // count(*) as mean, count(*) filter (rnk = 1) as firsts, 2 * count(*) filter (rnk <= 10) >= count(*) as flag from x where rnk <= {RISK_K} group by user_id"),
    "w17_vector_window": (_vectors, _VECTORS),
}
QUERIES = {k: v[0] for k, v in PAIRS.items()}
ORACLES = {k: v[1] for k, v in PAIRS.items()}
