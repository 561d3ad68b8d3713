"""Logical cost measures and the experiments built on them, with their checks."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import workload
from ..sources import arrays
from . import engine, index
from .queries import LENGTHS, asked, built, lengths, naive, shaped

_FOUND = shaped() + f""", q as ({workload.check_sql("(select n from s)", 100)}), x as (select q.*, f.interval_id, row_number() over (partition by qid order by code desc, pos) as rnk, count(*) over (partition by qid) as size from q join f on pos between l and r),
g as (select qid, l, r, interval_id from x where rnk = least(k, size)),
c as (select g.*, (l - 1 + m - 1) // m as b_lo, case when r = n then (n + m - 1) // m - 1 else r // m - 1 end as b_hi from g, s)"""


def _found(spark, sf_dir):
    idx = built(spark, sf_dir)
    return idx, engine.find_interval(workload.normalise(asked(spark, idx), idx.n), idx)


def _visited(spark, sf_dir):
    idx, found = _found(spark, sf_dir)
    return found.selectExpr("qid", "interval_id", "explode(case when b_lo <= b_hi then sequence(b_lo, b_hi) else array() end) as block_id").join(idx.cells, ["interval_id", "block_id"])


def _groups(spark, sf_dir):
    return _found(spark, sf_dir)[1].groupBy("interval_id").agg(F.count("*").alias("n_queries"))


def _frequency(spark, sf_dir):
    return _visited(spark, sf_dir).groupBy("interval_id", "block_id", "len").agg(F.count("*").alias("freq"))


def _working_set(spark, sf_dir):
    """Rows a query touches: its active slices and its ragged edges."""
    idx, found = _found(spark, sf_dir)
    inner = _visited(spark, sf_dir).groupBy("qid").agg(F.sum("len").alias("rows"))
    edges = engine.edge_rows(found, idx).groupBy("qid").agg(F.count("*").alias("edge"))
    return found.select("qid").join(inner, "qid", "left").join(edges, "qid", "left").selectExpr("qid", "coalesce(rows, 0) as rows", "coalesce(edge, 0) as edge")


_FREQ = _FOUND + ", v as (select interval_id, b.block_id, h.len, count(*) as freq from c join (select distinct block_id from h) b on b.block_id between b_lo and b_hi join h using (interval_id, block_id) where h.len > 0 group by all)"


def knapsack(items: list[tuple[int, int]], capacity: int) -> tuple[int, list[int]]:
    """Slices (size, visits) of greatest total visits within ``capacity``; each is taken once."""
    best = [0] * (capacity + 1)
    took = []
    for size, value in items:
        row = [False] * (capacity + 1)
        for c in range(capacity, size - 1, -1):  # downwards, so that a slice is not taken twice
            if best[c - size] + value > best[c]:
                best[c], row[c] = best[c - size] + value, True
        took.append(row)
    chosen, c = [], capacity
    for i in range(len(items) - 1, -1, -1):
        if took[i][c]:
            chosen.append(i)
            c -= items[i][0]
    return best[capacity], chosen[::-1]


def _complexity(spark, sf_dir):
    """Modelled steps and space of the families for one query over each given array."""
    rows = [(a, n, f, *(round(x) for x in index.state_cost(n, f))) for a, n in lengths(spark, sf_dir) for f in ("partial sort", "radix", "index")]
    return spark.createDataFrame(rows, "name string, n long, family string, steps long, space long")


def _synthetic(kind):
    """A number for each event."""
    def run(spark, sf_dir):
        return arrays.synthetic(spark, sf_dir, "events", kind)

    return run, arrays.synthetic_check("(select count(*) from events)", kind)


BYTES = 16  # of an element in a packed row: code and position


def placed(f: DataFrame, capacity: str, policy: str) -> DataFrame:
    """Slices (interval_id, len, freq, recent) that a policy keeps, in its order while they fit a share of all."""
    order = {"frequency": [F.col("freq").desc()], "density": [F.expr("freq * 1000000 div len").desc()], "recent": [F.col("recent").desc()]}[policy]
    w = Window.orderBy(*order, "interval_id").rowsBetween(Window.unboundedPreceding, 0)  # one row for each interval that the batch visits
    total = f.agg(F.sum("len").alias("total"))
    return f.withColumn("upto", F.sum("len").over(w)).crossJoin(F.broadcast(total)).where(f"upto <= {capacity}").drop("upto", "total")


def groups_with_size(spark, sf_dir):
    """(interval_id, len, freq, recent): rows of an interval, and the queries that visit it."""
    idx, found = _found(spark, sf_dir)
    size = idx.cells.groupBy("interval_id").agg(F.sum("len").alias("len"))
    return found.groupBy("interval_id").agg(F.count("*").alias("freq"), F.max("qid").alias("recent")).join(size, "interval_id")


_GROUPS = _FOUND + ", gs as (select interval_id, len, freq, recent from (select interval_id, count(*) as freq, max(qid) as recent from g group by 1) a join (select interval_id, cast(sum(len) as bigint) as len from h group by 1) b using (interval_id))"
POLICIES = ("frequency", "density", "recent")


def _policies(spark, sf_dir):
    """Visits served by each policy in half the visited rows; without a cache none are."""
    f = groups_with_size(spark, sf_dir)
    rows = f.agg(F.lit("none").alias("policy"), F.lit(0).cast("long").alias("served"), F.sum("freq").alias("visits"))
    for policy in POLICIES:
        kept = placed(f, "total div 2", policy).agg(F.lit(policy).alias("policy"), F.coalesce(F.sum("freq"), F.lit(0)).cast("long").alias("served"))
        rows = rows.union(kept.crossJoin(f.agg(F.sum("freq").alias("visits"))).select("policy", "served", "visits"))
    return rows


def _policies_sql():
    order = {"frequency": "freq desc", "density": "freq * 1000000 // len desc", "recent": "recent desc"}
    head = _GROUPS + ", v as (select cast(sum(freq) as bigint) as visits, sum(len) as total from gs)"
    parts = [f"select '{p}' as policy, cast(coalesce(sum(freq), 0) as bigint) as served, any_value(v.visits) as visits from (select *, sum(len) over (order by {o}, interval_id rows unbounded preceding) as upto from gs) x right join v on upto <= total // 2" for p, o in order.items()]
    return head + " select 'none' as policy, cast(0 as bigint) as served, visits from v union all " + " union all ".join(parts)


#: Hot slices that the exact choice is made among, and the unit of their sizes.
HOT, UNITS = 12, 64


def hot_slices(spark, sf_dir) -> list[tuple[int, int, int]]:
    """The slices that most queries visit: (interval, size in 64ths of what they hold together, visits)."""
    rows = groups_with_size(spark, sf_dir).orderBy(F.col("freq").desc(), "interval_id").limit(HOT).collect()
    total = sum(r["len"] for r in rows)
    return [(r["interval_id"], 1 + r["len"] * UNITS // max(total, 1), r["freq"]) for r in rows]


def _knapsack(spark, sf_dir):
    """The greatest number of visits that the hottest slices serve, in a third and in half of their room."""
    items = [(size, freq) for _, size, freq in hot_slices(spark, sf_dir)]
    return spark.createDataFrame([(c, knapsack(items, c)[0]) for c in (UNITS // 3, UNITS // 2)], "capacity long, best long")


_HOT = _GROUPS + f", t as (select *, row_number() over (order by freq desc, interval_id) - 1 as i from gs), i as (select i, 1 + len * {UNITS} // (select sum(len) from t where i < {HOT}) as size, freq as value from t where i < {HOT}), m as (select range as mask from range({1 << HOT})), sets as (select mask, coalesce(sum(size), 0) as size, coalesce(sum(value), 0) as value from m left join i on (mask >> i) & 1 = 1 group by mask)"


def _pinned(spark, sf_dir):
    """The k-th values where the chosen slices are held in memory and only the others are read."""
    idx, found = _found(spark, sf_dir)
    items = hot_slices(spark, sf_dir)
    chosen = [items[i][0] for i in knapsack([(s, f) for _, s, f in items], UNITS // 2)[1]]
    held = idx.chunks.where(F.col("interval_id").isin(chosen)).persist()
    both = held.unionByName(idx.chunks.where(~F.col("interval_id").isin(chosen)))
    return engine.kth_values(None, replace(idx, chunks=both), found).select("qid", "kth")


def _scratch(spark, sf_dir):
    """Slices of an interval, in block order, that a scratch pad of 32 rows holds."""
    w = Window.partitionBy("interval_id").orderBy("block_id").rowsBetween(Window.unboundedPreceding, 0)
    return built(spark, sf_dir).cells.select("interval_id", "block_id", "len", (F.sum("len").over(w) <= 32).alias("fits"))


def _makespan(spark, sf_dir):
    """Serial steps, and steps with the next group's fetch beside the search of the present one: a group's
    fetch costs its rows, its search 16 steps a query."""
    w = Window.orderBy("interval_id")  # one row for each interval that the batch visits
    rows = groups_with_size(spark, sf_dir).select("interval_id", F.col("len").alias("f"), (F.col("freq") * 16).alias("c")).withColumn("next", F.lead("f").over(w)).withColumn("i", F.row_number().over(w))
    step = F.when(F.col("next").isNull(), F.col("c")).otherwise(F.greatest("next", "c")) + F.when(F.col("i") == 1, F.col("f")).otherwise(0)
    return rows.agg(F.sum(F.col("f") + F.col("c")).alias("serial"), F.sum(step).alias("pipelined"))


WORKERS = (1, 2, 4, 8)


def _workers(spark, sf_dir):
    """Work of every worker where interval groups are dealt by number: rows fetched and queries answered."""
    w = spark.createDataFrame([(x,) for x in WORKERS], "workers long")
    rows = groups_with_size(spark, sf_dir).crossJoin(F.broadcast(w)).withColumn("worker", F.expr("interval_id % workers"))
    return rows.groupBy("workers", "worker").agg(F.sum("len").alias("rows"), F.sum("freq").alias("n_queries"))


_WORKERS = _GROUPS + ", wk as (select workers, interval_id % workers as worker, cast(sum(len) as bigint) as rows, cast(sum(freq) as bigint) as n_queries from gs, (values (cast(1 as bigint)), (2), (4), (8)) t(workers) group by all)"


def _imbalance(spark, sf_dir):
    return _workers(spark, sf_dir).groupBy("workers").agg(F.max("rows").alias("most"), F.min("rows").alias("least"), F.expr("(max(rows) - min(rows)) * 1000 div min(rows)").alias("permille"))


def _scaleup(spark, sf_dir):
    return _workers(spark, sf_dir).groupBy("workers").agg(F.expr("cast(sum(rows) * 1000 div max(rows) as bigint)").alias("speedup_permille"))


def _occupancy(spark, sf_dir):
    """Busy slots of all slots, in thousandths, where every group is a task."""
    w = spark.createDataFrame([(x,) for x in WORKERS], "slots long")
    n = groups_with_size(spark, sf_dir).agg(F.count("*").alias("tasks"))
    return n.crossJoin(w).selectExpr("slots", "tasks", "tasks * 1000 div (((tasks + slots - 1) div slots) * slots) as permille")


def _planner(spark, sf_dir):
    idx, found = _found(spark, sf_dir)
    return engine.plan(found, idx).select("qid", "direct")


def _transfer(spark, sf_dir):
    """Fetches of the batch, and the bytes they move: once for each group, or once for each query."""
    return groups_with_size(spark, sf_dir).agg(F.count("*").alias("transfers"), F.sum("freq").alias("queries"), (F.sum("len") * BYTES).alias("bytes"), (F.sum(F.col("len") * F.col("freq")) * BYTES).alias("unbatched_bytes"))


def _index_size(spark, sf_dir):
    """Entries of the index, and its bytes against those of the array."""
    idx = built(spark, sf_dir)
    filled = idx.cells.agg(F.count("*").alias("cells"), F.sum("len").alias("rows"))
    return filled.selectExpr("cells", "rows", f"cast({8 * idx.blocks * idx.intervals} as bigint) as running_bytes", f"rows * {BYTES} as data_bytes")


def _state(spark, sf_dir):
    """Bytes of a query's state: two running rows, its edges, its slice."""
    idx, found = _found(spark, sf_dir)
    size = idx.cells.groupBy("interval_id").agg(F.sum("len").alias("len"))
    return found.join(size, "interval_id").selectExpr("qid", f"cast({2 * 8 * idx.intervals + 2 * BYTES * idx.m} as bigint) + len * {BYTES} as state_bytes")


def _share(spark, sf_dir):
    """Preprocessing steps in thousandths of all, after 10^2..10^6 queries on the
    event array: n log n to build, root n log n a query (the logarithm cancels)."""
    n = arrays.length(spark, sf_dir, "events")
    return spark.range(2, 7).selectExpr("id as log_q", f"{n}L * 1000 div ({n}L + cast(pow(10, id) as bigint) * {index.choose_shape(n)[0]}L) as permille")


def _ablation(spark, sf_dir):
    """Elements each search works on: the whole range, all its blocks' runs, or the found interval's slices."""
    idx, found = _found(spark, sf_dir)
    got = engine.kth_values(None, idx, found).select("qid", "touched")
    return found.join(got, "qid").selectExpr("qid", "r - l + 1 as range_rows", "touched as slice_rows")


def _cache_ablation(spark, sf_dir):
    """Visits that the hottest slices serve in half of their room: none held, the most visited held, the best set held."""
    items, room, greedy = [(s, f) for _, s, f in hot_slices(spark, sf_dir)], UNITS // 2, 0
    for size, freq in items:
        if size > room:
            break
        greedy, room = greedy + freq, room - size
    return spark.createDataFrame([("none", 0), ("frequency", greedy), ("knapsack", knapsack(items, UNITS // 2)[0])], "choice string, served long")


def _verified(spark, sf_dir):
    """Rows by which the engine's answers and those of the unindexed plan differ."""
    from .harness import naive as unindexed
    from .harness import verify

    idx = built(spark, sf_dir)
    q = asked(spark, idx)
    return spark.createDataFrame([(verify(engine.kth_values(q, idx).select("qid", "kth"), unindexed(idx, q).select("qid", "kth")),)], "differing long")


PAIRS = {
    "interval_groups": (_groups, _FOUND + " select interval_id, count(*) as n_queries from g group by 1"),
    "slice_frequency": (_frequency, _FREQ + " select interval_id, block_id, len, freq from v"),
    "working_set": (_working_set, _FOUND + ", i as (select qid, cast(sum(h.len) as bigint) as rows from c join h on h.block_id between b_lo and b_hi and h.interval_id = c.interval_id group by qid), ee as (select qid, count(*) as edge from c join f on pos between l and r where block_id < b_lo or block_id > b_hi group by qid) select c.qid, coalesce(i.rows, 0) as rows, coalesce(ee.edge, 0) as edge from c left join i using (qid) left join ee using (qid)"),
    "unbatched_fetch_volume": (lambda s, d: _visited(s, d).agg(F.sum("len").alias("rows")), _FREQ + " select cast(sum(len * freq) as bigint) as rows from v"),
    "batched_fetch_volume": (lambda s, d: _frequency(s, d).agg(F.sum("len").alias("rows")), _FREQ + " select cast(sum(len) as bigint) as rows from v"),
    "transfer_volume": (_transfer, _GROUPS + f" select count(*) as transfers, cast(sum(freq) as bigint) as queries, cast(sum(len) * {BYTES} as bigint) as bytes, cast(sum(len * freq) * {BYTES} as bigint) as unbatched_bytes from gs"),
    "cache_policy_compare": (_policies, _policies_sql()),
    "cache_hit_rate": (lambda s, d: placed(groups_with_size(s, d), "total div 2", "frequency").agg(F.coalesce(F.sum("freq"), F.lit(0)).cast("long").alias("served"), F.count("*").alias("slices")),
                       _GROUPS + ", o as (select *, sum(len) over (order by freq desc, interval_id rows unbounded preceding) as upto, sum(len) over () as total from gs) select cast(coalesce(sum(freq), 0) as bigint) as served, count(*) as slices from o where upto <= total // 2"),
    "cache_knapsack": (_knapsack, _HOT + f" select cast(c as bigint) as capacity, cast(max(value) as bigint) as best from sets, (values ({UNITS // 3}), ({UNITS // 2})) k(c) where size <= c group by c"),
    "pinned_kth": (_pinned, naive() + " select qid, max(code) as kth from (select *, max(rnk) over (partition by qid) as size from x) y where rnk = least(k, size) group by qid"),
    "scratch_fit": (_scratch, shaped() + " select interval_id, block_id, len, sum(len) over (partition by interval_id order by block_id rows unbounded preceding) <= 32 as fits from h where len > 0"),
    "pipeline_makespan": (_makespan, _GROUPS + ", z as (select interval_id, len as f, freq * 16 as c, lead(len) over (order by interval_id) as nx, row_number() over (order by interval_id) as i from gs) select cast(sum(f + c) as bigint) as serial, cast(sum(case when nx is null then c else greatest(nx, c) end + case when i = 1 then f else 0 end) as bigint) as pipelined from z"),
    "complexity_table": (_complexity, f"with t as ({LENGTHS}), g as (select *, log2(greatest(n, 2)) as e from t) select name, n, 'partial sort' as family, cast(round(n * e * e) as bigint) as steps, n as space from g union all select name, n, 'radix', n, n from g union all select name, n, 'index', cast(round(sqrt(n) * e) as bigint), cast(round(sqrt(n)) as bigint) from g"),
    "w07_ablation_cache": (_cache_ablation, _HOT + f""", o as (select *, sum(size) over (order by i rows unbounded preceding) as upto from i) select 'none' as choice, cast(0 as bigint) as served union all select 'frequency', cast(coalesce(sum(value), 0) as bigint) from o where upto <= {UNITS // 2} union all select 'knapsack', cast(max(value) as bigint) from sets where size <= {UNITS // 2}"""),
    "verify_diff": (_verified, "select cast(0 as bigint) as differing"),
    "interval_assignment": (_workers, _WORKERS + " select workers, worker, rows, n_queries from wk"),
    "load_imbalance": (_imbalance, _WORKERS + " select workers, max(rows) as most, min(rows) as least, (max(rows) - min(rows)) * 1000 // min(rows) as permille from wk group by workers"),
    "scaleup_model": (_scaleup, _WORKERS + " select workers, cast(cast(sum(rows) as bigint) * 1000 // max(rows) as bigint) as speedup_permille from wk group by workers"),
    "slot_occupancy": (_occupancy, _GROUPS + ", n as (select count(*) as tasks from gs) select slots, tasks, tasks * 1000 // (((tasks + slots - 1) // slots) * slots) as permille from n, (values (cast(1 as bigint)), (2), (4), (8)) t(slots)"),
    "planner_choice": (_planner, _FOUND + " select qid, r - l + 1 + 2 * m <= (m - interval_id) * greatest(1, (n + m - 1) // m) as direct from g, s"),
    "index_size": (_index_size, shaped() + f" select count(*) filter (len > 0) as cells, cast(sum(len) as bigint) as rows, count(*) * 8 as running_bytes, cast(sum(len) * {BYTES} as bigint) as data_bytes from h"),
    "state_bytes": (_state, _FOUND + f", z as (select interval_id, cast(sum(len) as bigint) as len from h group by 1) select qid, 16 * m + {2 * BYTES} * m + len * {BYTES} as state_bytes from g join z using (interval_id), s"),
    "preprocess_share": (_share, "select range as log_q, n * 1000 // (n + cast(pow(10, range) as bigint) * greatest(1, cast(floor(sqrt(n)) as bigint))) as permille from range(2, 7), (select count(*) as n from events) s"),
    "w05_ablation_search": (_ablation, _FOUND + " select g.qid, g.r - g.l + 1 as range_rows, count(*) as slice_rows from g join f on f.pos between g.l and g.r and f.interval_id = g.interval_id group by all"),
    "w06_ablation_batch": (lambda s, d: _transfer(s, d).selectExpr("transfers", "queries", "unbatched_bytes - bytes as saved_bytes"), _GROUPS + f" select count(*) as transfers, cast(sum(freq) as bigint) as queries, cast(sum(len * (freq - 1)) * {BYTES} as bigint) as saved_bytes from gs"),
    "synthetic_uniform": _synthetic("uniform"), "synthetic_normal": _synthetic("normal"),
}
QUERIES = {k: v[0] for k, v in PAIRS.items()}
ORACLES = {k: v[1] for k, v in PAIRS.items()}
