"""Queries of the index and engine, each checked by the plain definition in SQL."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F

from ..operators import workload
from ..scratch import settle
from ..sources import arrays
from . import engine, index, packed

_built: dict = {}


def built(spark, sf_dir: str, name: str = "events", **kw) -> index.BlockIndex:
    """The index of an array, built once in a session for each input."""
    key = (spark.sparkContext.applicationId, sf_dir, name, tuple(sorted(kw.items())))
    if key not in _built:
        _built[key] = index.build(arrays.load(spark, sf_dir, name), **kw)
    return _built[key]


def asked(spark, idx, shape="random", count=100, k=None):
    return workload.queries(spark, idx.n, count, shape, k=k)


def naive(name: str = "events", shape: str = "random", count: int = 100, k: int | None = None, order: str = "desc") -> str:
    """Common part of the checking SQL: a the array, q the queries, x ranked rows."""
    q = workload.check_sql("(select max(pos) from a)", count, shape, k=k)
    return (f"with a as ({arrays.sql(name)}), q as ({q}), x as (select q.qid, q.l, q.r, q.k, a.pos, a.code, row_number() over (partition by q.qid order by a.code {order}, a.pos) as rnk "
            "from q join a on a.pos between q.l and q.r)")


def shaped(name: str = "events") -> str:
    """Common part: e with block, rank and interval of every element."""
    return (f"with a as ({arrays.sql(name)}), s as (select count(*) as n, greatest(1, cast(floor(sqrt(count(*))) as bigint)) as m from a), "
            "e as (select pos, code, (pos - 1) // m as block_id, row_number() over (order by code, pos desc) - 1 as rho, n, m from a, s), "
            "f as (select *, least(rho * m // n, m - 1) as interval_id from e), "
            "grid as (select b.range as block_id, i.range as interval_id from s, range((select (n + m - 1) // m from s)) b, range((select m from s)) i), "
            "h as (select grid.block_id, grid.interval_id, coalesce(c, 0) as len from grid left join (select block_id, interval_id, count(*) as c from f group by all) using (block_id, interval_id)), "
            "p as (select *, cast(sum(len) over (partition by block_id order by interval_id) as bigint) as within from h), "
            "u as (select *, cast(sum(within) over (partition by interval_id order by block_id) as bigint) as upto from p)")


def _kth(name="events", shape="random"):
    def run(spark, sf_dir):
        idx = built(spark, sf_dir, name)
        return engine.kth_values(asked(spark, idx, shape), idx).select("qid", "kth")

    return run, naive(name, shape) + " select qid, max(code) as kth from (select *, max(rnk) over (partition by qid) as size from x) y where rnk = least(k, size) group by qid"


def _rows(name="events", shape="random"):
    def run(spark, sf_dir):
        idx = built(spark, sf_dir, name)
        return engine.topk_rows(asked(spark, idx, shape), idx)

    return run, naive(name, shape) + " select qid, rnk, pos, code from x where rnk <= k"


def _found(probe):
    def run(spark, sf_dir):
        idx = built(spark, sf_dir)
        got = engine.find_interval(workload.normalise(asked(spark, idx), idx.n), idx, probe)
        return got.select("qid", "interval_id", "k_left")

    check = shaped() + f""", q as ({workload.check_sql("(select n from s)", 100)}), x as (select q.*, f.interval_id, row_number() over (partition by qid order by code desc, pos) as rnk, count(*) over (partition by qid) as size from q join f on pos between l and r),
z as (select qid, least(k, size) as kk, interval_id from x where rnk = least(k, size))
select z.qid, z.interval_id, any_value(z.kk) - count(x.qid) as k_left from z left join x on x.qid = z.qid and x.interval_id > z.interval_id group by z.qid, z.interval_id"""
    return run, check


def _cells(spark, sf_dir):
    idx = built(spark, sf_dir)
    return index.accumulated(idx.cells, idx.intervals, idx.blocks)


_packed: dict = {}


def blocks_of(spark, sf_dir, name="events"):
    """The sorted packed blocks of an array, written once in a session."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _packed:
        _packed[key] = settle(packed.packed_blocks(built(spark, sf_dir, name).elements), "blocks")
    return _packed[key]


def _two_layer(loop, name="events"):
    def run(spark, sf_dir):
        idx = built(spark, sf_dir, name)
        return packed.two_layer(asked(spark, idx), blocks_of(spark, sf_dir, name), idx.n, loop).select("qid", "kth")

    return run, naive(name) + " select qid, max(code) as kth from (select *, max(rnk) over (partition by qid) as size from x) y where rnk = least(k, size) group by qid"


def _probes(spark, sf_dir):
    """Probes against the number that halving the value domain needs, and reductions a probe."""
    idx, blocks = built(spark, sf_dir), blocks_of(spark, sf_dir)
    low, high = packed._extent(blocks)
    most = (high - low + 1 - 1).bit_length()
    got = packed.two_layer(asked(spark, idx), blocks, idx.n)
    return got.selectExpr("qid", f"probes <= {most} as within", "reductions div greatest(probes, 1) as reductions")


def _double(spark, sf_dir):
    """The two-layer search over doubles, by the whole numbers of their bits."""
    rows = arrays.table(spark, sf_dir, "events").select((F.col("event_id") + 1).alias("pos"), packed.sortable(F.col("value")).alias("code")).where("code is not null")
    m = built(spark, sf_dir).m
    blocks = settle(packed.packed_blocks(rows.withColumn("block_id", F.expr(f"(pos - 1) div {m}"))), "blocks")
    n = built(spark, sf_dir).n
    got = packed.two_layer(workload.queries(spark, n, 100), blocks, n)

    @F.pandas_udf("double")
    def value(code):
        import pandas as pd

        return pd.Series(packed.doubles(code.to_numpy()))

    return got.select("qid", F.round(value("kth"), 6).alias("kth"))


def _at_least(spark, sf_dir):
    idx = built(spark, sf_dir)
    q = asked(spark, idx).withColumn("code", F.expr("qid * 97 % 20000"))
    return packed.count_at_least(q, blocks_of(spark, sf_dir), idx.n)


def _sampled(spark, sf_dir):
    idx = built(spark, sf_dir, "events", kind="sample")
    return engine.kth_values(asked(spark, idx), idx).select("qid", "kth")


def _two_level(spark, sf_dir):
    idx = built(spark, sf_dir)
    return engine.find_two_level(workload.normalise(asked(spark, idx), idx.n), idx).select("qid", "interval_id", "k_left")


def _host(spark, sf_dir):
    idx = built(spark, sf_dir)
    return packed.host_find(asked(spark, idx), idx)


def _memory(spark, sf_dir):
    """The engine over slices held in executors' memory."""
    idx = built(spark, sf_dir, "lineprice")
    return engine.kth_values(asked(spark, idx, "fixed2"), replace(idx, chunks=idx.chunks.persist())).select("qid", "kth")


def _out_of_core(spark, sf_dir):
    """The engine over slices on storage, with the rows its fetch reads: those of its partitions that its intervals need."""
    idx = built(spark, sf_dir, "lineprice")
    found = settle(engine.find_two_level(workload.normalise(asked(spark, idx, "fixed2"), idx.n), idx), "found")
    read = engine.fetched(found, idx).select("interval_id", F.size("pos").alias("rows")).groupBy("interval_id").agg(F.sum("rows").alias("fetched"))
    return engine.kth_values(None, idx, found).join(found.select("qid", "interval_id"), "qid").join(read, "interval_id").selectExpr("qid", "kth", "interval_id", "fetched")


def _cover(spark, sf_dir):
    """The blocks that a batch over the event table covers; that takes the layout alone, no index."""
    layout = index.layout(arrays.length(spark, sf_dir, "events"))
    return engine.cover(asked(spark, layout), layout).select("qid", "l", "r", "b_lo", "b_hi")


def _edges(spark, sf_dir):
    idx = built(spark, sf_dir)
    return engine.edge_rows(engine.cover(asked(spark, idx), idx), idx).select("qid", "pos", "code", "interval_id")


_COVER = shaped() + f""", q as ({workload.check_sql("(select n from s)", 100)}), c as (select qid, l, r, (l - 1 + m - 1) // m as b_lo, case when r = n then (n + m - 1) // m - 1 else r // m - 1 end as b_hi from q, s)"""


def _cuts(kind, ties):
    def run(spark, sf_dir):
        idx = built(spark, sf_dir, "quantity")
        out = index.cut_intervals(idx.elements.select("pos", "code"), idx.n, idx.intervals, kind, ties)
        return out.groupBy("interval_id").agg(F.min("code").alias("low"), F.max("code").alias("high"), F.count("*").alias("n_rows"))

    head = shaped("quantity")
    if kind == "width":
        check = head + ", b as (select min(code) as lo, max(code) as hi from a) select (code - lo) * m // (hi - lo + 1) as interval_id, min(code) as low, max(code) as high, count(*) as n_rows from a, b, s group by 1"
    elif ties == "split":
        check = head + " select interval_id, min(code) as low, max(code) as high, count(*) as n_rows from f group by 1"
    else:
        check = head + ", c as (select distinct arg_min(code, rho) as code from f group by interval_id), o as (select code, row_number() over (order by code) - 1 as i from c) select i as interval_id, min(a.code) as low, max(a.code) as high, count(*) as n_rows from a asof join o on a.code >= o.code group by 1"
    return run, check


def lengths(spark, sf_dir) -> list[tuple[str, int]]:
    """The given arrays with a dense key, and their lengths."""
    return [(name, arrays.length(spark, sf_dir, name)) for name in arrays.DENSE]


LENGTHS = " union all ".join(f"select '{name}' as name, count(*) as n from {of}" for name, (of, _) in arrays.DENSE.items())


def _shape(spark, sf_dir):
    rows = [(a, n, p, *index.choose_shape(n, p)) for a, n in lengths(spark, sf_dir) for p in ("sqrt", "budget")]
    return spark.createDataFrame(rows, "name string, n long, policy string, m long, intervals long")


def _sweep(spark, sf_dir):
    n = arrays.length(spark, sf_dir, "events")
    sizes = sorted({max(2, int(n**0.5 * f)) for f in (0.125, 0.25, 0.5, 1, 2, 4, 8)})
    return spark.createDataFrame([(m, round(index.search_cost(n, m))) for m in sizes], "m long, cost long")


PAIRS = {
    "engine_kth": _kth(), "engine_kth_ties": _kth("quantity"), "engine_kth_price": _kth("lineprice", "fixed8"), "engine_kth_orders": _kth("orders"), "engine_kth_negative": _kth("acctbal"),
    "engine_kth_documents": _kth("docs"), "engine_topk_rows": _rows(), "engine_topk_ties": _rows("discount"), "sliding_overlap_topk": _rows("events", "sliding"), "w23_burst": _rows("events", "burst"),
    "engine_outofcore": (_out_of_core, shaped("lineprice") + f""", q as ({workload.check_sql("(select n from s)", 100, "fixed2")}), x as (select q.*, f.code, f.interval_id, row_number() over (partition by qid order by code desc, pos) as rnk from q join f on pos between l and r)
select qid, code as kth, interval_id, (select count(*) from f where f.interval_id = x.interval_id) as fetched from x where rnk = least(k, r - l + 1)"""),
    "engine_inmemory": (_memory, _kth("lineprice", "fixed2")[1]), "two_layer_indexed": _kth("retail", "fixed32"),
    "two_layer_barrier": _two_layer("barrier"), "two_layer_double": (_double, "with a as (select event_id + 1 as pos, value as code from events where value is not null), " + naive().split("), ", 1)[1] + " select qid, round(min(code), 6) as kth from x where rnk <= k group by qid"),
    "count_ge_blocks": (_at_least, naive() + " select qid, count(*) filter (code >= qid * 97 % 20000) as n_ge from x group by qid"),
    "probe_counts": (_probes, naive() + " select qid, true as within, cast(case when r > l then 1 else 0 end as bigint) as reductions from q"),
    "engine_kth_sampled_cuts": (_sampled, _kth()[1]), "find_interval_two_level": (_two_level, _found("binary")[1]), "find_interval_host": (_host, _found("binary")[1]),
    "find_interval": _found("binary"), "find_interval_linear": _found("linear"),
    "index_running": (_cells, shaped() + " select block_id, interval_id, len, within, upto from u"),
    "block_histogram": (lambda s, d: built(s, d).cells.select("interval_id", "block_id", "len"), shaped() + " select interval_id, block_id, len from h where len > 0"),
    "block_prefix": (lambda s, d: index.block_prefix((i := built(s, d)).cells, i.intervals, i.blocks), shaped() + " select block_id, interval_id, len, within from p"),
    "index_transposed": (lambda s, d: built(s, d).running.selectExpr("block_id", "posexplode(run) as (interval_id, upto)").selectExpr("cast(interval_id as bigint) as interval_id", "block_id", "upto"), shaped() + " select interval_id, block_id, upto from u"),
    "slice_bounds": (lambda s, d: index.slices(built(s, d)), shaped() + ', o as (select *, row_number() over (partition by block_id order by rho) - 1 as at from f) select interval_id, block_id, min("at") as "offset", count(*) as len from o group by all'),
    "block_layout": (lambda s, d: built(s, d).elements.selectExpr("pos", "code", "block_id", "cast(row_number() over (partition by block_id order by code, pos desc) as bigint) as block_rank"), shaped() + " select pos, code, block_id, row_number() over (partition by block_id order by code, pos desc) as block_rank from e"),
    "packed_blocks": (lambda s, d: built(s, d).elements.groupBy("block_id").agg(F.array_sort(F.collect_list("code")).alias("c")).selectExpr("block_id", "cast(size(c) as bigint) as len", "c[0] as first", "element_at(c, -1) as last"), shaped() + ' select block_id, count(*) as len, min(code) as "first", max(code) as "last" from e group by 1'),
    "global_rank": (lambda s, d: built(s, d).elements.select("pos", "code", "rho"), shaped() + " select pos, code, rho from e"),
    "interval_cuts": _cuts("depth", "split"), "interval_cuts_width": _cuts("width", "split"), "interval_cuts_valueonly": _cuts("depth", "whole"),
    "index_density": (lambda s, d: built(s, d).cells.groupBy().agg(F.count("*").alias("filled")), shaped() + " select count(*) as filled from h where len > 0"),
    "query_cover": (_cover, _COVER + " select qid, l, r, b_lo, b_hi from c"),
    "edge_rows": (_edges, _COVER + " select qid, pos, code, interval_id from c join f on pos between l and r where block_id < b_lo or block_id > b_hi"),
    "edge_prefix": (lambda s, d: _edges(s, d).groupBy("qid", "interval_id").agg(F.count("*").alias("c")).selectExpr("qid", "interval_id", "sum(c) over (partition by qid order by interval_id) as upto"),
                    _COVER + ", g as (select qid, interval_id, count(*) as c from c join f on pos between l and r where block_id < b_lo or block_id > b_hi group by all) select qid, interval_id, cast(sum(c) over (partition by qid order by interval_id) as bigint) as upto from g"),
    "two_layer_plain": _two_layer("driver"),
    "shape_choice": (_shape, f"with t as ({LENGTHS}), r as (select name, n, greatest(1, cast(floor(sqrt(n)) as bigint)) as m, least(4096, (n + 1048575) // 1048576 * 64) as i from t) select name, n, 'sqrt' as policy, m, m as intervals from r union all select name, n, 'budget', least(n, greatest(m, (n * i * 8 + 1073741823) // 1073741824)), i from r"),
    "block_size_sweep": (_sweep, "with s as (select count(*) as n from events), m as (select distinct greatest(2, cast(floor(sqrt(n) * f) as bigint)) as m, n from s, (values (0.125), (0.25), (0.5), (1), (2), (4), (8)) t(f)) select m, cast(round(2 * m * log2(m) + n / m * log2(n) * log2(m)) as bigint) as cost from m"),
}
QUERIES = {k: v[0] for k, v in PAIRS.items()}
ORACLES = {k: v[1] for k, v in PAIRS.items()}
