"""Baseline queries on the events array: the middle 80 %, k = 64."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators import workload
from ..plans.queries import asked, built, naive
from ..sources import arrays
from . import select

K = 64


def _run(method, name):
    def run(spark, sf_dir):
        a = built(spark, sf_dir, name).elements.select("pos", "code")
        n = built(spark, sf_dir, name).n
        return method(a, n // 10 + 1, n * 9 // 10, K)

    return run


def _check(name):
    return (f"with a as ({arrays.sql(name)}), s as (select count(*) as n from a) select row_number() over (order by code desc, pos) as rnk, pos, code "
            f"from a, s where pos between n // 10 + 1 and n * 9 // 10 order by code desc, pos limit {K}")


def _range_join(spark, sf_dir):
    """One nested-loop range join and a ranking window."""
    idx = built(spark, sf_dir)
    q = asked(spark, idx, count=20, k=K)
    rows = idx.elements.join(F.broadcast(q), F.col("pos").between(F.col("l"), F.col("r")))
    rnk = F.row_number().over(Window.partitionBy("qid").orderBy(F.col("code").desc(), "pos"))
    return rows.withColumn("rnk", rnk.cast("long")).where("rnk <= k").select("qid", "rnk", "pos", "code")


def _lateral(spark, sf_dir):
    """The plain statement for each query: ORDER BY and LIMIT in a lateral join."""
    a = built(spark, sf_dir).elements.select("pos", "code")
    q = asked(spark, built(spark, sf_dir), count=10, k=K)
    a.createOrReplaceTempView("bl_a")
    q.createOrReplaceTempView("bl_q")
    out = spark.sql(f"select q.qid, x.pos, x.code from bl_q q, lateral (select pos, code from bl_a where pos between q.l and q.r order by code desc, pos limit {K}) x")
    return out


def _recompute(spark, sf_dir):
    """After every tenth of the array has come, the whole answer anew."""
    idx = built(spark, sf_dir)
    a, parts = idx.elements.select("pos", "code"), []
    for t in (8, 9, 10):
        parts.append(select.radix_fused(a, 1, idx.n * t // 10, 8, top=24).withColumn("epoch", F.lit(t).cast("long")))
    return parts[0].union(parts[1]).union(parts[2])


_trees: dict = {}


def _wavelet_batch(spark, sf_dir):
    """A hundred queries on a tree that is built once in a session."""
    key = (spark.sparkContext.applicationId, sf_dir)
    idx = built(spark, sf_dir)
    if key not in _trees:
        _trees[key] = select.wavelet_tree(idx.elements.select("pos", "code"))
    return select.wavelet_kth(asked(spark, idx), _trees[key])


PAIRS = {f"{k}": (_run(m, "events"), _check("events")) for k, m in select.METHODS.items()}
PAIRS |= {f"{k}_ties": (_run(m, "quantity"), _check("quantity")) for k, m in select.METHODS.items() if k in ("bl_radix_select", "bl_radix_fused", "bl_wavelet", "bl_bitonic")}
PAIRS |= {f"{k}_negative": (_run(m, "acctbal"), _check("acctbal")) for k, m in select.METHODS.items() if k in ("bl_radix_select", "bl_wavelet")}
PAIRS |= {
    "bl_wavelet_batch": (_wavelet_batch, naive() + " select qid, min(code) as kth from x where rnk <= k group by qid"),
    "bl_range_join": (_range_join, naive(count=20, k=K) + " select qid, rnk, pos, code from x where rnk <= k"),
    "bl_lateral": (_lateral, naive(count=10, k=K) + " select qid, pos, code from x where rnk <= k"),
    "bl_recompute": (_recompute, f"with a as ({arrays.sql('events')}), s as (select count(*) as n from a), e as (select t.e as epoch, pos, code, row_number() over (partition by t.e order by code desc, pos) as rnk from a, s, (values (cast(8 as bigint)), (9), (10)) t(e) where pos <= n * t.e // 10) select epoch, rnk, pos, code from e where rnk <= 8"),
    "range_topk_naive": (lambda s, d: _naive(s, d), naive() + " select qid, rnk, pos, code from x where rnk <= k"),
    "range_bottomk": (lambda s, d: _naive(s, d, "asc"), naive(order="asc") + " select qid, rnk, pos, code from x where rnk <= k"),
    "range_kth": (lambda s, d: _naive(s, d).groupBy("qid").agg(F.min("code").alias("kth")), naive() + " select qid, min(code) as kth from x where rnk <= k group by qid"),
    "range_rank_counts": (lambda s, d: _counts(s, d), naive() + ", t as (select qid, min(code) as kth from x where rnk <= k group by qid) select qid, kth, count(*) filter (code > kth) as n_gt, count(*) filter (code >= kth) as n_ge from x join t using (qid) group by all"),
    "query_workload": (lambda s, d: workload.queries(s, arrays.length(s, d, "events")), naive() + " select * from q"),
}


def _naive(spark, sf_dir, order="desc"):
    from ..plans.engine import binned

    idx = built(spark, sf_dir)
    rows = binned(workload.normalise(asked(spark, idx), idx.n), idx).join(idx.elements, "block_id").where("pos between l and r")
    rnk = F.row_number().over(Window.partitionBy("qid").orderBy(getattr(F, order)("code"), "pos"))
    return rows.withColumn("rnk", rnk.cast("long")).where("rnk <= k").select("qid", "rnk", "pos", "code")


def _counts(spark, sf_dir):
    from ..plans.engine import binned

    idx = built(spark, sf_dir)
    rows = binned(workload.normalise(asked(spark, idx), idx.n), idx).join(idx.elements, "block_id").where("pos between l and r")
    kth = _naive(spark, sf_dir).groupBy("qid").agg(F.min("code").alias("kth"))
    return rows.join(kth, "qid").groupBy("qid", "kth").agg(F.count_if(F.col("code") > F.col("kth")).alias("n_gt"), F.count_if(F.col("code") >= F.col("kth")).alias("n_ge"))


QUERIES = {k: v[0] for k, v in PAIRS.items()}
ORACLES = {k: v[1] for k, v in PAIRS.items()}
