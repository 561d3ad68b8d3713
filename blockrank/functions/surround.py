"""The relational operators around the methods, as statements that Spark and
the checking SQL both run. ``{name}`` stands for a table."""

from __future__ import annotations

import re

#: name -> statement, or (Spark statement, checking statement) where the dialects differ.
STATEMENTS = {
    "scan_project_filter": "select l_orderkey, l_quantity from {lineitem} where l_quantity > 45",
    "project_exprs": "select o_orderkey, cast(round(o_totalprice * 100) as bigint) as cents, o_orderkey % 7 as bucket from {orders}",
    "filter_between": "select event_id, user_id from {events} where event_id between 100 and 200 and event_type in ('click', 'view', 'error') and props is not null",
    "case_bucket": "select case when o_totalprice < 100000 then 'low' when o_totalprice < 300000 then 'mid' else 'high' end as band, count(*) as n from {orders} group by 1",
    "join_inner": "select o_orderkey, count(*) as n from {lineitem} join {orders} on l_orderkey = o_orderkey group by o_orderkey",
    "join_smj": ("select /*+ merge(o) */ o_orderstatus, count(*) as n from {lineitem} l join {orders} o on l.l_orderkey = o.o_orderkey group by 1", "select o_orderstatus, count(*) as n from {lineitem} l join {orders} o on l.l_orderkey = o.o_orderkey group by 1"),
    "join_left": "select c_custkey, count(o_orderkey) as n from {customer} left join {orders} on c_custkey = o_custkey group by 1",
    "join_full": "select coalesce(c_custkey, -1) as c, count(*) as n from {customer} full join {orders} on c_custkey = o_custkey group by 1",
    "join_semi": "select c_custkey from {customer} where exists (select 1 from {orders} where o_custkey = c_custkey and o_totalprice > 400000)",
    "join_anti": "select c_custkey from {customer} where not exists (select 1 from {orders} where o_custkey = c_custkey)",
    "join_cross": "select r_name, n_name from {region} cross join {nation}",
    "join_range": "select q.i as qid, count(*) as n from (values (1, 10, 50), (2, 40, 90)) q(i, l, r) join {events} on event_id + 1 between q.l and q.r group by 1",
    "join_range_binned": ("select qid, count(*) as n from (select i as qid, l, r, explode(sequence(l div 16, r div 16)) as bin from (values (1, 10, 50), (2, 40, 900)) q(i, l, r)) b join (select event_id + 1 as pos, (event_id + 1) div 16 as at from {events}) e on e.at = b.bin and pos between l and r group by qid", "select i as qid, count(*) as n from (values (1, 10, 50), (2, 40, 900)) q(i, l, r) join {events} on event_id + 1 between l and r group by 1"),
    "join_salted": ("select o_custkey, count(*) as n from (select *, o_orderkey % 4 as salt from {orders}) o join (select c_custkey, explode(sequence(0, 3)) as salt from {customer}) c on o_custkey = c_custkey and o.salt = c.salt group by 1", "select o_custkey, count(*) as n from {orders} join {customer} on o_custkey = c_custkey group by 1"),
    "agg_basic": "select l_returnflag, count(*) as n, cast(sum(cast(l_quantity as bigint)) as bigint) as qty, min(l_quantity) as low, max(l_quantity) as high from {lineitem} group by 1",
    "agg_distinct": "select count(distinct l_suppkey) as n from {lineitem}",
    "agg_rollup": "select o_orderstatus, o_orderpriority, count(*) as n from {orders} group by rollup (o_orderstatus, o_orderpriority)",
    "agg_cube": "select o_orderstatus, o_orderpriority, count(*) as n from {orders} group by cube (o_orderstatus, o_orderpriority)",
    "agg_grouping_sets": "select o_orderstatus, o_orderpriority, count(*) as n from {orders} group by grouping sets ((o_orderstatus), (o_orderpriority), ())",
    "agg_filter": "select count(*) filter (where l_quantity > 25) as big, count(*) filter (where l_quantity <= 25) as small from {lineitem}",
    "agg_max_by": ("select user_id, max_by(event_id, struct(value, event_id)) as best from {events} group by user_id", "select user_id, arg_max(event_id, (value, event_id)) as best from {events} group by user_id"),
    "agg_percentile": ("select percentile(cast(l_quantity as double), 0.5) as p50 from {lineitem}", "select quantile_cont(l_quantity, 0.5) as p50 from {lineitem}"),
    "agg_having": "select user_id, count(*) as n from {events} group by user_id having count(*) > 50",
    "win_rank": "select o_orderkey, cast(rank() over w as bigint) as r, cast(dense_rank() over w as bigint) as d, cast(ntile(4) over w as bigint) as t from {orders} window w as (partition by o_custkey order by o_orderkey)",
    "win_lag_lead": "select event_id, lag(event_id) over w as before, lead(event_id) over w as after from {events} window w as (partition by user_id order by event_id)",
    "win_rows": "select event_id, cast(count(*) over (partition by user_id order by event_id rows between 2 preceding and current row) as bigint) as n, max(event_id) over (partition by user_id order by event_id rows between 2 preceding and 2 following) as m from {events}",
    "win_range": ("select event_id, cast(count(*) over (partition by user_id order by event_id range between 500 preceding and current row) as bigint) as n from {events}",) * 2,
    "topn_per_group": "select user_id, event_id from (select user_id, event_id, row_number() over (partition by user_id order by value desc, event_id) as k from {events}) x where k <= 3",
    "limit_offset": "select o_orderkey from {orders} order by o_totalprice desc, o_orderkey limit 10 offset 5",
    "topk_full": "select event_id + 1 as pos, cast(round(value * 100) as bigint) as code from {events} order by code desc, pos limit 100",
    "sort_nulls": "select doc_id, lang from {documents} order by lang desc nulls last, doc_id limit 20",
    "set_union": "select n_regionkey as k from {nation} union select r_regionkey from {region}",
    "set_intersect_all": "select n_regionkey as k from {nation} intersect all select r_regionkey from {region}",
    "set_except_all": "select n_regionkey as k from {nation} except all select r_regionkey from {region}",
    "subq_scalar": "select count(*) as n from {orders} where o_totalprice > (select avg(o_totalprice) from {orders})",
    "subq_exists": "select n_name from {nation} where exists (select 1 from {customer} where c_nationkey = n_nationkey)",
    "cte": "with b as (select o_custkey, count(*) as n from {orders} group by 1) select n, count(*) as c from b group by n",
    "fn_string": "select page_id, lower(url) as u, cast(length(html) as bigint) as n, substr(url, 1, 8) as head from {pages}",
    "fn_date": "select event_id, cast(year(ts) as bigint) as y, cast(month(ts) as bigint) as m, cast(day(ts) as bigint) as d, cast(hour(ts) as bigint) as h from {events}",
    "fn_math": "select o_orderkey, cast(floor(o_totalprice) as bigint) as f, cast(ceil(o_totalprice) as bigint) as c, abs(o_orderkey - 100) as a from {orders}",
    "fn_bits": ("select event_id, shiftright(event_id, 3) as s, event_id & 7 as b from {events}", "select event_id, event_id >> 3 as s, event_id & 7 as b from {events}"),
    "fn_array": ("select user_id, sort_array(collect_list(event_id))[0] as low, cast(size(collect_list(event_id)) as bigint) as n from {events} group by 1", "select user_id, min(event_id) as low, count(*) as n from {events} group by 1"),
    "fn_hof": ("select vec_id, cast(size(filter(embedding, x -> x > 0)) as bigint) as n from {embeddings}", "select vec_id, cast(len(list_filter(embedding, lambda x: x > 0)) as bigint) as n from {embeddings}"),
    "fn_map": ("select user_id, cast(size(map_from_entries(collect_set(struct(event_type, 1)))) as bigint) as n from {events} group by 1", "select user_id, count(distinct event_type) as n from {events} group by 1"),
    "fn_json": ("select event_id, cast(get_json_object(props, '$.k') as bigint) as k from {events}", "select event_id, cast(props::json ->> 'k' as bigint) as k from {events}"),
    "fn_null": "select doc_id, coalesce(lang, 'none') as l, nullif(source, 'src0') as s from {documents}",
    "sample_mod": "select event_id from {events} where (event_id * 7919 + 13) % 101 < 10",
    "values_source": "select * from (values (1, 'a'), (2, 'b')) t(i, s)",
    "user_window_topk": ("select user_id, event_id, cast(round(value * 100) as bigint) as code from {events} where user_id = 7 and ts between (select max(ts) from {events}) - interval 30 day and (select max(ts) from {events}) order by code desc, event_id limit 10",) * 2,
    "w16_user_24h": ("select event_id, cast(round(value * 100) as bigint) as code from {events} where user_id = (select max_by(user_id, event_id) from {events}) and ts >= (select max(ts) from {events}) - interval 24 hour order by code desc, event_id limit 10",) * 2,
    "w18_segment_topk": "select c_mktsegment, event_id, cast(k as bigint) as k from (select c_mktsegment, event_id, row_number() over (partition by c_mktsegment order by value desc, event_id) as k from {events} join {customer} on user_id = c_custkey) x where k <= 5",
    "w19_documents_topk": "select lang, doc_id, cast(k as bigint) as k from (select lang, doc_id, row_number() over (partition by lang order by n_chars desc, doc_id) as k from {documents}) x where k <= 5",
    "w21_toy": "select pos, code from (values (5, 50), (4, 45), (9, 41), (3, 35), (7, 33), (2, 31), (6, 12), (8, 4), (10, 29), (11, 17), (12, 8), (13, 22)) t(pos, code) order by code desc, pos limit 5",
    "pivot_types": ("select * from (select user_id % 10 as g, event_type as t from {events}) pivot (count(*) for t in ('click' as clicks, 'view' as views, 'error' as errors))", "select user_id % 10 as g, nullif(count(*) filter (event_type = 'click'), 0) as clicks, nullif(count(*) filter (event_type = 'view'), 0) as views, nullif(count(*) filter (event_type = 'error'), 0) as errors from {events} group by 1"),
    "unpivot": ("select * from (select l_orderkey, l_linenumber, cast(l_quantity as bigint) as quantity, cast(round(l_discount * 100) as bigint) as discount from {lineitem}) unpivot (amount for kind in (quantity, discount))", "select l_orderkey, l_linenumber, 'quantity' as kind, cast(l_quantity as bigint) as amount from {lineitem} union all select l_orderkey, l_linenumber, 'discount', cast(round(l_discount * 100) as bigint) from {lineitem}"),
    "agg_approx_distinct": ("select count(*) as n from (select approx_count_distinct(l_suppkey, 0.01) as a, count(distinct l_suppkey) as e from {lineitem}) x where abs(a - e) * 10 <= e", "select cast(1 as bigint) as n"),
    "agg_histogram": "select cast(floor(o_totalprice / 50000) as bigint) as bin, count(*) as n from {orders} group by 1",
    "agg_median": ("select user_id, percentile_cont(0.5) within group (order by event_id) as p from {events} group by user_id", "select user_id, quantile_cont(event_id, 0.5) as p from {events} group by user_id"),
    "cte_recursive": "with recursive b as (select cast(c_custkey % 50 + 1 as bigint) as i, cast(sum(cast(round(c_acctbal * 100) as bigint)) as bigint) as s from {customer} group by 1), t(i, s) as (select i, s from b where i = 1 union all select b.i, t.s + b.s from t join b on b.i = t.i + 1) select i, s from t",
    "win_range_interval": "select event_id, count(*) over (partition by user_id order by ts range between interval 1 day preceding and interval 1 day following) as n from {events}",
    "fn_json_build": ("select event_id, get_json_object(to_json(named_struct('e', event_id, 'u', user_id)), '$.u') as u from {events}", "select event_id, cast(user_id as varchar) as u from {events}"),
    "w19_pages_topk": "select page_id, cast(length(html) as bigint) as n from {pages} order by n desc, page_id limit 50",
    "w19_conversations_topk": "select role, conv_id, turn, cast(k as bigint) as k from (select role, conv_id, turn, row_number() over (partition by role order by length(text) desc, conv_id, turn) as k from {conversations}) x where k <= 20",
    "w18_segment_day_topk": ("select c_mktsegment, day, event_id, cast(k as bigint) as k from (select c_mktsegment, cast(year(ts) * 10000 + month(ts) * 100 + day(ts) as bigint) as day, event_id, row_number() over (partition by c_mktsegment, cast(ts as date) order by value desc, event_id) as k from {events} join {customer} on user_id = c_custkey) x where k <= 3",) * 2,
}


def _spark(name: str):
    def run(spark, sf_dir: str):
        s = STATEMENTS[name]
        return spark.sql(re.sub(r"\{(\w+)\}", lambda m: f"parquet.`{sf_dir}/{m[1]}.parquet`", s if isinstance(s, str) else s[0]))

    return run


QUERIES = {name: _spark(name) for name in STATEMENTS}
ORACLES = {name: re.sub(r"\{(\w+)\}", r"\1", s if isinstance(s, str) else s[1]) for name, s in STATEMENTS.items()}
