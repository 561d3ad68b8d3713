"""Round trips through file formats, partitioned sinks, and functions in SQL."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators.asof import as_of, time_positions
from ..scratch import root, settle
from ..shipping import ship
from . import arrays, rawarray


def _orders(spark, sf_dir):
    return arrays.table(spark, sf_dir, "orders").selectExpr("o_orderkey", "o_orderstatus", "cast(round(o_totalprice * 100) as bigint) as cents")


def _round_trip(kind: str):
    def run(spark, sf_dir):
        rows, path = _orders(spark, sf_dir), f"{root(spark)}/{kind}-{uuid.uuid4().hex[:12]}"
        rows.write.format(kind).save(path)
        return spark.read.schema(rows.schema).format(kind).load(path)

    return run


def _partitioned(spark, sf_dir):
    """Written by status and read with that partition alone."""
    return settle(_orders(spark, sf_dir), "by-status", ["o_orderstatus"]).where("o_orderstatus = 'F'")


def _sort_code(spark, sf_dir):
    """Order-preserving whole numbers of doubles, from their bits: negative values have their lower bits flipped."""
    ship(spark)

    @F.pandas_udf("long")
    def code(values):
        import numpy as np
        import pandas as pd

        bits = (values.to_numpy(np.float64) + 0.0).view(np.int64)
        return pd.Series(np.where(bits < 0, bits ^ np.int64(0x7FFFFFFFFFFFFFFF), bits))

    rows = arrays.table(spark, sf_dir, "supplier").select("s_suppkey", code("s_acctbal").alias("code"))
    return rows.withColumn("r", F.rank().over(Window.orderBy("code")).cast("long")).select("s_suppkey", "r")  # a table of a few rows


def _table_function(spark, sf_dir):
    """``range_topk`` as a table function over rows that are passed in, one array
    for each user; it holds three rows, whatever the user has."""
    ship(spark)

    @F.udtf(returnType="user_id: long, rnk: long, event_id: long")
    class RangeTopK:
        def __init__(self):
            self.best, self.user = [], None

        def eval(self, row):
            import heapq

            self.user = row["user_id"]
            item = (row["code"], -row["event_id"])
            if len(self.best) < 3:
                heapq.heappush(self.best, item)
            else:
                heapq.heappushpop(self.best, item)

        def terminate(self):
            for i, (_, event) in enumerate(sorted(self.best, reverse=True)):
                yield self.user, i + 1, -event

    spark.udtf.register("blockrank_topk", RangeTopK)
    arrays.table(spark, sf_dir, "events").selectExpr("user_id", "event_id", "cast(round(value * 100) as bigint) as code").createOrReplaceTempView("blockrank_events")
    return spark.sql("select * from blockrank_topk(table(blockrank_events) partition by user_id)")


def _third_best(spark, sf_dir):
    """A user-defined aggregate: the third largest amount of each user, or the least where there are fewer."""
    ship(spark)

    @F.pandas_udf("long")
    def third(code: pd.Series) -> int:
        return int(code.nlargest(3).iloc[-1])

    rows = arrays.table(spark, sf_dir, "events").selectExpr("user_id", "cast(round(value * 100) as bigint) as code")
    return rows.groupBy("user_id").agg(third("code").alias("third"))


def _raw(spark, sf_dir):
    """The event array written as raw 32-bit integers and read back."""
    rawarray.register(spark)
    path = f"{root(spark)}/raw-{uuid.uuid4().hex[:12]}"
    rows = arrays.load(spark, sf_dir, "events")
    rows.repartitionByRange("pos").sortWithinPartitions("pos").write.format("raw_array").mode("append").save(path)
    return spark.read.format("raw_array").load(path)


def _text(spark, sf_dir):
    path, rows = f"{root(spark)}/text-{uuid.uuid4().hex[:12]}", _orders(spark, sf_dir)
    rows.selectExpr("concat_ws('|', o_orderkey, o_orderstatus, cents) as value").write.text(path)
    part = F.split("value", r"\|")
    return spark.read.text(path).select(part[0].cast("long").alias("o_orderkey"), part[1].alias("o_orderstatus"), part[2].cast("long").alias("cents"))


def _bucketed(spark, sf_dir):
    """Orders in buckets of their key, joined to lines in the same buckets without a shuffle of either."""
    tag = uuid.uuid4().hex[:12]
    for name, key, rows in (("o", "o_orderkey", _orders(spark, sf_dir)), ("l", "l_orderkey", arrays.table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber"))):
        rows.write.bucketBy(8, key).sortBy(key).option("path", f"{root(spark)}/bucketed-{name}-{tag}").saveAsTable(f"blockrank_{name}_{tag}")
    joined = spark.table(f"blockrank_o_{tag}").hint("merge").join(spark.table(f"blockrank_l_{tag}"), F.col("o_orderkey") == F.col("l_orderkey"))
    return joined.groupBy("o_orderkey").agg(F.count("*").alias("n"))


def _as_of(spark, sf_dir):
    """Of each error the amount of the same user's last click before it."""
    log = arrays.table(spark, sf_dir, "events").selectExpr("user_id", "ts", "event_id", "event_type", "cast(round(value * 100) as bigint) as code")
    found = as_of(log.where("event_type = 'error'"), log.where("event_type = 'click'"), "user_id", "ts", "code", "event_id")
    return found.select("event_id", "code").where("code is not null")


def _time_to_pos(spark, sf_dir):
    log = arrays.table(spark, sf_dir, "events")
    clock = log.select((F.col("event_id") + 1).alias("pos"), F.col("ts").alias("t"))
    return time_positions(log.where("event_id % 97 = 0").select(F.col("event_id").alias("qid"), F.col("ts").alias("t")), clock).select("t", "pos")


def _range_topk_sql(spark, sf_dir):
    """The plain statement over a view, its numbers bound as parameters."""
    arrays.load(spark, sf_dir, "events").createOrReplaceTempView("blockrank_array")
    return spark.sql("select pos, code from blockrank_array where pos between :l and :r order by code desc, pos limit :k", args={"l": 100, "r": 900, "k": 25})


ORDERS = "select o_orderkey, o_orderstatus, cast(round(o_totalprice * 100) as bigint) as cents from orders"
PAIRS = {f"roundtrip_{k}": (_round_trip(k), ORDERS) for k in ("csv", "json", "orc")} | {
    "partitioned_sink": (_partitioned, ORDERS + " where o_orderstatus = 'F'"),
    "udf_sort_code": (_sort_code, "select s_suppkey, rank() over (order by s_acctbal) as r from supplier"),
    "udtf_topk": (_table_function, "select user_id, rnk, event_id from (select user_id, event_id, row_number() over (partition by user_id order by cast(round(value * 100) as bigint) desc, event_id) as rnk from events) x where rnk <= 3"),
    "udaf_topk": (_third_best, "select user_id, min(code) as third from (select user_id, cast(round(value * 100) as bigint) as code, row_number() over (partition by user_id order by value desc) as k from events) x where k <= 3 group by user_id"),
    "raw_array_source": (_raw, arrays.sql("events")), "roundtrip_text": (_text, ORDERS), "bucketed_join": (_bucketed, "select o_orderkey, count(*) as n from orders join lineitem on o_orderkey = l_orderkey group by 1"),
    "join_asof": (_as_of, "select e.event_id, cast(round(c.value * 100) as bigint) as code from (select * from events where event_type = 'error') e join lateral (select value from events c where c.event_type = 'click' and c.user_id = e.user_id and c.ts <= e.ts order by c.ts desc, c.event_id desc limit 1) c on true"),
    "time_to_pos": (_time_to_pos, "select q.t as t, e.event_id + 1 as pos from (select ts as t from events where event_id % 97 = 0) q asof join events e on q.t >= e.ts"),
    "sql_range_topk": (_range_topk_sql, f"select pos, code from ({arrays.sql('events')}) where pos between 100 and 900 order by code desc, pos limit 25"),
}
QUERIES = {k: v[0] for k, v in PAIRS.items()}
ORACLES = {k: v[1] for k, v in PAIRS.items()}
