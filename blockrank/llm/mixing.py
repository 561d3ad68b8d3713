"""Mixing overlapping sources to target weights as a minimum-cost flow.

Documents are aggregated by the set of sources that hold them. The flow runs
from each such pattern to its sources' quotas; a pattern's first pass is free
and each further repetition costs one more a word, so repetition is spread as
thinly as the quotas allow. Then documents are selected by a seeded order:
every pattern gives its whole passes, and for what is left the documents that
come first in the order, closed by the one document that fits best.

The order is that of an md5 of the seed and the id. The place where a
pattern's part ends is found by three rounds of 256 counters, so no pattern's
documents are ever sorted in one task but for those of one cell in 2^24.

Defined results: null text has size 0 and takes 0; a null source is a source
of its own, the last. Sources without words have target 0. Rows that repeat a
doc_id are separate documents. No documents give no rows. Sources and patterns
are held by the driver: more than ``MAX_PATTERNS`` patterns raise an error.
"""

from __future__ import annotations

from collections import deque

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD_RE, settle, table

WEIGHTS = (5, 2, 1)
SHARE = 1.5
REPEATS = 2
SEED = "mix-1"
MAX_PATTERNS = 100_000


def targets(sizes: list[tuple[str | None, int]], weights=WEIGHTS, share: float = SHARE, repeats: int = REPEATS) -> dict:
    """Words asked of each source: ``share`` of all words by weight, no source
    above ``repeats`` times its own, the excess shared again by weight."""
    names = sorted((s for s, _ in sizes), key=lambda s: (s is None, s or ""))
    weight = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    cap = {s: repeats * n for s, n in sizes}
    pool, rest = share * sum(n for _, n in sizes), sum(weight.values())
    rate = 0.0
    for s in sorted(names, key=lambda s: cap[s] / weight[s]):
        rate = pool / rest
        if cap[s] / weight[s] > rate:
            break
        pool, rest = pool - cap[s], rest - weight[s]
        if not rest:
            break
    return {s: min(float(cap[s]), rate * weight[s]) for s in names}


class Flow:
    """Maximum flow by shortest augmenting levels; integers only."""

    def __init__(self, nodes: int):
        self.out: list[list[int]] = [[] for _ in range(nodes)]
        self.to: list[int] = []
        self.room: list[int] = []

    def edge(self, a: int, b: int, room: int) -> int:
        for x, y, r in ((a, b, room), (b, a, 0)):
            self.out[x].append(len(self.to))
            self.to.append(y)
            self.room.append(r)
        return len(self.to) - 2

    def fill(self, s: int, t: int) -> None:
        while True:
            level = {s: 0}
            queue = deque([s])
            while queue:
                x = queue.popleft()
                for e in self.out[x]:
                    if self.room[e] and self.to[e] not in level:
                        level[self.to[e]] = level[x] + 1
                        queue.append(self.to[e])
            if t not in level:
                return
            tried = [0] * len(self.out)
            path: list[int] = []
            x = s
            while True:
                if x == t:
                    push = min(self.room[e] for e in path)
                    for e in path:
                        self.room[e] -= push
                        self.room[e ^ 1] += push
                    path, x = [], s
                    continue
                while tried[x] < len(self.out[x]):
                    e = self.out[x][tried[x]]
                    if self.room[e] and level.get(self.to[e]) == level[x] + 1:
                        break
                    tried[x] += 1
                else:
                    if not path:
                        break
                    x = self.to[path.pop() ^ 1]
                    tried[x] += 1
                    continue
                path.append(e)
                x = self.to[e]


def route(patterns: list[tuple[list, int]], quota: dict, repeats: int = REPEATS) -> list[dict]:
    """Words that each pattern (sources, size) gives to each of its sources.

    Opening one repetition after the other and filling up each time is the
    successive-shortest-path solution, as a path's cost is that of its first arc.
    """
    names = list(quota)
    at = {s: 1 + len(patterns) + i for i, s in enumerate(names)}
    sink = 1 + len(patterns) + len(names)
    flow = Flow(sink + 1)
    first = [flow.edge(0, 1 + i, 0) for i in range(len(patterns))]
    arcs = [{s: flow.edge(1 + i, at[s], repeats * size) for s in sources} for i, (sources, size) in enumerate(patterns)]
    for s in names:
        flow.edge(at[s], sink, int(quota[s]))
    for _ in range(repeats):
        for e, (_, size) in zip(first, patterns, strict=True):
            flow.room[e] += size
        flow.fill(0, sink)
    return [{s: flow.room[e ^ 1] for s, e in own.items()} for own in arcs]


def _cells(rows: DataFrame, state: DataFrame) -> DataFrame:
    """Three rounds of counters: where in the order each pattern's part ends."""
    for shift in (16, 8, 0):
        part = rows.join(state, "pattern").where(F.shiftright("cell", shift + 8) == F.col("prefix"))
        counted = part.groupBy("pattern", "prefix", "left", F.shiftright("cell", shift).alias("sub")).agg(F.sum("size").alias("words"))
        run = F.sum("words").over(Window.partitionBy("pattern").orderBy("sub"))
        counted = counted.withColumn("upto", run).withColumn("before", F.col("upto") - F.col("words"))
        past = counted.where(F.col("upto") > F.col("left")).groupBy("pattern").agg(F.min("sub").alias("prefix"))
        state = settle(counted.drop("prefix").join(past, "pattern").where(F.col("sub") == F.col("prefix")).select(
            "pattern", "prefix", (F.col("left") - F.col("before")).alias("left")), "cells")
    return state


def mix(docs: DataFrame, weights=WEIGHTS, share: float = SHARE, repeats: int = REPEATS, seed: str = SEED) -> DataFrame:
    """``docs(doc_id, size, sources)`` with ``taken``, ``source_size`` and
    ``target`` (of the first source) and ``row``, the row's own number."""
    spark = docs.sparkSession
    order = F.md5(F.concat(F.lit(seed + ":"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))
    rows = docs.withColumn("sources", F.array_sort(F.array_distinct("sources"))).withColumn("size", F.col("size").cast("long"))
    rows = rows.withColumn("pattern", F.to_json("sources")).withColumn("order", order)
    rows = rows.withColumn("cell", F.conv(F.substring("order", 1, 6), 16, 10).cast("int")).withColumn("row", F.monotonically_increasing_id())
    rows = settle(rows, "mix")
    grouped = rows.groupBy("pattern").agg(F.first("sources").alias("sources"), F.sum("size").alias("size"))
    found = grouped.limit(MAX_PATTERNS + 1).collect()
    if len(found) > MAX_PATTERNS:
        raise ValueError(f"more than {MAX_PATTERNS} patterns of sources")
    found.sort(key=lambda r: r["pattern"])
    of_source: dict = {}
    for r in found:
        for s in r["sources"]:
            of_source[s] = of_source.get(s, 0) + r["size"]
    quota = targets(list(of_source.items()), weights, share, repeats)
    routed = route([(r["sources"], r["size"]) for r in found], quota, repeats)
    plan, facts = [], []
    for r, got in zip(found, routed, strict=True):
        words = sum(got.values())
        passes, left = divmod(words, r["size"]) if r["size"] else (0, 0)
        s = r["sources"][0] if r["sources"] else None
        facts.append((r["pattern"], of_source.get(s, 0), quota.get(s, 0.0), passes))
        if left:
            plan.append((r["pattern"], 0, left))
    facts = spark.createDataFrame(facts, "pattern string, source_size long, target double, passes long")
    state = spark.createDataFrame(plan, "pattern string, prefix int, left long")

    end = _cells(rows.where(F.col("size") > 0).select("pattern", "cell", "size"), state)
    end = settle(end.withColumnRenamed("prefix", "bound"), "bounds")
    edge = rows.join(end, "pattern").where((F.col("cell") == F.col("bound")) & (F.col("size") > 0))
    run = F.sum("size").over(Window.partitionBy("pattern").orderBy("order", "doc_id", "size", "row").rowsBetween(Window.unboundedPreceding, 0))
    edge = settle(edge.select("pattern", "row", "left", "size", run.alias("upto")), "edge")
    inside = edge.where(F.col("upto") <= F.col("left"))
    gap = edge.groupBy("pattern").agg(F.max("left").alias("left"), F.coalesce(F.max(F.when(F.col("upto") <= F.col("left"), F.col("upto"))), F.lit(0)).alias("used"))
    gap = settle(end.select("pattern", "bound").join(gap.select("pattern", (F.col("left") - F.col("used")).alias("gap")), "pattern"), "gap")
    outside = rows.join(gap, "pattern").where((F.col("cell") >= F.col("bound")) & (F.col("size") > 0) & (F.col("size") <= F.col("gap")))
    outside = outside.join(inside.select("row"), "row", "left_anti")
    best = outside.groupBy("pattern").agg(F.max(F.struct("size", "order", "doc_id", "row")).alias("b")).select(F.col("b.row").alias("row"))
    extra = settle(inside.select("row").union(best).withColumn("more", F.lit(1)), "picked")

    out = rows.join(F.broadcast(facts), "pattern").join(end.select("pattern", "bound"), "pattern", "left").join(extra, "row", "left")
    once = F.when((F.col("cell") < F.col("bound")) | (F.col("more") == 1), 1).otherwise(0)
    return out.withColumn("taken", F.col("size") * (F.col("passes") + once)).drop("pattern", "order", "cell", "passes", "bound", "more")


def sized(docs: DataFrame, *keep: str) -> DataFrame:
    """doc_id, size and sources of ``docs(doc_id, text, source)``."""
    return docs.select("doc_id", *keep, F.regexp_count(F.coalesce("text", F.lit("")), F.lit(WORD_RE)).alias("size"), F.array("source").alias("sources"))


def op3_mixing(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source")
    return mix(sized(docs)).select("doc_id", "size", "source_size", "target", "taken")


QUERIES = {"op3_mixing": op3_mixing}

ORACLES = {
    "op3_mixing": r"""
with d as (select doc_id, source, cast(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) as bigint) as size, md5('mix-1:' || coalesce(cast(doc_id as varchar), '')) as o from documents),
s as (select source, cast(sum(size) as bigint) as source_size, row_number() over (order by source nulls last) as i from d group by source),
w as (select source, source_size, case (i - 1) % 3 when 0 then 5 when 1 then 2 else 1 end as w, 2 * source_size as cap from s),
f as (select *, 1.5 * (select sum(source_size) from s) - (sum(cap) over o - cap) as pool, (select sum(w) from w) - (sum(w) over o - w) as rest, cap / w as ratio from w window o as (order by cap / w, source nulls last)),
rates as (select coalesce((select arg_min(cast(pool as double) / rest, ratio) from f where ratio > cast(pool as double) / rest), (select max(ratio) from f)) as rate),
t as (select source, source_size, least(cast(cap as double), rate * w) as target from w, rates),
p as (select d.*, source_size, target, cast(floor(target) as bigint) // greatest(source_size, 1) as passes, cast(floor(target) as bigint) % greatest(source_size, 1) as rem from d join t on d.source is not distinct from t.source),
c as (select *, sum(size) over (partition by source order by o, doc_id, size rows unbounded preceding) as upto from p),
g as (select *, rem - coalesce(max(case when upto <= rem then upto end) over (partition by source), 0) as gap, upto <= rem as ins from c),
b as (select *, row_number() over (partition by source order by case when not ins and size > 0 and size <= gap then size else -1 end desc, o desc, doc_id desc) as k from g)
select doc_id, size, source_size, target, size * (passes + case when ins and rem > 0 then 1 when k = 1 and not ins and size > 0 and size <= gap then 1 else 0 end) as taken from b""",
}
