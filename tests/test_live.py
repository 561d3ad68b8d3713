"""Live windows against a plain list: appends, trims, deletions, rebuilds, and ranges without a value."""

import random

import pytest

from blockrank.operators.asof import time_positions
from blockrank.plans import engine, index, measures, packed, updates
from blockrank.streaming import replay


def array(spark, values, start=1):
    return spark.createDataFrame([(start + i, v) for i, v in enumerate(values)], "pos long, code long")


def kth(values, l, r, k):
    got = sorted((v for v in values[l - 1 : r] if v is not None), reverse=True)
    return got[min(k, len(got)) - 1] if got else None


def asked(spark, n, count=25, seed=3):
    rng = random.Random(seed)
    rows = [(i, *sorted((rng.randint(1, n), rng.randint(1, n))), rng.choice([1, 2, 9, 500])) for i in range(count)]
    return rows, spark.createDataFrame(rows, "qid long, l long, r long, k long")


def answers(spark, win, values, seed=3):
    rows, q = asked(spark, len(values), seed=seed)
    want = {i: kth(values, l, r, k) for i, l, r, k in rows}
    got = {r["qid"]: r["kth"] for r in updates.kth_live(win, q).collect()}
    assert got == {i: v for i, v in want.items() if v is not None}
    rows = {}
    for r in updates.topk_live(win, q).orderBy("qid", "rnk").collect():
        rows.setdefault(r["qid"], []).append(r["code"])
    assert {i: v[-1] for i, v in rows.items()} == got


def test_appends_trims_rebuild(spark):
    rng = random.Random(8)
    values = [rng.randint(-9, 9) for _ in range(120)]
    win = updates.open_window(index.build(array(spark, values)))
    more = [rng.randint(-30, 30) for _ in range(17)]  # beyond the old extremes; its last block is short
    win = updates.append(win, array(spark, more, 121))
    values += more
    win = updates.append(win, array(spark, [7, 7, None, 7], 138))
    values += [7, 7, None, 7]
    answers(spark, win, values)
    win = updates.trim(win, 38)
    answers(spark, win, values[37:], 4)
    lazy = {r["block_id"]: list(r["run"]) for r in updates.lazy_running(win).collect()}
    assert lazy == {r["block_id"]: list(r["run"]) for r in updates.eager_running(win).collect()}
    cut = updates.cut_block(win).orderBy("place").collect()
    assert [r["place"] for r in cut] == list(range(len(cut))) and [r["code"] for r in cut] == sorted(r["code"] for r in cut) and min(r["pos"] for r in cut) == 38
    low, high = updates.skew(win)
    assert high > low and updates.needs_rebuild(win, 1.0) and updates.needs_rebuild(win, 1e9) == (low == 0)
    fresh = updates.rebuild(win)
    answers(spark, fresh, values[37:], 5)
    answers(spark, updates.append(fresh, array(spark, [100, -100], 142)), values[37:] + [100, -100], 6)
    assert updates.append(win, array(spark, [])) is win


def test_deletions(spark):
    values = [(37 * i) % 23 for i in range(90)]
    win = updates.open_window(index.build(array(spark, values)))
    gone = [3, 4, 5, 50, 90, 200]
    win = updates.delete(win, spark.createDataFrame([(p,) for p in gone], "pos long"))
    answers(spark, win, [None if i + 1 in gone else v for i, v in enumerate(values)])


def test_ranges_without_a_value(spark):
    values = [5, None, None, None, None, None, None, None, 3, 1, None, 2]
    idx = index.build(array(spark, values))
    q = spark.createDataFrame([(0, 3, 6, 2), (1, 1, 12, 9), (2, 2, 9, 4), (3, 11, 11, 1)], "qid long, l long, r long, k long")
    assert {r["qid"]: r["kth"] for r in engine.kth_values(q, idx).collect()} == {1: 1, 2: 3}
    assert {r["qid"]: r["kth"] for r in engine.kth_values(q, idx, engine.find_interval(q, idx, "linear")).collect()} == {1: 1, 2: 3}
    assert sorted((r["qid"], r["code"]) for r in engine.topk_rows(q, idx).collect()) == [(1, 1), (1, 2), (1, 3), (1, 5), (2, 3)]


def test_empty_array(spark):
    idx = index.build(array(spark, []))
    q = spark.createDataFrame([(0, 1, 4, 2)], "qid long, l long, r long, k long")
    assert engine.kth_values(q, idx).count() == 0 and engine.topk_rows(q, idx).count() == 0
    assert packed.two_layer(q, packed.packed_blocks(idx.elements), 4).count() == 0


@pytest.mark.parametrize("loop", ["driver", "barrier"])
def test_two_layer_loops_agree(spark, loop):
    rng = random.Random(2)
    values = [rng.choice([-(2**62), 2**62, 0, 1, -1, 5]) for _ in range(70)]  # a span of more than 63 bits
    idx = index.build(array(spark, values))
    rows, q = asked(spark, 70)
    got = packed.two_layer(q, packed.packed_blocks(idx.elements), idx.n, loop).collect()
    assert {r["qid"]: r["kth"] for r in got} == {i: kth(values, l, r, k) for i, l, r, k in rows}
    assert all(r["probes"] <= 64 for r in got)


def test_barrier_loop_takes_more_partitions_than_slots(spark):
    values = [(37 * i) % 101 for i in range(90)]
    idx = index.build(array(spark, values))
    rows, q = asked(spark, 90)
    blocks = packed.packed_blocks(idx.elements).repartition(11)
    assert blocks.rdd.getNumPartitions() > spark.sparkContext.defaultParallelism
    got = packed.two_layer(q, blocks, idx.n, "barrier").collect()
    assert {r["qid"]: r["kth"] for r in got} == {i: kth(values, l, r, k) for i, l, r, k in rows}


def test_doubles_round_trip(spark):
    import numpy as np

    values = [-1.5, -0.0, 0.0, 1e-300, -1e300, float("inf"), 2.5]
    got = spark.createDataFrame([(float(v),) for v in values] + [(None,), (float("nan"),)], "v double").select(packed.sortable(packed.F.col("v")).alias("c")).collect()
    codes = [r["c"] for r in got]
    assert codes[-2:] == [None, None] and codes[1] == codes[2]
    assert sorted(values) == [values[i] for i in np.argsort(codes[:-2], kind="stable")] and (packed.doubles(np.array(codes[:-2])) == values).all()


def test_out_of_core_plan(spark):
    """A search reads the partitions of its interval groups alone, and joins by equality."""
    idx = index.build(array(spark, [(7919 * i) % 1009 for i in range(1009)]))
    q = spark.createDataFrame([(0, 5, 800, 1), (1, 300, 900, 2)], "qid long, l long, r long, k long")
    found = engine.find_two_level(q, idx)
    plan = engine.fetched(found, idx)._jdf.queryExecution().toString()
    assert "PartitionFilters" in plan and "igroup" in plan.split("PartitionFilters")[1][:200]
    assert "NestedLoop" not in plan and "Cartesian" not in plan
    read = engine.fetched(found, idx).agg({"interval_id": "count"}).first()[0]
    assert 0 < read <= 2


def test_many_queries_of_one_interval(spark, monkeypatch):
    monkeypatch.setattr(engine, "QUERY_BATCH", 4)
    values = list(range(60))
    idx = index.build(array(spark, values))
    q = spark.range(30).selectExpr("id as qid", "1L as l", "60L as r", "3L as k")
    assert {(r["qid"], r["kth"]) for r in engine.kth_values(q, idx).collect()} == {(i, 57) for i in range(30)}


def test_knapsack_takes_the_best_set():
    items = [(3, 4), (4, 5), (7, 10), (2, 1)]
    for capacity in range(16):
        best = max(sum(v for i, (_, v) in enumerate(items) if m >> i & 1) for m in range(16) if sum(s for i, (s, _) in enumerate(items) if m >> i & 1) <= capacity)
        value, chosen = measures.knapsack(items, capacity)
        assert value == best == sum(items[i][1] for i in chosen) and sum(items[i][0] for i in chosen) <= capacity and len(set(chosen)) == len(chosen)


def test_time_positions(spark):
    rows = spark.createDataFrame([(i + 1, t) for i, t in enumerate([10, 10, 12, 12, 12, 30, 31, 31, 50])], "pos long, t long")
    q = spark.createDataFrame([(i, t) for i, t in enumerate([9, 10, 11, 12, 31, 49, 99])], "qid long, t long")
    assert {r["qid"]: r["pos"] for r in time_positions(q, rows).collect()} == {0: 0, 1: 2, 2: 2, 3: 5, 4: 8, 5: 8, 6: 9}


def test_sessions_go_by_whole_seconds(spark):
    """Events whose whole seconds are twelve hours apart share a session, whatever their fractions."""
    half = 43200
    times = [(1, 10.9), (1, 10.1 + half), (1, 12.0 + 2 * half), (2, 5.2), (2, 5.8 + half), (3, 5.9), (3, 6.0 + half)]
    rows = spark.createDataFrame(times, "user_id long, s double").selectExpr("user_id", "timestamp_micros(cast(round(s * 1000000) as bigint)) as ts")
    got = {tuple(r) for r in replay.sessioned(rows).collect()}
    assert got == {(1, 10, 2), (1, 12 + 2 * half, 1), (2, 5, 2), (3, 5, 1), (3, 6 + half, 1)}
