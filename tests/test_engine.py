"""The engine on the worked 16-element array and on random arrays with heavy ties."""

import random

import pytest

from blockrank.baselines import select
from blockrank.plans import engine, index

TOY = [9, 31, 35, 45, 50, 12, 33, 4, 41, 29, 17, 8, 22, 24, 38, 47]


def array(spark, values):
    return spark.createDataFrame([(i + 1, v) for i, v in enumerate(values)], "pos long, code long")


def best(values, l, r, k):
    return sorted(((v, i + 1) for i, v in enumerate(values) if l <= i + 1 <= r), key=lambda x: (-x[0], x[1]))[:k]


def test_worked_example(spark):
    idx = index.build(array(spark, TOY))
    assert (idx.m, idx.intervals, idx.blocks) == (4, 4, 4)
    q = spark.createDataFrame([(0, 2, 13, 5)], "qid long, l long, r long, k long")
    assert engine.kth_values(q, idx).first()["kth"] == 33
    rows = engine.topk_rows(q, idx).orderBy("rnk").collect()
    assert [(r["code"], r["pos"]) for r in rows] == [(50, 5), (45, 4), (41, 9), (35, 3), (33, 7)]
    last = idx.running.where("block_id = 3").first()["run"]
    assert list(last) == [4, 8, 12, 16]
    first = {r["interval_id"]: r["len"] for r in idx.cells.where("block_id = 0").collect()}
    assert first == {0: 1, 2: 2, 3: 1}


@pytest.mark.parametrize("seed", [1, 2])
def test_random_ties(spark, seed):
    rng = random.Random(seed)
    values = [rng.randint(-5, 5) for _ in range(130)]
    idx = index.build(array(spark, values))
    asked = [(i, *sorted((rng.randint(1, 130), rng.randint(1, 130))), rng.choice([1, 3, 10, 200])) for i in range(30)]
    asked += [(100, 7, 7, 1), (101, 1, 130, 130), (102, 12, 22, 4), (103, 120, 130, 2)]
    q = spark.createDataFrame(asked, "qid long, l long, r long, k long")
    kth = {r["qid"]: r["kth"] for r in engine.kth_values(q, idx).collect()}
    for i, l, r, k in asked:
        assert kth[i] == best(values, l, r, k)[-1][0]
    rows: dict = {}
    for r in engine.topk_rows(q, idx).collect():
        rows.setdefault(r["qid"], []).append((r["rnk"], r["code"], r["pos"]))
    for i, l, r, k in asked:
        assert [x[1:] for x in sorted(rows[i])] == best(values, l, r, k)


def test_empty_and_outside(spark):
    idx = index.build(array(spark, TOY))
    q = spark.createDataFrame([(0, 5, 4, 1), (1, 1, 16, 0), (2, 17, 20, 1), (3, 10, 99, 1)], "qid long, l long, r long, k long")
    assert {r["qid"]: r["kth"] for r in engine.kth_values(q, idx).collect()} == {3: 47}


@pytest.mark.parametrize("name", ["bl_private_queue", "bl_shared_queue", "bl_bitonic", "bl_radix_select", "bl_wavelet", "bl_local_merge"])
def test_baselines(spark, name):
    got = select.METHODS[name](array(spark, TOY), 2, 13, 5).orderBy("rnk").collect()
    assert [(r["code"], r["pos"]) for r in got] == best(TOY, 2, 13, 5)


def test_bisection_ends():
    import numpy as np

    assert engine.bisect_runs([np.array([35, 36])], 1, 35, 36)[0] == 36
    assert engine.bisect_runs([np.array([-7, -7]), np.array([-9])], 3, -9, -7)[0] == -9
