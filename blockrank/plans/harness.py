"""Wall-time measures of the experiments: latency, throughput, speed-up, tails,
build and update times, end-to-end cost, and what a scan reads.

Every measure runs a query into a ``noop`` sink, so all rows are made and none
is kept. Preprocessing is timed by itself, never within a query. Reads are
counted from the executed plan's own scan metrics.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..baselines import select
from ..operators import workload
from ..scratch import settle
from ..sources import arrays
from . import engine, index, updates


def seconds(make) -> float:
    """Time of a query that ``make`` builds, to its last row."""
    began = time.time()
    make().write.format("noop").mode("overwrite").save()
    return time.time() - began


def latency(idx: index.BlockIndex, queries: DataFrame, count: int) -> float:
    """Mean seconds a query of a batch, the query phase alone."""
    return seconds(lambda: engine.kth_values(queries, idx)) / max(count, 1)


def throughput(idx: index.BlockIndex, queries: DataFrame, count: int) -> float:
    """Queries a second of a batch."""
    return 1 / max(latency(idx, queries, count), 1e-9)


def naive(idx: index.BlockIndex, queries: DataFrame) -> DataFrame:
    """The same answers by ranking every row of every range."""
    from pyspark.sql import Window

    rows = engine.binned(workload.normalise(queries, idx.n), idx).join(idx.elements, "block_id").where("pos between l and r")
    rnk = F.row_number().over(Window.partitionBy("qid").orderBy(F.col("code").desc(), "pos"))
    return rows.withColumn("rnk", rnk).where("rnk <= k").groupBy("qid").agg(F.min("code").alias("kth"))


def verify(answers: DataFrame, truth: DataFrame) -> int:
    """Rows by which two answers differ, either way; 0 says they are equal."""
    return answers.exceptAll(truth).count() + truth.exceptAll(answers).count()


def scanned(df: DataFrame) -> dict[str, int]:
    """Files, bytes and rows that a query's scans read, from the executed plan's metrics; the query is run for that."""
    run, out = df._jdf.queryExecution(), {"files": 0, "bytes": 0, "rows": 0}
    run.toRdd().count()
    plan = run.executedPlan()
    names = {"numFiles": "files", "filesSize": "bytes", "numOutputRows": "rows"}
    todo = [plan]
    while todo:
        node = todo.pop()
        if node.nodeName().startswith("AdaptiveSparkPlan"):
            todo.append(node.executedPlan())
            continue
        if node.nodeName().startswith("Scan"):
            for key, name in names.items():
                found = node.metrics().get(key)
                if found.isDefined():
                    out[name] += found.get().value()
        if "QueryStage" in node.getClass().getSimpleName():
            todo.append(node.plan())
        children = node.children()
        todo += [children.apply(i) for i in range(children.size())]
    return out


def tail(spark, times: list[float]) -> dict[str, float]:
    """Median, 95th and 99th percentile of single-query times."""
    got = spark.createDataFrame([(float(t),) for t in times], "t double").agg(F.percentile("t", F.array(F.lit(0.5), F.lit(0.95), F.lit(0.99))).alias("p")).first()["p"]
    return dict(zip(("p50", "p95", "p99"), got, strict=True))


def preprocessing(spark, sf_dir: str, name: str = "events", parts=(4, 2, 1)) -> DataFrame:
    """(n, blocks, intervals, index): seconds of the three build stages at growing lengths."""
    rows = settle(arrays.load(spark, sf_dir, name), "rows")
    n, out = rows.agg(F.max("pos")).first()[0], []
    for d in parts:
        got = index.build(rows.where(f"pos <= {n // d}"))
        out.append((got.n, *(float(got.stages[k]) for k in ("blocks", "intervals", "index"))))
    return spark.createDataFrame(out, "n long, blocks double, intervals double, index double")


def end_to_end(spark, sf_dir: str, name: str = "events", counts=(10, 100, 1000)) -> DataFrame:
    """(queries, build, query, naive, share): seconds in all, with preprocessing, against no index; its share in thousandths."""
    began = time.time()
    idx = index.build(arrays.load(spark, sf_dir, name))
    build, out = time.time() - began, []
    for c in counts:
        q = workload.queries(spark, idx.n, c)
        t = seconds(lambda q=q: engine.kth_values(q, idx))
        out.append((c, build, t, seconds(lambda q=q: naive(idx, q)), int(1000 * build / (build + t))))
    return spark.createDataFrame(out, "queries long, build double, query double, naive double, share long")


def update_times(spark, sf_dir: str, percents=(1, 10, 20)) -> DataFrame:
    """(percent, append, trim): seconds to take in, and to let go, so many percent of the array."""
    rows = settle(arrays.load(spark, sf_dir, "events"), "rows")
    n, out = rows.agg(F.max("pos")).first()[0], []
    win = updates.open_window(index.build(rows.where(f"pos <= {n * 8 // 10}")))
    for p in percents:
        began = time.time()
        more = updates.append(win, rows.where(f"pos > {win.hi} and pos <= {n * 8 // 10 + n * p // 100}"))
        middle = time.time()
        updates.trim(more, n * p // 100 + 1)
        out.append((p, middle - began, time.time() - middle))
    return spark.createDataFrame(out, "percent long, append double, trim double")


def speedups(spark, sf_dir: str, name: str = "events", k: int = 64) -> DataFrame:
    """(method, seconds, permille): each baseline's time for one query against the engine's mean in a batch of 100."""
    idx = index.build(arrays.load(spark, sf_dir, name))
    own = latency(idx, workload.queries(spark, idx.n, 100, k=k), 100)
    a, out = idx.elements.select("pos", "code"), [("engine", own, 1000)]
    for method, run in select.METHODS.items():
        t = seconds(lambda run=run: run(a, idx.n // 10 + 1, idx.n * 9 // 10, k))
        out.append((method, t, int(1000 * t / own)))
    return spark.createDataFrame(out, "method string, seconds double, permille long")


def workers(spark, sf_dir: str, counts=(1, 2, 4, 8)) -> DataFrame:
    """(workers, seconds): one batch's search dealt to so many partitions."""
    idx = index.build(arrays.load(spark, sf_dir, "events"))
    found, out = settle(engine.find_two_level(workload.queries(spark, idx.n, 200), idx), "found"), []
    old = spark.conf.get("spark.sql.shuffle.partitions")
    try:
        for w in counts:
            spark.conf.set("spark.sql.shuffle.partitions", str(w))
            out.append((w, seconds(lambda: engine.kth_values(None, idx, found))))
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", old)
    return spark.createDataFrame(out, "workers long, seconds double")


def storage(spark, sf_dir: str) -> DataFrame:
    """(mode, files, bytes, rows): what the scans of one short batch read, out of core and in the unindexed plan."""
    idx = index.build(arrays.load(spark, sf_dir, "lineprice"))
    q = workload.queries(spark, idx.n, 2, "burst", k=8)
    found = settle(engine.find_two_level(workload.normalise(q, idx.n), idx), "found")
    out = [(mode, *(int(got[x]) for x in ("files", "bytes", "rows"))) for mode, got in (("slices", scanned(engine.fetched(found, idx).select("pos"))), ("ranges", scanned(idx.elements.select("pos", "code"))))]
    return spark.createDataFrame(out, "mode string, files long, bytes long, rows long")


def tails(spark, sf_dir: str) -> DataFrame:
    """(p50, p95, p99): seconds of batches of ten queries, one after the other."""
    idx = index.build(arrays.load(spark, sf_dir, "events"))
    times = [seconds(lambda s=s: engine.kth_values(workload.queries(spark, idx.n, 10, seed=s), idx)) for s in range(1, 6)]
    got = tail(spark, times)
    return spark.createDataFrame([tuple(got[x] for x in ("p50", "p95", "p99"))], "p50 double, p95 double, p99 double")


def risk_tree(spark, sf_dir: str) -> DataFrame:
    """(depth, rows, right): a small decision tree over the users' features of the risk workload, on the rows it learned from."""
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.feature import VectorAssembler

    from .workloads import QUERIES as workloads

    rows = workloads["w15_features"](spark, sf_dir).withColumn("label", F.col("flag").cast("double"))
    rows = VectorAssembler(inputCols=["n", "total", "high", "low", "mean"], outputCol="features").transform(rows)
    model = DecisionTreeClassifier(maxDepth=3, seed=1).fit(rows)
    return model.transform(rows).agg(F.lit(model.depth).alias("depth"), F.count("*").alias("rows"), F.count_if(F.col("prediction") == F.col("label")).alias("right"))


#: Wall times differ from run to run, so these have no checking SQL.
QUERIES = {
    "w09_preprocess": preprocessing, "w10_end_to_end": end_to_end, "update_times": update_times, "speedup_table": speedups, "w14_scaleup": workers, "io_volume": storage, "tail_latency": tails, "ml_risk_tree": risk_tree,
}
ORACLES: dict[str, str] = {}
