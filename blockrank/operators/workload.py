"""Query batches (qid, l, r, k) by modular arithmetic, the same in any SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

K_GRID = (1, 8, 64, 512)


def sql(n: str, count: int, shape: str = "random", seed: int = 1, source: str = "range", k: int | None = None) -> str:
    """``n``: SQL of the array length. ``source``: ``range`` gives range(count) in the checking SQL."""
    base = f"(select {{id}} as qid from range({count})) g, (select {n} as n) s"
    a, b = f"((qid * 7919 + {seed} * 104729) % n)", "((qid * 15485863 + 12345) % n)"
    if shape == "random":
        l, r = f"least({a}, {b}) + 1", f"greatest({a}, {b}) + 1"
    elif shape.startswith("fixed"):
        length = f"greatest(n {{div}} {int(shape[5:])}, 1)"
        l = f"1 + (qid * 7919 + {seed}) % (n - {length} + 1)"
        r = f"({l}) + {length} - 1"
    elif shape == "sliding":
        l = "1 + (qid * greatest(n {div} 200, 1)) % (n - greatest(n {div} 10, 1) + 1)"
        r = f"({l}) + greatest(n {{div}} 10, 1) - 1"
    else:  # burst
        l, r = "greatest(n {div} 2 - (qid * 31) % greatest(n {div} 8, 1), 1)", "least(n {div} 2 + (qid * 17) % greatest(n {div} 8, 1) + 1, n)"
    ks = f"{k}" if k else f"case qid % 5 when 0 then {K_GRID[0]} when 1 then {K_GRID[1]} when 2 then {K_GRID[2]} when 3 then {K_GRID[3]} else greatest((r - l + 1) {{div}} 4, 1) end"
    return f"select qid, l, r, cast({ks} as bigint) as k from (select qid, cast({l} as bigint) as l, cast({r} as bigint) as r from {base}) q"


def spark_sql(*args, **kwargs) -> str:
    return sql(*args, **kwargs).replace("{id}", "id").replace("{div}", "div")


def check_sql(*args, **kwargs) -> str:
    return sql(*args, **kwargs).replace("{id}", "range").replace("{div}", "//")


def queries(spark: SparkSession, n: int, count: int = 100, shape: str = "random", seed: int = 1, k: int | None = None) -> DataFrame:
    return spark.sql(spark_sql(f"cast({n} as bigint)", count, shape, seed, k=k))


def normalise(queries: DataFrame, n: int, first: int = 1) -> DataFrame:
    """Ranges cut to the live window, k to the range; empty queries go."""
    out = queries.selectExpr("qid", f"greatest(l, {first}) as l", f"least(r, {first + n - 1}) as r", "k").where("l <= r and k > 0")
    return out.selectExpr("qid", "l", "r", "least(k, r - l + 1) as k")
