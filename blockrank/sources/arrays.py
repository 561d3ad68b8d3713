"""Ordered numeric arrays over the given tables, and synthetic ones.

An array is a table (pos BIGINT, code BIGINT): position is data, never row
order, and ``code`` is an order-preserving whole number (money in cents).
Each spec has the same SELECT for Spark and for the checking SQL.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: name -> (table, SELECT list). Money columns are exact to two decimals.
DENSE = {
    "events": ("events", "event_id + 1 as pos, cast(round(value * 100) as bigint) as code"),
    "orders": ("orders", "o_orderkey + 1 as pos, cast(round(o_totalprice * 100) as bigint) as code"),
    "docs": ("documents", "doc_id + 1 as pos, n_chars as code"),
    "acctbal": ("customer", "c_custkey + 1 as pos, cast(round(c_acctbal * 100) as bigint) as code"),
    "retail": ("part", "p_partkey + 1 as pos, cast(round(p_retailprice * 100) as bigint) as code"),
}
_LINES = "row_number() over (order by l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice) as pos"
#: Arrays without a dense key: positions come of an order.
ORDERED = {
    "lineprice": ("lineitem", ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"], "cast(round(l_extendedprice * 100) as bigint)"),
    "quantity": ("lineitem", ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"], "cast(l_quantity as bigint)"),
    "discount": ("lineitem", ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"], "cast(round(l_discount * 100) as bigint)"),
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    from ..operators.rank import positions

    if name in DENSE:
        of, select = DENSE[name]
        return table(spark, sf_dir, of).selectExpr(*_split(select))
    of, order, code = ORDERED[name]
    rows = table(spark, sf_dir, of).selectExpr(*order, f"{code} as code")
    return positions(rows, [F.col(c) for c in order]).select("pos", "code")


def length(spark: SparkSession, sf_dir: str, name: str) -> int:
    """Elements of an array with a dense key, counted from its key column."""
    of, select = DENSE[name]
    return table(spark, sf_dir, of).selectExpr(_split(select)[0]).agg(F.count("pos")).first()[0]


def _split(select: str) -> list[str]:
    parts, depth, at = [], 0, 0
    for i, c in enumerate(select):
        depth += (c == "(") - (c == ")")
        if c == "," and not depth:
            parts.append(select[at:i])
            at = i + 1
    return [p.strip() for p in [*parts, select[at:]]]


def sql(name: str) -> str:
    """The array as a SELECT for the checking SQL."""
    if name in DENSE:
        of, select = DENSE[name]
        return f"select {select} from {of}"
    of, order, code = ORDERED[name]
    return f"select row_number() over (order by {', '.join(order)}) as pos, {code} as code from {of}"


# Fixed values of the integer mixer: modulus and multipliers.
P = 2147483647


def mixed(x: str) -> str:
    """SQL: a whole number below P, well spread over consecutive ``x``; products stay below 2^63."""
    a = f"((48271 * ({x}) + 11) % {P})"
    return f"((16807 * (({a} * ({a} % 65521 + 1)) % {P}) + 7) % {P})"


def synthetic_sql(n: int, kind: str, source: str) -> str:
    """``uniform`` on 32 bits or ``normal`` with mean and deviation 2^16, cut at 0."""
    if kind == "uniform":
        return f"select i + 1 as pos, ({mixed('2 * i')} * 65536 + {mixed('2 * i + 1')} % 65536) % 4294967296 as code from {source}"
    total = " + ".join(mixed(f"12 * i + {t}") for t in range(12))
    return f"select i + 1 as pos, case when s <= 5 * {P} then 0 else {{div}} end as code from (select i, {total} as s from {source}) x".replace(
        "{div}", f"(131072 * (s - 5 * cast({P} as bigint)) + {P}) {{op}} (2 * cast({P} as bigint))")


def synthetic(spark: SparkSession, sf_dir: str, name: str, kind: str = "uniform") -> DataFrame:
    """A synthetic number at every position of a given array."""
    places = load(spark, sf_dir, name).select((F.col("pos") - 1).alias("i"))
    return spark.sql(synthetic_sql(0, kind, "{places}").replace("{op}", "div").replace(f"5 * {P}", f"5 * cast({P} as bigint)"), places=places)


def synthetic_check(n: int, kind: str) -> str:
    return synthetic_sql(n, kind, f"(select range as i from range({n})) r").replace("{op}", "//").replace(f"5 * {P}", f"5 * cast({P} as bigint)")
