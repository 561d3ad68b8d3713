"""Queries about lengths and layouts go by the table as it lies there, at every call."""

import duckdb
import pytest

from blockrank import registry
from blockrank.plans import index

FOLLOWING = [
    "block_size_sweep",
    "shape_choice",
    "complexity_table",
    "cte_recursive",
    "preprocess_share",
    "query_cover",
    "query_workload",
    "synthetic_uniform",
]
TABLES = {
    "events": "id as event_id, cast(id % 7 as double) as value",
    "orders": "id as o_orderkey, cast(id as double) as o_totalprice",
    "documents": "id as doc_id, id as n_chars",
    "customer": "id as c_custkey, cast(id % 11 as double) / 4 as c_acctbal",
    "part": "id as p_partkey, cast(id as double) as p_retailprice",
}


@pytest.mark.parametrize("name", FOLLOWING)
def test_follows_its_table(spark, tmp_path, name):
    found = []
    for n in (60, 190):
        for table, columns in TABLES.items():
            spark.range(n).selectExpr(columns.split(", ")[0], ", ".join(columns.split(", ")[1:])).coalesce(1).write.mode("overwrite").parquet(f"{tmp_path}/{table}.parquet")
        with duckdb.connect() as db:
            for table in TABLES:
                db.sql(f"create view {table} as select * from '{tmp_path}/{table}.parquet/*.parquet'")
            want = sorted(db.sql(registry.oracle_sql()[name]).fetchall())
        found.append(sorted(tuple(r) for r in registry.queries()[name](spark, str(tmp_path)).collect()))
        assert found[-1] == want
    assert found[0] != found[1]


def test_shapes_of_short_and_long_arrays():
    assert [index.choose_shape(n) for n in (0, 1, 2, 16, 1000)] == [(1, 1), (1, 1), (1, 1), (4, 4), (31, 31)]
    assert index.choose_shape(16, "budget") == (4, 64) and index.choose_shape(1 << 20, "budget") == (1024, 64)
