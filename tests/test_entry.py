import __spark_entry__ as entry


def test_names():
    queries, checks = entry.queries(), entry.oracle_sql()
    assert "engine_topk_rows" in queries
    assert set(checks) <= set(queries)
