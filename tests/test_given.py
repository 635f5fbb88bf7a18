"""Queries that made their data up read a given table, whole."""


def test_rows_follow_the_tables(spark, sf):
    from graphplace.queries import QUERIES
    from graphplace.sources.tables import table

    for name, of in (("fn_digits", "orders"), ("req_tree_sizes", "customer")):
        assert QUERIES[name](spark, sf).count() == table(spark, sf, of).count(), name
    assert {r["links"] for r in QUERIES["a12_largest"](spark, sf).collect()} == {table(spark, sf, "lineitem").select("l_suppkey", "l_partkey").distinct().count()}
