"""Searches along an order against brute force over all pairs, and that no pairs are made."""

import random

import pytest
from pyspark.sql import functions as F

from graphplace.operators import fit, ordered


def _brute(its, hs, policy):
    key = {"best": lambda d, h, f: (f - d, h), "worst": lambda d, h, f: (d - f, h), "first": lambda d, h, f: h}[policy]
    return {i: min(((key(d, h, f), h) for h, f in hs if f is not None and d is not None and f >= d), default=(None, None))[1] for i, d in its}


def _no_pairs(df):
    plan = df._jdf.queryExecution().executedPlan().toString()
    return not any(("NestedLoopJoin" in line or "CartesianProduct" in line) and "<=" in line for line in plan.splitlines())


@pytest.mark.parametrize("policy", ["best", "worst", "first"])
@pytest.mark.parametrize("width", [5, 1024])
def test_isolated_without_pairs_equals_brute_force(spark, policy, width):
    rng = random.Random(width)
    its = [(i, rng.randrange(0, 90)) for i in range(300)] + [(900, None), (901, 10_000), (902, 0)]
    hs = [(h, rng.randrange(0, 80)) for h in range(60)] + [(77, None), (78, 5), (79, 5)]
    rng.shuffle(hs)
    items, hosts = spark.createDataFrame(its, "item long, demand long").coalesce(2), spark.createDataFrame(hs, "host long, free long").coalesce(2)
    want = _brute(its, hs, policy)
    assert {r["item"]: r["host"] for r in fit.fit_isolated_sorted(items, hosts, policy, width).collect()} == want
    one = fit.fit_isolated(items, hosts, policy)
    assert {r["item"]: r["host"] for r in one.collect()} == want
    assert _no_pairs(one)
    none = fit.fit_isolated(items, hosts.where("host < 0"), policy).collect()
    assert len(none) == len(its) and all(r["host"] is None for r in none)


def test_running_values(spark):
    rows = spark.createDataFrame([(x, x % 7) for x in range(100)], "x long, v long").coalesce(2)
    up = {r["x"]: r["m"] for r in ordered.running(rows, "x", F.col("v"), F.max, "m", before=True, width=9).collect()}
    assert up == {x: max((y % 7 for y in range(x)), default=None) for x in range(100)}
    down = {r["x"]: r["s"] for r in ordered.running(rows, "x", F.col("v"), F.sum, "s", down=True, width=9).collect()}
    assert down == {x: sum(y % 7 for y in range(x, 100)) for x in range(100)}


def test_multi_and_scored_without_pairs_equal_brute_force(spark):
    rng = random.Random(4)
    its = [(i, rng.randrange(1, 12), rng.randrange(1, 40)) for i in range(200)] + [(800, 3, None), (801, 1, 500)]
    hs = [(h, rng.randrange(1, 12), rng.randrange(1, 40)) for h in range(40)] + [(50, None, 9)]
    items, hosts = spark.createDataFrame(its, "item long, cpu long, mem long").coalesce(2), spark.createDataFrame(hs, "host long, cpu_free long, mem_free long").coalesce(2)
    for policy, sign in (("best", 1), ("worst", -1)):
        want = {i: min(((sign * (f - c), sign * (g - m), h) for h, f, g in hs if f is not None and m is not None and f >= c and g >= m), default=(0, 0, None))[2] for i, c, m in its}
        assert {r["item"]: r["host"] for r in fit.fit_multi(items, hosts, policy).collect()} == want
    # many items and hosts that agree in what the score reads: scored once a kind
    asked = spark.range(20_000).select(F.col("id").alias("item"), (F.col("id") % 7).alias("demand"))
    held = spark.range(20_000).select((F.col("id") + 5).alias("host"), (F.col("id") % 5).alias("free"))
    got = fit.fit_scored(asked, held, F.col("free") - F.col("demand"), F.col("demand") <= F.col("free"))
    assert {(r["d"], r["host"]) for r in got.select((F.col("item") % 7).alias("d"), "host").distinct().collect()} == {(d, d + 5 if d < 5 else None) for d in range(7)}


def test_queries_by_order_equal_sql_on_odd_tables(spark, tmp_path):
    """Equal balances, bounds on a balance, orders above all balances, nulls and repeated keys."""
    import duckdb

    from compare import normal
    from graphplace.queries import ORACLE_SQL, QUERIES

    rng = random.Random(7)
    write = lambda name, rows, schema: spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{tmp_path}/{name}.parquet")
    write("supplier", [(k, rng.choice([10.0, 20.0, 20.5, 30.0, -5.0, float(rng.randrange(100))]), rng.randrange(3)) for k in range(40)] + [(90, None, 1)], "s_suppkey long, s_acctbal double, s_nationkey int")
    write("orders", [(k, float(rng.choice([400, 800, 820, 1200, 9_000, -300, rng.randrange(4000)]))) for k in range(120)] + [(500, None)], "o_orderkey long, o_totalprice double")
    write("part", [(k, rng.choice([None, *range(1, 50)])) for k in range(70)], "p_partkey long, p_size int")
    write("lineitem", [(k // 3, k % 2, float(rng.randrange(1, 60))) for k in range(150)] + [(99, 1, 4.5), (99, 2, None)], "l_orderkey long, l_linenumber int, l_quantity double")
    con = duckdb.connect()
    for t in ("supplier", "orders", "part", "lineitem"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{tmp_path}/{t}.parquet/*.parquet'")
    for name in ("join_theta_fit", "join_lateral_topk", "join_range_bucket", "fit_best_isolated", "fit_first_isolated", "fit_worst_isolated"):
        got = QUERIES[name](spark, str(tmp_path))
        assert _no_pairs(got), name
        assert normal(got.toPandas()) == normal(con.sql(ORACLE_SQL[name]).df()), name
