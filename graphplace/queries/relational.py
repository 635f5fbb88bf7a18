"""The relational operators around the kernels. Where Spark and DuckDB read the same SQL, one text serves both."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphplace.functions import digit, portable_hash
from graphplace.operators.csr import prefix_sum
from graphplace.operators.ordered import next_above, running
from graphplace.plans.iterate import cut, shared_folder
from graphplace.sources import tables
from graphplace.sources.tables import TABLES, table

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLE_SQL[f.__name__] = sql
        return f

    return add


def run_sql(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    """Run SQL with the tables of a folder as named views."""
    for t in TABLES:
        if f" {t}" in sql:
            table(spark, sf_dir, t).createOrReplaceTempView(t)
    return spark.sql(sql)


def both(name: str, sql: str, duck: str | None = None) -> None:
    def f(spark, d):
        return run_sql(spark, d, sql)

    f.__name__ = name
    query(duck or sql)(f)


# ---- scans, sources, sinks ----


@query("SELECT l_orderkey, l_suppkey, CAST(l_quantity AS BIGINT) AS qty FROM lineitem WHERE l_orderkey < 5000 AND l_linestatus = 'O'")
def scan_parquet_pruned(spark, d):
    return table(spark, d, "lineitem").where("l_orderkey < 5000 AND l_linestatus = 'O'").select("l_orderkey", "l_suppkey", F.col("l_quantity").cast("long").alias("qty"))


@query("SELECT CAST(o_orderkey % 10 AS INT) AS \"interval\", count(*) AS n FROM orders WHERE o_orderkey % 10 IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 1) GROUP BY 1")
def scan_partition_pruned(spark, d):
    """A ledger partitioned by interval; the join's filter prunes its folders at run time."""
    path = f"{shared_folder(spark)}/ledger-{uuid.uuid4().hex}"
    table(spark, d, "orders").select("o_orderkey", (F.col("o_orderkey") % 10).cast("int").alias("interval")).repartition("interval").write.partitionBy("interval").parquet(path)
    dim = table(spark, d, "nation").where("n_regionkey = 1").select(F.col("n_nationkey").alias("interval"))
    return spark.read.parquet(path).join(dim, "interval").groupBy("interval").agg(F.count("*").alias("n"))


def _round_trip(fmt: str, **options):
    def f(spark, d):
        path = f"{shared_folder(spark)}/{fmt}-{uuid.uuid4().hex}"
        edges = tables.geo_tree(spark, d).edges
        edges.write.options(**options).format(fmt).save(path)
        return spark.read.schema(edges.schema).options(**options).format(fmt).load(path)

    return f


_EDGES = "SELECT edge_id, u, v, bw_cap FROM edges"


def _register_sources() -> None:
    from graphplace.queries.graph import GEO

    for name, fmt, options in (("src_edge_list_csv", "csv", {"header": "true", "mode": "FAILFAST"}), ("src_edge_list_json", "json", {"mode": "PERMISSIVE"}), ("src_orc_roundtrip", "orc", {})):
        f = _round_trip(fmt, **options)
        f.__name__ = name
        query(f"WITH {GEO} {_EDGES}")(f)


_register_sources()


@query("SELECT count(*) AS n, CAST(sum(i) AS BIGINT) AS s FROM range(16) t(i)")
def src_topology(spark, d):
    """A generated topology through the Python data source: its servers."""
    from graphplace.sources.datasource import TopologySource

    spark.dataSource.register(TopologySource)
    return spark.read.format("graphplace_topology").option("k", "4").load().agg(F.count("*").alias("n"), F.sum("node_id").alias("s"))


@query("SELECT CAST(l_suppkey AS BIGINT) AS src, count(*) AS n FROM lineitem GROUP BY 1")
def sink_bucketed_arcs(spark, d):
    """Arcs bucketed and sorted by source: the grouping needs no further shuffle."""
    name = f"arcs_{uuid.uuid4().hex[:8]}"
    table(spark, d, "lineitem").select(F.col("l_suppkey").cast("long").alias("src"), F.col("l_partkey").alias("dst")).write.bucketBy(8, "src").sortBy("src").saveAsTable(name)
    return spark.table(name).groupBy("src").agg(F.count("*").alias("n"))


# ---- projections and filters ----

both("proj_vm_demand", "SELECT l_orderkey AS vi_id, l_linenumber AS vnode, CASE WHEN l_orderkey % 2 = 0 THEN 2 ELSE 4 END AS cpu, CASE WHEN l_orderkey % 2 = 0 THEN 4 ELSE 16 END AS mem, CASE WHEN l_linestatus = 'O' THEN 30 ELSE 3 END AS bw FROM lineitem")
both("proj_residual", "SELECT s_suppkey, greatest(0, cap - coalesce(used, 0)) AS free FROM supplier CROSS JOIN (SELECT CAST(floor(sum(CAST(l_quantity AS BIGINT)) / count(DISTINCT l_suppkey)) AS BIGINT) AS cap FROM lineitem) m LEFT JOIN (SELECT l_suppkey, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS used FROM lineitem GROUP BY l_suppkey) u ON l_suppkey = s_suppkey")
both("filter_feasible_hosts", "SELECT s_suppkey FROM supplier CROSS JOIN (SELECT sum(CAST(l_quantity AS BIGINT)) / count(DISTINCT l_suppkey) AS cap, count(*) / count(DISTINCT l_suppkey) AS slots FROM lineitem) m LEFT JOIN (SELECT l_suppkey, sum(CAST(l_quantity AS BIGINT)) AS used, count(*) AS n FROM lineitem GROUP BY l_suppkey) u ON l_suppkey = s_suppkey WHERE cap - coalesce(used, 0) >= 30 AND slots - coalesce(n, 0) >= 2")
both("filter_in_like_between", "SELECT p_partkey FROM part WHERE p_size IN (1, 5, 9) AND p_brand LIKE 'Brand%' AND p_retailprice BETWEEN 900 AND 1500")
both("filter_null_safe", "SELECT c_custkey, nullif(c_nationkey, 3) AS n FROM customer WHERE nullif(c_nationkey, 3) <=> nullif(3, 3)", "SELECT c_custkey, nullif(c_nationkey, 3) AS n FROM customer WHERE nullif(c_nationkey, 3) IS NOT DISTINCT FROM nullif(3, 3)")
both("filter_dynamic_subquery", "SELECT s_suppkey FROM supplier WHERE s_acctbal > (SELECT avg(s_acctbal) FROM supplier)")


@query("SELECT CAST(s_suppkey + 100000 AS BIGINT) AS edge_id FROM supplier WHERE 100000 // (SELECT count(*) FROM supplier) >= 30 UNION ALL SELECT n_nationkey + 10000 FROM nation UNION ALL SELECT a.r_regionkey * 1000 + b.r_regionkey FROM region a JOIN region b ON a.r_regionkey < b.r_regionkey")
def filter_admissible_links(spark, d):
    return tables.geo_tree(spark, d).edges.where("bw_cap >= 30").select("edge_id")


# ---- joins ----

_PUSH = "SELECT CAST(l_partkey AS BIGINT) AS dst, count(*) AS n FROM lineitem JOIN supplier ON s_suppkey = l_suppkey GROUP BY 1"


def _push(hint: str):
    def f(spark, d):
        s = table(spark, d, "supplier").select("s_suppkey")
        return table(spark, d, "lineitem").select("l_suppkey", "l_partkey").join(s.hint(hint), F.col("l_suppkey") == F.col("s_suppkey")).groupBy(F.col("l_partkey").alias("dst")).agg(F.count("*").alias("n"))

    return f


for _name, _hint in (("join_hash_arc_state", "shuffle_hash"), ("join_sortmerge_arcs", "merge")):
    _f = _push(_hint)
    _f.__name__ = _name
    query(_PUSH)(_f)


@query("SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY 1")
def join_broadcast_super(spark, d):
    """Coarse hosts are few by construction (one a cluster); nations number 25."""
    return table(spark, d, "supplier").join(F.broadcast(table(spark, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))



@query("SELECT o_orderkey, count(s_suppkey) AS n FROM orders LEFT JOIN supplier ON o_totalprice / 40 <= s_acctbal GROUP BY o_orderkey")
def join_theta_fit(spark, d):
    """Counts by order: how many suppliers have a balance or more, for each balance; an order's bound takes the next one. No pairs are made."""
    has = table(spark, d, "supplier").where("s_suppkey IS NOT NULL AND s_acctbal IS NOT NULL").groupBy(F.col("s_acctbal").alias("x")).agg(F.count("*").alias("k"))
    keys = running(has, "x", F.col("k"), F.sum, "payload", down=True).select("x", "payload")
    orders = table(spark, d, "orders").select("o_orderkey", (F.col("o_totalprice") / 40).alias("bound"))
    near = next_above(orders.select(F.col("bound").alias("x")), keys)
    return orders.join(near, F.col("bound") == F.col("x"), "left").groupBy("o_orderkey").agg(F.sum(F.coalesce("payload", F.lit(0))).cast("long").alias("n"))



@query("SELECT l_orderkey, l_linenumber, count(*) AS n FROM lineitem JOIN part ON l_quantity <= p_size AND p_size < l_quantity + 5 GROUP BY ALL")
def join_range_bucket(spark, d):
    """A range condition as an equi-join on buckets of the range's width: a quantity meets its own bucket and the next. Sizes are counted and quantities made distinct first, so lines and parts make no pairs."""
    w = 5
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_quantity")
    asked = lines.select("l_quantity").distinct().select("l_quantity", F.explode(F.array(F.floor(F.col("l_quantity") / w), F.floor(F.col("l_quantity") / w) + 1)).alias("b"))
    parts = table(spark, d, "part").groupBy("p_size").agg(F.count("*").alias("k")).select("p_size", "k", F.floor(F.col("p_size") / w).alias("b"))
    found = asked.join(parts, "b").where("l_quantity <= p_size AND p_size < l_quantity + 5").groupBy("l_quantity").agg(F.sum("k").alias("k"))
    return lines.join(found, "l_quantity").groupBy("l_orderkey", "l_linenumber").agg(F.sum("k").alias("n"))


@query("SELECT e.event_id, v.event_id AS version FROM (SELECT * FROM events WHERE event_type <> 'signup') e ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'signup') v ON e.user_id = v.user_id AND e.event_id >= v.event_id")
def join_asof_version(spark, d):
    """As-of join by a union and a running last value, per key; no pairs are made."""
    e = table(spark, d, "events").select("event_id", "user_id", "event_type")
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    return e.withColumn("version", F.last(F.when(F.col("event_type") == "signup", F.col("event_id")), True).over(w)).where("event_type <> 'signup'").select("event_id", "version")


both("join_semi_used", "SELECT s_suppkey FROM supplier WHERE s_suppkey IN (SELECT l_suppkey FROM lineitem WHERE l_orderkey < 60)")
both("join_anti_idle", "SELECT s_suppkey FROM supplier WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_suppkey = s_suppkey AND l_orderkey < 60)")
both("join_left_unreached", "SELECT n_nationkey, r_name FROM nation LEFT JOIN (SELECT * FROM region WHERE r_regionkey < 2) r ON r_regionkey = n_regionkey")
both("join_full_delta", "SELECT coalesce(a.n_nationkey, b.n_nationkey) AS n, CAST(coalesce(a.n_regionkey, 0) - coalesce(b.n_regionkey, 0) AS INT) AS delta FROM (SELECT * FROM nation WHERE n_nationkey < 15) a FULL JOIN (SELECT * FROM nation WHERE n_nationkey > 5) b ON a.n_nationkey = b.n_nationkey")
both("join_cross_grid", "SELECT r_name, n_name FROM region CROSS JOIN nation")
both("join_matrix_product", "SELECT a.n_regionkey AS i, b.n_nationkey AS j, CAST(sum(a.n_nationkey * b.n_regionkey) AS BIGINT) AS v FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey GROUP BY a.n_regionkey, b.n_nationkey")


@query("SELECT o_orderkey, s_suppkey FROM orders o, LATERAL (SELECT s_suppkey FROM supplier WHERE s_acctbal * 40 >= o.o_totalprice ORDER BY s_acctbal, s_suppkey LIMIT 3) h")
def join_lateral_topk(spark, d):
    """Each supplier knows the three that follow in order of balance and key, itself included; an order takes those of the first supplier that it fits."""
    has = table(spark, d, "supplier").where("s_acctbal IS NOT NULL").groupBy((F.col("s_acctbal") * 40).alias("x")).agg(F.slice(F.array_sort(F.collect_list(F.struct("s_acctbal", "s_suppkey"))), 1, 3).alias("own"))
    # of a balance at most three are asked for, and of the balances after it at most two
    keys = cut(has.select("x", F.col("own.s_suppkey").alias("own"), F.col("own.s_suppkey").alias("all")))
    for _ in range(2):
        after = running(keys, "x", F.struct("x", "all"), F.min, "m", down=True, before=True)
        keys = cut(after.select("x", "own", F.slice(F.concat("own", F.coalesce("m.all", F.array().cast("array<bigint>"))), 1, 3).alias("all")))
    orders = table(spark, d, "orders").select("o_orderkey", "o_totalprice")
    near = next_above(orders.select(F.col("o_totalprice").alias("x")), keys.select("x", F.col("all").alias("payload")))
    return orders.join(near, F.col("o_totalprice") == F.col("x")).select("o_orderkey", F.explode("payload").alias("s_suppkey"))



@query("""WITH e AS (SELECT DISTINCT l_orderkey, l_suppkey AS s FROM lineitem), w AS (SELECT a.s, b.s AS t, count(*) AS w FROM e a JOIN e b ON a.l_orderkey = b.l_orderkey AND a.s <> b.s GROUP BY 1, 2), k AS (SELECT *, row_number() OVER (PARTITION BY s ORDER BY w DESC, t) AS k FROM w)
SELECT DISTINCT least(s, t) AS s, greatest(s, t) AS t, w FROM k WHERE k <= 5""")
def join_self_cosupply(spark, d):
    return tables.cosupply(spark, d)


# ---- aggregations ----

both("agg_degree_capacity", "SELECT l_suppkey, count(DISTINCT l_partkey) AS degree, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS bw FROM lineitem GROUP BY l_suppkey")


@query("SELECT s_nationkey, arg_min(s_suppkey, s_acctbal) AS host FROM supplier GROUP BY 1")
def agg_min_by_host(spark, d):
    return table(spark, d, "supplier").groupBy("s_nationkey").agg(F.min_by("s_suppkey", F.struct("s_acctbal", "s_suppkey")).alias("host"))


@query("SELECT s_nationkey, arg_max(s_suppkey, s_acctbal) AS host FROM supplier GROUP BY 1")
def agg_max_by_host(spark, d):
    return table(spark, d, "supplier").groupBy("s_nationkey").agg(F.max_by("s_suppkey", F.struct("s_acctbal", -F.col("s_suppkey"))).alias("host"))


@query("SELECT l_suppkey, string_agg(CAST(l_partkey AS VARCHAR), ',' ORDER BY l_partkey) AS di FROM (SELECT DISTINCT l_suppkey, l_partkey FROM lineitem) GROUP BY 1")
def agg_collect_adj(spark, d):
    return table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.array_join(F.array_sort(F.collect_set("l_partkey")), ",").alias("di"))


both("agg_distinct_hosts", "SELECT l_returnflag, count(DISTINCT l_suppkey) AS used FROM lineitem GROUP BY l_returnflag")


@query()
def agg_approx_distinct(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"))


both("agg_rollup_geo", "SELECT r_name, n_name, count(*) AS n, CAST(sum(CAST(s_acctbal AS DECIMAL(18,2))) AS DOUBLE) AS bal FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
both("agg_cube_class", "SELECT o_orderkey % 2 AS class, o_orderpriority, o_orderstatus, count(*) AS n FROM orders GROUP BY CUBE (o_orderkey % 2, o_orderpriority, o_orderstatus)", "SELECT class, o_orderpriority, o_orderstatus, count(*) AS n FROM (SELECT o_orderkey % 2 AS class, o_orderpriority, o_orderstatus FROM orders) GROUP BY CUBE (class, o_orderpriority, o_orderstatus)")
both("agg_grouping_sets", "SELECT o_orderstatus, l_returnflag, count(*) AS n FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY GROUPING SETS ((o_orderstatus), (l_returnflag), ())")


@query("SELECT l_suppkey, count(*) FILTER (load <= 10) AS low, count(*) FILTER (load > 10 AND load <= 30) AS mid, count(*) FILTER (load > 30) AS high FROM (SELECT l_suppkey, l_quantity AS load FROM lineitem) GROUP BY 1")
def agg_pivot_bands(spark, d):
    b = F.when(F.col("l_quantity") <= 10, "low").when(F.col("l_quantity") <= 30, "mid").otherwise("high")
    return table(spark, d, "lineitem").select("l_suppkey", b.alias("band")).groupBy("l_suppkey").pivot("band", ["low", "mid", "high"]).count().na.fill(0)


@query("SELECT l_returnflag, round(quantile_cont(l_quantity, 0.5), 6) AS p50, round(quantile_cont(l_quantity, 0.95), 6) AS p95 FROM lineitem GROUP BY 1")
def agg_percentiles(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.percentile("l_quantity", 0.5), 6).alias("p50"), F.round(F.percentile("l_quantity", 0.95), 6).alias("p95"))


both("agg_filtered_counts", "SELECT o_orderstatus, count(*) FILTER (WHERE o_orderkey % 2 = 0) AS medium, count(*) FILTER (WHERE o_orderkey % 2 = 1) AS xlarge FROM orders GROUP BY o_orderstatus")
both("agg_regr_linear", "SELECT round(regr_slope(q, n), 6) AS slope, round(corr(q, n), 6) AS r FROM (SELECT l_orderkey, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS DOUBLE) AS q FROM lineitem GROUP BY l_orderkey) x")
both("agg_seed_stats", "SELECT o_orderkey % 10 AS seed, round(avg(CAST(o_totalprice AS DECIMAL(18,2))), 2) AS m, round(stddev_samp(o_totalprice), 4) AS sd FROM orders GROUP BY o_orderkey % 10", "SELECT o_orderkey % 10 AS seed, round(avg(o_totalprice), 2) AS m, round(stddev_samp(o_totalprice), 4) AS sd FROM orders GROUP BY 1")
both("agg_bool_validity", "SELECT l_suppkey, bool_and(l_quantity <= 50) AS fits, bool_or(l_quantity > 45) AS tight FROM lineitem GROUP BY l_suppkey")
both("agg_listagg_path", "SELECT r_name, listagg(n_name, '>') WITHIN GROUP (ORDER BY n_name) AS path FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY r_name", "SELECT r_name, string_agg(n_name, '>' ORDER BY n_name) AS path FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")

# ---- windows ----

both("win_rank_hosts", "SELECT s_suppkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd, ntile(3) OVER w AS nt FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey)")
both("win_running_accept", "SELECT o_custkey, o_orderkey, CAST(sum(CASE WHEN o_totalprice < 100000 THEN 1 ELSE 0 END) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS accepted FROM orders")
both("win_prefix_fill", "SELECT l_suppkey, l_orderkey, l_linenumber, q FROM (SELECT l_suppkey, l_orderkey, l_linenumber, CAST(l_quantity AS BIGINT) AS q, sum(CAST(l_quantity AS BIGINT)) OVER (PARTITION BY l_suppkey ORDER BY l_orderkey, l_linenumber, l_partkey, l_quantity, l_extendedprice) AS c FROM lineitem) x WHERE c <= 500")
both("win_lag_lead", "SELECT event_id, lag(event_id) OVER w AS p, lead(event_id) OVER w AS n, first_value(event_id) OVER w AS f FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
both("win_moving_load", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 6) AS m FROM events")
both("win_range_load", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 1000 PRECEDING AND CURRENT ROW) AS n FROM orders")


@query("SELECT s, CAST(sum(n) OVER (ORDER BY s) - n AS BIGINT) AS so FROM (SELECT l_suppkey AS s, count(*) AS n FROM lineitem GROUP BY 1)")
def win_csr_offsets(spark, d):
    n = table(spark, d, "lineitem").groupBy(F.col("l_suppkey").alias("s")).agg(F.count("*").alias("n"))
    return prefix_sum(n, "s", "n", "so", 64).select("s", F.col("so").cast("long").alias("so"))


# ---- sort, limit, sets ----

both("sort_total_hosts", "SELECT s_suppkey, s_acctbal FROM supplier ORDER BY s_acctbal DESC, s_suppkey")
both("topk_hosts", "SELECT s_suppkey FROM supplier ORDER BY s_acctbal DESC, s_suppkey LIMIT 10")
both("topk_per_group", "SELECT l_suppkey, l_partkey FROM (SELECT l_suppkey, l_partkey, row_number() OVER (PARTITION BY l_suppkey ORDER BY n DESC, l_partkey) AS k FROM (SELECT l_suppkey, l_partkey, count(*) AS n FROM lineitem GROUP BY l_suppkey, l_partkey) x) y WHERE k <= 5")
both("limit_offset_page", "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 20 OFFSET 40")
both("set_union_arcs", "SELECT n_nationkey AS a, n_regionkey AS b FROM nation UNION ALL SELECT n_regionkey, n_nationkey FROM nation")
both("set_union_distinct", "SELECT n_nationkey AS a FROM nation UNION SELECT n_regionkey FROM nation")
both("set_intersect_hosts", "SELECT l_suppkey FROM lineitem WHERE l_orderkey < 60 INTERSECT SELECT l_suppkey FROM lineitem WHERE l_orderkey BETWEEN 60 AND 120")
both("set_except_idle", "SELECT CAST(s_suppkey AS BIGINT) AS s FROM supplier EXCEPT SELECT l_suppkey FROM lineitem WHERE l_orderkey < 60")
both("set_except_all_gap", "SELECT l_suppkey FROM lineitem WHERE l_linestatus = 'O' EXCEPT ALL SELECT l_suppkey FROM lineitem WHERE l_linestatus <> 'O'")


@query()
def sort_within_cell(spark, d):
    return table(spark, d, "orders").select("o_custkey", "o_orderkey").repartition(8, "o_custkey").sortWithinPartitions("o_custkey", "o_orderkey")


@query("SELECT DISTINCT least(l_suppkey, l_partkey) AS u, greatest(l_suppkey, l_partkey) AS v FROM lineitem")
def dedupe_edges(spark, d):
    return table(spark, d, "lineitem").select(F.least("l_suppkey", "l_partkey").alias("u"), F.greatest("l_suppkey", "l_partkey").alias("v")).dropDuplicates()


# ---- scalar functions ----

both("fn_string_keys", "SELECT s_suppkey, concat(lpad(CAST(s_nationkey AS STRING), 4, '0'), '-', upper(substr(s_name, 1, 4))) AS k, md5(s_name) AS h FROM supplier", "SELECT s_suppkey, concat(lpad(CAST(s_nationkey AS VARCHAR), 4, '0'), '-', upper(substr(s_name, 1, 4))) AS k, md5(s_name) AS h FROM supplier")
both("fn_date_interval", "SELECT o_orderkey, datediff(o_orderdate, DATE '1995-01-01') AS days, CAST(date_add(CAST(o_orderdate AS DATE), 30) AS STRING) AS later FROM orders", "SELECT o_orderkey, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INT) AS days, CAST(CAST(o_orderdate AS DATE) + 30 AS VARCHAR) AS later FROM orders")
both("fn_math_scores", "SELECT p_partkey, CAST(floor(p_retailprice / 7) AS BIGINT) AS f, round(pow(p_size, 1.5), 6) AS p, round(ln(p_size + 1), 6) AS l, greatest(p_size, 10) AS g, p_size & 7 AS b FROM part")
both("fn_case_bands", "SELECT l_orderkey, l_linenumber, CASE WHEN l_quantity <= 10 THEN 'low' WHEN l_quantity <= 30 THEN 'mid' ELSE 'high' END AS band FROM lineitem")
both("fn_null_handling", "SELECT s_suppkey, coalesce(nullif(s_nationkey, 3), -1) AS n, CASE WHEN nullif(s_nationkey, 3) IS NULL THEN 'none' ELSE 'some' END AS w FROM supplier")


@query("SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href, lower(regexp_extract(url, '://([^/?#]*)', 1)) AS host FROM pages")
def fn_href_extract(spark, d):
    return table(spark, d, "pages").select("page_id", F.explode(F.expr("regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)")).alias("href"), F.lower(F.regexp_extract("url", "://([^/?#]*)", 1)).alias("host"))


@query("SELECT o_orderkey AS id, o_orderkey % 7 AS d0, o_orderkey // 7 % 7 AS d1, o_orderkey // 49 % 7 AS d2 FROM orders")
def fn_digits(spark, d):
    return table(spark, d, "orders").select(F.col("o_orderkey").alias("id"), *[digit(F.col("o_orderkey"), 7, j).alias(f"d{j}") for j in range(3)])


@query("SELECT l_suppkey, CAST(list_sum(list_transform(x, lambda v: v * 2)) AS BIGINT) AS doubled, len(list_filter(x, lambda v: v > 25)) AS big, CAST(x[1] AS BIGINT) AS first FROM (SELECT l_suppkey, list(CAST(l_quantity AS BIGINT) ORDER BY CAST(l_quantity AS BIGINT)) AS x FROM lineitem GROUP BY 1)")
def fn_array_adjacency(spark, d):
    x = table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.array_sort(F.collect_list(F.col("l_quantity").cast("long"))).alias("x"))
    return x.select("l_suppkey", F.aggregate(F.transform("x", lambda v: v * 2), F.lit(0).cast("long"), lambda s, v: s + v).alias("doubled"), F.size(F.filter("x", lambda v: v > 25)).cast("long").alias("big"), F.get("x", F.lit(0)).alias("first"))


@query("SELECT vec_id, round(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[]), 6) AS dot FROM embeddings")
def fn_vector_dot(spark, d):
    v = F.transform("embedding", lambda x: x.cast("double"))
    return table(spark, d, "embeddings").select("vec_id", F.round(F.aggregate(F.zip_with(v, v, lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x), 6).alias("dot"))


@query("SELECT l_orderkey, CAST(sum(CASE WHEN l_orderkey % 2 = 0 THEN 2 ELSE 4 END) AS BIGINT) AS cpu, CAST(sum(CASE WHEN l_linestatus = 'O' THEN 30 ELSE 3 END) AS BIGINT) AS bw FROM lineitem GROUP BY 1")
def fn_map_resources(spark, d):
    """Open-ended resources as a map; a request's map adds up its lines' maps."""
    rows = table(spark, d, "lineitem").groupBy("l_orderkey").agg(F.sum(F.when(F.col("l_orderkey") % 2 == 0, 2).otherwise(4)).alias("c"), F.sum(F.when(F.col("l_linestatus") == "O", 30).otherwise(3)).alias("b"))
    m = rows.select("l_orderkey", F.map_from_arrays(F.array(F.lit("cpu"), F.lit("bw")), F.array("c", "b")).alias("m"))
    return m.select("l_orderkey", F.col("m")["cpu"].alias("cpu"), F.col("m")["bw"].alias("bw"))


@query("SELECT event_id, length(props) AS n, json_valid(props) AS ok FROM events")
def fn_json_props(spark, d):
    return table(spark, d, "events").select("event_id", F.length("props").cast("long").alias("n"), F.expr("try_parse_json(props) IS NOT NULL").alias("ok"))


@query("SELECT o_orderkey, ('0x' || substr(md5('42:' || o_orderkey), 1, 8))::BIGINT AS h FROM orders")
def fn_portable_hash(spark, d):
    return table(spark, d, "orders").select("o_orderkey", portable_hash(42, F.col("o_orderkey")).alias("h"))


# ---- user functions ----


@query("SELECT s_suppkey, CAST(floor(s_acctbal) AS BIGINT) * 3 + 1 AS cost FROM supplier")
def udf_cost(spark, d):
    """A user's cost where no column form exists, as an Arrow-batched function."""
    from pyspark.sql.functions import pandas_udf

    @pandas_udf("long")
    def cost(x: pd.Series) -> pd.Series:
        return x * 3 + 1

    return table(spark, d, "supplier").select("s_suppkey", cost(F.floor("s_acctbal").cast("long")).alias("cost"))


@query("SELECT n_regionkey, min(n_nationkey + n_regionkey) AS d FROM nation GROUP BY 1")
def udaf_minplus(spark, d):
    from pyspark.sql.functions import pandas_udf

    @pandas_udf("int")
    def least(a: pd.Series, b: pd.Series) -> int:
        return int((a + b).min())

    return table(spark, d, "nation").groupBy("n_regionkey").agg(least("n_nationkey", "n_regionkey").alias("d"))


@query("SELECT CAST(i AS INT) AS vnode, CASE WHEN i = 0 THEN -1 WHEN i < 5 THEN 0 ELSE 1 + (i - 5) // 4 END::INT AS parent FROM range(21) t(i)")
def udtf_tree(spark, d):
    """Nodes of a three-level tree request with four children a node."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="vnode int, parent int")
    class Tree:
        def eval(self, fan: int):
            for i in range(1 + fan + fan * fan):
                yield i, -1 if i == 0 else (i - 1) // fan

    return Tree(F.lit(4))


@query("SELECT 'a>b>c' AS path, unnest([0, 1, 2]) AS hop, unnest(['a', 'b', 'c']) AS node")
def udtf_path(spark, d):
    from pyspark.sql.functions import udtf

    @udtf(returnType="path string, hop int, node string")
    class Hops:
        def eval(self, path: str):
            for i, x in enumerate(path.split(">")):
                yield path, i, x

    return Hops(F.lit("a>b>c"))


__all__ = ["ORACLE_SQL", "QUERIES", "cut", "run_sql"]
