"""Queries of methods, variants, baselines, measures and workloads."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphplace import measures
from graphplace.baselines import serial
from graphplace.functions import portable_pick
from graphplace.operators import cluster, csr, fit, paths, rank
from graphplace.plans import pipeline, simulator
from graphplace.plans.iterate import cut
from graphplace.sources import tables, topologies
from graphplace.sources.tables import table

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLE_SQL[f.__name__] = sql
        return f

    return add


# ---- shared SQL ----

GEO = """sizes AS (SELECT (SELECT count(*) FROM supplier) AS s, (SELECT count(*) FROM orders WHERE o_orderkey < 3000) AS r),
nodes AS (SELECT CAST(r_regionkey AS BIGINT) AS node_id, 'switch' AS kind, 'core' AS tier, CAST(0 AS BIGINT) AS cpu_cap, 'region' AS label FROM region
  UNION ALL SELECT n_nationkey + 100, 'switch', 'agg', 0, CAST(n_nationkey AS VARCHAR) FROM nation
  UNION ALL SELECT s_suppkey + 1000, 'server', 'server', 12 * r // (5 * s), CAST(s_nationkey AS VARCHAR) FROM supplier, sizes),
edges AS (SELECT CAST(a.r_regionkey * 1000 + b.r_regionkey AS BIGINT) AS edge_id, CAST(a.r_regionkey AS BIGINT) AS u, CAST(b.r_regionkey AS BIGINT) AS v, CAST(10000 AS BIGINT) AS bw_cap FROM region a JOIN region b ON a.r_regionkey < b.r_regionkey
  UNION ALL SELECT n_nationkey + 10000, n_regionkey, n_nationkey + 100, 10000 FROM nation
  UNION ALL SELECT s_suppkey + 100000, s_nationkey + 100, s_suppkey + 1000, 100000 // s FROM supplier, sizes),
arcs AS (SELECT u AS src, v AS dst, edge_id, bw_cap FROM edges UNION ALL SELECT v, u, edge_id, bw_cap FROM edges)"""
TRADE = """edges AS (SELECT CAST(l_suppkey AS BIGINT) AS u, CAST(l_partkey + 1000000 AS BIGINT) AS v, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS bw_cap FROM lineitem GROUP BY 1, 2),
arcs AS (SELECT u AS src, v AS dst, u * 10000000 + v AS edge_id, bw_cap FROM edges UNION ALL SELECT v, u, u * 10000000 + v, bw_cap FROM edges),
nodes AS (SELECT DISTINCT src AS node_id FROM arcs)"""
HOPS = "walk(source, node, d) AS (SELECT node_id, node_id, 0 FROM nodes{where} UNION SELECT source, dst, d + 1 FROM walk JOIN arcs ON node = src WHERE d < 5)"
SHORT = "dist AS (SELECT source, node, CAST(min(d) AS BIGINT) AS dist FROM walk GROUP BY 1, 2)"


def _csr_sql(graph: str) -> str:
    return f"""WITH {graph}, packed AS (SELECT src, count(*) AS n, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst, edge_id) AS di, string_agg(CAST(edge_id AS VARCHAR), ',' ORDER BY dst, edge_id) AS em FROM arcs GROUP BY src),
rows AS (SELECT node_id AS src, coalesce(n, 0) AS n, coalesce(di, '') AS di, coalesce(em, '') AS em FROM nodes LEFT JOIN packed ON node_id = src)
SELECT src, CAST(sum(n) OVER (ORDER BY src) - n AS BIGINT) AS so_begin, CAST(sum(n) OVER (ORDER BY src) AS BIGINT) AS so_end, di, em FROM rows"""


def _csr_text(df: DataFrame) -> DataFrame:
    join = lambda c: F.array_join(F.transform(c, lambda x: x.cast("string")), ",").alias(c)
    return df.select("src", F.col("so_begin").cast("long").alias("so_begin"), F.col("so_end").cast("long").alias("so_end"), join("di"), join("em"))


@query(_csr_sql(GEO))
def csr_geo(spark: SparkSession, d: str) -> DataFrame:
    return _csr_text(csr.build_csr(tables.geo_tree(spark, d)))


@query(_csr_sql(TRADE))
def csr_trade(spark, d):
    return _csr_text(csr.build_csr(tables.trade_bipartite(spark, d)))


@query(_csr_sql(GEO.replace("arcs AS (SELECT u AS src, v AS dst, edge_id, bw_cap FROM edges UNION ALL SELECT v, u, edge_id, bw_cap FROM edges)", "arcs AS (SELECT u AS src, v AS dst, edge_id, bw_cap FROM edges)")))
def csr_directed(spark, d):
    return _csr_text(csr.build_csr(tables.geo_tree(spark, d), directed=True))


@query(f"WITH {GEO} SELECT (SELECT count(*) + 1 FROM nodes) AS so_entries, (SELECT 2 * count(*) FROM edges) AS slots, (SELECT 2 * count(*) FROM edges) AS last_offset, (SELECT 2 * count(*) FROM edges) AS twice_links, 0 AS edges_not_twice")
def csr_invariants(spark, d):
    g = tables.geo_tree(spark, d)
    r = csr.check_csr(csr.build_csr(g), g)
    return r.select(*[F.col(c).cast("long").alias(c) for c in r.columns])


@query(f"WITH {GEO}, slots AS (SELECT src, row_number() OVER (ORDER BY src, dst, edge_id) - 1 AS slot, dst, edge_id FROM arcs) SELECT * FROM slots WHERE src BETWEEN 100 AND 124")
def csr_neighbours(spark, d):
    g = tables.geo_tree(spark, d)
    return csr.neighbours(csr.build_csr(g), g.nodes.where("tier = 'agg'").select(F.col("node_id").alias("src")))


@query(f"WITH {GEO} SELECT src, dst, bw_cap FROM arcs")
def csr_edge_weight(spark, d):
    g = tables.geo_tree(spark, d)
    return csr.arc_weight(csr.build_csr(g), g.edges)


def _counts(graphs: list) -> DataFrame:
    rows = [g.nodes.agg(F.lit(i).alias("k"), F.count_if(F.col("kind") == "server").alias("servers"), F.count("*").alias("nodes")).crossJoin(g.edges.agg(F.count("*").alias("links"))) for i, g in graphs]
    out = rows[0]
    for r in rows[1:]:
        out = out.unionAll(r)
    return out


@query("SELECT CAST(k AS INT) AS k, k * k * k // 4 AS servers, k * k * k // 4 + k * k + k * k // 4 AS nodes, 3 * k * k * k // 4 AS links FROM (SELECT unnest([4, 8, 40, 48])::BIGINT AS k)")
def topo_pod_clos_counts(spark, d):
    return _counts([(k, topologies.pod_clos(spark, k)) for k in (4, 8, 40, 48)])


@query("SELECT CAST(k AS INT) AS k, n ** (k + 1) :: BIGINT AS servers, (n ** (k + 1) + (k + 1) * n ** k)::BIGINT AS nodes, ((k + 1) * n ** (k + 1))::BIGINT AS links FROM (VALUES (3, 1), (3, 2), (7, 4)) t(n, k)".replace("n ** (k + 1) :: BIGINT", "(n ** (k + 1))::BIGINT"))
def topo_cube_counts(spark, d):
    return _counts([(k, topologies.cube_modular(spark, n, k)) for n, k in ((3, 1), (3, 2), (7, 4))])


@query("SELECT CAST(k AS INT) AS k, t AS servers, t + t // n AS nodes, t + k * t // 2 AS links FROM (VALUES (1, 3, 12::BIGINT), (2, 2, 42::BIGINT), (2, 11, 17556::BIGINT)) x(k, n, t)")
def topo_cells_counts(spark, d):
    return _counts([(k, topologies.recursive_cells(spark, n, k)) for n, k in ((3, 1), (2, 2), (11, 2))])


@query("SELECT * FROM (VALUES ('agg', 8::BIGINT, 32::BIGINT), ('core', 8, 16), ('edge', 8, 32), ('server', 1, 128)) t(tier, degree, n)")
def topo_degree_hist(spark, d):
    g = topologies.pod_clos(spark, 8)
    deg = g.arcs().groupBy(F.col("src").alias("node_id")).agg(F.count("*").alias("degree"))
    return g.nodes.join(deg, "node_id").groupBy("tier", "degree").agg(F.count("*").alias("n"))


@query("""WITH f AS (SELECT c_custkey AS vi_id, 4 + ('0x' || substr(md5('7:fan0:' || c_custkey), 1, 8))::BIGINT * 4 // 4294967296 AS f FROM customer)
SELECT vi_id, 1 + f + f * f + f * f * f AS nodes, f * f * f AS vms FROM f""")
def req_tree_sizes(spark, d):
    """A generated tree for every customer."""
    _, nodes, _ = topologies.tree_requests(spark, 0, 7, ids=table(spark, d, "customer").select(F.col("c_custkey").cast("long").alias("vi_id")))
    return nodes.groupBy("vi_id").agg(F.count("*").alias("nodes"), F.count_if(F.col("kind") == "vm").alias("vms"))


@query("""SELECT o_orderkey AS vi_id, CAST(least(99, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) * 100 // 2404) AS INT) AS arrive, CAST(10 + o_orderkey % 41 AS INT) AS life,
CAST(count(*) AS BIGINT) AS vms, CAST(sum(CASE WHEN o_orderkey % 2 = 0 THEN 2 ELSE 4 END) AS BIGINT) AS cpu, CAST(sum(CASE WHEN l_linestatus = 'O' THEN 30 ELSE 3 END) AS BIGINT) AS bw
FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey, o_orderdate""")
def req_orders(spark, d):
    meta, nodes, edges = tables.order_requests(spark, d, None)
    n = nodes.where("kind = 'vm'").groupBy("vi_id").agg(F.count("*").alias("vms"), F.sum("cpu").alias("cpu"))
    return meta.join(n, "vi_id").join(edges.groupBy("vi_id").agg(F.sum("bw").alias("bw")), "vi_id").select("vi_id", "arrive", "life", "vms", "cpu", "bw")


@query("""SELECT o_custkey AS vi_id, CAST(1 + count(DISTINCT o_orderkey) + count(*) AS BIGINT) AS nodes, CAST(count(DISTINCT o_orderkey) + count(*) AS BIGINT) AS links, CAST(sum(CASE WHEN o_custkey % 2 = 0 THEN 2 ELSE 4 END) AS BIGINT) AS cpu
FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_custkey""")
def req_customers(spark, d):
    _, nodes, edges = tables.customer_requests(spark, d)
    return nodes.groupBy("vi_id").agg(F.count("*").alias("nodes"), F.sum("cpu").alias("cpu")).join(edges.groupBy("vi_id").agg(F.count("*").alias("links")), "vi_id").select("vi_id", "nodes", "links", "cpu")


@query("SELECT conv_id AS vi_id, CAST(count(*) AS BIGINT) AS nodes, CAST(sum(CASE WHEN role = 'system' THEN 0 ELSE 1 + length(text) % 4 END) AS BIGINT) AS cpu FROM conversations GROUP BY conv_id")
def req_conversations(spark, d):
    nodes, _ = tables.conv_chain(spark, d)
    return nodes.groupBy("vi_id").agg(F.count("*").alias("nodes"), F.sum("cpu").alias("cpu"))


# ---- ranking ----


def _pagerank_sql(graph: str, rounds: int, w: str = "1.0", m: str = "1.0", digits: int = 9) -> str:
    ctes = [graph, f"jump AS (SELECT node_id AS node, CAST({m} AS DOUBLE) / (SELECT sum(CAST({m} AS DOUBLE)) FROM nodes) AS j FROM nodes)",
            f"share AS (SELECT src, dst, CAST({w} AS DOUBLE) / sum(CAST({w} AS DOUBLE)) OVER (PARTITION BY src) AS p FROM arcs)", "r0 AS MATERIALIZED (SELECT node, j AS x FROM jump)"]
    for i in range(rounds):
        ctes.append(f"""r{i + 1} AS MATERIALIZED (SELECT jump.node, 0.15 * j + 0.85 * (coalesce(got, 0) + loose * j) AS x FROM jump LEFT JOIN (SELECT dst, sum(x * p) AS got FROM r{i} JOIN share ON node = src GROUP BY dst) g ON dst = jump.node,
(SELECT coalesce(sum(x), 0) AS loose FROM r{i} WHERE node NOT IN (SELECT src FROM arcs)) l)""")
    return f"WITH {', '.join(ctes)} SELECT node, round(x, {digits}) AS score FROM r{rounds}"


def _score(df: DataFrame) -> DataFrame:
    return df.select("node", F.round("score", 9).alias("score"))


@query(_pagerank_sql(TRADE, 10))
def pagerank_trade_r10(spark, d):
    return _score(rank.pagerank(tables.trade_bipartite(spark, d), rounds=10))


@query(_pagerank_sql(TRADE, 5, w="bw_cap"))
def pagerank_weighted(spark, d):
    return _score(rank.pagerank(tables.trade_bipartite(spark, d), rounds=5, edge_metric=F.col("bw_cap")))


@query(_pagerank_sql(GEO, 10, m="cpu_cap + 1"))
def pagerank_personal(spark, d):
    return _score(rank.pagerank(tables.geo_tree(spark, d), rounds=10, node_metric=F.col("cpu_cap") + 1))


@query(_pagerank_sql(GEO, 40, digits=6).replace("0.15 * j + 0.85 *", "0.5 * j + 0.5 *"))
def pagerank_converged(spark, d):
    """To convergence; the SQL unrolls more rounds than it takes."""
    return rank.pagerank(tables.geo_tree(spark, d), damping=0.5, tol=1e-9, max_iter=100).select("node", F.round("score", 6).alias("score"))


PAGES = """l AS (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM pages), t AS (SELECT href, 10000000 + row_number() OVER (ORDER BY href) AS id FROM (SELECT DISTINCT href FROM l)),
arcs AS (SELECT DISTINCT CAST(page_id AS BIGINT) AS src, id AS dst FROM l JOIN t USING (href)), nodes AS (SELECT src AS node_id FROM arcs UNION SELECT dst FROM arcs)"""


@query(_pagerank_sql(PAGES, 5))
def pagerank_dangling(spark, d):
    """Pages point to their links' targets, which point nowhere: all that reaches them is loose and spread over all nodes."""
    from pyspark.sql import Window

    links = tables.page_links(spark, d).select(F.col("page_id").cast("long").alias("src"), "href").distinct()
    targets = links.select("href").distinct().select("href", (10_000_000 + F.row_number().over(Window.orderBy("href"))).cast("long").alias("dst"))  # distinct targets of the site's pages
    arcs = cut(links.join(targets, "href").select("src", "dst"))
    return _score(rank.pagerank_arcs(arcs, rounds=5))


@query(f"""WITH {GEO}, d AS (SELECT src, count(*) AS n FROM arcs GROUP BY src), x0 AS (SELECT node_id AS i, 1.0::DOUBLE AS x FROM nodes),
{", ".join(f"y{k} AS MATERIALIZED (SELECT src AS i, sum(x) AS y FROM arcs JOIN x{k} ON dst = i GROUP BY src), x{k + 1} AS MATERIALIZED (SELECT i, y / (SELECT max(abs(y)) FROM y{k}) AS x FROM y{k})" for k in range(12))}
SELECT i, round(x, 6) AS x, (SELECT round(max(abs(y)), 6) FROM y11) AS value FROM x12""")
def power_eigen(spark, d):
    """Dominant eigenvector and eigenvalue of the adjacency matrix after twelve rounds."""
    m = tables.geo_tree(spark, d).arcs().select(F.col("src").alias("i"), F.col("dst").alias("j"), F.lit(1.0).alias("v"))
    x, value = rank.power_iteration(m, 12)
    return x.select("i", F.round("x", 6).alias("x"), F.round(F.lit(value), 6).alias("value"))


@query("""WITH l AS (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM pages),
n AS (SELECT page_id, count(*) AS n FROM l GROUP BY 1) SELECT href, round(sum(1.0::DOUBLE / n.n), 6) AS score, count(*) AS links FROM l JOIN n USING (page_id) GROUP BY href""")
def pagerank_pages(spark, d):
    """One push step from pages with equal rank to the targets of their links."""
    links = tables.page_links(spark, d)
    n = links.groupBy("page_id").agg(F.count("*").alias("n"))
    return links.join(n, "page_id").groupBy("href").agg(F.round(F.sum(1 / F.col("n")), 6).alias("score"), F.count("*").alias("links"))


@query(f"WITH {GEO}, b AS (SELECT src, sum(bw_cap) AS bw FROM arcs GROUP BY src) SELECT node_id AS node, CAST(cpu_cap * coalesce(bw, 0) AS BIGINT) AS score FROM nodes LEFT JOIN b ON src = node_id")
def lrc_nodes(spark, d):
    return rank.local_capacity(tables.geo_tree(spark, d))


@query(f"WITH {GEO}, b AS (SELECT node_id, cpu_cap * coalesce(sum(bw_cap), 0) AS s FROM nodes LEFT JOIN arcs ON src = node_id GROUP BY node_id, cpu_cap) SELECT edge_id, CAST(bw_cap * (x.s + y.s) AS BIGINT) AS score FROM edges JOIN b x ON x.node_id = u JOIN b y ON y.node_id = v")
def lrc_edges(spark, d):
    return rank.local_capacity_edges(tables.geo_tree(spark, d))


@query(f"""WITH {GEO}, used AS (SELECT l_suppkey + 1000 AS node_id, sum(CASE WHEN l_orderkey % 2 = 0 THEN 2 ELSE 4 END) AS used FROM lineitem GROUP BY 1), room AS (SELECT CAST(2 * sum(used) AS BIGINT) // count(*) AS cap FROM used), b AS (SELECT src, sum(bw_cap) AS bw FROM arcs GROUP BY src)
SELECT n.node_id AS node, CAST(greatest(0, CASE WHEN kind = 'server' THEN cap ELSE 0 END - coalesce(used, 0)) * coalesce(bw, 0) AS BIGINT) AS score FROM nodes n CROSS JOIN room LEFT JOIN b ON src = n.node_id LEFT JOIN used ON used.node_id = n.node_id""")
def lrc_residual(spark, d):
    g = tables.geo_tree(spark, d)
    cpu = F.when(F.col("l_orderkey") % 2 == 0, 2).otherwise(4).cast("long")
    used = table(spark, d, "lineitem").groupBy((F.col("l_suppkey") + 1000).alias("node_id")).agg(F.sum(cpu).alias("used"))
    room = used.agg(F.expr("2 * sum(used) DIV count(*)").alias("cap"))  # one row: twice the mean use
    left = g.nodes.join(used, "node_id", "left").crossJoin(F.broadcast(room))
    left = left.withColumn("cpu_cap", F.greatest(F.lit(0).cast("long"), F.when(F.col("kind") == "server", F.col("cap")).otherwise(0) - F.coalesce("used", F.lit(0)))).drop("used", "cap")
    return rank.local_capacity(type(g)(left, g.edges, g.meta))


# ---- fits ----

ITEMS = """its AS (SELECT s_nationkey AS cell, row_number() OVER (PARTITION BY s_nationkey ORDER BY l_orderkey, l_linenumber, l_suppkey, l_partkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS item, CAST(l_quantity AS BIGINT) AS demand FROM lineitem JOIN supplier ON s_suppkey = l_suppkey),
want AS (SELECT cell, sum(demand) AS d FROM its GROUP BY cell), hs AS (SELECT s_nationkey AS cell, s_suppkey AS host, CAST(3 * d // (4 * count(*) OVER (PARTITION BY s_nationkey)) AS BIGINT) AS free FROM supplier JOIN want ON cell = s_nationkey)"""


def _items(spark, d) -> tuple[DataFrame, DataFrame]:
    """Every line is an item of its supplier's nation; a nation's suppliers have room for three quarters of its demand, in equal shares."""
    from pyspark.sql import Window

    supplier = table(spark, d, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").cast("long").alias("cell"))
    n = F.row_number().over(Window.partitionBy("cell").orderBy("l_orderkey", *tables.LINE_ORDER)).cast("long")
    items = table(spark, d, "lineitem").join(F.broadcast(supplier), "l_suppkey").select("cell", n.alias("item"), F.col("l_quantity").cast("long").alias("demand"))
    want = items.groupBy("cell").agg(F.sum("demand").alias("d"))
    hosts = supplier.withColumn("k", F.count("*").over(Window.partitionBy("cell"))).join(want, "cell")
    return items, hosts.select("cell", F.col("l_suppkey").cast("long").alias("host"), F.expr("3 * d DIV (4 * k)").cast("long").alias("free"))


def _fold_sql(pick: str) -> str:
    return f"""WITH RECURSIVE {ITEMS}, h AS (SELECT cell, list(host ORDER BY host) AS hosts, list(free ORDER BY host) AS free FROM hs GROUP BY cell),
fold AS (SELECT cell, CAST(0 AS BIGINT) AS item, hosts, free, CAST(NULL AS BIGINT) AS host FROM h
  UNION ALL SELECT n.cell, n.item, hosts, list_transform(n.free, lambda f, i: CASE WHEN i = n.at THEN f - n.demand ELSE f END), CASE WHEN n.at IS NULL THEN NULL ELSE hosts[n.at] END
  FROM (SELECT its.cell, its.item, its.demand, fold.hosts, fold.free, list_position(fold.free, {pick}(list_filter(fold.free, lambda f: f >= its.demand))) AS at FROM fold JOIN its ON its.cell = fold.cell AND its.item = fold.item + 1) n)
SELECT cell, item, host FROM fold WHERE item > 0"""


@query(_fold_sql("list_min"))
def fit_best_fold(spark, d):
    return fit.fit_fold(*_items(spark, d), "best", "cell")


@query(_fold_sql("list_max"))
def fit_worst_fold(spark, d):
    return fit.fit_fold(*_items(spark, d), "worst", "cell")


@query(_fold_sql("list_min"))
def fit_best_cells(spark, d):
    return fit.fit_cells(*_items(spark, d), "best").select("cell", "item", "host")


@query(_fold_sql("list_max"))
def fit_worst_cells(spark, d):
    return fit.fit_cells(*_items(spark, d), "worst").select("cell", "item", "host")


HOST_FREE = "hosts AS (SELECT s_suppkey AS host, CAST(greatest(0, floor(s_acctbal)) AS BIGINT) AS free FROM supplier), items AS (SELECT o_orderkey AS item, CAST(floor(o_totalprice / 40) AS BIGINT) AS demand FROM orders)"


def _free_hosts(spark, d):
    hosts = table(spark, d, "supplier").select(F.col("s_suppkey").alias("host"), F.greatest(F.lit(0), F.floor("s_acctbal")).cast("long").alias("free"))
    return table(spark, d, "orders").select(F.col("o_orderkey").alias("item"), F.floor(F.col("o_totalprice") / 40).cast("long").alias("demand")), hosts


def _isolated_sql(order: str) -> str:
    return f"WITH {HOST_FREE}, r AS (SELECT item, host, row_number() OVER (PARTITION BY item ORDER BY {order}) AS k FROM items LEFT JOIN hosts ON demand <= free) SELECT item, host FROM r WHERE k = 1"


@query(_isolated_sql("free, host"))
def fit_best_isolated(spark, d):
    return fit.fit_isolated(*_free_hosts(spark, d), "best")


@query(_isolated_sql("free, host"))
def fit_best_isolated_sorted(spark, d):
    return fit.fit_isolated_sorted(*_free_hosts(spark, d), "best")


@query(_isolated_sql("free DESC, host"))
def fit_worst_isolated(spark, d):
    return fit.fit_isolated(*_free_hosts(spark, d), "worst")


@query(_isolated_sql("host"))
def fit_first_isolated(spark, d):
    return fit.fit_isolated(*_free_hosts(spark, d), "first")


@query(_isolated_sql("md5(item || ':' || host), host"))
def fit_random_isolated(spark, d):
    return fit.fit_isolated(*_free_hosts(spark, d), "random")


@query("""WITH hosts AS (SELECT p_partkey AS host, CAST(p_size AS BIGINT) AS cpu_free, CAST(floor(p_retailprice) AS BIGINT) AS mem_free FROM part), items AS (SELECT o_orderkey AS item, CAST(1 + o_orderkey % 60 AS BIGINT) AS cpu, CAST(floor(o_totalprice / 400) AS BIGINT) AS mem FROM orders),
r AS (SELECT item, host, row_number() OVER (PARTITION BY item ORDER BY cpu_free - cpu, mem_free - mem, host) AS k FROM items LEFT JOIN hosts ON cpu <= cpu_free AND mem <= mem_free) SELECT item, host FROM r WHERE k = 1""")
def fit_multi_resource(spark, d):
    hosts = table(spark, d, "part").select(F.col("p_partkey").alias("host"), F.col("p_size").cast("long").alias("cpu_free"), F.floor("p_retailprice").cast("long").alias("mem_free"))
    items = table(spark, d, "orders").select(F.col("o_orderkey").alias("item"), (1 + F.col("o_orderkey") % 60).alias("cpu"), F.floor(F.col("o_totalprice") / 400).cast("long").alias("mem"))
    return fit.fit_multi(items, hosts)


@query()
def fit_rounds(spark, d):
    """All lines onto all suppliers, in waves of proposals."""
    items, hosts = _items(spark, d)
    return fit.fit_waves(items.select((F.col("cell") * 100_000_000 + F.col("item")).alias("item"), "demand"), hosts.drop("cell"), "worst")


@query("""WITH hosts AS (SELECT s_suppkey AS host, CAST(greatest(1, floor(s_acctbal)) AS DOUBLE) AS cap, s_nationkey % 5 AS hops, s_suppkey % 3 = 0 AS active FROM supplier), items AS (SELECT o_orderkey AS item, CAST(floor(o_totalprice / 40) AS BIGINT) AS demand FROM orders),
r AS (SELECT item, host, round(demand / cap + 0.25 * hops + CASE WHEN active THEN 0 ELSE 0.5 END, 9) AS score FROM items LEFT JOIN hosts ON demand <= cap) SELECT item, arg_min(host, (score, host)) AS host FROM r GROUP BY item""")
def fit_objective(spark, d):
    """Load, latency and energy as one weighted score."""
    hosts = table(spark, d, "supplier").select(F.col("s_suppkey").alias("host"), F.greatest(F.lit(1), F.floor("s_acctbal")).cast("double").alias("cap"), (F.col("s_nationkey") % 5).alias("hops"), (F.col("s_suppkey") % 3 == 0).alias("active")).withColumn("free", F.col("cap"))
    items = table(spark, d, "orders").select(F.col("o_orderkey").alias("item"), F.floor(F.col("o_totalprice") / 40).cast("long").alias("demand"))
    return fit.fit_scored(items, hosts, fit.objective(load=1.0, latency=0.25, energy=0.5), F.col("demand") <= F.col("free"))


# ---- paths ----


@query(f"WITH RECURSIVE {GEO}, {HOPS.format(where=' WHERE node_id = 1001')}, {SHORT} SELECT node, dist FROM dist")
def sssp_hops(spark, d):
    return paths.sssp(tables.geo_tree(spark, d), 1001)


@query(f"""WITH RECURSIVE {GEO}, walk(node, d, n) AS (SELECT CAST(1001 AS BIGINT), CAST(0 AS BIGINT), 0 UNION SELECT dst, d + 1 + src % 3 + dst % 3, n + 1 FROM walk JOIN arcs ON node = src WHERE n < 7) SELECT node, min(d) AS dist FROM walk GROUP BY node""")
def sssp_weighted(spark, d):
    return paths.sssp(tables.geo_tree(spark, d), 1001, weight=1 + F.col("src") % 3 + F.col("dst") % 3)


@query(f"""WITH RECURSIVE {GEO}, {HOPS.format(where=' WHERE node_id = 1001')}, {SHORT}, up AS (SELECT a.node, string_agg(CAST(b.node AS VARCHAR), ',' ORDER BY b.node) AS preds FROM dist a JOIN arcs ON dst = a.node JOIN dist b ON b.node = src AND b.dist = a.dist - 1 GROUP BY a.node)
SELECT dist.node, dist, coalesce(preds, '') AS preds, CAST(1 AS BIGINT) AS n_paths FROM dist LEFT JOIN up ON up.node = dist.node""")
def sssp_all_preds(spark, d):
    """In the tree with meshed regions every shortest path is the only one."""
    g = tables.geo_tree(spark, d)
    dist = paths.sssp_many(g, g.nodes.where("node_id = 1001").select(F.col("node_id").alias("source")))
    return paths.all_preds(g, dist).select("node", "dist", F.array_join(F.transform("preds", lambda x: x.cast("string")), ",").alias("preds"), "n_paths")


@query(f"""WITH RECURSIVE {GEO}, walk(node, path, d) AS (SELECT CAST(1001 AS BIGINT), '1001', 0 UNION ALL SELECT dst, path || ',' || dst, d + 1 FROM walk JOIN arcs ON node = src WHERE d < 5 AND NOT list_contains(string_split(path, ','), CAST(dst AS VARCHAR))),
r AS (SELECT node, path, row_number() OVER (PARTITION BY node ORDER BY d) AS k FROM walk) SELECT node, path FROM r WHERE k = 1""")
def sssp_path(spark, d):
    g = tables.geo_tree(spark, d)
    dist = paths.sssp_many(g, g.nodes.where("node_id = 1001").select(F.col("node_id").alias("source")))
    return paths.extract_path(paths.all_preds(g, dist)).select("node", F.array_join(F.transform("path", lambda x: x.cast("string")), ",").alias("path"))


@query(f"WITH RECURSIVE {GEO.replace('UNION ALL SELECT v, u, edge_id, bw_cap FROM edges)', 'WHERE bw_cap >= 10000 UNION ALL SELECT v, u, edge_id, bw_cap FROM edges WHERE bw_cap >= 10000)')}, {HOPS.format(where=' WHERE node_id = 100')}, {SHORT} SELECT node, dist FROM dist")
def sssp_admissible(spark, d):
    return paths.sssp(tables.geo_tree(spark, d), 100, admit=F.col("bw_cap") >= 10_000)


@query(f"WITH RECURSIVE {GEO}, {HOPS.format(where=' WHERE node_id BETWEEN 100 AND 199')}, {SHORT} SELECT source, node, dist FROM dist")
def sssp_many(spark, d):
    g = tables.geo_tree(spark, d)
    return paths.sssp_many(g, g.nodes.where("tier = 'agg'").select(F.col("node_id").alias("source")))


ALL_PAIRS = f"WITH RECURSIVE {GEO}, {HOPS.format(where='')}, {SHORT} SELECT source AS i, node AS j, dist AS d FROM dist"


@query(ALL_PAIRS)
def apsp_squaring(spark, d):
    return paths.apsp_squaring(tables.geo_tree(spark, d))


@query(ALL_PAIRS)
def apsp_frontier(spark, d):
    return paths.apsp_frontier(tables.geo_tree(spark, d))


@query(ALL_PAIRS)
def apsp_kleene(spark, d):
    return paths.apsp_kleene(tables.geo_tree(spark, d), 64)


@query(ALL_PAIRS)
def apsp_blocked_fw(spark, d):
    return paths.apsp_blocked(tables.geo_tree(spark, d))


@query(f"WITH {GEO}, m AS (SELECT i, j, min(d) AS d FROM (SELECT src AS i, dst AS j, 1 AS d FROM arcs UNION ALL SELECT node_id, node_id, 0 FROM nodes) GROUP BY i, j) SELECT a.i, b.j, CAST(min(a.d + b.d) AS BIGINT) AS d FROM m a JOIN m b ON a.j = b.i GROUP BY a.i, b.j")
def minplus_product(spark, d):
    m = paths.distance_matrix(tables.geo_tree(spark, d))
    return paths.minplus_mul(m, m)


# ---- clusters ----


@query("SELECT CAST(round(s / m) AS BIGINT) AS k FROM (SELECT (SELECT count(*) FROM supplier) AS s, (SELECT avg(n) FROM (SELECT count(*) AS n FROM lineitem GROUP BY l_orderkey)) AS m)")
def kmeans_suggest_k(spark, d):
    mean = table(spark, d, "lineitem").groupBy("l_orderkey").count().agg(F.avg("count").alias("m"))
    return table(spark, d, "supplier").agg(F.count("*").alias("s")).crossJoin(mean).select(F.round(F.col("s") / F.col("m")).cast("long").alias("k"))  # one row each


INIT = "init AS (SELECT row_number() OVER (ORDER BY node_id) - 1 AS cluster, node_id AS center FROM (SELECT node_id FROM nodes ORDER BY ('0x' || substr(md5('0:' || node_id), 1, 8))::BIGINT, node_id LIMIT 5))"


@query(f"WITH {GEO}, {INIT} SELECT * FROM init")
def kmeans_init(spark, d):
    return cluster.first_centres(tables.geo_tree(spark, d).nodes.select(F.col("node_id").alias("node")), 5, 0)


def _kmeans_sql(rounds: int) -> str:
    ctes = [GEO, HOPS.format(where=""), SHORT, INIT, "c0 AS (SELECT * FROM init)"]
    for i in range(rounds):
        ctes.append(f"a{i} AS MATERIALIZED (SELECT source AS node, arg_min(cluster, dist * 1000 + cluster) AS cluster FROM dist JOIN c{i} ON node = center GROUP BY source)")
        ctes.append(f"s{i} AS (SELECT x.cluster, d.source AS node, sum(dist) AS s FROM dist d JOIN a{i} x ON x.node = d.source JOIN a{i} y ON y.node = d.node AND x.cluster = y.cluster GROUP BY 1, 2)")
        ctes.append(f"c{i + 1} AS MATERIALIZED (SELECT c.cluster, coalesce(n.node, c.center) AS center FROM c{i} c LEFT JOIN (SELECT cluster, node FROM (SELECT *, row_number() OVER (PARTITION BY cluster ORDER BY s, node) AS k FROM s{i}) WHERE k = 1) n ON n.cluster = c.cluster)")
    return f"WITH RECURSIVE {', '.join(ctes)} SELECT node, cluster FROM a{rounds - 1}"


@query(_kmeans_sql(6))
def kmeans_geo(spark, d):
    """Converges within the six rounds that the SQL unrolls; further rounds change nothing."""
    return cluster.kmeans_graph(tables.geo_tree(spark, d), 5, 0)[0]


@query(_kmeans_sql(6))
def kmeans_on_demand(spark, d):
    """As kmeans_geo, with searches from centres and members in place of all pairs."""
    return cluster.kmeans_graph(tables.geo_tree(spark, d), 5, 0, distances="sssp")[0]


@query()
def kmeans_seed_spread(spark, d):
    """How much the first draw matters: ten seeds."""
    return cluster.kmeans_seeds(tables.geo_tree(spark, d), 5, range(10))


def _points_sql(rounds: int, k: int = 8) -> str:
    gap = "round(list_sum(list_transform(list_zip(vec, c), lambda z: (z[1] - z[2]) * (z[1] - z[2]))), 9)"
    ctes = ["p AS (SELECT CAST(vec_id AS BIGINT) AS id, CAST(embedding AS DOUBLE[]) AS vec FROM embeddings)",
            f"c0 AS (SELECT row_number() OVER (ORDER BY id) - 1 AS cluster, vec AS c FROM (SELECT * FROM p ORDER BY ('0x' || substr(md5('0:' || id), 1, 8))::BIGINT, id LIMIT {k}))"]
    for i in range(rounds + 1):
        ctes.append(f"a{i} AS MATERIALIZED (SELECT id, any_value(vec) AS vec, arg_min(cluster, (g, cluster)) AS cluster FROM (SELECT id, vec, cluster, {gap} AS g FROM p, c{i}) GROUP BY id)")
        ctes.append(f"c{i + 1} AS MATERIALIZED (SELECT cluster, list(x ORDER BY pos) AS c FROM (SELECT cluster, pos, avg(x) AS x FROM (SELECT cluster, unnest(vec) AS x, generate_subscripts(vec, 1) AS pos FROM a{i}) GROUP BY 1, 2) GROUP BY cluster)")
    return f"WITH {', '.join(ctes)} SELECT id, CAST(cluster AS BIGINT) AS cluster FROM a{rounds}"


def _points(spark, d):
    return table(spark, d, "embeddings").select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").alias("vec"))


@query(_points_sql(5))
def kmeans_points(spark, d):
    return cluster.kmeans_points(_points(spark, d), 8, rounds=5).select("id", F.col("cluster").cast("long").alias("cluster"))


@query()
def kmeans_medoids(spark, d):
    """Cosine distance, centres that are points."""
    return cluster.kmeans_points(_points(spark, d), 8, rounds=5, center="medoid", metric="cosine")


MCL0 = "m0 AS (SELECT i, j, v / sum(v) OVER (PARTITION BY j) AS v FROM (SELECT src AS i, dst AS j, 1.0::DOUBLE AS v FROM arcs UNION ALL SELECT node_id, node_id, 1.0 FROM nodes))"
MCL1 = "m1 AS (SELECT a.i, b.j, sum(a.v * b.v) AS v FROM m0 a JOIN m0 b ON a.j = b.i GROUP BY a.i, b.j)"


@query(f"WITH {GEO}, {MCL0} SELECT i, j, round(v, 9) AS v FROM m0")
def mcl_stochastic(spark, d):
    return cluster.stochastic(tables.geo_tree(spark, d)).select("i", "j", F.round("v", 9).alias("v"))


@query(f"WITH {GEO}, {MCL0}, {MCL1} SELECT i, j, round(v, 9) AS v FROM m1")
def mcl_expand(spark, d):
    return cluster.expand(cluster.stochastic(tables.geo_tree(spark, d))).select("i", "j", F.round("v", 9).alias("v"))


@query(f"WITH {GEO}, {MCL0}, {MCL1}, m2 AS (SELECT i, j, pow(v, 1.5) AS v FROM m1) SELECT i, j, round(v / sum(v) OVER (PARTITION BY j), 9) AS v FROM m2")
def mcl_inflate(spark, d):
    return cluster.inflate(cluster.expand(cluster.stochastic(tables.geo_tree(spark, d))), 1.5).select("i", "j", F.round("v", 9).alias("v"))


def _mcl_sql(rounds: int, r: float = 1.5) -> str:
    ctes = [GEO, MCL0]
    for i in range(rounds):
        ctes.append(f"x{i} AS MATERIALIZED (SELECT a.i, b.j, pow(sum(a.v * b.v), {r}) AS v FROM m{i} a JOIN m{i} b ON a.j = b.i GROUP BY a.i, b.j)")
        ctes.append(f"n{i} AS MATERIALIZED (SELECT i, j, v / sum(v) OVER (PARTITION BY j) AS v FROM x{i})")
        ctes.append(f"m{i + 1} AS MATERIALIZED (SELECT i, j, round(v, 12) AS v FROM n{i} WHERE v >= 1e-12)")
    return f"WITH {', '.join(ctes)} SELECT j AS node, arg_max(i, (round(v, 9), -i)) AS cluster FROM m{rounds} GROUP BY j"


@query(_mcl_sql(40))
def mcl_geo(spark, d):
    """To convergence; the SQL unrolls more rounds than it takes."""
    return cluster.mcl(tables.geo_tree(spark, d), r=1.5)


@query(_mcl_sql(40))
def mcl_dense(spark, d):
    """The same with dense tiles."""
    return cluster.mcl_dense(tables.geo_tree(spark, d), r=1.5, b=64)


@query()
def mcl_pruned(spark, d):
    return cluster.mcl(tables.geo_tree(spark, d), r=1.5, keep_top=20, prune_eps=1e-6)


def _nations(g) -> DataFrame:
    """Groups by nation; a region is a group of its own."""
    return g.nodes.select(F.col("node_id").alias("node"), F.expr("CASE WHEN tier = 'core' THEN node_id ELSE 100 + CAST(label AS BIGINT) END").alias("cluster"))


@query(f"WITH {GEO}, a AS (SELECT node_id, CASE WHEN tier = 'core' THEN node_id ELSE 100 + try_cast(label AS BIGINT) END AS c FROM nodes) SELECT least(x.c, y.c) AS u, greatest(x.c, y.c) AS v, CAST(sum(bw_cap) AS BIGINT) AS bw_cap FROM edges JOIN a x ON x.node_id = u JOIN a y ON y.node_id = v WHERE x.c <> y.c GROUP BY 1, 2")
def contract_nation(spark, d):
    g = tables.geo_tree(spark, d)
    return cluster.contract(g, _nations(g)).edges.select("u", "v", "bw_cap")


@query(f"WITH {GEO} SELECT CASE WHEN tier = 'core' THEN node_id ELSE 100 + try_cast(label AS BIGINT) END AS node_id, CAST(sum(cpu_cap) AS BIGINT) AS cpu_cap, CAST(13 * sum(cpu_cap) AS BIGINT) AS mem_cap, count(*) AS members FROM nodes GROUP BY 1")
def contract_capacity(spark, d):
    g = tables.geo_tree(spark, d)
    return cluster.contract(g, _nations(g)).nodes.select("node_id", "cpu_cap", "mem_cap", F.col("label").cast("long").alias("members"))


@query("SELECT l_orderkey AS vi_id, CAST(l_linenumber AS BIGINT) AS vnode, s2.s_suppkey + 1000 AS host FROM (SELECT DISTINCT l_orderkey, l_linenumber, s_nationkey FROM lineitem JOIN supplier ON s_suppkey = l_suppkey) x JOIN supplier s2 ON s2.s_nationkey = x.s_nationkey")
def expand_nation(spark, d):
    g = tables.geo_tree(spark, d)
    lines = table(spark, d, "lineitem").join(table(spark, d, "supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    chosen = lines.select(F.col("l_orderkey").alias("vi_id"), F.col("l_linenumber").cast("long").alias("vnode"), (100 + F.col("s_nationkey")).cast("long").alias("cluster")).distinct()
    return cluster.expand_candidates(chosen, _nations(g).where("node >= 1000"))


# ---- placement and simulation ----

_logs: dict = {}


def run_log(spark, d, variants=serial.VARIANTS, seeds=(0,), cells: int = 1, baseline: bool = False) -> DataFrame:
    """The log of the stand-in workload, each variant run once a session and kept as a table of the shared folder."""
    key = lambda v: (spark.sparkContext.applicationId, d, v, tuple(seeds), cells, baseline)
    missing = tuple(v for v in variants if key(v) not in _logs)
    if missing:
        requests = cut(simulator.pack(*tables.order_requests(spark, d)))
        log = simulator.simulate(tables.geo_tree(spark, d), requests, missing, seeds, cells=cells, baseline=baseline)
        _logs.update({key(v): log for v in missing})
    found = []
    for log in {id(_logs[key(v)]): _logs[key(v)] for v in variants}.values():
        found.append(log.where(F.col("scenario").isin([v for v in variants if _logs[key(v)] is log])))
    return reduce(DataFrame.unionAll, found)


def _strategy(name: str):
    def f(spark, d):
        return simulator.vi_result(run_log(spark, d, (name,))).select("vi_id", "arrive", "vm_class", "size", "accepted", "reason")

    f.__name__ = "s" + name.lower().replace("-", "_")
    return f


def _batch(name: str):
    def f(spark, d):
        """One batch of all requests, by kernels only."""
        return pipeline.strategy(name)(tables.geo_tree(spark, d), cut(simulator.pack(*tables.order_requests(spark, d)))).results()

    f.__name__ = "batch_" + name.lower().replace("-", "_")
    return f


for _v in serial.VARIANTS:
    query()(_strategy(_v))
for _v in ("1-BF", "1-WF", "2-WFBF", "3-WF", "4-WFBF"):
    query()(_batch(_v))


@query()
def alloc_graph_bf(spark, d):
    return simulator.link_map(run_log(spark, d, ("1-BF",)))


@query()
def alloc_graph_wf(spark, d):
    return simulator.link_map(run_log(spark, d, ("1-WF",)))


# Requests without paths: VMs of all orders, cells by nation of the order's customer; a request that does not fit whole leaves nothing.
ALLOC = """vms AS (SELECT c_nationkey AS cell, o_orderkey AS vi_id, row_number() OVER (PARTITION BY o_orderkey ORDER BY l_linenumber, l_suppkey, l_partkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS vnode,
    CAST(CASE WHEN o_orderkey % 2 = 0 THEN 2 ELSE 4 END AS BIGINT) AS cpu FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey),
its AS (SELECT *, row_number() OVER (PARTITION BY cell ORDER BY vi_id, vnode) AS item, vnode = 1 AS opens FROM vms), want AS (SELECT cell, sum(cpu) AS d FROM vms GROUP BY cell),
hs AS (SELECT s_nationkey AS cell, s_suppkey AS host, CAST(3 * d // (4 * count(*) OVER (PARTITION BY s_nationkey)) AS BIGINT) AS free FROM supplier JOIN want ON cell = s_nationkey)"""


def _alloc_sql(pick: str) -> str:
    return f"""WITH RECURSIVE {ALLOC}, h AS (SELECT cell, list(host ORDER BY host) AS hosts, list(free ORDER BY host) AS free FROM hs GROUP BY cell),
fold AS (SELECT cell, CAST(0 AS BIGINT) AS item, CAST(0 AS BIGINT) AS vi_id, CAST(0 AS BIGINT) AS vnode, hosts, free, free AS saved, false AS failed, CAST(NULL AS BIGINT) AS host FROM h
  UNION ALL SELECT cell, item, vi_id, vnode, hosts, CASE WHEN failed THEN before ELSE list_transform(free, lambda f, i: CASE WHEN i = pos THEN f - cpu ELSE f END) END, before, failed, CASE WHEN failed THEN NULL ELSE hosts[pos] END
  FROM (SELECT *, was OR pos IS NULL AS failed FROM (SELECT its.cell, its.item, its.vi_id, its.vnode, its.cpu, fold.hosts, fold.free, CASE WHEN opens THEN fold.free ELSE fold.saved END AS before, NOT opens AND fold.failed AS was,
    list_position(fold.free, {pick}(list_filter(fold.free, lambda f: f >= its.cpu))) AS pos FROM fold JOIN its ON its.cell = fold.cell AND its.item = fold.item + 1)) n),
done AS (SELECT vi_id, bool_and(NOT failed) AS ok FROM fold WHERE item > 0 GROUP BY vi_id)
SELECT cell, vi_id, vnode, CASE WHEN ok THEN host END AS host FROM fold JOIN done USING (vi_id) WHERE item > 0"""


def _alloc(spark, d, policy: str) -> DataFrame:
    _, nodes, _ = tables.order_requests(spark, d, None)
    orders, customer = table(spark, d, "orders"), table(spark, d, "customer")
    cells = orders.join(customer, F.col("o_custkey") == F.col("c_custkey")).select(F.col("o_orderkey").cast("long").alias("vi_id"), F.col("c_nationkey").cast("long").alias("cell"))
    vms = nodes.join(cells, "vi_id")
    want = vms.where("kind = 'vm'").groupBy("cell").agg(F.sum("cpu").alias("d"))
    supplier = table(spark, d, "supplier").select(F.col("s_suppkey").cast("long").alias("host"), F.col("s_nationkey").cast("long").alias("cell"))
    per = supplier.groupBy("cell").agg(F.count("*").alias("k"))
    hosts = supplier.join(want, "cell").join(per, "cell").select("cell", "host", F.lit("server").alias("kind"), F.expr("3 * d DIV (4 * k)").cast("long").alias("free"))
    return fit.allocate_nodes(vms, hosts, policy, cell="cell")


@query(_alloc_sql("list_min"))
def alloc_oblivious(spark, d):
    """Whole requests without paths, best-fit, all or nothing."""
    return _alloc(spark, d, "best")


@query(_alloc_sql("list_max"))
def alloc_oblivious_wf(spark, d):
    return _alloc(spark, d, "worst")


@query()
def w2_acceptance(spark, d):
    return measures.acceptance(simulator.vi_result(run_log(spark, d)))


@query()
def w2_vcpus(spark, d):
    return measures.vcpus(simulator.interval_log(run_log(spark, d)))


FOUR = ("1-BF", "1-WF", "2-WFBF", "4-WFBF")


@query()
def w3_server_frag(spark, d):
    return measures.fragmentation(simulator.interval_log(run_log(spark, d, FOUR)))


@query()
def w3_link_frag(spark, d):
    return measures.fragmentation(simulator.interval_log(run_log(spark, d, FOUR)), "links")


@query()
def w3_trace(spark, d):
    return measures.trace(simulator.interval_log(run_log(spark, d, FOUR)))


@query()
def w4_link_bands(spark, d):
    return measures.link_bands(simulator.link_log(run_log(spark, d, FOUR)))


# The published experiment at an eighth of its size: three topologies, eight variants, ten seeds, tree requests, an offered load of about 1.6 of what there is.
SEEDS, PER_SEED, GROUPS = tuple(range(10)), 24, 8


def grid_log(spark, variants=serial.VARIANTS, seeds=SEEDS) -> DataFrame:
    """One log of all runs with a column topology, run once a session. Clusters: flow on the tree-shaped fabric, K-Means with GROUPS centres on the others."""
    key = (spark.sparkContext.applicationId, variants, tuple(seeds))
    if key not in _logs:
        packed = [simulator.pack(*topologies.tree_requests(spark, PER_SEED, seed)).withColumn("seed", F.lit(seed)) for seed in seeds]
        requests = cut(reduce(DataFrame.unionAll, packed))
        out = None
        for g in (topologies.pod_clos(spark, 8), topologies.cube_modular(spark, 5, 2), topologies.recursive_cells(spark, 3, 2)):
            assign = cluster.cluster_once(g, r=1.3) if cluster.pick_clusterer(g.meta) == "mcl" else cluster.cluster_once(g, k=GROUPS)
            one = simulator.simulate(g, requests, variants, seeds, assign).withColumn("topology", F.lit(g.meta["name"]))
            out = one if out is None else out.unionAll(one)
        _logs[key] = out
    return _logs[key]


def _by_topology(spark, measure, read, variants=serial.VARIANTS) -> DataFrame:
    log, out = grid_log(spark, variants), None
    for name in ("pod_clos", "cube_modular", "recursive_cells"):
        one = measure(read(log.where(F.col("topology") == name))).withColumn("topology", F.lit(name))
        out = one if out is None else out.unionAll(one)
    return out


@query()
def w2_grid(spark, d):
    """Acceptance, mean and deviation over ten seeds, by topology and variant."""
    return _by_topology(spark, measures.seed_means, simulator.vi_result)


@query()
def w3_grid(spark, d):
    """Fragmentation by footprint of servers and links, by topology and variant, mean over seeds."""
    def traces(log):
        both = measures.trace(log).withColumn("what", F.lit("servers")).unionAll(measures.trace(log, "links").withColumn("what", F.lit("links")))
        return both.groupBy("scenario", "what", "bucket").agg(F.round(F.avg("fragmentation"), 6).alias("fragmentation"))

    return _by_topology(spark, traces, simulator.interval_log)


@query()
def w4_grid(spark, d):
    """Mean number of links in each band of load: three topologies by eight variants."""
    def bands(log):
        return measures.link_bands(log).groupBy("scenario").agg(*[F.round(F.avg(c), 4).alias(c) for c in measures.BANDS])

    return _by_topology(spark, bands, simulator.link_log)


@query()
def w5_time_by_size(spark, d):
    """Milliseconds by request size, clustering apart, on generated trees of 85 to 400 nodes and a fabric of 1,024 servers."""
    requests = cut(simulator.pack(*topologies.tree_requests(spark, 200, 3)))
    return measures.alloc_time(simulator.vi_result(simulator.simulate(topologies.pod_clos(spark, 16), requests, FOUR)))


@query()
def w5_grid(spark, d):
    """The same by topology and variant, all seeds."""
    return _by_topology(spark, measures.alloc_time, simulator.vi_result)


@query()
def w5_customers(spark, d):
    """The same on customers' trees, by size, placed one after the other on the network of suppliers."""
    requests = cut(simulator.pack(*tables.customer_requests(spark, d)))
    return measures.alloc_time(simulator.vi_result(simulator.simulate(tables.geo_tree(spark, d), requests, ("1-BF", "1-WF"), intervals=1)))


@query()
def w6_class_mix(spark, d):
    return measures.class_mix(simulator.vi_result(run_log(spark, d)))


@query()
def w6_grid(spark, d):
    def mix(results):
        return measures.class_mix(results).groupBy("scenario").agg(F.avg("medium").alias("medium"), F.avg("xlarge").alias("xlarge"))

    return _by_topology(spark, mix, simulator.vi_result)


@query()
def w7_cluster_quality(spark, d):
    """Flow against K-Means (k as suggested by servers over mean request size): cut, modularity, agreement with nations."""
    g = tables.geo_tree(spark, d)
    mean = table(spark, d, "lineitem").groupBy("l_orderkey").count().agg(F.avg("count")).first()[0]
    k = cluster.suggest_k(table(spark, d, "supplier").count(), mean)
    planted = _nations(g).withColumnRenamed("cluster", "label")
    out = None
    for how, a in (("kmeans", cluster.cluster_once(g, method="kmeans", k=k)), ("mcl", cluster.cluster_once(g))):
        one = measures.cluster_quality(g.edges, a).crossJoin(measures.agreement(a, planted)).withColumn("how", F.lit(how))  # one row each
        out = one if out is None else out.unionAll(one)
    return out


@query()
def w8_seed_means(spark, d):
    """Ten seeds on one topology, all variants."""
    return measures.seed_means(simulator.vi_result(grid_log(spark).where("topology = 'pod_clos'")))


DRAWS = """v AS (SELECT s AS seed, i AS vi_id FROM range(10) a(s), range(24) b(i)), f AS (SELECT *, 4 + ('0x' || substr(md5(seed || ':fan0:' || vi_id), 1, 8))::BIGINT * 4 // 4294967296 AS f,
('0x' || substr(md5(seed || ':arrive:' || vi_id), 1, 8))::BIGINT * 100 // 4294967296 AS arrive, 10 + ('0x' || substr(md5(seed || ':life:' || vi_id), 1, 8))::BIGINT * 41 // 4294967296 AS life, CASE WHEN ('0x' || substr(md5(seed || ':class:' || vi_id), 1, 8))::BIGINT * 2 // 4294967296 = 0 THEN 2 ELSE 4 END AS cpu FROM v)"""


@query(f"WITH {DRAWS}, e AS (SELECT seed, vi_id, unnest(range(1, 1 + f + f * f + f * f * f)) AS n FROM f), w AS (SELECT seed, vi_id, sum(CASE WHEN ('0x' || substr(md5(seed || ':bw:' || vi_id || '.' || n), 1, 8))::BIGINT * 2 // 4294967296 = 0 THEN 3 ELSE 30 END) AS bw FROM e GROUP BY 1, 2) SELECT CAST(f.seed AS INT) AS seed, vi_id, CAST(arrive AS INT) AS arrive, CAST(life AS INT) AS life, f * f * f AS vms, CAST(cpu * f * f * f AS BIGINT) AS cpu, CAST(cpu * cpu * f * f * f AS BIGINT) AS mem, CAST(bw AS BIGINT) AS bw FROM f JOIN w USING (seed, vi_id)")
def w9_draws(spark, d):
    """The request generator's draws: arrival, life, class, size and link bandwidths of ten seeds."""
    out = None
    for seed in SEEDS:
        meta, nodes, edges = topologies.tree_requests(spark, PER_SEED, seed)
        n = nodes.groupBy("vi_id").agg(F.count_if(F.col("kind") == "vm").alias("vms"), F.sum("cpu").alias("cpu"), F.sum("mem").alias("mem"))
        one = meta.join(n, "vi_id").join(edges.groupBy("vi_id").agg(F.sum("bw").alias("bw")), "vi_id").select("seed", "vi_id", "arrive", "life", "vms", "cpu", "mem", "bw")
        out = one if out is None else out.unionAll(one)
    return out


@query()
def w9_generated(spark, d):
    """Tree requests on the three generated topologies, all variants and seeds: acceptance of every run."""
    return _by_topology(spark, measures.acceptance, simulator.vi_result)


@query("SELECT * FROM (VALUES ('cube_modular', 1000::BIGINT, 1000::BIGINT, 375::BIGINT, 20::BIGINT, 256::BIGINT), ('pod_clos', 1000, 10000, 384, 20, 256), ('recursive_cells', 1000, 1000, 312, 20, 256)) t(topology, least, most, links, cpu, mem)")
def topo_profiles(spark, d):
    """Bandwidths and servers of the generated topologies."""
    out = None
    for g in (topologies.pod_clos(spark, 8), topologies.cube_modular(spark, 5, 2), topologies.recursive_cells(spark, 3, 2)):
        one = g.edges.agg(F.min("bw_cap").alias("least"), F.max("bw_cap").alias("most"), F.count("*").alias("links")).crossJoin(g.nodes.where("kind = 'server'").agg(F.max("cpu_cap").alias("cpu"), F.min("mem_cap").alias("mem"))).select(F.lit(g.meta["name"]).alias("topology"), "*")  # one row each
        out = one if out is None else out.unionAll(one)
    return out


@query()
def a14_cells_gap(spark, d):
    one, four = run_log(spark, d, ("1-WF",)), run_log(spark, d, ("1-WF",), cells=4)
    return measures.mode_gap(simulator.vi_result(one), simulator.vi_result(four))


@query()
def a15_path_cost(spark, d):
    return measures.path_cost(simulator.link_map(run_log(spark, d, FOUR)), tables.order_requests(spark, d)[2])


@query()
def a16_reject_reasons(spark, d):
    return measures.reject_reasons(simulator.vi_result(run_log(spark, d)))


@query("SELECT 0::BIGINT AS only_engine, 0::BIGINT AS only_baseline, 16::BIGINT AS runs")
def b8a_engine_equals_serial(spark, d):
    """Results and link maps of all eight variants by the engine and by the serial baseline: rows that only one has."""
    a, b = run_log(spark, d), run_log(spark, d, baseline=True)
    rows = lambda log: simulator.vi_result(log).select("scenario", "vi_id", F.lit(-1).alias("x"), F.lit(-1).alias("y"), F.concat_ws(":", "accepted", "reason").alias("z")).unionAll(simulator.link_map(log).select("scenario", "vi_id", "vedge", "hop", F.col("edge_id").cast("string")))
    x, y = rows(a), rows(b)
    runs = a.select("scenario").distinct().agg(F.count("*").alias("n")).crossJoin(b.select("scenario").distinct().agg(F.count("*").alias("m")))  # one row each
    return x.exceptAll(y).agg(F.count("*").alias("only_engine")).crossJoin(y.exceptAll(x).agg(F.count("*").alias("only_baseline"))).crossJoin(runs.select((F.col("n") + F.col("m")).alias("runs")))


@query()
def b13_retry(spark, d):
    """Rejected requests that come again, up to three times: acceptance beside that without."""
    requests = cut(simulator.pack(*tables.order_requests(spark, d)))
    again = simulator.simulate(tables.geo_tree(spark, d), requests, ("1-BF", "1-WF"), retry_rejected=3)
    both = measures.acceptance(simulator.vi_result(again)).withColumn("retries", F.lit(3))
    return both.unionAll(measures.acceptance(simulator.vi_result(run_log(spark, d, ("1-BF", "1-WF")))).withColumn("retries", F.lit(0)))


@query()
def tie_widest(spark, d):
    """Path cost when, of equally short paths, the one with most bandwidth left is taken."""
    g, requests = topologies.pod_clos(spark, 8), cut(simulator.pack(*topologies.tree_requests(spark, PER_SEED, 0)))
    out = None
    for tie in ("lex", "widest"):
        one = measures.acceptance(simulator.vi_result(simulator.simulate(g, requests, ("1-BF", "1-WF"), tie=tie))).withColumn("tie", F.lit(tie))
        out = one if out is None else out.unionAll(one)
    return out


@query()
def group_size_knob(spark, d):
    """Strategy 3 with groups of at most so many vCPUs: acceptance by the bound."""
    g, packed = topologies.cube_modular(spark, 5, 2), cut(simulator.pack(*topologies.tree_requests(spark, PER_SEED, 0)))
    out = None
    for most in (4, 12, 20):
        one = measures.acceptance(simulator.vi_result(simulator.simulate(g, packed, ("3-BF", "3-WF"), max_group_cpu=most))).withColumn("max_group_cpu", F.lit(most))
        out = one if out is None else out.unionAll(one)
    return out


# ---- measures over a mapping that the tables give, so that SQL can state them ----

#: Every order with lines is a request; each line's VM is hosted by its supplier and its link takes the supplier's and the nation's uplink. What is accepted follows from the order's key.
MAPPED = f"""{GEO}, lines AS (SELECT o_orderkey AS vi_id, row_number() OVER (PARTITION BY o_orderkey ORDER BY l_linenumber, l_suppkey, l_partkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS vnode, l_suppkey, s_nationkey, CASE WHEN l_linestatus = 'O' THEN 30 ELSE 3 END AS bw,
    CASE WHEN o_orderkey % 2 = 0 THEN 2 ELSE 4 END AS cpu, least(99, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) * 100 // 2404) AS arrive, 10 + o_orderkey % 41 AS life FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN supplier ON s_suppkey = l_suppkey),
res AS (SELECT vi_id, any_value(arrive) AS arrive, any_value(arrive) + any_value(life) AS depart, CASE WHEN vi_id % 2 = 0 THEN 'medium' ELSE 'xlarge' END AS vm_class, count(*) + 1 AS size, vi_id % 10 < 7 AS accepted, CASE vi_id % 10 WHEN 7 THEN 'node' WHEN 8 THEN 'link' WHEN 9 THEN 'expansion' ELSE '' END AS reason, count(*) * 0.5 + vi_id % 7 AS ms FROM lines GROUP BY vi_id),
t AS (SELECT unnest(range(100)) AS "interval"), ok AS (SELECT lines.* FROM lines JOIN res USING (vi_id) WHERE accepted),
hop AS (SELECT vi_id, vnode, arrive, life, bw, 0 AS hop, 100000 + l_suppkey AS edge_id FROM ok UNION ALL SELECT vi_id, vnode, arrive, life, bw, 1, 10000 + s_nationkey FROM ok),
onhost AS (SELECT "interval", l_suppkey, sum(cpu) AS cpu FROM ok JOIN t ON "interval" >= arrive AND "interval" < arrive + life GROUP BY 1, 2), onlink AS (SELECT "interval", edge_id, sum(bw) AS bw FROM hop JOIN t ON "interval" >= arrive AND "interval" < arrive + life GROUP BY 1, 2)"""


def mapped(spark, d):
    """(results, interval log, link log, link map, vi_edges) of the mapping that the tables give."""
    key = (spark.sparkContext.applicationId, d, "mapped")
    if key not in _logs:
        g = tables.geo_tree(spark, d)
        meta, nodes, edges = tables.order_requests(spark, d, None)
        vi = F.col("vi_id")
        size = nodes.groupBy("vi_id").agg(F.count("*").alias("size"))
        reason = F.when(vi % 10 == 7, "node").when(vi % 10 == 8, "link").when(vi % 10 == 9, "expansion").otherwise("")
        results = meta.join(size, "vi_id").select(F.lit("given").alias("scenario"), F.lit(0).alias("seed"), "vi_id", "arrive", "vm_class", "size", (vi % 10 < 7).alias("accepted"), reason.alias("reason"), ((F.col("size") - 1) * 0.5 + vi % 7).alias("ms"))
        from pyspark.sql import Window

        lines = table(spark, d, "lineitem").select(F.col("l_orderkey").cast("long").alias("vi_id"), F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*tables.LINE_ORDER)).cast("long").alias("vnode"), F.col("l_suppkey").alias("s_suppkey"))
        lines = lines.join(results.where("accepted").select("scenario", "seed", "vi_id"), "vi_id").join(table(spark, d, "supplier").select("s_suppkey", "s_nationkey"), "s_suppkey")
        node_map = lines.select("scenario", "seed", "vi_id", "vnode", (1000 + F.col("s_suppkey")).cast("long").alias("host"))
        route = F.posexplode(F.array((100_000 + F.col("s_suppkey")).cast("long"), (10_000 + F.col("s_nationkey")).cast("long"))).alias("hop", "edge_id")
        link_map = cut(lines.select("scenario", "seed", "vi_id", (F.col("vnode") - 1).alias("vedge"), route))
        log, links = measures.load_from_maps(results, meta, node_map, nodes, link_map, edges, g.nodes, g.edges)
        _logs[key] = (cut(results), cut(log), cut(links), link_map, edges)
    return _logs[key]


def _measure(name: str, sql: str):
    def add(f):
        def run(spark, d):
            out = f(*mapped(spark, d))
            return out.select(*[c for c in out.columns if c not in ("scenario", "seed")])

        run.__name__ = name
        run.__doc__ = f.__doc__
        query(f"WITH {MAPPED} {sql}")(run)
        return f

    return add


_measure("m_acceptance", "SELECT count(*) AS submitted, count(*) FILTER (accepted) AS n_accepted, round(100.0 * count(*) FILTER (accepted) / count(*), 6) AS rate FROM res")(lambda r, *_: measures.acceptance(r))
_measure("m_acceptance_over_time", 'SELECT CAST("interval" AS INT) AS "interval", count(*) FILTER (accepted) AS accepted, count(*) AS submitted, round(100.0 * count(*) FILTER (accepted) / count(*), 6) AS rate FROM t JOIN res ON arrive <= "interval" GROUP BY 1')(lambda r, log, *_: measures.acceptance_over_time(log).where("submitted > 0"))
_measure("m_vcpus", 'SELECT CAST("interval" AS INT) AS "interval", CAST(coalesce(sum(cpu), 0) AS BIGINT) AS vcpus FROM t LEFT JOIN onhost USING ("interval") GROUP BY 1')(lambda r, log, *_: measures.vcpus(log))
_measure("m_server_frag", 'SELECT CAST("interval" AS INT) AS "interval", round(100.0 * count(l_suppkey) / (SELECT count(*) FROM supplier), 6) AS fragmentation, round(100.0 * coalesce(sum(cpu), 0) / (SELECT sum(cpu_cap) FROM nodes), 6) AS footprint, count(l_suppkey) AS active FROM t LEFT JOIN onhost USING ("interval") GROUP BY 1')(lambda r, log, *_: measures.fragmentation(log))
_measure("m_link_frag", 'SELECT CAST("interval" AS INT) AS "interval", round(100.0 * count(edge_id) / (SELECT count(*) FROM edges), 6) AS fragmentation, round(100.0 * coalesce(sum(bw), 0) / (SELECT sum(bw_cap) FROM edges), 6) AS footprint, count(edge_id) AS active FROM t LEFT JOIN onlink USING ("interval") GROUP BY 1')(lambda r, log, *_: measures.fragmentation(log, "links"))
_measure("m_link_bands", """, b AS (SELECT "interval", CASE WHEN coalesce(bw, 0) = 0 THEN 'idle' WHEN 100.0 * bw / bw_cap <= 20 THEN 'to_20' WHEN 100.0 * bw / bw_cap <= 40 THEN 'to_40' WHEN 100.0 * bw / bw_cap <= 60 THEN 'to_60' WHEN 100.0 * bw / bw_cap <= 80 THEN 'to_80' ELSE 'over_80' END AS band FROM t CROSS JOIN edges LEFT JOIN onlink USING ("interval", edge_id))
SELECT CAST("interval" AS INT) AS "interval", """ + ", ".join(f"count(*) FILTER (band = '{x}') AS {x}" for x in measures.BANDS) + ' FROM b GROUP BY 1')(lambda r, log, links, *_: measures.link_bands(links))
_measure("m_alloc_time", "SELECT round(avg(ms), 6) AS mean_ms, round(regr_slope(ms, size), 6) AS ms_per_node, round(regr_r2(ms, size), 6) AS r2 FROM res")(lambda r, *_: measures.alloc_time(r).select("scenario", "seed", *[F.round(c, 6).alias(c) for c in ("mean_ms", "ms_per_node", "r2")]))
_measure("m_class_mix", "SELECT count(*) FILTER (vm_class = 'medium') AS medium, count(*) FILTER (vm_class = 'xlarge') AS xlarge FROM res WHERE accepted")(lambda r, *_: measures.class_mix(r))
_measure("m_reject_reasons", "SELECT reason, count(*) AS count FROM res WHERE NOT accepted GROUP BY reason")(lambda r, *_: measures.reject_reasons(r))
_measure("m_path_cost", "SELECT count(DISTINCT (vi_id, vnode)) AS routed, count(*) AS hops, round(count(*) * 1.0 / count(DISTINCT (vi_id, vnode)), 6) AS mean_hops, CAST(sum(bw) AS BIGINT) AS bw_hops FROM hop".replace("sum(bw)", "sum(bw)"))(lambda r, log, links, link_map, edges: measures.path_cost(link_map, edges).withColumn("bw_hops", F.col("bw_hops").cast("long")))
_measure("m_seed_means", ", s AS (SELECT vi_id % 10 AS seed, 100.0 * count(*) FILTER (vi_id % 3 <> 0) / count(*) AS rate FROM res GROUP BY 1) SELECT count(*) AS runs, round(avg(rate), 6) AS mean_rate, round(stddev_samp(rate), 6) AS sd_rate FROM s")(lambda r, *_: measures.seed_means(r.withColumn("seed", (F.col("vi_id") % 10).cast("int")).withColumn("accepted", F.col("vi_id") % 3 != 0)))
_measure("m_mode_gap", "SELECT count(*) FILTER (vi_id % 10 < 7 AND vi_id % 9 >= 6) AS only_first, count(*) FILTER (vi_id % 10 >= 7 AND vi_id % 9 < 6) AS only_second FROM res")(lambda r, *_: measures.mode_gap(r, r.withColumn("accepted", F.col("vi_id") % 9 < 6)))
_measure("m_trace", ', f AS (SELECT "interval", 100.0 * count(l_suppkey) / (SELECT count(*) FROM supplier) AS frag, 100.0 * coalesce(sum(cpu), 0) / (SELECT sum(cpu_cap) FROM nodes) AS foot FROM t LEFT JOIN onhost USING ("interval") GROUP BY 1) SELECT CASE WHEN round(foot, 6) >= 100 THEN 21 ELSE CAST(floor(round(foot, 6) / 5) AS BIGINT) + 1 END AS bucket, round(avg(round(frag, 6)), 6) AS fragmentation FROM f GROUP BY 1')(lambda r, log, *_: measures.trace(log))


# ---- costs of the kernels ----


def _timed(f) -> float:
    import time

    begin = time.perf_counter()
    f()
    return time.perf_counter() - begin


@query()
def a9_kernel_speed(spark, d):
    """Seconds of each kernel here and of its serial baseline on the same graph, and their ratio (graphs of this size are far below where a cluster pays)."""
    import numpy as np

    g = topologies.pod_clos(spark, 8)
    ids = {r[0]: i for i, r in enumerate(g.nodes.select("node_id").orderBy("node_id").collect())}
    arcs = [(ids[r["src"]], ids[r["dst"]]) for r in g.arcs().collect()]
    near = np.full((len(ids), len(ids)), np.inf)
    np.fill_diagonal(near, 0)
    for a, b in arcs:
        near[a, b] = 1
    adj: dict[int, list] = {}
    for a, b in arcs:
        adj.setdefault(a, []).append((b, 1))
    flow = (near <= 1).astype(float)
    run = lambda df: df.write.format("noop").mode("overwrite").save()
    pairs = {
        "pagerank": (lambda: run(rank.pagerank(g, rounds=10)), lambda: serial.pagerank(len(ids), arcs, rounds=10)),
        "local_capacity": (lambda: run(rank.local_capacity(g)), lambda: serial.local_capacity(dict.fromkeys(range(len(ids)), 20), [(a, b, 1000) for a, b in arcs if a < b])),
        "sssp": (lambda: run(paths.sssp(g, 0)), lambda: serial.dijkstra(adj, 0)),
        "all_pairs": (lambda: run(paths.apsp_blocked(g)), lambda: serial.kleene(near)),
        "kmeans": (lambda: run(cluster.kmeans_graph(g, GROUPS, distances="apsp")[0]), lambda: serial.kmeans_graph(serial.hop_distances(near), list(range(GROUPS)))),
        "mcl": (lambda: run(cluster.mcl_dense(g, r=1.3)), lambda: serial.mcl(flow / flow.sum(0), 2, 1.3)),
    }
    rows = [(name, *(round(_timed(f), 4) for f in both)) for name, both in pairs.items()]
    return spark.createDataFrame([(n, a, b, round(b / a, 6)) for n, a, b in rows], "kernel string, seconds double, serial_seconds double, speed_up double")


@query()
def a8_cluster_time(spark, d):
    """One-off seconds of clustering the network, by method and graph, as the session's cache has them."""
    cluster.cluster_once(tables.geo_tree(spark, d))
    cache = cluster._caches[spark.sparkContext.applicationId]
    return spark.createDataFrame([(k[0], k[1], round(t, 4)) for k, t in cache.seconds.items()], "graph string, method string, seconds double")


@query("""WITH e AS (SELECT DISTINCT l_suppkey, l_partkey FROM lineitem), s AS (SELECT CAST((SELECT count(DISTINCT l_suppkey) FROM e) + (SELECT count(DISTINCT l_partkey) FROM e) AS BIGINT) AS nodes, (SELECT count(*) FROM e) AS links)
SELECT kernel, nodes, links, CASE kernel WHEN 'dense' THEN nodes * nodes * 8 ELSE 2 * links * 24 END AS bytes FROM s, (VALUES ('dense'), ('sparse')) k(kernel)""")
def a12_largest(spark, d):
    """Bytes that a dense matrix and the arcs of the largest graph of the tables take; a dense matrix is held in tiles, arcs in rows."""
    g = tables.trade_bipartite(spark, d)
    out = g.nodes.agg(F.count("*").alias("nodes")).crossJoin(g.edges.agg(F.count("*").alias("links")))  # one row each
    n, m = F.col("nodes"), F.col("links")
    return out.select(F.explode(F.array(F.struct(F.lit("dense").alias("kernel"), (n * n * 8).alias("bytes")), F.struct(F.lit("sparse").alias("kernel"), (2 * m * 24).alias("bytes")))).alias("k"), "nodes", "links").select("k.kernel", "nodes", "links", "k.bytes")


LIVE = "WITH m AS (SELECT o_orderkey AS vi_id, CAST(least(99, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) * 100 // 2404) AS INT) AS arrive, CAST(10 + o_orderkey % 41 AS INT) AS life FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem))"


@query(f"{LIVE} SELECT CAST(t AS INT) AS \"interval\", count(*) AS live FROM m JOIN range(100) r(t) ON t >= arrive AND t < arrive + life GROUP BY 1")
def join_interval_live(spark, d):
    return measures.interval_live(tables.order_requests(spark, d, None)[0])


@query("""WITH lines AS (SELECT DISTINCT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents), s AS (SELECT line FROM lines WHERE length(line) > 20 GROUP BY line HAVING count(*) > 1)
SELECT quality, count(*) AS n, count(DISTINCT doc_id) AS docs FROM lines JOIN s USING (line) JOIN labels USING (doc_id) GROUP BY quality""")
def agg_component_labels(spark, d):
    """Shared lines by the quality label of their documents."""
    return tables.doc_lines(spark, d).join(table(spark, d, "labels"), "doc_id").groupBy("quality").agg(F.count("*").alias("n"), F.count_distinct("doc_id").alias("docs"))


@query("SELECT b.item_id, d.doc_id FROM benchmark b JOIN documents d ON contains(d.text, b.text)")
def doc_benchmark_links(spark, d):
    """Documents that hold a benchmark passage whole. The passages go to every task below Spark's broadcast threshold."""
    b = table(spark, d, "benchmark").select("item_id", F.col("text").alias("passage"))
    return table(spark, d, "documents").join(b, F.contains("text", "passage")).select("item_id", "doc_id")


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Acceptance by interval of best-fit and worst-fit placement."""
    return measures.acceptance_over_time(simulator.interval_log(run_log(spark, d, ("1-BF", "1-WF"))))
