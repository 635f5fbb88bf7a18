"""Graphs and requests from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphplace.sources.model import PropertyGraph

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
#: The simulated workload has 3,000 requests: orders below this key. Queries about requests as such take all orders.
#: Then the first day, the days of all intervals and their number.
MAX_ORDER, FIRST_DAY, DAYS, INTERVALS = 3000, "1995-01-01", 2404, 100
LINE_ORDER = ("l_linenumber", "l_suppkey", "l_partkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def geo_tree(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Regions fully meshed, nations under regions, suppliers as servers under nations."""
    region, nation, supplier = (table(spark, sf_dir, t) for t in ("region", "nation", "supplier"))
    s_count = supplier.count()
    r_count = table(spark, sf_dir, "orders").where(F.col("o_orderkey") < MAX_ORDER).count()
    cpu = 12 * r_count // (5 * max(1, s_count))
    zero = F.lit(0).cast("long")
    nodes = (
        region.select(F.col("r_regionkey").cast("long").alias("node_id"), F.lit("switch").alias("kind"), F.lit("core").alias("tier"), zero.alias("cpu_cap"), zero.alias("mem_cap"), F.lit("region").alias("label"))
        .unionAll(nation.select((F.col("n_nationkey") + 100).cast("long"), F.lit("switch"), F.lit("agg"), zero, zero, F.col("n_nationkey").cast("string")))
        .unionAll(supplier.select((F.col("s_suppkey") + 1000).cast("long"), F.lit("server"), F.lit("server"), F.lit(cpu).cast("long"), F.lit(13 * cpu).cast("long"), F.col("s_nationkey").cast("string")))
    )
    a, b = region.select(F.col("r_regionkey").cast("long").alias("u")), region.select(F.col("r_regionkey").cast("long").alias("v"))
    pairs = a.join(F.broadcast(b), F.col("u") < F.col("v")).select("u", "v", F.lit(10_000).cast("long").alias("bw_cap"), (F.col("u") * 1000 + F.col("v")).alias("edge_id"))  # five regions
    up = nation.select(F.col("n_regionkey").cast("long").alias("u"), (F.col("n_nationkey") + 100).cast("long").alias("v"), F.lit(10_000).cast("long"), (F.col("n_nationkey") + 10_000).cast("long"))
    down = supplier.select((F.col("s_nationkey") + 100).cast("long").alias("u"), (F.col("s_suppkey") + 1000).cast("long").alias("v"), F.lit(100_000 // max(1, s_count)).cast("long"), (F.col("s_suppkey") + 100_000).cast("long"))
    edges = pairs.unionAll(up).unionAll(down).select("edge_id", "u", "v", "bw_cap")
    return PropertyGraph(nodes, edges, {"name": "geo_tree", "diameter": 5})


def trade_bipartite(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    """Suppliers and the parts they deliver; weight is the quantity."""
    lines = table(spark, sf_dir, "lineitem").groupBy(F.col("l_suppkey").cast("long").alias("u"), (F.col("l_partkey") + 1_000_000).cast("long").alias("v")).agg(F.sum(F.col("l_quantity").cast("long")).alias("bw_cap"))
    edges = lines.select((F.col("u") * 10_000_000 + F.col("v")).alias("edge_id"), "u", "v", "bw_cap")
    zero = F.lit(0).cast("long")
    nodes = edges.select(F.col("u").alias("node_id")).distinct().select("node_id", F.lit("server").alias("kind"), F.lit("supplier").alias("tier"), zero.alias("cpu_cap"), zero.alias("mem_cap"), F.lit("s").alias("label"))
    nodes = nodes.unionAll(edges.select(F.col("v").alias("node_id")).distinct().select("node_id", F.lit("switch"), F.lit("part"), zero, zero, F.lit("p")))
    return PropertyGraph(nodes, edges, {"name": "trade_bipartite"})


def cosupply(spark: SparkSession, sf_dir: str, m: int = 5) -> DataFrame:
    """(s, t, w): suppliers that share orders, each one's m strongest partners, both ways united."""
    each = table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_suppkey").cast("long").alias("s")).distinct()
    shared = each.join(each.withColumnRenamed("s", "t"), "l_orderkey").where("s <> t").groupBy("s", "t").agg(F.count("*").alias("w"))
    best = Window.partitionBy("s").orderBy(F.desc("w"), "t")
    kept = shared.withColumn("k", F.row_number().over(best)).where(F.col("k") <= m)
    return kept.select(F.least("s", "t").alias("s"), F.greatest("s", "t").alias("t"), "w").distinct()


def order_requests(spark: SparkSession, sf_dir: str, below: int | None = MAX_ORDER) -> tuple[DataFrame, DataFrame, DataFrame]:
    """A star request per order: vi_meta, vi_nodes, vi_edges; of all orders if `below` is None."""
    orders, lines = table(spark, sf_dir, "orders"), table(spark, sf_dir, "lineitem")
    if below is not None:
        orders, lines = orders.where(F.col("o_orderkey") < below), lines.where(F.col("l_orderkey") < below)
    numbered = lines.withColumn("vnode", F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*LINE_ORDER)).cast("long"))
    vi = orders.join(lines.select(F.col("l_orderkey").alias("o_orderkey")).distinct(), "o_orderkey")
    day = F.floor(F.datediff("o_orderdate", F.lit(FIRST_DAY).cast("date")) * INTERVALS / DAYS)
    meta = vi.select(F.col("o_orderkey").cast("long").alias("vi_id"), F.least(F.lit(INTERVALS - 1), day).cast("int").alias("arrive"), (10 + F.col("o_orderkey") % 41).cast("int").alias("life"), F.when(F.col("o_orderkey") % 2 == 0, "medium").otherwise("xlarge").alias("vm_class"))
    meta = meta.select("vi_id", "arrive", "life", (F.col("arrive") + F.col("life")).alias("depart"), "vm_class", F.lit(0).alias("seed"))
    cpu = F.when(F.col("l_orderkey") % 2 == 0, 2).otherwise(4).cast("long")
    vms = numbered.select(F.col("l_orderkey").cast("long").alias("vi_id"), "vnode", F.lit("vm").alias("kind"), cpu.alias("cpu"), (cpu * cpu).alias("mem"))
    switches = meta.select("vi_id", F.lit(0).cast("long").alias("vnode"), F.lit("vswitch").alias("kind"), F.lit(0).cast("long").alias("cpu"), F.lit(0).cast("long").alias("mem"))
    edges = numbered.select(F.col("l_orderkey").cast("long").alias("vi_id"), (F.col("vnode") - 1).alias("vedge"), F.lit(0).cast("long").alias("vu"), F.col("vnode").alias("vv"), F.when(F.col("l_linestatus") == "O", 30).otherwise(3).cast("long").alias("bw"))
    return meta, switches.unionAll(vms), edges


def customer_requests(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """A tree request per customer: the customer, its orders (switches), their lines (VMs), nodes numbered in that order."""
    orders = table(spark, sf_dir, "orders").select(F.col("o_custkey").cast("long").alias("vi_id"), "o_orderkey")
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linestatus", *[c for c in LINE_ORDER if c != "l_linestatus"])
    with_lines = orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey"))
    per = Window.partitionBy("vi_id").orderBy("o_orderkey")
    tops = with_lines.select("vi_id", "o_orderkey").distinct().withColumn("vnode", F.row_number().over(per).cast("long"))
    n_orders = tops.groupBy("vi_id").agg(F.count("*").alias("n_orders"))
    vms = with_lines.withColumn("k", F.row_number().over(Window.partitionBy("vi_id").orderBy("o_orderkey", *LINE_ORDER))).join(n_orders, "vi_id").join(tops.withColumnRenamed("vnode", "top"), ["vi_id", "o_orderkey"])
    cpu = F.when(F.col("vi_id") % 2 == 0, 2).otherwise(4).cast("long")
    zero = F.lit(0).cast("long")
    nodes = n_orders.select("vi_id", zero.alias("vnode"), F.lit("vswitch").alias("kind"), zero.alias("cpu"), zero.alias("mem"))
    nodes = nodes.unionAll(tops.select("vi_id", "vnode", F.lit("vswitch"), zero, zero)).unionAll(vms.select("vi_id", F.col("k") + F.col("n_orders"), F.lit("vm"), cpu, cpu * cpu))
    edges = tops.select("vi_id", (F.col("vnode") - 1).alias("vedge"), zero.alias("vu"), F.col("vnode").alias("vv"), F.lit(30).cast("long").alias("bw"))
    edges = edges.unionAll(vms.select("vi_id", F.col("k") + F.col("n_orders") - 1, "top", F.col("k") + F.col("n_orders"), F.when(F.col("l_linestatus") == "O", 30).otherwise(3).cast("long")))
    meta = n_orders.select("vi_id", F.lit(0).alias("arrive"), (10 + F.col("vi_id") % 41).cast("int").alias("life"), (10 + F.col("vi_id") % 41).cast("int").alias("depart"), F.when(F.col("vi_id") % 2 == 0, "medium").otherwise("xlarge").alias("vm_class"), F.lit(0).alias("seed"))
    return meta, nodes, edges


def conv_chain(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """A chain per conversation: vi_nodes, vi_edges."""
    turns = table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long").alias("vi_id"), F.col("turn").cast("long").alias("vnode"), F.when(F.col("role") == "system", "vswitch").otherwise("vm").alias("kind"), F.when(F.col("role") == "system", 0).otherwise(1 + F.length("text") % 4).cast("long").alias("cpu"))
    after = Window.partitionBy("vi_id").orderBy("vnode")
    links = turns.select("vi_id", F.col("vnode").alias("vu"), F.lead("vnode").over(after).alias("vv")).where("vv IS NOT NULL")
    return turns, links


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(page_id, href): the links of every page, repeats included."""
    found = table(spark, sf_dir, "pages").select("page_id", F.explode(F.expr("regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)")).alias("href"))
    return found


def knn(spark: SparkSession, sf_dir: str, k: int = 10) -> DataFrame:
    """(id, other, sim): k nearest by cosine. The right side is sent whole only below the broadcast threshold, else Spark shuffles it."""
    points = table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").alias("vec"))
    other = points.select(F.col("id").alias("other"), F.col("vec").alias("vec2"))
    dot = F.aggregate(F.zip_with("vec", "vec2", lambda a, b: a.cast("double") * b), F.lit(0.0), lambda s, x: s + x)
    pairs = points.join(other, F.col("id") != F.col("other")).select("id", "other", F.round(dot, 6).alias("sim"))
    best = Window.partitionBy("id").orderBy(F.desc("sim"), "other")
    return pairs.withColumn("k", F.row_number().over(best)).where(F.col("k") <= k).drop("k")


def doc_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, line): lines of over 20 characters that stand in more than one document."""
    lines = table(spark, sf_dir, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") > 20).distinct()
    shared = lines.groupBy("line").agg(F.count("*").alias("n")).where("n > 1").select("line")
    return lines.join(shared, "line").select("doc_id", "line")
