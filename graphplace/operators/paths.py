"""Shortest paths: frontier rounds from one or many sources, and all pairs over (min, +)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphplace.plans.iterate import cut
from graphplace.sources.model import PropertyGraph


def weighted_arcs(g: PropertyGraph, weight: Column | None = None, admit: Column | None = None) -> DataFrame:
    arcs = g.arcs()
    arcs = arcs.where(admit) if admit is not None else arcs
    return arcs.select("src", "dst", (weight if weight is not None else F.lit(1)).cast("long").alias("w"))


def sssp_many(g: PropertyGraph, sources: DataFrame, weight: Column | None = None, admit: Column | None = None, max_iter: int = 1000, targets: DataFrame | None = None) -> DataFrame:
    """(source, node, dist) of every reached node. Only nodes whose distance fell go on; unreached nodes have no row.

    targets(source, node), for hop counts, ends a source's search once all its targets are reached."""
    arcs = cut(weighted_arcs(g, weight, admit))
    state = cut(sources.select(F.col("source"), F.col("source").alias("node"), F.lit(0).cast("long").alias("dist"), F.lit(True).alias("active")))
    for _ in range(max_iter):
        frontier = state.where("active")
        if targets is not None:
            open_ = targets.join(state.select("source", "node"), ["source", "node"], "left_anti").select("source").distinct()
            frontier = frontier.join(open_, "source", "left_semi")
        relaxed = frontier.join(arcs, frontier["node"] == arcs["src"]).groupBy("source", F.col("dst").alias("node")).agg(F.min(F.col("dist") + F.col("w")).alias("new"))
        both = state.select("source", "node", "dist").join(relaxed, ["source", "node"], "full")
        better = F.col("dist").isNull() | (F.col("new") < F.col("dist"))
        state = cut(both.select("source", "node", F.when(better, F.col("new")).otherwise(F.col("dist")).alias("dist"), F.coalesce(better & F.col("new").isNotNull(), F.lit(False)).alias("active")))
        if state.where("active").limit(1).count() == 0:
            break
    return state.select("source", "node", "dist")


def sssp(g: PropertyGraph, source: int, **kw) -> DataFrame:
    one = g.nodes.where(F.col("node_id") == source).select(F.col("node_id").alias("source"))
    return sssp_many(g, one, **kw).select("node", "dist")


def all_preds(g: PropertyGraph, dist: DataFrame, weight: Column | None = None, admit: Column | None = None) -> DataFrame:
    """(source, node, dist, preds, n_paths): every node before on a shortest path, and how many shortest paths there are.

    Paths are counted level by level, as sums over predecessors."""
    arcs = weighted_arcs(g, weight, admit)
    tight = dist.join(arcs, dist["node"] == arcs["src"]).select("source", F.col("node").alias("pred"), F.col("dst").alias("node"), (F.col("dist") + F.col("w")).alias("dist"))
    tight = cut(tight.join(dist, ["source", "node", "dist"]))
    preds = tight.groupBy("source", "node").agg(F.array_sort(F.collect_set("pred")).alias("preds"))
    counts = cut(dist.where("node = source").select("source", "node", F.lit(1).cast("long").alias("n_paths")))
    level = counts
    while True:
        # a node is ready when all its predecessors are counted
        told = tight.join(counts.select("source", F.col("node").alias("pred"), "n_paths"), ["source", "pred"], "left")
        ready = told.groupBy("source", "node").agg(F.sum("n_paths").alias("n_paths"), F.count_if(F.expr("n_paths IS NULL")).alias("missing")).where("missing = 0")
        level = cut(ready.select("source", "node", "n_paths").join(counts, ["source", "node"], "left_anti"))
        if level.limit(1).count() == 0:
            break
        counts = cut(counts.unionAll(level))
    rows = dist.join(preds, ["source", "node"], "left").join(counts, ["source", "node"])
    return rows.select("source", "node", "dist", F.coalesce("preds", F.array().cast("array<bigint>")).alias("preds"), "n_paths")


def extract_path(state: DataFrame, max_hops: int = 64) -> DataFrame:
    """(source, node, path): one selected path for every row of all_preds(), each time by the smallest predecessor."""
    step = state.select("source", "node", F.get("preds", F.lit(0)).alias("pred"))
    paths = step.select("source", "node", F.array("node").alias("path"), "pred")
    for i in range(max_hops):
        if paths.where("pred IS NOT NULL").limit(1).count() == 0:
            break
        up = step.select(F.col("source").alias("s"), F.col("node").alias("p"), F.col("pred").alias("next"))
        grown = paths.join(up, (F.col("source") == F.col("s")) & (F.col("pred") == F.col("p")), "left")
        paths = cut(grown.select("source", "node", F.when(F.col("pred").isNotNull(), F.concat(F.array("pred"), "path")).otherwise(F.col("path")).alias("path"), F.col("next").alias("pred")))
    return paths.select("source", "node", "path")


# ---- leaves: nodes with links to one other node only; no shortest path leads through them ----


def split_leaves(g: PropertyGraph, weight: Column | None = None) -> tuple[PropertyGraph, DataFrame, bool]:
    """The graph without its leaves, ends(node, at, away, back) of all nodes, and whether there are leaves. A leaf stands at its neighbour, with the distances to it and back; every other
    node at itself. So d(i, j) of different nodes is away of i, the distance of where they stand, and back of j. Of two nodes that have only each other, the smaller one is no leaf."""
    arcs = cut(weighted_arcs(g, weight).where("src <> dst").groupBy("src", "dst").agg(F.min("w").alias("w")))
    near = arcs.select(F.col("src").alias("node"), F.col("dst").alias("other")).unionAll(arcs.select("dst", "src")).groupBy("node").agg(F.min("other").alias("at"), F.max("other").alias("last"))
    single = near.where("at = last").select("node", "at")
    leaves = single.join(single.select(F.col("node").alias("mate")), F.col("at") == F.col("mate"), "left").where("mate IS NULL OR node > at").select("node", "at")
    leaves = leaves.join(arcs.select(F.col("src").alias("node"), F.col("dst").alias("at"), F.col("w").alias("away")), ["node", "at"]).join(arcs.select(F.col("dst").alias("node"), F.col("src").alias("at"), F.col("w").alias("back")), ["node", "at"])
    nodes = g.nodes.select(F.col("node_id").alias("node"))
    ends = nodes.join(leaves, "node", "left").select("node", F.coalesce("at", "node").alias("at"), *[F.coalesce(c, F.lit(0).cast("long")).alias(c) for c in ("away", "back")])
    ends = cut(ends)
    gone = ends.where("node <> at").select("node")
    if gone.limit(1).count() == 0:
        return g, ends, False
    edges = g.edges
    for c in ("u", "v"):
        edges = edges.join(gone.withColumnRenamed("node", c), c, "left_anti")
    core = PropertyGraph(g.nodes.join(gone.withColumnRenamed("node", "node_id"), "node_id", "left_anti"), edges.select(*g.edges.columns), g.meta)
    return core, ends, True


def join_leaves(m: DataFrame, ends: DataFrame) -> DataFrame:
    """(i, j, d) of all nodes, for m(i, j, d) of those where ends stand."""
    near = m.select(F.col("i").alias("a"), F.col("j").alias("b"), F.col("d").alias("between")).join(ends.select(F.col("at").alias("a"), F.col("node").alias("i"), "away"), "a")
    near = near.repartition(4 * m.sparkSession.sparkContext.defaultParallelism)  # a row of these makes one for every leaf of b
    rows = near.join(ends.select(F.col("at").alias("b"), F.col("node").alias("j"), "back"), "b")
    return rows.select("i", "j", F.when(F.col("i") == F.col("j"), 0).otherwise(F.col("away") + F.col("between") + F.col("back")).cast("long").alias("d"))


# ---- all pairs ----


def minplus_mul(a: DataFrame, b: DataFrame) -> DataFrame:
    """(i, j, d): the least sum over the inner index."""
    return a.select("i", F.col("j").alias("k"), F.col("d").alias("da")).join(b.select(F.col("i").alias("k"), "j", F.col("d").alias("db")), "k").groupBy("i", "j").agg(F.min(F.col("da") + F.col("db")).alias("d"))


def minplus_add(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.unionByName(b).groupBy("i", "j").agg(F.min("d").alias("d"))


def distance_matrix(g: PropertyGraph, weight: Column | None = None) -> DataFrame:
    """One-step distances, zeros on the diagonal."""
    arcs = weighted_arcs(g, weight).groupBy(F.col("src").alias("i"), F.col("dst").alias("j")).agg(F.min("w").alias("d"))
    zero = g.nodes.select(F.col("node_id").alias("i"), F.col("node_id").alias("j"), F.lit(0).cast("long").alias("d"))
    return minplus_add(arcs, zero)


def apsp_squaring(g: PropertyGraph, weight: Column | None = None) -> DataFrame:
    """(i, j, d) by squaring until nothing changes: as many rounds as the logarithm of the longest path's hops. Leaves are joined to the squared matrix of the others."""
    core, ends, some = split_leaves(g, weight)
    if some:
        return join_leaves(_squaring(core, weight), ends)
    return _squaring(g, weight)


def _squaring(g: PropertyGraph, weight: Column | None) -> DataFrame:
    m = cut(distance_matrix(g, weight))
    while True:
        new = cut(minplus_mul(m, m))
        changed = new.join(m.withColumnRenamed("d", "was"), ["i", "j"], "left").where("was IS NULL OR d < was").limit(1).count()
        if not changed:
            return new
        m = new


def apsp_frontier(g: PropertyGraph, weight: Column | None = None) -> DataFrame:
    found = sssp_many(g, g.nodes.select(F.col("node_id").alias("source")), weight)
    return found.select(F.col("source").alias("i"), F.col("node").alias("j"), F.col("dist").alias("d"))


# Blocks: the matrix as rows (bi, bj, tile) with tiles of b by b doubles in bytes; missing tiles are all infinite.

MAX_DENSE_NODES = 200_000


def to_blocks(g: PropertyGraph, b: int, weight: Column | None = None) -> tuple[DataFrame, DataFrame, int]:
    """Tiles, the numbering (node, at) of nodes by id, and the number of block rows. Refuses graphs whose dense matrix is out of reach."""
    from graphplace.operators.csr import prefix_sum

    n = g.nodes.count()
    if n > MAX_DENSE_NODES:
        raise ValueError(f"{n} nodes: a dense matrix needs n^2 cells; use apsp_squaring or sssp_many")
    number = cut(prefix_sum(g.nodes.select(F.col("node_id").alias("node"), F.lit(1).cast("long").alias("one")), "node", "one", "at").select("node", "at"))
    m = distance_matrix(g, weight)
    cells = m.join(number.select(F.col("node").alias("i"), F.col("at").alias("r")), "i").join(number.select(F.col("node").alias("j"), F.col("at").alias("c")), "j")
    cells = cells.select(F.floor(F.col("r") / b).alias("bi"), F.floor(F.col("c") / b).alias("bj"), (F.col("r") % b).alias("x"), (F.col("c") % b).alias("y"), F.col("d").cast("double").alias("d"))

    def fill(key, part):
        import numpy as np
        import pyarrow as pa

        t = np.full((b, b), np.inf)
        t[part["x"].to_numpy(), part["y"].to_numpy()] = part["d"].to_numpy()
        return pa.table({"bi": pa.array([key[0].as_py()]), "bj": pa.array([key[1].as_py()]), "tile": pa.array([t.tobytes()], pa.binary())})

    return cells.groupBy("bi", "bj").applyInArrow(fill, "bi long, bj long, tile binary"), number, -(-n // b)


def _tile_ops(b: int):
    import numpy as np

    def load(x):
        return np.frombuffer(x, np.float64).reshape(b, b).copy()

    def times(x, y):
        out = np.full((b, b), np.inf)
        for k in range(b):
            np.minimum(out, x[:, k, None] + y[None, k], out=out)
        return out

    def closed(t):
        np.fill_diagonal(t, np.minimum(t.diagonal(), 0))
        for k in range(b):
            np.minimum(t, t[:, k, None] + t[None, k], out=t)
        return t

    return load, times, closed


def block_mul(a: DataFrame, c: DataFrame, b: int) -> DataFrame:
    """Tiles of the (min, +) product: a join on the inner block number, tile products in numpy, a minimum by target tile."""

    def multiply(batches):
        import pyarrow as pa

        load, times, _ = _tile_ops(b)
        for batch in batches:
            tiles = [times(load(x.as_py()), load(y.as_py())).tobytes() for x, y in zip(batch["ta"], batch["tb"])]
            yield pa.RecordBatch.from_arrays([batch["bi"], batch["bj"], pa.array(tiles, pa.binary())], ["bi", "bj", "tile"])

    pairs = a.select("bi", F.col("bj").alias("k"), F.col("tile").alias("ta")).join(c.select(F.col("bi").alias("k"), "bj", F.col("tile").alias("tb")), "k")
    return block_add(pairs.select("bi", "bj", "ta", "tb").mapInArrow(multiply, "bi long, bj long, tile binary"), None, b)


def block_add(a: DataFrame, c: DataFrame | None, b: int) -> DataFrame:
    def least(key, part):
        import numpy as np
        import pyarrow as pa

        load = _tile_ops(b)[0]
        out = load(part["tile"][0].as_py())
        for x in part["tile"][1:]:
            np.minimum(out, load(x.as_py()), out=out)
        return pa.table({"bi": pa.array([key[0].as_py()]), "bj": pa.array([key[1].as_py()]), "tile": pa.array([out.tobytes()], pa.binary())})

    both = a if c is None else a.unionByName(c)
    return both.groupBy("bi", "bj").applyInArrow(least, "bi long, bj long, tile binary")


def _quarter(m: DataFrame, r: tuple[int, int], c: tuple[int, int]) -> DataFrame:
    return m.where((F.col("bi") >= r[0]) & (F.col("bi") < r[1]) & (F.col("bj") >= c[0]) & (F.col("bj") < c[1]))


def apsp_kleene(g: PropertyGraph, b: int = 16, weight: Column | None = None) -> DataFrame:
    """(i, j, d) by recursion over block ranges, which runs in the driver and plans block operations; single tiles are closed by
    Floyd-Warshall. Node numbers are padded with unreachable ones, so any graph will do."""
    tiles, number, blocks = to_blocks(g, b, weight)

    def close(m: DataFrame, lo: int, hi: int) -> DataFrame:
        if hi - lo == 1:

            def leaf(batches):
                import pyarrow as pa

                load, _, closed = _tile_ops(b)
                for batch in batches:
                    yield pa.RecordBatch.from_arrays([batch["bi"], batch["bj"], pa.array([closed(load(t.as_py())).tobytes() for t in batch["tile"]], pa.binary())], ["bi", "bj", "tile"])

            return cut(m.mapInArrow(leaf, "bi long, bj long, tile binary"))
        mid = (lo + hi) // 2
        one, two = (lo, mid), (mid, hi)
        first = close(_quarter(m, one, one), lo, mid)
        right = cut(block_mul(first, _quarter(m, one, two), b))
        down = cut(block_mul(_quarter(m, two, one), first, b))
        last = close(cut(block_add(_quarter(m, two, two), block_mul(down, right, b), b)), mid, hi)
        # paths from the first half into the second and back: through the closed second half
        right, back = cut(block_mul(right, last, b)), cut(block_mul(last, down, b))
        first = cut(block_add(first, block_mul(right, down, b), b))
        return cut(first.unionByName(right).unionByName(back).unionByName(last))

    return from_blocks(close(cut(tiles), 0, blocks), number, b)


def from_blocks(m: DataFrame, number: DataFrame, b: int) -> DataFrame:
    def spread(batches):
        import numpy as np
        import pyarrow as pa

        load = _tile_ops(b)[0]
        for batch in batches:
            for bi, bj, t in zip(batch["bi"].to_pylist(), batch["bj"].to_pylist(), batch["tile"]):
                t = load(t.as_py())
                x, y = np.nonzero(np.isfinite(t))
                yield pa.RecordBatch.from_arrays([pa.array(bi * b + x), pa.array(bj * b + y), pa.array(t[x, y].astype(np.int64))], ["r", "c", "d"])

    cells = m.mapInArrow(spread, "r long, c long, d long")
    return cells.join(number.select(F.col("node").alias("i"), F.col("at").alias("r")), "r").join(number.select(F.col("node").alias("j"), F.col("at").alias("c")), "c").select("i", "j", "d")


#: Tiles of a pivot row and column together that are sent whole to every task; beyond, they are joined by exchange.
PIVOT_BYTES = 64 << 20


def tile_size(n: int) -> int:
    """About four tiles a side, of 64 to 1,024 nodes."""
    return min(1024, max(64, -(-n // 4)))


def apsp_blocked(g: PropertyGraph, b: int | None = None, weight: Column | None = None) -> DataFrame:
    """(i, j, d) by blocked Floyd-Warshall: for each pivot block, close it, update its row and column, then all else.

    Every tile is a row from the start, so a round updates tiles where they are: each meets one tile of the pivot's column and one of its row, without any grouping.
    Leaves have no tiles; they are joined to the matrix of the others."""
    core, ends, some = split_leaves(g, weight)
    if some:
        return join_leaves(_blocked(core, b, weight), ends)
    return _blocked(g, b, weight)


def _blocked(g: PropertyGraph, b: int | None, weight: Column | None) -> DataFrame:
    b = b or tile_size(g.nodes.count())
    tiles, number, blocks = to_blocks(g, b, weight)
    spark = g.nodes.sparkSession
    every = spark.range(blocks).select(F.col("id").alias("bi")).join(F.broadcast(spark.range(blocks).select(F.col("id").alias("bj"))))  # blocks^2 rows of numbers
    m = cut(every.join(tiles, ["bi", "bj"], "left"))
    near = 2 * blocks * b * b * 8 <= PIVOT_BYTES
    part = "bi long, bj long, tile binary"

    def columns(batch, made):
        import pyarrow as pa

        return pa.RecordBatch.from_arrays([batch["bi"], batch["bj"], pa.array(made, pa.binary())], ["bi", "bj", "tile"])

    def tile(x):
        import numpy as np

        return np.full((b, b), np.inf) if x.as_py() is None else _tile_ops(b)[0](x.as_py())

    for k in range(blocks):

        def lines(batches, k=k):
            import numpy as np

            _, times, closed = _tile_ops(b)
            for batch in batches:
                made = []
                for bi, bj, t, p in zip(batch["bi"].to_pylist(), batch["bj"].to_pylist(), batch["tile"], batch["pivot"]):
                    p, t = closed(tile(p)), tile(t)
                    made.append((p if bi == bj == k else np.minimum(t, times(p, t)) if bi == k else np.minimum(t, times(t, p))).tobytes())
                yield columns(batch, made)

        def rest(batches, k=k):
            import numpy as np

            _, times, _ = _tile_ops(b)
            for batch in batches:
                made = []
                for bi, bj, t, c, r in zip(batch["bi"].to_pylist(), batch["bj"].to_pylist(), batch["tile"], batch["tc"], batch["tr"]):
                    c, r = tile(c), tile(r)
                    made.append((r if bi == k else c if bj == k else np.minimum(tile(t), times(c, r))).tobytes())
                yield columns(batch, made)

        cross = m.where((F.col("bi") == k) | (F.col("bj") == k))
        pivot = m.where((F.col("bi") == k) & (F.col("bj") == k)).select(F.col("tile").alias("pivot"))
        cross = cut(cross.crossJoin(F.broadcast(pivot)).mapInArrow(lines, part))  # one tile
        col, row = cross.where(F.col("bj") == k).select("bi", F.col("tile").alias("tc")), cross.where(F.col("bi") == k).select("bj", F.col("tile").alias("tr"))
        col, row = (F.broadcast(col), F.broadcast(row)) if near else (col, row)
        m = cut(m.join(col, "bi").join(row, "bj").select("bi", "bj", "tile", "tc", "tr").mapInArrow(rest, part))
    return from_blocks(m, number, b)
