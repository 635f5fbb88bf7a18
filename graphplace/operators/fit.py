"""Best-fit and worst-fit, in several modes.

items(item, demand), hosts(host, free). Ties go to the smallest host id.
step: one reduction over the hosts for each item, for reference. fold: exact order, one pass over an ordered list of hosts. cells: exact
order within a cell by linear scans, cells in parallel. rounds: every waiting item proposes to its best host, hosts accept
along the order while capacity lasts. isolated: every item sees the hosts' first state.
"""

from __future__ import annotations

import bisect
import itertools
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphplace.operators import draws
from graphplace.operators.ordered import next_above, running
from graphplace.plans.iterate import cut

POLICIES = ("best", "worst", "first", "random")
#: fit_waves: the wave that places a smaller share of its items is the last; items of a cell that fills gaps, about.
WAVE_SHARE, CELL_ROWS = 0.25, 100_000


def _pick(policy: str):
    if policy == "best":
        return F.min_by("host", F.struct(F.col("free") - F.col("demand"), "host"))
    if policy == "worst":
        return F.max_by("host", F.struct(F.col("free") - F.col("demand"), -F.col("host")))
    if policy == "first":
        return F.min("host")
    return F.min_by("host", F.struct(F.md5(F.concat_ws(":", "item", "host").cast("binary")), "host"))


def fit_isolated(items: DataFrame, hosts: DataFrame, policy: str = "best") -> DataFrame:
    """(item, host): independent choices, a row for each id. Best, worst and first go by order (fit_isolated_sorted); the random policy draws for every pair that fits (draws.draw for whole numbers, blocks of pairs at a time)."""
    if policy != "random":
        return _sorted(items, hosts, policy).groupBy("item").agg(_pick(policy).alias("host"))
    whole = {"tinyint", "smallint", "int", "bigint"}
    if whole.issuperset(dict(items.select("item", "demand").dtypes).values()) and whole.issuperset(dict(hosts.select("host", "free").dtypes).values()):
        return draws.draw(items, hosts)
    pairs = items.join(hosts, F.col("demand") <= F.col("free"), "left")
    return pairs.groupBy("item").agg(_pick(policy).alias("host"))


def _sorted(items: DataFrame, hosts: DataFrame, policy: str, width: int = 1024) -> DataFrame:
    """(item, demand, host, free): the hosts that a policy can choose stand in order of what they have free; each demand takes the next one.

    Best: the smallest id of each free capacity. First: hosts with more free than all of smaller ids, so that the next one has the smallest id that fits. Worst: one host."""
    keys = hosts.where("free IS NOT NULL AND host IS NOT NULL").groupBy("free").agg(F.min("host").alias("host"))
    if policy == "worst":
        top = keys.agg(F.max_by(F.struct("host", "free"), "free").alias("payload"))
        found = items.crossJoin(F.broadcast(top)).withColumn("payload", F.when(F.col("demand") <= F.col("payload.free"), F.col("payload")))  # one row
    else:
        if policy == "first":
            ids = keys.groupBy("host").agg(F.max("free").alias("free"))
            keys = running(ids, "host", F.col("free"), F.max, "most", before=True, width=width).where("most IS NULL OR free > most")
        keys = keys.select(F.col("free").alias("x"), F.struct("host", "free").alias("payload"))
        near = next_above(items.select(F.col("demand").alias("x")), keys, width=width)
        found = items.join(near, F.col("demand") == F.col("x"), "left")
    return found.select("item", "demand", "payload.host", "payload.free")


def fit_isolated_sorted(items: DataFrame, hosts: DataFrame, policy: str = "best", width: int = 1024) -> DataFrame:
    """(item, host) as fit_isolated for best, worst and first, a row for each row of items, without pairs: distinct demands and free capacities meet in one ordered table that is
    cut into ranges of about `width` rows; a range that has no fitting host takes the first host of the next one."""
    return _sorted(items, hosts, policy, width).select("item", "host")


class _Fold:
    """Hosts in the policy's order while items lower what they have free: a list kept sorted, or for the first fit a tree of maxima. Ties go to the smaller position."""

    def __init__(self, free: list, policy: str):
        self.free, self.policy = [-1 if f is None else f for f in free], policy
        if policy == "first":
            self.size = 1 << max(0, len(free) - 1).bit_length()
            self.tree = [-1] * self.size + self.free + [-1] * (self.size - len(free))
            for i in range(self.size - 1, 0, -1):
                self.tree[i] = max(self.tree[2 * i], self.tree[2 * i + 1])
        else:
            self.sign = 1 if policy == "best" else -1
            self.order = sorted((self.sign * f, i) for i, f in enumerate(self.free))

    def take(self, demand: int | None) -> int:
        """The chosen position, lowered by the demand; -1 if it fits nowhere."""
        if demand is None or not self.free:
            return -1
        if self.policy == "first":
            if self.tree[1] < demand:
                return -1
            i = 1
            while i < self.size:
                i = 2 * i if self.tree[2 * i] >= demand else 2 * i + 1
            i -= self.size
        else:
            at = bisect.bisect_left(self.order, (demand, -1)) if self.sign > 0 else 0
            if at == len(self.order) or self.sign * self.order[at][0] < demand:
                return -1
            i = self.order[at][1]
        self.give(i, -demand)
        return i

    def give(self, i: int, amount: int) -> None:
        was, now = self.free[i], self.free[i] + amount
        self.free[i] = now
        if self.policy == "first":
            i += self.size
            self.tree[i] = now
            while i > 1:
                i //= 2
                self.tree[i] = max(self.tree[2 * i], self.tree[2 * i + 1])
        else:
            del self.order[bisect.bisect_left(self.order, (self.sign * was, i))]
            bisect.insort(self.order, (self.sign * now, i))


def _fold_cells(rows: DataFrame, hosts: DataFrame, cell: str | None, place, out: str) -> DataFrame:
    """place(rows in order of all their columns, ids of hosts in order, what they have free) for every cell with hosts (one cell if `cell` is None), a task each; returns columns of `out`."""
    names = [c for c in rows.columns if c != cell]

    def run(key, left, right):
        import pyarrow as pa

        if cell and not (left.num_rows and right.num_rows):
            return pa.table({n: pa.array([], pa.int64()) for n in ["__cell", *out]})
        left, right = left.sort_by([(n, "ascending") for n in names]), right.sort_by([("host", "ascending"), ("free", "ascending")])
        made = place([left[n].to_pylist() for n in names], right["host"].to_pylist(), right["free"].to_pylist())
        return pa.table({"__cell": pa.array([key[0].as_py()] * len(made[0]), pa.int64())} | {n: pa.array(c, pa.int64()) for n, c in zip(out, made)})

    out = out.split()
    at = (F.col(cell) if cell else F.lit(0)).cast("long").alias("__cell")
    a = rows.select(at, *[F.col(n).cast("long").alias(n) for n in names]).where("__cell IS NOT NULL")
    b = hosts.select(at, F.col("host").cast("long").alias("host"), F.col("free").cast("long").alias("free")).where("__cell IS NOT NULL")
    found = a.groupBy("__cell").cogroup(b.groupBy("__cell")).applyInArrow(run, ", ".join(f"{n} long" for n in ["__cell", *out]))
    return found.withColumnRenamed("__cell", cell) if cell else found.drop("__cell")


def fit_fold(items: DataFrame, hosts: DataFrame, policy: str = "best", cell: str | None = None) -> DataFrame:
    """(item, host): items one after the other by id, each lowering what its host has left. One pass per cell; an item costs a search in an ordered list of hosts."""

    def place(columns, ids, free):
        fold = _Fold(free, policy)
        at = [fold.take(d) for d in columns[1]]
        return columns[0], [ids[i] if i >= 0 else None for i in at]

    return _fold_cells(items.select(*[cell] if cell else [], "item", "demand"), hosts, cell, place, "item host")


def fit_cells(items: DataFrame, hosts: DataFrame, policy: str = "best", cell: str = "cell") -> DataFrame:
    """(cell, item, host): exact order within a cell; items and hosts carry the cell. Cells are the unit of parallelism."""

    def place(left, right):
        import pyarrow as pa

        from graphplace.baselines.serial import fit

        its = sorted(zip(left["item"].to_pylist(), left["demand"].to_pylist()))
        free = dict(zip(right["host"].to_pylist(), right["free"].to_pylist()))
        got = fit([d for _, d in its], free, policy)
        at = (left[cell] if left.num_rows else right[cell])[0].as_py()
        return pa.table({"cell": pa.array([at] * len(its), pa.int64()), "item": pa.array([i for i, _ in its], pa.int64()), "host": pa.array(got, pa.int64())})

    a, b = items.select(F.col(cell).cast("long").alias(cell), "item", "demand"), hosts.select(F.col(cell).cast("long").alias(cell), "host", "free")
    return a.groupBy(cell).cogroup(b.groupBy(cell)).applyInArrow(place, "cell long, item long, host long").withColumnRenamed("cell", cell)


def fit_rounds(items: DataFrame, hosts: DataFrame, policy: str = "worst") -> DataFrame:
    """(item, host): rounds of proposals. Approximates the serial order; items without a fitting host end with null.

    Rounds go on until one places nothing: a host's first proposal always fits, so then no waiting item fits any host."""
    waiting, free, done = cut(items.select("item", "demand")), cut(hosts.select("host", "free")), None
    for turn in itertools.count(1):
        choice = fit_isolated(waiting, free, policy).where("host IS NOT NULL").join(waiting, "item")
        used = F.sum("demand").over(Window.partitionBy("host").orderBy("item"))
        won = cut(choice.withColumn("used", used).join(free, "host").where("used <= free").select("item", "host", "demand"))
        if won.limit(1).count() == 0:
            break
        done = won if done is None else done.unionAll(won)
        if turn % 50 == 0:  # one table instead of a long union
            done = cut(done)
        waiting = cut(waiting.join(won, "item", "left_anti"))
        free = cut(free.join(won.groupBy("host").agg(F.sum("demand").alias("took")), "host", "left").select("host", (F.col("free") - F.coalesce("took", F.lit(0))).alias("free")))
    out = items.select("item")
    return out.withColumn("host", F.lit(None).cast("long")) if done is None else out.join(done.select("item", "host"), "item", "left")


def fit_multi(items: DataFrame, hosts: DataFrame, policy: str = "best") -> DataFrame:
    """(item, host) for items(item, cpu, mem) and hosts(host, cpu_free, mem_free): slack of CPU, then of memory, then id.

    Distinct demands meet distinct amounts of free CPU, of which each knows its most memory; within the amount that a demand gets, memory is found by order. Hosts are not paired with items."""
    held = cut(hosts.where("host IS NOT NULL AND cpu_free IS NOT NULL AND mem_free IS NOT NULL").groupBy("cpu_free", "mem_free").agg(F.min("host").alias("host")))
    levels = held.groupBy("cpu_free").agg(F.max("mem_free").alias("most"), F.max_by("host", "mem_free").alias("top"))
    asked = items.where("cpu IS NOT NULL AND mem IS NOT NULL").select("cpu", "mem").distinct().repartition(items.sparkSession.sparkContext.defaultParallelism)
    level = asked.join(F.broadcast(levels), (F.col("cpu") <= F.col("cpu_free")) & (F.col("mem") <= F.col("most")))  # distinct amounts of CPU
    pick = F.min_by if policy == "best" else F.max_by
    level = level.groupBy("cpu", "mem").agg(pick(F.struct("cpu_free", "most", "top"), "cpu_free").alias("l")).select("cpu", "mem", "l.*")
    if policy == "best":
        level = cut(level)
        near = next_above(level.select("cpu_free", F.col("mem").alias("x")), held.select("cpu_free", F.col("mem_free").alias("x"), F.struct("host", "mem_free").alias("payload")), ("cpu_free",))
        near = near.select(F.col("cpu_free").alias("c"), "x", "payload.*").withColumnRenamed("host", "top")
        level = level.drop("top").join(near, (F.col("cpu_free") == F.col("c")) & (F.col("mem") == F.col("x"))).select("cpu", "mem", "cpu_free", F.col("mem_free").alias("most"), "top")
    rows = items.join(level.select(F.col("cpu").alias("c"), F.col("mem").alias("m"), "cpu_free", F.col("most").alias("mem_free"), F.col("top").alias("host")), (F.col("cpu") == F.col("c")) & (F.col("mem") == F.col("m")), "left")
    slack = (F.col("cpu_free") - F.col("cpu"), F.col("mem_free") - F.col("mem"))
    best = F.min_by("host", F.struct(*slack, "host")) if policy == "best" else F.max_by("host", F.struct(*slack, -F.col("host")))
    return rows.groupBy("item").agg(best.alias("host"))


def fit_scored(items: DataFrame, hosts: DataFrame, score: Column, fits: Column, largest: bool = False) -> DataFrame:
    """(item, host) by a user's score over columns of both sides but the ids: the least (or largest) among the hosts where `fits` holds, rounded to 9 digits; ties to the smaller id.

    Items that agree in all columns are scored once, against one host of those that agree in all columns; so give no columns that the score does not read."""
    asks, has = [c for c in items.columns if c != "item"], [c for c in hosts.columns if c != "host"]
    one = cut(hosts.groupBy(*has).agg(F.min("host").alias("host")))
    kinds = cut(items.select(*asks).distinct()).repartition(4 * items.sparkSession.sparkContext.defaultParallelism)
    value = F.round(score.cast("double"), 9)
    best = F.max_by("host", F.struct(value, -F.col("host"))) if largest else F.min_by("host", F.struct(value, "host"))
    found = kinds.join(one, fits, "left").groupBy(*asks).agg(best.alias("host"), (F.max if largest else F.min)(value).alias("__v"))
    same = reduce(lambda a, b: a & b, [F.col(c).eqNullSafe(F.col(f"__{c}")) for c in asks], F.lit(True))
    rows = items.join(found.select(*[F.col(c).alias(f"__{c}") for c in asks], "host", "__v"), same)
    again = F.max_by("host", F.struct("__v", -F.col("host"))) if largest else F.min_by("host", F.struct("__v", "host"))
    return rows.groupBy("item").agg(again.alias("host"))


def objective(load: float = 0.0, latency: float = 0.0, energy: float = 0.0) -> Column:
    """A weighted sum to be minimised over hosts(free, cap, hops, active): the load after placing, hops to the request, and hosts that would be switched on."""
    after = 1 - (F.col("free") - F.col("demand")) / F.col("cap")
    return load * after + latency * F.col("hops") + energy * F.when(F.col("active"), 0).otherwise(1)


def allocate_nodes(vi_nodes: DataFrame, hosts: DataFrame, policy: str = "best", kind_rule: str = "match", cell: str | None = None) -> DataFrame:
    """(vi_id, vnode, host): path-oblivious allocation of whole requests, one after the other by id, VMs by id; a request of which one VM fits nowhere gets
    nothing and leaves nothing (host null in all its rows).

    vi_nodes(vi_id, vnode, kind, cpu), hosts(host, kind, free). kind_rule 'match' places VMs on servers and virtual switches on switches, whose demand is 0; 'any' places both
    anywhere. One pass per cell, in which a VM costs a search in an ordered list of hosts and a rejected request gives back what it took; cells run in parallel."""
    keys = [cell] if cell else []
    vms, servers = (vi_nodes.where("kind = 'vm'"), hosts.where("kind = 'server'")) if kind_rule == "match" else (vi_nodes, hosts)

    def place(columns, ids, free):
        fold, got = _Fold(free, policy), []
        for _, request in itertools.groupby(zip(*columns), key=lambda r: r[0]):
            cpus, taken = [r[2] for r in request], []
            for cpu in cpus:
                i = fold.take(cpu)
                if i < 0:
                    break
                taken.append((i, cpu))
            if len(taken) < len(cpus):
                for i, cpu in reversed(taken):
                    fold.give(i, cpu)
            got += [ids[i] for i, _ in taken] if len(taken) == len(cpus) else [None] * len(cpus)
        return columns[0], columns[1], got

    return _fold_cells(vms.select(*keys, "vi_id", "vnode", "cpu"), servers, cell, place, "vi_id vnode host")


def fit_waves(items: DataFrame, hosts: DataFrame, policy: str = "worst") -> DataFrame:
    """(item, host): items fill hosts in waves, so that waves do not grow with hosts. Approximates the serial order; an item ends with null only if it fits no host that is left.

    In a wave the hosts that fit the least demand stand in the policy's order with running sums of what they have free, the items by id with running sums of demand; an item
    goes to the host in whose stretch it lies whole. Stretches meet in one ordered table, by two-step running sums. The wave that places less than WAVE_SHARE of the items that it saw
    is the last of these: what is left of the hosts then is gaps, which _fill_gaps gives away."""
    from graphplace.operators.csr import prefix_sum

    waiting, free, done = cut(items.select("item", F.col("demand").cast("long").alias("demand"))), cut(hosts.select("host", F.col("free").cast("long").alias("free"))), []
    while True:
        least, most = _least_most(waiting, free)
        if least is None or most is None or least > most:
            break
        open_ = waiting.where(F.col("demand") <= most)
        # whole-number keys that keep the policy's order: free capacity, then id by place
        order = Window.partitionBy("free").orderBy("host")
        fits = free.where(F.col("free") >= least).withColumn("k", F.row_number().over(order))
        rank = fits.withColumn("key", F.when(F.lit(policy == "worst"), -F.col("free")).otherwise(F.col("free")) * F.lit(1 << 20) + F.col("k"))
        placed_hosts = prefix_sum(rank, "key", "free", "begin", 1 << 30).select("host", "free", "begin", (F.col("begin") + F.col("free")).alias("end"))
        placed_items = prefix_sum(open_, "item", "demand", "begin").select("item", "demand", "begin", (F.col("begin") + F.col("demand")).alias("end"))
        width = max(1, int((free.agg(F.sum("free")).first()[0] or 1) // 64))
        h = placed_hosts.withColumn("b", F.explode(F.sequence(F.floor(F.col("begin") / width), F.floor((F.col("end") - 1) / width)))).select("b", "host", F.col("begin").alias("hb"), F.col("end").alias("he"))
        i = placed_items.withColumn("b", F.floor(F.col("begin") / width))
        won = i.join(h, "b").where("begin >= hb AND `end` <= he").select("item", "host", "demand")
        won = cut(won)
        seen, placed = open_.count(), won.count()
        if placed:
            done.append(won)
            waiting, free = _after(waiting, free, won)
        if placed < WAVE_SHARE * seen:
            done += _fill_gaps(waiting, free, policy)
            break
    out = items.select("item")
    return out.join(reduce(DataFrame.unionAll, done).select("item", "host"), "item", "left") if done else out.withColumn("host", F.lit(None).cast("long"))


def _least_most(waiting: DataFrame, free: DataFrame) -> tuple[int | None, int | None]:
    return waiting.agg(F.min("demand")).first()[0], free.agg(F.max("free")).first()[0]


def _after(waiting: DataFrame, free: DataFrame, won: DataFrame) -> tuple[DataFrame, DataFrame]:
    """What waits and what hosts have free after won(item, host, demand)."""
    took = won.groupBy("host").agg(F.sum("demand").alias("took"))
    left = free.join(took, "host", "left").select("host", (F.col("free") - F.coalesce("took", F.lit(0))).alias("free"))
    return cut(waiting.join(won, "item", "left_anti")), cut(left)


def _fill_gaps(waiting: DataFrame, free: DataFrame, policy: str) -> list[DataFrame]:
    """Tables of (item, host, demand): items and hosts are dealt to cells of about CELL_ROWS items, each cell goes in exact order, a task each; what is left meets in an eighth as many cells,
    at last in one, after which no waiting item fits any host.

    Of items with equal demand the first ones by id are placed, since hosts only get fuller: an item can be skipped if those up to it ask for more than the cell has free."""
    cells, made = 0, []

    def place(columns, ids, room):
        fold = _Fold(room, policy)
        at = [fold.take(d) for d in columns[1]]
        held = [n for n, i in enumerate(at) if i >= 0]
        return [columns[0][n] for n in held], [ids[at[n]] for n in held], [columns[1][n] for n in held]

    while cells != 1:
        least, most = _least_most(waiting, free)
        if least is None or most is None or least > most:
            break
        asks, has = waiting.where(F.col("demand") <= most), free.where(F.col("free") >= least)
        wanted = max(1, -(-asks.count() // CELL_ROWS))
        cells = min(wanted, max(1, cells // 8)) if cells else wanted
        deal = lambda c: F.pmod(F.xxhash64(c, F.lit(cells)), F.lit(cells)).alias("cell")  # noqa: B023, E731
        asks, has = asks.select(deal("item"), "item", "demand"), has.select(deal("host"), "host", "free")
        room = has.groupBy("cell").agg(F.sum("free").alias("room"))
        nth = F.row_number().over(Window.partitionBy("cell", "demand").orderBy("item"))
        asks = asks.join(F.broadcast(room), "cell").withColumn("nth", nth).where("nth * demand <= room").select("cell", "item", "demand")  # room: a row for each cell
        made.append(won := cut(_fold_cells(asks, has, "cell", place, "item host demand").select("item", "host", "demand")))
        waiting, free = _after(waiting, free, won)
    return made


def fit_step(items: list[tuple[int, int]], hosts: DataFrame, policy: str = "best") -> dict[int, int | None]:
    """Reference: a Spark reduction for each item."""
    taken: dict[int, int] = {}
    out: dict[int, int | None] = {}
    for item, demand in items:
        used = F.create_map([F.lit(x) for kv in taken.items() for x in kv]) if taken else None
        free = F.col("free") - F.coalesce(used[F.col("host")], F.lit(0)) if taken else F.col("free")
        row = hosts.select("host", free.alias("free"), F.lit(demand).alias("demand"), F.lit(item).alias("item")).where("demand <= free").agg(_pick(policy).alias("h")).first()
        out[item] = row["h"]
        if row["h"] is not None:
            taken[row["h"]] = taken.get(row["h"], 0) + demand
    return out
