"""Serial kernels and the placement of requests in exact order."""

from __future__ import annotations

import bisect
import hashlib
import heapq
from collections import deque
from dataclasses import dataclass, field

import numpy as np

VARIANTS = ("1-BF", "1-WF", "2-BFWF", "2-WFBF", "3-BF", "3-WF", "4-BFWF", "4-WFBF")
POLICY = {"BF": "best", "WF": "worst"}


# ---- kernels ----


def pagerank(n: int, arcs: list[tuple[int, int]], damping: float = 0.85, rounds: int = 50, jump=None) -> np.ndarray:
    src, dst = (np.array(x) for x in zip(*arcs)) if arcs else (np.zeros(0, int), np.zeros(0, int))
    out = np.bincount(src, minlength=n)
    jump = np.full(n, 1 / n) if jump is None else np.asarray(jump) / np.sum(jump)
    x = jump.copy()
    for _ in range(rounds):
        got = np.bincount(dst, x[src] / out[src], n) if len(src) else np.zeros(n)
        x = (1 - damping) * jump + damping * (got + x[out == 0].sum() * jump)
    return x


def local_capacity(cap: dict, edges: list[tuple[int, int, int]]) -> dict:
    bw = dict.fromkeys(cap, 0)
    for u, v, w in edges:
        bw[u] += w
        bw[v] += w
    return {n: c * bw[n] for n, c in cap.items()}


def fit(demands: list[int], free: dict[int, int], policy: str = "best") -> list[int | None]:
    """Hosts in item order by linear scans; lowers `free`."""
    out: list[int | None] = []
    for i, d in enumerate(demands):
        host = choose(free, d, policy, i)
        if host is not None:
            free[host] -= d
        out.append(host)
    return out


def choose(free: dict[int, int], demand: int, policy: str, item: int = 0) -> int | None:
    fits = [(f, h) for h, f in free.items() if f >= demand]
    if not fits:
        return None
    if policy == "best":
        return min(fits)[1]
    if policy == "worst":
        return max(fits, key=lambda x: (x[0], -x[1]))[1]
    if policy == "first":
        return min(h for _, h in fits)
    return min(fits, key=lambda x: hashlib.md5(f"{item}:{x[1]}".encode()).hexdigest())[1]


def best_fit_sorted(demands: list[int], free: dict[int, int]) -> list[int | None]:
    """Best-fit over a sorted list of (free, host), by bisection."""
    order = sorted((f, h) for h, f in free.items())
    out: list[int | None] = []
    for d in demands:
        at = bisect.bisect_left(order, (d, -1))
        if at == len(order):
            out.append(None)
            continue
        f, h = order.pop(at)
        bisect.insort(order, (f - d, h))
        out.append(h)
    return out


def worst_fit_heap(demands: list[int], free: dict[int, int]) -> list[int | None]:
    heap = [(-f, h) for h, f in free.items()]
    heapq.heapify(heap)
    out: list[int | None] = []
    for d in demands:
        if not heap or -heap[0][0] < d:
            out.append(None)
            continue
        f, h = heap[0]
        heapq.heapreplace(heap, (f + d, h))
        out.append(h)
    return out


def dijkstra(adj: dict[int, list[tuple[int, int]]], source: int) -> tuple[dict[int, int], dict[int, list[int]], dict[int, int]]:
    """Distances, all predecessors on shortest paths, numbers of shortest paths (positive weights)."""
    dist, preds, count, heap, done = {source: 0}, {source: []}, {source: 1}, [(0, source)], set()
    while heap:
        d, u = heapq.heappop(heap)
        if u in done:
            continue
        done.add(u)
        for v, w in adj.get(u, ()):
            if d + w < dist.get(v, 1 << 60):
                dist[v], preds[v], count[v] = d + w, [u], count[u]
                heapq.heappush(heap, (d + w, v))
            elif d + w == dist[v]:
                preds[v].append(u)
                count[v] += count[u]
    return dist, {k: sorted(p) for k, p in preds.items()}, count


def floyd_warshall(d: np.ndarray) -> np.ndarray:
    d = d.copy()
    for k in range(len(d)):
        np.minimum(d, d[:, k, None] + d[None, k], out=d)
    return d


def hop_distances(d: np.ndarray) -> np.ndarray:
    """All hop distances of a small graph, given 1 for links: a breadth-first search from every node."""
    n = len(d)
    out = np.full((n, n), np.inf)
    near = [np.flatnonzero(d[i] == 1) for i in range(n)]
    for s in range(n):
        out[s, s], queue = 0, deque([s])
        while queue:
            x = queue.popleft()
            for y in near[x]:
                if out[s, y] == np.inf:
                    out[s, y] = out[s, x] + 1
                    queue.append(y)
    return out


def kleene(d: np.ndarray, leaf: int = 16) -> np.ndarray:
    """Recursive closure over (min, +)."""
    n = len(d)
    if n <= leaf:
        return floyd_warshall(d)
    h = n // 2

    def mul(a, b):
        out = np.full((a.shape[0], b.shape[1]), np.inf)
        for k in range(a.shape[1]):
            np.minimum(out, a[:, k, None] + b[None, k], out=out)
        return out

    a = kleene(d[:h, :h], leaf)
    right, down = mul(a, d[:h, h:]), mul(d[h:, :h], a)
    e = kleene(np.minimum(d[h:, h:], mul(down, right)), leaf)
    r, c = mul(right, e), mul(e, down)
    return np.block([[np.minimum(a, mul(r, down)), r], [c, e]])


def kmeans_graph(d: np.ndarray, centres: list[int], max_iter: int = 20) -> tuple[np.ndarray, list[int]]:
    """Cluster numbers by position and the final centres, for a distance matrix; ties go to smaller numbers."""
    centres = list(centres)
    for _ in range(max_iter):
        near = d[:, centres].argmin(axis=1)
        new = []
        for c, at in enumerate(centres):
            members = np.flatnonzero(near == c)
            new.append(int(members[d[np.ix_(members, members)].sum(axis=1).argmin()]) if len(members) else at)
        if new == centres:
            break
        centres = new
    return near, centres


def mcl(m: np.ndarray, p: int = 2, r: float = 2.0, eps: float = 1e-5, max_iter: int = 100) -> np.ndarray:
    """Row of the largest value of every column, for a column-stochastic matrix."""
    for _ in range(max_iter):
        new = np.linalg.matrix_power(m, p) ** r
        new /= new.sum(axis=0)
        gap = np.abs(new - m).max()
        m = new
        if gap < eps:
            break
    return np.round(m, 9).argmax(axis=0)


# ---- placement ----


@dataclass
class Network:
    """A physical graph in plain dictionaries, with what is left of every capacity."""

    cpu: dict[int, int]
    mem: dict[int, int]
    links: dict[int, tuple[int, int, int]]  # edge_id: u, v, bandwidth
    switches: list[int]  # that may host virtual switches
    group: dict[int, int] = field(default_factory=dict)

    def __post_init__(self):
        self.free, self.free_mem, self.bw = dict(self.cpu), dict(self.mem), {e: w for e, (_, _, w) in self.links.items()}
        self.adj: dict[int, list[tuple[int, int]]] = {}
        for e, (u, v, _) in sorted(self.links.items()):
            self.adj.setdefault(u, []).append((v, e))
            self.adj.setdefault(v, []).append((u, e))
        for x in self.adj.values():
            x.sort()
        self.servers = sorted(n for n, c in self.cpu.items() if c > 0)
        self.members: dict[int, list[int]] = {}
        for n in self.servers:
            self.members.setdefault(self.group.get(n, -1), []).append(n)

    def pick_server(self, cpu: int, mem: int, policy: str, among: list[int]) -> int | None:
        best = None
        for n in among:
            f = self.free[n]
            if f >= cpu and self.free_mem[n] >= mem:
                # by CPU slack, then id; memory only has to fit
                key = (f, n) if policy == "best" else (-f, n)
                if best is None or key < best:
                    best = key
        return None if best is None else best[1]

    def pick_switch(self, need: int, among: list[int]) -> int | None:
        best = None
        for n in among:
            left = sum(self.bw[e] for _, e in self.adj.get(n, ()))
            if left >= need and (best is None or left > best[0]):
                best = (left, n)
        return None if best is None else best[1]

    def contracted(self) -> Network:
        """Groups as nodes, links between them merged, with what is left now."""
        links: dict[tuple[int, int], int] = {}
        for e, (u, v, _) in self.links.items():
            a, b = self.group.get(u, -1), self.group.get(v, -1)
            if a != b:
                links[min(a, b), max(a, b)] = links.get((min(a, b), max(a, b)), 0) + self.bw[e]
        return Network({}, {}, {i: (a, b, w) for i, ((a, b), w) in enumerate(sorted(links.items()))}, [])

    def path(self, a: int, b: int, need: int) -> list[int] | None:
        """Edges of the shortest path with enough bandwidth, the smallest by node ids; breadth-first from the target."""
        if a == b:
            return []
        dist, queue = {b: 0}, deque([b])
        while queue and a not in dist:
            x = queue.popleft()
            for y, e in self.adj.get(x, ()):
                if y not in dist and self.bw[e] >= need:
                    dist[y] = dist[x] + 1
                    queue.append(y)
        if a not in dist:
            return None
        out = []
        while a != b:
            for y, e in self.adj[a]:
                if self.bw[e] >= need and dist.get(y, 1 << 60) == dist[a] - 1:
                    out.append(e)
                    a = y
                    break
        return out

    def take(self, host: int, cpu: int, mem: int) -> None:
        self.free[host] -= cpu
        self.free_mem[host] -= mem


def place(net: Network, vnodes: list[tuple[int, str, int, int]], vedges: list[tuple[int, int, int, int]], variant: str, group: dict[int, int] | None = None):
    """Place one request: (node map, edge map, '') or (None, None, reason). vnodes: id, kind, cpu, mem; vedges: id, from, to, bandwidth;
    group: the group of every virtual node, for strategies 3 and 4.

    Nothing of a rejected request remains."""
    strategy, order = variant.split("-")
    first, second = POLICY[order[:2]], POLICY[order[-2:]]
    need = sum(b for *_, b in vedges)
    took: list[tuple[int, int, int]] = []
    used: list[tuple[int, int]] = []
    where: dict[int, int] = {}
    routes: dict[int, list[int]] = {}
    vms = [(v, c, m) for v, kind, c, m in vnodes if kind == "vm"]

    def put(vnode: int, host: int, cpu: int, mem: int) -> None:
        where[vnode] = host
        net.take(host, cpu, mem)
        took.append((host, cpu, mem))

    def undo(reason: str):
        for h, c, m in took:
            net.take(h, -c, -m)
        for e, b in used:
            net.bw[e] += b
        return None, None, reason

    switches = net.switches
    groups: list[list[tuple[int, int, int]]] = []
    label = group or {v: i for i, (v, *_) in enumerate(vnodes)}
    if strategy in "34":
        by: dict[int, list[tuple[int, int, int]]] = {}
        for vm in vms:
            by.setdefault(label[vm[0]], []).append(vm)
        groups = list(by.values())
    if strategy in "24":
        # coarse step: request nodes, or their groups, onto groups of servers
        room = {g: sum(net.free[n] for n in ns) for g, ns in net.members.items()}
        chosen: dict[int, int] = {}
        for part in groups or [[x] for x in vms]:
            want = sum(c for _, c, _ in part)
            g = choose(room, want, first)
            if g is None:
                return undo("coarse")
            room[g] -= want
            chosen |= {v: g for v, _, _ in part}
        if strategy == "4":
            site = {label[v]: g for v, g in chosen.items()}
            wanted: dict[tuple[int, int], int] = {}
            for _, x, y, b in vedges:
                p, q = label[x], label[y]
                if p != q and p in site and q in site:
                    wanted[min(p, q), max(p, q)] = wanted.get((min(p, q), max(p, q)), 0) + b
            small = net.contracted() if wanted else None
            for (p, q), b in sorted(wanted.items()):
                route = small.path(site[p], site[q], b)
                if route is None:
                    return undo("coarse")
                for x in route:
                    small.bw[x] -= b
        for v, c, m in vms:
            host = net.pick_server(c, m, second, net.members[chosen[v]])
            if host is None:
                return undo("expansion")
            put(v, host, c, m)
    elif strategy == "3":
        for part in groups:
            cpu, mem = sum(c for _, c, _ in part), sum(m for *_, m in part)
            host = net.pick_server(cpu, mem, first, net.servers)
            if host is None:
                return undo("node")
            for v, c, m in part:
                put(v, host, c, m)
    else:
        for v, c, m in vms:
            host = net.pick_server(c, m, first, net.servers)
            if host is None:
                return undo("node")
            put(v, host, c, m)
    for v, kind, _, _ in vnodes:
        if kind != "vm":
            host = net.pick_switch(need, switches)
            if host is None:
                return undo("node")
            where[v] = host
    for e, a, b, bw in vedges:
        route = net.path(where[a], where[b], bw)
        if route is None:
            return undo("link")
        for x in route:
            net.bw[x] -= bw
            used.append((x, bw))
        routes[e] = route
    return where, routes, ""


def simulate(net: Network, requests: list[dict], variant: str, intervals: int = 100, retry_rejected: int = 0) -> dict:
    """Discrete-event run. requests: vi_id, arrive, depart, vm_class, vnodes, vedges. Departures come first in an
    interval, then arrivals by id. Returns results, link and node maps, and a log row per interval."""
    import time

    due: dict[int, list] = {}
    coming: dict[int, list[dict]] = {}
    for r in requests:
        coming.setdefault(r["arrive"], []).append(r)
    results, nodes, links, log, link_log = [], [], [], [], []
    on_host, on_link = dict.fromkeys(net.servers, 0), dict.fromkeys(net.links, 0)
    submitted = accepted = live_cpu = 0
    all_cpu, all_bw = sum(net.cpu.values()), sum(w for *_, w in net.links.values())
    for t in range(intervals):
        for hosts, routes, cpu in due.pop(t, ()):
            for h, c, m in hosts:
                net.take(h, -c, -m)
                on_host[h] -= 1
            for x, b in routes:
                net.bw[x] += b
                on_link[x] -= 1
            live_cpu -= cpu
        for r in sorted(coming.get(t, ()), key=lambda r: r["vi_id"]):
            start = time.perf_counter()
            where, routes, reason = place(net, r["vnodes"], r["vedges"], variant, r.get("group"))
            ms = (time.perf_counter() - start) * 1000
            size = len(r["vnodes"])
            if where is None and r.get("tries", 0) < retry_rejected and t + 1 < intervals:
                coming.setdefault(t + 1, []).append(r | {"tries": r.get("tries", 0) + 1, "depart": r["depart"] + 1})
                continue
            submitted += 1
            results.append((r["vi_id"], r["arrive"], r["vm_class"], size, where is not None, reason, ms))
            if where is None:
                continue
            accepted += 1
            hosts = [(where[v], c, m) for v, kind, c, m in r["vnodes"] if kind == "vm"]
            bw = {e: b for e, _, _, b in r["vedges"]}
            taken = [(x, bw[e]) for e, route in routes.items() for x in route]
            cpu = sum(c for _, c, _ in hosts)
            for h, _, _ in hosts:
                on_host[h] += 1
            for x, _ in taken:
                on_link[x] += 1
            live_cpu += cpu
            due.setdefault(r["depart"], []).append((hosts, taken, cpu))
            nodes += [(r["vi_id"], v, h) for v, h in where.items()]
            links += [(r["vi_id"], e, hop, x) for e, route in routes.items() for hop, x in enumerate(route)]
        used_bw = {e: w - net.bw[e] for e, (_, _, w) in net.links.items()}
        log.append((t, accepted, submitted, live_cpu, sum(v > 0 for v in on_host.values()), sum(v > 0 for v in on_link.values()), live_cpu, sum(used_bw.values()), len(net.servers), len(net.links), all_cpu, all_bw))
        link_log += [(t, e, b, net.links[e][2]) for e, b in used_bw.items()]
    return {"vi_result": results, "node_map": nodes, "link_map": links, "interval_log": log, "link_log": link_log}


def exhaustive(demands: list[int], free: dict[int, int]) -> int:
    """Most hosts-feasible placements: the largest number of items that can be placed at all. Small inputs only (8 by 8)."""
    if len(demands) > 8 or len(free) > 8:
        raise ValueError("exhaustive search is for at most 8 items and 8 hosts")
    hosts, best = sorted(free), 0

    def go(i: int, left: dict[int, int], n: int) -> None:
        nonlocal best
        if n + len(demands) - i <= best:
            return
        if i == len(demands):
            best = n
            return
        for size in {left[h] for h in hosts if left[h] >= demands[i]}:
            h = next(h for h in hosts if left[h] == size)
            left[h] -= demands[i]
            go(i + 1, left, n + 1)
            left[h] += demands[i]
        go(i + 1, left, n)

    go(0, dict(free), 0)
    return best
