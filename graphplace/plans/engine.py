"""Placement of requests on one cell of the network: arrays over compressed sparse rows, vectorised reductions, frontier searches by level.

Clusters of the network and groups of the requests come from outside (operators.cluster); nothing here clusters.
"""

from __future__ import annotations

import heapq
import time
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np

POLICY = {"BF": "best", "WF": "worst"}
FAR = np.iinfo(np.int64).max
KEPT_BYTES = 64 << 20
#: Requests whose rows are kept until they are handed on.
CHUNK = 2048


@dataclass(eq=False)
class Request:
    """One request graph: VMs and virtual switches in order of id, links in order of id; group has a number per virtual node."""

    vi_id: int
    arrive: int
    depart: int
    vm_class: str
    vnode: np.ndarray
    is_vm: np.ndarray
    cpu: np.ndarray
    mem: np.ndarray
    vedge: np.ndarray
    vu: np.ndarray
    vv: np.ndarray
    bw: np.ndarray
    group: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))


def _rows(u: np.ndarray, v: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Offsets, targets and link numbers of the sparse rows of undirected links, each row in order of target."""
    src, dst, link = np.concatenate([u, v]), np.concatenate([v, u]), np.tile(np.arange(len(u)), 2)
    order = np.lexsort((link, dst, src))
    return np.searchsorted(src[order], np.arange(n + 1)), dst[order], link[order]


class Fabric:
    """Nodes, links and what is left of the links."""

    def __init__(self, ids: np.ndarray, u: np.ndarray, v: np.ndarray, cap: np.ndarray):
        self.ids, self.cap, self.left = ids, cap, cap.copy()
        self.begin, self.to, self.link = _rows(np.searchsorted(ids, u), np.searchsorted(ids, v), len(ids))
        slots = list(zip(self.to.tolist(), self.link.tolist()))
        self.near = [slots[i:j] for i, j in zip(self.begin[:-1], self.begin[1:])]
        self.kept: dict[int, np.ndarray] = {}

    def _slots(self, nodes: np.ndarray) -> np.ndarray:
        first, n = self.begin[nodes], self.begin[nodes + 1] - self.begin[nodes]
        return np.repeat(first - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())

    def _hops(self, b: int) -> np.ndarray:
        """Hops from every node to b over all links, whatever is left of them; kept for as many targets as KEPT_BYTES hold."""
        found = self.kept.get(b)
        if found is None:
            found, front, hops = np.full(len(self.ids), -1, np.int16), np.array([b]), 0
            found[b] = 0
            while len(front):
                hops += 1
                reached = np.unique(self.to[self._slots(front)])
                front = reached[found[reached] < 0]
                found[front] = hops
            if (len(self.kept) + 1) * found.nbytes > KEPT_BYTES:
                self.kept.clear()
            self.kept[b] = found
        return found

    def _direct(self, a: int, b: int, need: int) -> list[int] | None:
        """The smallest path by ids among those as short as if no link were full, if a walk finds it without a dead end."""
        hops, out = self._hops(b), []
        while a != b:
            for to, link in self.near[a]:
                if self.left[link] >= need and hops[to] == hops[a] - 1:
                    out.append(link)
                    a = to
                    break
            else:
                return None
        return out

    def path(self, a: int, b: int, need: int, tie: str = "lex") -> list[int] | None:
        """Link numbers of a shortest path with enough bandwidth left. lex: the smallest by node ids; widest: of the shortest, the one whose
        narrowest link has most left, then the smallest by ids."""
        if a == b:
            return []
        if self._hops(b)[a] < 0:
            return None
        if tie == "lex" and (found := self._direct(a, b, need)) is not None:
            return found
        dist = np.full(len(self.ids), -1)
        dist[b], front, hops = 0, np.array([b]), 0
        wide = np.zeros(len(self.ids), np.int64)
        wide[b] = FAR
        while dist[a] < 0:
            slots = self._slots(front)
            slots = slots[self.left[self.link[slots]] >= need]
            hops += 1
            reached = self.to[slots]
            new = np.unique(reached[dist[reached] < 0])
            if not len(new):
                return None
            dist[new] = hops
            if tie == "widest":
                back = self._slots(new)
                owner = np.repeat(new, self.begin[new + 1] - self.begin[new])
                fits = (dist[self.to[back]] == hops - 1) & (self.left[self.link[back]] >= need)
                np.maximum.at(wide, owner[fits], np.minimum(wide[self.to[back[fits]]], self.left[self.link[back[fits]]]))
            front = new
        out = []
        while a != b:
            slots = np.arange(self.begin[a], self.begin[a + 1])
            links = self.link[slots]
            fits = (self.left[links] >= need) & (dist[self.to[slots]] == dist[a] - 1)
            if tie == "widest":
                fits &= np.minimum(wide[self.to[slots]], self.left[links]) == wide[a]
            at = slots[fits][0]
            out.append(int(self.link[at]))
            a = int(self.to[at])
        return out


class Cell:
    """Servers, switches and links of one cell, and the books of what is left."""

    def __init__(self, nodes: list[tuple], edges: list[tuple], cluster: dict[int, int], switches: list[int]):
        nodes = sorted(nodes)
        self.ids = np.array([n[0] for n in nodes], np.int64)
        self.cpu = np.array([n[1] for n in nodes], np.int64)
        self.free, self.room = self.cpu.copy(), np.array([n[2] for n in nodes], np.int64)
        edges = sorted(edges)
        self.edge_ids = np.array([e[0] for e in edges], np.int64)
        u, v, cap = (np.array([e[i] for e in edges], np.int64) for i in (1, 2, 3))
        self.net = Fabric(self.ids, u, v, cap)
        self.servers = np.flatnonzero(self.cpu > 0)
        self.switches = np.searchsorted(self.ids, np.array(sorted(switches), np.int64))
        # clusters in order of id; a node without one stands alone behind the others
        of = np.array([cluster.get(int(i), -1) for i in self.ids], np.int64)
        self.names = np.unique(of)
        self.of = np.searchsorted(self.names, of)
        with_server = np.unique(self.of[self.servers])
        self.groups = [(int(c), self.servers[self.of[self.servers] == c]) for c in with_server]
        self.at = {c: i for i, (c, _) in enumerate(self.groups)}
        # the contracted network: links between clusters, merged
        cu, cv = self.of[np.searchsorted(self.ids, u)], self.of[np.searchsorted(self.ids, v)]
        self.across = np.flatnonzero(cu != cv)
        pairs, self.merged = np.unique(np.stack([np.minimum(cu, cv), np.maximum(cu, cv)], 1)[self.across], axis=0, return_inverse=True)
        self.merged = self.merged.reshape(-1)
        self.coarse = Fabric(np.arange(len(self.names)), pairs[:, 0], pairs[:, 1], np.zeros(len(pairs), np.int64)) if len(pairs) else None

    def pick(self, cpu: int, mem: int, policy: str, among: np.ndarray) -> int | None:
        """One reduction over the servers: least or most free CPU of those that fit, the smallest id of equals."""
        free = self.free[among]
        fits = (free >= cpu) & (self.room[among] >= mem)
        if not fits.any():
            return None
        at = np.where(fits, free, FAR).argmin() if policy == "best" else np.where(fits, free, -1).argmax()
        return int(among[at])

    def pick_switch(self, need: int) -> int | None:
        """The switch with most bandwidth left on its links, if that is enough."""
        if not len(self.switches):
            return None
        left = np.add.reduceat(np.append(self.net.left[self.net.link], 0), self.net.begin[:-1])
        left[self.net.begin[:-1] == self.net.begin[1:]] = 0
        at = left[self.switches].argmax()
        return int(self.switches[at]) if left[self.switches[at]] >= need else None

    def take(self, host: int, cpu: int, mem: int) -> None:
        self.free[host] -= cpu
        self.room[host] -= mem


def _choose(room: np.ndarray, want: int, policy: str) -> int | None:
    fits = room >= want
    if not fits.any():
        return None
    return int(np.where(fits, room, FAR).argmin() if policy == "best" else np.where(fits, room, -1).argmax())


def place(cell: Cell, r: Request, variant: str, tie: str = "lex"):
    """(hosts, paths, '') by position of virtual node and link, or (None, None, reason); nothing of a rejected request remains."""
    strategy, order = variant.split("-")
    first, second = POLICY[order[:2]], POLICY[order[-2:]]
    vms = np.flatnonzero(r.is_vm)
    hosts = np.full(len(r.vnode), -1)
    taken: list[tuple[int, int]] = []
    paths: list[list[int]] = []

    def put(v: int, host: int) -> None:
        hosts[v] = host
        cell.take(host, r.cpu[v], r.mem[v])
        taken.append((host, v))

    def undo(reason: str):
        for host, v in taken:
            cell.take(host, -r.cpu[v], -r.mem[v])
        for route, need in zip(paths, r.bw):
            cell.net.left[route] += need
        return None, None, reason

    group = r.group if strategy in "34" and len(r.group) else np.arange(len(r.vnode))
    parts = [vms[group[vms] == k] for k in dict.fromkeys(group[vms].tolist())] if strategy in "34" else [vms[i : i + 1] for i in range(len(vms))]
    if strategy in "24":
        rooms = np.array([cell.free[ns].sum() for _, ns in cell.groups])
        chosen = np.full(len(r.vnode), -1)
        by_group: dict[int, int] = {}
        for part in parts:
            want = r.cpu[part].sum()
            at = _choose(rooms, want, first)
            if at is None:
                return undo("coarse")
            rooms[at] -= want
            chosen[part] = at
            by_group[int(group[part[0]])] = cell.groups[at][0]
        if strategy == "4" and not _coarse_paths(cell, r, group, by_group):
            return undo("coarse")
        for v in vms:
            host = cell.pick(r.cpu[v], r.mem[v], second, cell.groups[chosen[v]][1])
            if host is None:
                return undo("expansion")
            put(v, host)
    elif strategy == "3":
        for part in parts:
            host = cell.pick(r.cpu[part].sum(), r.mem[part].sum(), first, cell.servers)
            if host is None:
                return undo("node")
            for v in part:
                put(v, host)
    else:
        for v in vms:
            host = cell.pick(r.cpu[v], r.mem[v], first, cell.servers)
            if host is None:
                return undo("node")
            put(v, host)
    for v in np.flatnonzero(~r.is_vm):
        host = cell.pick_switch(r.bw.sum())
        if host is None:
            return undo("node")
        hosts[v] = host
    at_u, at_v = np.searchsorted(r.vnode, r.vu), np.searchsorted(r.vnode, r.vv)
    for a, b, need in zip(hosts[at_u], hosts[at_v], r.bw):
        route = cell.net.path(int(a), int(b), need, tie)
        if route is None:
            return undo("link")
        cell.net.left[route] -= need
        paths.append(route)
    return hosts, paths, ""


def _coarse_paths(cell: Cell, r: Request, group: np.ndarray, by_group: dict[int, int]) -> bool:
    """Whether the contracted request's links find paths on the contracted network, one after the other in order of groups.

    Links of groups without VMs are left to the second step, as such groups have no cluster."""
    if cell.coarse is None:
        return True
    gu, gv = group[np.searchsorted(r.vnode, r.vu)], group[np.searchsorted(r.vnode, r.vv)]
    need: dict[tuple[int, int], int] = {}
    for a, b, w in zip(gu.tolist(), gv.tolist(), r.bw.tolist()):
        if a != b and a in by_group and b in by_group:
            need[min(a, b), max(a, b)] = need.get((min(a, b), max(a, b)), 0) + w
    if not need:
        return True
    cell.coarse.left = np.bincount(cell.merged, cell.net.left[cell.across], len(cell.coarse.cap)).astype(np.int64)
    for (a, b), w in sorted(need.items()):
        route = cell.coarse.path(by_group[a], by_group[b], w)
        if route is None:
            return False
        cell.coarse.left[route] -= w
    return True


def events(cell: Cell, requests: Iterable[Request], variant: str, intervals: int = 100, retry: int = 0, tie: str = "lex") -> Iterator[tuple[str, list]]:
    """Discrete-event run: in an interval first the departures, then the arrivals by id. A rejected request may come again in the next interval, `retry` times.

    `requests` come in order of arrival and id and are read one after the other; only those that hold something, or come again, are kept. Yields (kind, rows), at most some thousand requests
    at a time, of vi_result, node_map, link_map and interval_log, and ('link_log', four columns) for each interval."""
    stream = iter(requests)
    ahead = next(stream, None)
    due: dict[int, list] = {}
    again: list[tuple[Request, int]] = []
    on_host, on_link = np.zeros(len(cell.ids), np.int64), np.zeros(len(cell.edge_ids), np.int64)
    submitted = accepted = 0

    def arrivals(t: int) -> Iterator[tuple[Request, int]]:
        nonlocal ahead
        while ahead is not None and ahead.arrive <= t:
            if ahead.arrive == t:
                yield ahead, 0
            ahead = next(stream, None)

    for t in range(intervals):
        for r, hosts, paths in due.pop(t, ()):
            vm = np.flatnonzero(r.is_vm)
            np.add.at(cell.free, hosts[vm], r.cpu[vm])
            np.add.at(cell.room, hosts[vm], r.mem[vm])
            np.subtract.at(on_host, hosts[vm], 1)
            for route, need in zip(paths, r.bw):
                cell.net.left[route] += need
                on_link[route] -= 1
        back, again = again, []
        results, nodes, links = [], [], []
        for r, tries in heapq.merge(back, arrivals(t), key=lambda x: x[0].vi_id):
            begin = time.perf_counter()
            hosts, paths, reason = place(cell, r, variant, tie)
            ms = (time.perf_counter() - begin) * 1000
            if hosts is None and tries < retry and t + 1 < intervals:
                again.append((r, tries + 1))
                continue
            submitted += 1
            results.append((r.vi_id, r.arrive, r.vm_class, len(r.vnode), hosts is not None, reason, ms))
            if hosts is not None:
                accepted += 1
                vm = np.flatnonzero(r.is_vm)
                np.add.at(on_host, hosts[vm], 1)
                for route in paths:
                    on_link[route] += 1
                due.setdefault(r.depart + tries, []).append((r, hosts, paths))
                nodes += zip([r.vi_id] * len(hosts), r.vnode.tolist(), cell.ids[hosts].tolist())
                links += [(r.vi_id, int(e), hop, int(cell.edge_ids[x])) for e, route in zip(r.vedge, paths) for hop, x in enumerate(route)]
            if len(results) >= CHUNK:
                yield from (("vi_result", results), ("node_map", nodes), ("link_map", links))
                results, nodes, links = [], [], []
        yield from (("vi_result", results), ("node_map", nodes), ("link_map", links))
        used, cpu = cell.net.cap - cell.net.left, int((cell.cpu - cell.free)[cell.servers].sum())
        yield "interval_log", [(t, accepted, submitted, cpu, int((on_host[cell.servers] > 0).sum()), int((on_link > 0).sum()), cpu, int(used.sum()), len(cell.servers), len(cell.edge_ids), int(cell.cpu.sum()), int(cell.net.cap.sum()))]
        yield "link_log", [np.full(len(used), t), cell.edge_ids, used, cell.net.cap]


def simulate(cell: Cell, requests: list[Request], variant: str, intervals: int = 100, retry: int = 0, tie: str = "lex") -> dict[str, list]:
    """All rows of events() by kind, for requests in any order."""
    out: dict[str, list] = {k: [] for k in ("vi_result", "node_map", "link_map", "interval_log", "link_log")}
    for kind, found in events(cell, sorted(requests, key=lambda r: (r.arrive, r.vi_id)), variant, intervals, retry, tie):
        out[kind] += zip(*(c.tolist() for c in found)) if kind == "link_log" else found
    return out
