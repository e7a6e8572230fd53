"""The clusterers on one graph in memory: what a task runs on a component, and what tests compare with.

Arithmetic is in whole units of probability (TOTAL in all), so results do not depend on the
order of additions. Arrays follow the order of node ids.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass, field

import numpy as np

from walkcluster.policy import WalkPolicy

TOTAL = 1 << 62


@dataclass
class Sweep:
    members: np.ndarray
    phi: float
    cut: int
    vol: int
    j: int
    fallback: bool = False


@dataclass
class Walk:
    members: np.ndarray
    phi: float
    trace: list[dict] = field(default_factory=list)
    fallbacks: int = 0
    sweeps: int = 0
    active: int = 0


class LocalGraph:
    """Adjacency arrays with a mask of the nodes that no cluster has yet."""

    def __init__(self, ids: np.ndarray, src: np.ndarray, dst: np.ndarray, weight: np.ndarray | None = None) -> None:
        self.ids = np.unique(ids)
        n = len(self.ids)
        a, b = np.searchsorted(self.ids, src), np.searchsorted(self.ids, dst)
        w = np.ones(len(a)) if weight is None else np.asarray(weight, float)
        x, y, w = np.concatenate([a, b]), np.concatenate([b, a]), np.concatenate([w, w])
        order = np.lexsort((y, x))
        self.to, self.weight = y[order], w[order]
        self.at = np.concatenate([[0], np.cumsum(np.bincount(x, minlength=n))]).astype(np.int64)
        self.alive = np.ones(n, bool)
        self.deg = np.diff(self.at).astype(np.int64)
        self.full_deg = self.deg.copy()
        self.dead = 0
        self.last: tuple | None = None  # arcs of the active nodes at the last step
        self.volume = int(self.deg.sum())  # of the remainder
        self.remaining = n
        # Kept between walks, which set what they touched back: a walk costs what it touches, not the graph's size.
        self.mass = np.zeros(n, np.int64)
        self.rank = np.full(n, n, np.int64)
        self.heap: list[int] | None = None

    def out(self, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Owner position and target of all arcs of nodes inside the remainder."""
        size = self.at[nodes + 1] - self.at[nodes]
        ends = np.cumsum(size)
        at = np.arange(int(size.sum())) + np.repeat(self.at[nodes] - (ends - size), size)
        owner, to = np.repeat(np.arange(len(nodes)), size), self.to[at]
        live = self.alive[to]
        return owner[live], to[live]

    def remove(self, nodes: np.ndarray) -> None:
        self.alive[nodes] = False
        _, to = self.out(nodes)
        self.volume -= int(self.deg[nodes].sum()) + len(to)
        self.remaining -= len(nodes)
        np.subtract.at(self.deg, to, 1)
        self.last = None
        self.dead += int((self.at[nodes + 1] - self.at[nodes]).sum())
        if 2 * self.dead > len(self.to):
            self._shrink()

    def _shrink(self) -> None:
        """Leave out the arcs of nodes that are gone."""
        n = len(self.ids)
        own = np.repeat(np.arange(n), np.diff(self.at))
        keep = self.alive[own] & self.alive[self.to]
        self.to, self.weight = self.to[keep], self.weight[keep]
        self.at = np.concatenate([[0], np.cumsum(np.bincount(own[keep], minlength=n))]).astype(np.int64)
        self.dead = 0

    def pick(self, how: str) -> int:
        """The node of most (or least) degree in the remainder, the least of these by id."""
        if how != "max_degree":
            return int(np.where(self.alive, self.deg, np.iinfo(np.int64).max).argmin())
        n = len(self.ids)
        if self.heap is None:  # of -degree * n + node; a node that has lost arcs since sinks when it is met
            self.heap = np.sort(np.arange(n) - self.deg * n).tolist()
        while True:
            x = self.heap[0] % n
            now = x - int(self.deg[x]) * n
            if not self.alive[x]:
                heapq.heappop(self.heap)
            elif now == self.heap[0]:
                return x
            else:
                heapq.heapreplace(self.heap, now)


def spread_all(g: LocalGraph, mass: np.ndarray, act: np.ndarray, spread: tuple[int, int], only: np.ndarray | None = None) -> np.ndarray:
    """One step from all active nodes; changes mass, gives the new active nodes in order. only: allowed targets."""
    p, q = spread
    if g.last is None or not np.array_equal(g.last[0], act):
        g.last = (act, *g.out(act))
    _, owner, to = g.last
    if only is None:
        deg = g.deg[act]
    else:
        ok = only[to]
        owner, to = owner[ok], to[ok]
        deg = np.bincount(owner, minlength=len(act))
    fresh = np.unique(to[mass[to] == 0])
    moved = np.where(deg > 0, mass[act] // q * p, 0)
    share = moved // np.maximum(deg, 1)
    if p == q:
        extra = moved - share * deg
        first = np.concatenate([[0], np.cumsum(np.bincount(owner, minlength=len(act)))])[:-1]
        give = share[owner] + (np.arange(len(owner)) - first[owner] < extra[owner])
        mass[act] -= moved
    else:
        give = share[owner]
        mass[act] -= share * deg
    np.add.at(mass, to, give)
    now = np.sort(np.concatenate([act, fresh]))
    return now[mass[now] != 0]


def sweep(g: LocalGraph, mass: np.ndarray, act: np.ndarray, policy: WalkPolicy, total: int, start: int | None = None, size: int | None = None) -> Sweep:
    """The best prefix of the active nodes ranked by mass per degree."""
    s = size or policy.max_cluster_size
    score = mass[act] // np.maximum(g.deg[act], 1)
    order = np.lexsort((act, -score))[: min(s, len(act))]
    ranked = act[order]
    m = len(ranked)
    rank = g.rank  # m or more for nodes that are not ranked
    rank[ranked] = np.arange(m)
    owner, to = g.out(ranked)
    inner = np.bincount(owner[rank[to] < owner], minlength=m)
    vol = np.cumsum(g.deg[ranked])
    cut = vol - 2 * np.cumsum(inner)
    count = np.arange(1, m + 1)
    extra: tuple[np.ndarray, np.ndarray, np.ndarray] | None = None
    plain = (vol, cut)
    if policy.abandoned == "aware":
        near, back = np.unique(to, return_inverse=True)
        known = np.bincount(back, minlength=len(near))
        last = np.full(len(near), -1, np.int64)
        np.maximum.at(last, back, owner)
        place = np.minimum(rank[near], m)
        left = (known == g.deg[near]) & (place > last)
        lo, hi, who = last[left], place[left], near[left]
        extra = (lo, hi, who)
        d_size, d_vol = np.zeros(m + 1, np.int64), np.zeros(m + 1, np.int64)
        np.add.at(d_size, lo, 1)
        np.subtract.at(d_size, hi, 1)
        np.add.at(d_vol, lo, g.deg[who])
        np.subtract.at(d_vol, hi, g.deg[who])
        add = np.cumsum(d_vol)[:m]
        count, vol, cut = count + np.cumsum(d_size)[:m], vol + add, cut - add
    ok = (count <= s) & (count >= min(policy.min_cluster_size, m))
    if start is not None and policy.must_contain_start:
        ok &= np.arange(m) >= rank[start]
    rank[ranked] = len(g.ids)
    fallback = not ok.any()
    if fallback:
        vol, cut = plain
        extra = None
        ok = np.ones(m, bool)
    low = np.minimum(vol, total - vol)
    phi = np.where(cut == 0, 0.0, cut / np.maximum(low, 1))
    phi = np.where(ok, phi, np.inf)
    best = phi.min()
    j = int(np.nonzero(phi == best)[0][-1 if policy.tie == "largest" else 0])
    members = ranked[: j + 1]
    if extra is not None:
        lo, hi, who = extra
        members = np.concatenate([members, who[(lo <= j) & (j < hi)]])
    return Sweep(np.sort(members), float(best), int(cut[j]), int(vol[j]), j + 1, fallback)


def abandoned_by(g: LocalGraph, members: np.ndarray) -> np.ndarray:
    """Nodes outside whose neighbours in the remainder are all members."""
    inside = np.zeros(len(g.ids), bool)
    inside[members] = True
    _, to = g.out(members)
    near, known = np.unique(to[~inside[to]], return_counts=True)
    return near[known == g.deg[near]]


def adaptive_walk(g: LocalGraph, start: int, policy: WalkPolicy) -> Walk:
    """Batches of spreading with a sweep after each, while the best conductance falls."""
    total = g.volume
    if g.deg[start] == 0:
        return Walk(np.array([start]), 0.0, [{"batch": 0, "steps": 0, "active": 1, "j": 1, "size": 1, "phi": 0.0, "stop": "isolated"}])
    mass = g.mass
    mass[start] = TOTAL
    act = np.array([start])
    pending = {start: TOTAL} if policy.spreaders == "single" else None
    frozen: np.ndarray | None = None
    best = Walk(np.array([start]), np.inf)
    trace, steps, fallbacks, cap = [], 0, 0, policy.active_cap
    for batch, (end, over) in enumerate(policy.batch_ends(), 1):
        capped = False
        while steps < end and not capped:
            if pending is not None:
                act = _push(g, mass, act, pending, policy.spread, frozen)
            else:
                act = spread_all(g, mass, act, policy.spread, frozen)
            steps += 1
            if cap is not None and len(act) >= cap and frozen is None:
                if policy.on_cap == "freeze":
                    frozen = np.zeros(len(g.ids), bool)
                    frozen[act] = True
                else:
                    capped = True
        found = sweep(g, mass, act, policy, total, start)
        fallbacks += found.fallback
        row = {"batch": batch, "steps": steps, "active": len(act), "j": found.j, "size": len(found.members), "phi": found.phi, "stop": ""}
        trace.append(row)
        if found.phi >= best.phi:
            row["stop"] = "not_smaller"
            break
        best = Walk(found.members, found.phi)
        if capped and policy.on_cap == "finish":
            row["stop"] = "cap"
            break
        if over:
            row["stop"] = "max_steps"
            break
        steps = end
    best.trace, best.fallbacks, best.sweeps, best.active = trace, fallbacks, len(trace), len(act)
    mass[act] = 0
    if policy.abandoned == "post":
        best.members = np.union1d(best.members, abandoned_by(g, best.members))
    return best


def _push(g: LocalGraph, mass: np.ndarray, act: np.ndarray, pending: dict[int, int], spread: tuple[int, int], only: np.ndarray | None) -> np.ndarray:
    """One node spreads what it has received and not spread yet."""
    p, q = spread
    node = min(pending, key=lambda x: (-(pending[x] // max(int(g.deg[x]), 1)), x))
    got = pending.pop(node)
    _, to = g.out(np.array([node]))
    if only is not None:
        to = to[only[to]]
    if not len(to):
        return act
    share = got // q * p // len(to)
    if not share:
        pending[node] = got
        return act
    mass[node] -= share * len(to)
    mass[to] += share
    for x in to.tolist():
        pending[x] = pending.get(x, 0) + share
    return np.union1d(act[mass[act] > 0], to)


def cover(g: LocalGraph, policy: WalkPolicy) -> tuple[np.ndarray, list[Walk]]:
    """One cluster after another until no node is left: cluster number by node, and the walks."""
    number = np.full(len(g.ids), -1, np.int64)
    walks: list[Walk] = []
    lonely = np.nonzero(g.deg == 0)[0]
    while g.remaining:
        start = g.pick(policy.start)
        if g.deg[start] == 0 and policy.start == "max_degree":  # only isolated nodes are left
            lonely = np.nonzero(g.alive)[0]
            number[lonely] = len(walks) + np.arange(len(lonely))
            walks += [Walk(np.array([x]), 0.0, active=1) for x in lonely]
            break
        w = adaptive_walk(g, start, policy)
        number[w.members] = len(walks)
        walks.append(w)
        g.remove(w.members)
    return number, walks


def weighted_bfs(g: LocalGraph, s: int, prefer: str = "light", start_order: str = "id") -> np.ndarray:
    """Grow from an unassigned node, nearest edge weight first, until s nodes; repeat."""
    sign = 1.0 if prefer == "light" else -1.0
    number = np.full(len(g.ids), -1, np.int64)
    order = np.arange(len(g.ids)) if start_order == "id" else np.lexsort((np.arange(len(g.ids)), -g.full_deg))
    k = 0
    for start in order.tolist():
        if number[start] >= 0:
            continue
        heap, size, tick = [(0.0, 0, start)], 0, 0
        while heap and size < s:
            _, _, x = heapq.heappop(heap)
            if number[x] >= 0:
                continue
            number[x] = k
            size += 1
            for e in range(int(g.at[x]), int(g.at[x + 1])):
                y = int(g.to[e])
                if number[y] < 0:
                    tick += 1
                    heapq.heappush(heap, (sign * float(g.weight[e]), tick, y))
        k += 1
    return number


def twins(g: LocalGraph) -> np.ndarray:
    """By node the first one with the same neighbours. Twins stay twins when nodes are removed."""
    first: dict[bytes, int] = {}
    return np.array([first.setdefault(g.to[i:j].tobytes(), x) for x, (i, j) in enumerate(zip(g.at[:-1].tolist(), g.at[1:].tolist()))], np.int64)


def threshold_walk(g: LocalGraph, seeds: np.ndarray, theta: float, t0: int, epsilon: int, vol_lo: int, vol_hi: int, max_size: int | None = None, like: np.ndarray | None = None) -> tuple[np.ndarray | None, int]:
    """The first acceptable prefix after any step of a truncated half-lazy walk; None if there is none.

    Nodes of equal score are ranked by id; with like (twins) twins are ranked together, so that a walk
    from a node's twin is the same but for the two changing places.
    """
    total = g.volume
    mass = np.zeros(len(g.ids), np.int64)
    mass[seeds] = TOTAL // len(seeds)
    act = np.sort(seeds)
    sorts = 0
    for _ in range(t0):
        act = spread_all(g, mass, act, (1, 2))
        small = act[mass[act] < epsilon]
        mass[small] = 0
        act = act[mass[act] > 0]
        if not len(act):
            break
        sorts += 1
        score = mass[act] // np.maximum(g.deg[act], 1)
        ranked = act[np.lexsort((act, -score) if like is None else (act, like[act], -score))][: max_size or len(act)]
        rank = np.full(len(g.ids), len(ranked))
        rank[ranked] = np.arange(len(ranked))
        owner, to = g.out(ranked)
        vol = np.cumsum(g.deg[ranked])
        cut = vol - 2 * np.cumsum(np.bincount(owner[rank[to] < owner], minlength=len(ranked)))
        phi = np.where(cut == 0, 0.0, cut / np.maximum(np.minimum(vol, total - vol), 1))
        good = np.nonzero((phi <= theta) & (vol >= vol_lo) & (vol <= vol_hi))[0]
        if len(good):
            return np.sort(ranked[: good[0] + 1]), sorts
    return None, sorts


def threshold_taken(g: LocalGraph, order: np.ndarray, theta: float, fraction: float, t0: int, epsilon: int) -> np.ndarray:
    """Mask of the nodes in clusters of threshold walks, taken off one after another until they hold a fraction of the volume."""
    whole, merged, taken = g.volume, np.zeros(len(g.ids), bool), 0
    like = twins(g)
    failed: set[int] = set()  # of like, in what is left now: a walk from a twin comes to the same cuts
    for start in order:
        if taken >= fraction * whole or merged.all():
            break
        if merged[start] or int(like[start]) in failed:
            continue
        own, _ = threshold_walk(g, np.array([start]), theta, t0, epsilon, 0, int(5 * whole / 6), like=like)
        if own is None:
            failed.add(int(like[start]))
            continue
        failed.clear()
        taken += int(g.full_deg[own].sum())
        merged[own] = True
        g.remove(own)
    return merged
