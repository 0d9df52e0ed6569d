"""Does a component hold a vertex set with more than p/q cliques a vertex?  Decided by maximum flow.

Every vertex v receives q x (its clique degree) units and may drain k x p of them to the sink;
what it cannot drain it may lend to its cliques, at most q a clique, and a clique passes all it
has to its members.  Everything drains exactly if no set is denser than p/q; otherwise the
vertices that cannot reach the sink in the residual network form a denser set.

One array entry stands for both directions of a vertex-clique arc: ``x`` is the net amount the
vertex lent.  ``PushRelabel`` works in half-rounds, all active vertices first and then all
active cliques, so no two writes meet; ``augmenting`` finds shortest augmenting paths.
"""

from __future__ import annotations

from collections import deque
from dataclasses import dataclass, field

import numpy as np

BIG = np.int64(2**40)


@dataclass(frozen=True)
class FlowOptions:
    """The variants of the push-relabel search; the first of each is the default."""

    admissible: str = "relaxed"  # relaxed: push to any lower neighbour | classic: only one step down
    target: str = "lowest"  # lowest neighbour | first admissible one
    height_cap: str = "tight"  # tight: twice the vertices | classic: all nodes of the network
    relabel: str = "light"  # light: structure-aware | bfs: exact distances | none
    relabel_every: int = 0  # half-rounds between global relabels; 0: twice the vertices
    scan: str = "vertex"  # vertex: only active nodes look at their arcs | edge: every arc is looked at
    verdict: str = "value"  # value: compare the flow with what was sent | cut: look for a source side
    warm: bool = True  # the next test starts from what the last one lent, rescaled to its denominator


@dataclass
class Network:
    """One component: cliques as rows of vertex positions."""

    members: np.ndarray  # (t, k) positions 0..n-1
    n: int
    t: int = field(init=False)
    k: int = field(init=False)

    def __post_init__(self):
        self.t, self.k = self.members.shape
        self.arc_v = self.members.reshape(-1)
        self.arc_c = np.repeat(np.arange(self.t), self.k)
        self.by_v = np.argsort(self.arc_v, kind="stable")
        self.degree = np.bincount(self.arc_v, minlength=self.n).astype(np.int64)
        self.v_start = np.concatenate([[0], np.cumsum(self.degree)[:-1]])

    def sizes(self) -> dict[str, int]:
        """Nodes, forward arcs and residual arcs of the network with source and sink."""
        kt = self.k * self.t
        return {"nodes": self.n + self.t + 2, "forward_arcs": 2 * self.n + 2 * kt, "residual_arcs": 4 * self.n + 4 * kt}

    def cliques_inside(self, chosen: np.ndarray) -> int:
        return int(chosen[self.members].all(axis=1).sum())


@dataclass
class Stats:
    flows: int = 0
    rounds: int = 0
    pushes: int = 0
    relabels: int = 0
    scanned: int = 0


class PushRelabel:
    """Tests of one network: its arcs are laid out once and keep what they carry, so a test only changes the sink capacities.

    What a vertex lent is rescaled from the last denominator to the new one and rounded up: no arc then
    carries more than its capacity, no clique passes on more than it got, and no vertex lends more than it
    has, whether the density tested rises or falls.
    """

    def __init__(self, net: Network, options: FlowOptions = FlowOptions(), stats: Stats | None = None):
        self.net, self.o, self.stats = net, options, stats or Stats()
        self.x = np.zeros(net.k * net.t, np.int64)
        self.q = 1

    def solve(self, p: int, q: int) -> np.ndarray | None:
        """A boolean vertex set denser than p/q (the largest minimum-cut side), or None."""
        net, st = self.net, self.stats
        st.flows += 1
        if self.o.warm:
            self.x = -(-self.x * q // self.q)
        else:
            self.x[:] = 0
        self.p, self.q = p, q
        room = np.full(net.n, net.k * p, np.int64)
        lent = np.zeros(net.n, np.int64)
        np.add.at(lent, net.arc_v, self.x)
        excess = net.degree * q - lent
        drained = np.minimum(excess, room)  # two-stage pre-flow: fill, then drain at once
        room -= drained
        excess -= drained
        self.room, self.ev, self.ec = room, excess, self.x.reshape(net.t, net.k).sum(axis=1)
        self.hv = np.where(room > 0, 1, 1).astype(np.int64)
        self.hc = np.full(net.t, 2, np.int64)
        cap = 2 * net.n if self.o.height_cap == "tight" else net.n + net.t + 2
        every = self.o.relabel_every or 2 * net.n
        self.distances(set_heights=self.o.relabel == "bfs", cap=cap)
        since = 0
        while True:
            moved = self._vertices(cap) | self._cliques(cap)
            st.rounds += 1
            since += 1
            # stops: nothing active (zero excess or all above the cap), or the sink is full
            if not moved or not self.room.any():
                reach_v, reach_c = self.distances(set_heights=False, cap=cap)
                stuck = not ((self.ev > 0) & reach_v).any() and not ((self.ec > 0) & reach_c).any()
                if stuck or not self.room.any():
                    break
                self.distances(set_heights=True, cap=cap)  # a frozen node can still reach the sink: resume with exact labels
                since = 0
            elif since >= every and self.o.relabel != "none":
                since = 0
                st.relabels += 1
                if self.o.relabel == "bfs":
                    self.distances(set_heights=True, cap=cap)
                else:
                    self._light()
        flow = net.k * net.t * q - int(self.ev.sum()) - int(self.ec.sum())
        source_side = ~self.distances(set_heights=False, cap=cap)[0]
        denser = flow < net.k * net.t * q if self.o.verdict == "value" else bool((self.ev > 0).any() or (self.ec > 0).any())
        self.tight = source_side
        return source_side if denser else None

    def _lowest(self, h: np.ndarray, usable: np.ndarray, order: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Per node: height of its lowest usable neighbour and the arc to it (arcs in ``order``, grouped at ``starts``)."""
        top = np.int64(h.max(initial=0) + 1)  # stands for BIG, which times the number of arcs would wrap
        key = np.where(usable, h, top) * np.int64(len(order) + 1) + np.arange(len(order))
        best = np.minimum.reduceat(key, starts)
        height = best // (len(order) + 1)
        return np.where(height >= top, BIG, height), order[best % (len(order) + 1)]

    def _vertices(self, cap: int) -> bool:
        net = self.net
        active = (self.ev > 0) & (self.hv <= cap)
        if not active.any():
            return False
        drain = np.where(active, np.minimum(self.ev, self.room), 0)
        self.ev -= drain
        self.room -= drain
        self.stats.pushes += int((drain > 0).sum())
        active &= self.ev > 0
        if self.o.scan == "vertex":
            mask = active[net.arc_v[net.by_v]]
            order = net.by_v[mask]
        else:  # every arc is looked at, active or not
            order = net.by_v
        self.stats.scanned += len(order)
        if not len(order):
            return True
        owner = net.arc_v[order]
        starts = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]]))
        nodes = owner[starts]
        left = self.q - self.x[order]
        height, arc = self._lowest(self.hc[net.arc_c[order]], left > 0, order, starts)
        act = active[nodes]
        limit = self.hv[nodes] == height + 1 if self.o.admissible == "classic" else self.hv[nodes] > height
        push = act & limit
        v, a = nodes[push], arc[push]
        amount = np.minimum(self.ev[v], self.q - self.x[a])
        self.x[a] += amount
        self.ev[v] -= amount
        np.add.at(self.ec, net.arc_c[a], amount)
        self.stats.pushes += len(v)
        lift = act & ~limit
        self.hv[nodes[lift]] = np.where(height[lift] >= BIG, cap + 1, height[lift] + 1)
        return True

    def _cliques(self, cap: int) -> bool:
        net = self.net
        active = np.flatnonzero((self.ec > 0) & (self.hc <= cap + 1))
        if not len(active):
            return False
        h = self.hv[net.members[active]]
        j = h.argmin(axis=1) if self.o.target == "lowest" else (h < self.hc[active][:, None]).argmax(axis=1)
        height = h[np.arange(len(active)), j]
        limit = self.hc[active] == height + 1 if self.o.admissible == "classic" else self.hc[active] > height
        c, jj = active[limit], j[limit]
        arc = c * net.k + jj
        amount = self.ec[c]
        self.x[arc] -= amount
        np.add.at(self.ev, net.members[c, jj], amount)
        self.ec[c] = 0
        self.stats.pushes += len(c)
        lift = ~limit
        self.hc[active[lift]] = h[lift].min(axis=1) + 1
        self.stats.scanned += len(active) * net.k
        return True

    def _light(self) -> None:
        """Use the network's shape instead of a search: sinkward vertices are one step away, their cliques two.

        Cliques holding excess hand it to a member with room, and vertices drain at once; pushes
        go only where there is room, so labels stay lower bounds on the distance.
        """
        open_v = self.room > 0
        self.hv[open_v] = 1
        some = open_v[self.net.members]
        near = some.any(axis=1)
        self.hc[near] = 2
        c = np.flatnonzero(near & (self.ec > 0))
        if len(c):
            j = some[c].argmax(axis=1)
            self.x[c * self.net.k + j] -= self.ec[c]
            np.add.at(self.ev, self.net.members[c, j], self.ec[c])
            self.ec[c] = 0
            drain = np.minimum(self.ev, self.room)
            self.ev -= drain
            self.room -= drain
            self.stats.pushes += 2 * len(c)

    def distances(self, set_heights: bool, cap: int) -> tuple[np.ndarray, np.ndarray]:
        """Reverse breadth-first search from the sink: which vertices and cliques can still reach it."""
        net = self.net
        dv, dc = np.where(self.room > 0, np.int64(1), BIG), np.full(net.t, BIG)
        open_arc = (self.x < self.q).reshape(net.t, net.k)
        while True:
            near = dv[net.members].min(axis=1) + 1
            fresh_c = near < np.minimum(dc, BIG)
            dc = np.where(fresh_c, near, dc)
            offer = np.full(net.n, BIG)
            a = np.where(open_arc, dc[:, None] + 1, BIG)
            np.minimum.at(offer, net.arc_v, a.reshape(-1))
            fresh_v = offer < dv
            dv = np.where(fresh_v, offer, dv)
            if not fresh_v.any():
                break
        if set_heights:
            self.hv = np.minimum(dv, cap + 1)
            self.hc = np.minimum(dc, cap + 2)
        return dv < BIG, dc < BIG


def augmenting(net: Network, p: int, q: int, stats: Stats | None = None) -> tuple[np.ndarray | None, np.ndarray]:
    """(denser set or None, largest minimum-cut side) by shortest augmenting paths, one bottleneck at a time."""
    stats = stats or Stats()
    stats.flows += 1
    n, t, k = net.n, net.t, net.k
    members = net.members.tolist()
    of_v: list[list[tuple[int, int]]] = [[] for _ in range(n)]
    for c, row in enumerate(members):
        for j, v in enumerate(row):
            of_v[v].append((c, j))
    x = [[0] * k for _ in range(t)]
    room = [k * p] * n
    left = (net.degree * q).tolist()
    for v in range(n):
        d = min(left[v], room[v])
        left[v] -= d
        room[v] -= d

    def search():
        """Breadth-first from all vertices that still hold something to the nearest with room."""
        came: dict[int, tuple] = {}
        queue = deque(v for v in range(n) if left[v] > 0)
        for v in queue:
            came[v] = ()
        seen_c: set[int] = set()
        while queue:
            v = queue.popleft()
            if room[v] > 0:
                return v, came
            for c, j in of_v[v]:
                if c not in seen_c and x[c][j] < q:
                    seen_c.add(c)
                    for i, w in enumerate(members[c]):
                        if w not in came:
                            came[w] = (v, c, j, i)
                            queue.append(w)
        return None, came

    while True:
        end, came = search()
        if end is None:
            break
        stats.rounds += 1
        path, v = [], end
        while came[v]:
            path.append(came[v])
            v = came[v][0]
        amount = min([left[v], room[end], *(q - x[c][j] for _, c, j, _ in path)])
        for _, c, j, i in path:
            x[c][j] += amount
            x[c][i] -= amount
        left[v] -= amount
        room[end] -= amount
        stats.pushes += len(path) + 1
    # reverse reachability of the sink
    reach = [r > 0 for r in room]
    queue = deque(v for v in range(n) if reach[v])
    seen_c = [False] * t
    while queue:
        w = queue.popleft()
        for c, _ in of_v[w]:
            if not seen_c[c]:
                seen_c[c] = True
                for j, v in enumerate(members[c]):
                    if not reach[v] and x[c][j] < q:
                        reach[v] = True
                        queue.append(v)
    side = ~np.array(reach)
    return (side if any(left) else None), side


def cut_value(net: Network, chosen: np.ndarray, p: int, q: int) -> int:
    """Capacity (times q) of the cheapest cut with exactly the chosen vertices on the source side."""
    inside = chosen[net.members].sum(axis=1)
    partial = int(inside[(inside > 0) & (inside < net.k)].sum())
    return q * int(net.degree[~chosen].sum()) + p * net.k * int(chosen.sum()) + q * partial
