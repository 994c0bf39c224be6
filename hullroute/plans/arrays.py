"""The searches of ``local`` over arrays: for networks of millions of edges, exact in 64-bit integers."""

from __future__ import annotations

import heapq
from collections import OrderedDict
from collections.abc import Sequence
from copy import copy
from functools import cached_property
from math import prod

import numpy as np

from .dualcone import dot
from .local import Graph, OutOfTime, Query

#: Above every value of a search; two of them still fit 64 bits.
FAR = 1 << 61


#: What stands for FAR in narrow values.
NARROW_FAR = np.iinfo(np.uint32).max


def narrow(value: np.ndarray) -> np.ndarray:
    """Values of a sweep in 32 bits if they fit."""
    far = value >= FAR
    return value if value.max(where=~far, initial=0) >= NARROW_FAR else np.where(far, NARROW_FAR, value).astype(np.uint32)


def wide(value: np.ndarray) -> np.ndarray:
    return value if value.dtype == np.int64 else np.where(value == NARROW_FAR, FAR, value.astype(np.int64))


class Arrays:
    """A network as arrays: nodes are numbered, edges stand in order of their source, costs in the narrowest type."""

    def __init__(self, src: np.ndarray, dst: np.ndarray, costs: Sequence[np.ndarray]):
        low, span = (int(min(src.min(), dst.min())), int(max(src.max(), dst.max())) + 1) if len(src) else (0, 0)
        if span - low <= 4 * len(src):  # numbers from marks, which need no order
            on = np.zeros(span - low, bool)
            on[src - low] = on[dst - low] = True
            self.ids, place = np.nonzero(on)[0] + low, np.cumsum(on, dtype=np.int32) - 1
            u, v = place[src - low], place[dst - low]
        else:
            self.ids, ends = np.unique(np.concatenate([src, dst]), return_inverse=True)
            u, v = ends[: len(src)].astype(np.int32), ends[len(src) :].astype(np.int32)
        self.n = len(self.ids)
        order = np.argsort(u.astype(np.int64) * self.n + v, kind="stable")
        self.src, self.dst = u[order], v[order]
        self.costs = [c[order] for c in costs]
        self.back = np.argsort(self.dst.astype(np.int64) * self.n + self.src, kind="stable").astype(np.int32)  # edges in order of their target
        self.start, self.back_start = (np.concatenate([[0], np.cumsum(np.bincount(e, minlength=self.n))]) for e in (self.src, self.dst))
        self.top = [int(c.max()) if len(c) else 0 for c in self.costs]
        self._least: OrderedDict[tuple[int, int], np.ndarray] = OrderedDict()
        self._held: OrderedDict[tuple[int, tuple, bool], np.ndarray] = OrderedDict()
        #: What has been found for the last pairs of nodes, for the way back (see ``corridor``).
        self.told: OrderedDict[tuple[int, int], dict] = OrderedDict()

    @cached_property
    def mirrored(self) -> bool:
        """Has every edge its like in the other direction? Then a way back costs what the way costs. (Of parallel edges in
        different order it may say no.)"""
        ahead, back = (self.src, self.dst, *self.costs), (self.dst[self.back], self.src[self.back], *(c[self.back] for c in self.costs))
        return all(np.array_equal(a, b) for a, b in zip(ahead, back, strict=True))

    def unit(self) -> Arrays:
        """The same edges with a cost of one."""
        out = copy(self)
        out.costs, out.top, out._least, out._held = [np.ones(len(self.src), np.uint8)], [1], OrderedDict(), OrderedDict()
        return out

    def number(self, node: int) -> int | None:
        k = int(np.searchsorted(self.ids, node))
        return k if k < self.n and self.ids[k] == node else None

    def edges_of(self, nodes: np.ndarray, back: bool = False) -> tuple[np.ndarray, np.ndarray]:
        """(edges, how many each node has) that leave the nodes, or with ``back`` enter them."""
        start = self.back_start if back else self.start
        first = start[nodes]
        many = start[nodes + 1] - first
        at = np.repeat(first - (np.cumsum(many) - many), many) + np.arange(many.sum())
        return (self.back[at] if back else at), many

    def weighted(self, edges: np.ndarray, w: Sequence[int]) -> np.ndarray:
        out = np.zeros(len(edges), np.int64)
        for k, c in zip(w, self.costs, strict=False):
            if k:
                out += c[edges].astype(np.int64) * k
        return out

    def least(self, t: int, i: int, keep: int = 128 << 20) -> np.ndarray:
        """Least cost of criterion i from every node to node number t (FAR: no way). The last ``keep`` bytes are held."""
        if (t, i) not in self._least:
            w = [int(k == i) for k in range(len(self.costs))]
            self._least[t, i] = self.sweep(t, w, back=True)[0]
            while len(self._least) > max(len(self.costs), keep // (8 * self.n)):
                self._least.popitem(last=False)
        self._least.move_to_end((t, i))
        return self._least[t, i]

    def held(self, s: int, w: Sequence[int], back: bool = False, late=None, keep: int = 256 << 20) -> np.ndarray:
        """Least weighted sums between node number s and all nodes. The last ``keep`` bytes are held."""
        key = (s, tuple(w), back and not self.mirrored)
        if key not in self._held:
            self._held[key] = self.sweep(s, w, back=key[2], late=late)[0]
            while len(self._held) > max(2, keep // (8 * self.n)):
                self._held.popitem(last=False)
        self._held.move_to_end(key)
        return wide(self._held[key])

    def hold(self, sweeps: dict[tuple[int, tuple, bool], np.ndarray]) -> None:
        """Sweeps that have been made elsewhere, as ``held`` has them or ``narrow``."""
        self._held = OrderedDict(sweeps)

    def sweep(self, s: int, w: Sequence[int], goal: int | None = None, rest: np.ndarray | None = None, top: int | None = None, back: bool = False, late=None, at_once: float = 0.5) -> tuple[np.ndarray, int]:
        """(values, nodes moved) of least weighted sums from s; exact for every node of a best path to the goal.

        Of the nodes that changed, those up to a level move at once; the level rises by ``at_once`` times the dearest
        edge's cost when none are left. A value goes if with ``rest``, which is nowhere above what is left to the goal, it is above
        ``top`` or above the best value at the goal."""
        value, waits = np.full(self.n, FAR, np.int64), np.zeros(self.n, bool)
        value[s], front, later, moved, place = 0, np.array([s]), [], 0, np.empty(self.n, np.int32)
        top, ends = FAR if top is None else min(top, FAR), self.src if back else self.dst
        one = max(1, sum(k * c for k, c in zip(w, self.top, strict=False)))  # no edge is above it
        far = lambda v: value[v] if rest is None else value[v] + rest[v]
        level, step, high = int(far(front)[0]) + one // 2, max(1, int(one * at_once)), 0  # no value is above ``high``
        waits[s] = True
        while True:
            if not len(front):
                if not later:
                    return value, moved
                front = np.concatenate(later)
                front = np.unique(front[waits[front]])
                f = far(front)
                if rest is not None:
                    front, f = front[f <= top], f[f <= top]
                if not len(front):
                    return value, moved
                level = int(f.min()) + step
                later = [front[f > level]]
                front = front[f <= level]
            waits[front] = False
            moved += len(front)
            if late is not None and late():
                raise OutOfTime
            high = min(high + one, top + one) if rest is not None else high + one
            if high >= FAR:
                raise OverflowError(f"weights {w} need more than 64 bits")
            edges, many = self.edges_of(front, back)
            v, g = ends[edges], np.repeat(value[front], many) + self.weighted(edges, w)
            better = g < value[v]
            if rest is not None:
                better &= g + rest[v] <= top
            v, g = v[better], g[better]
            order = np.argsort(g, kind="stable")[::-1]  # of several ways to a node the least is written last
            v, g = v[order], g[order]
            value[v] = g
            place[v] = np.arange(len(v), dtype=np.int32)
            v = v[place[v] == np.arange(len(v))]
            waits[v] = True
            near = far(v) <= level
            front = v[near]
            later.append(v[~near])
            if goal is not None:
                top = min(top, int(value[goal]))

    def tight(self, s: int, t: int, value: np.ndarray, w: Sequence[int]) -> np.ndarray:
        """Edges on the best ways from s to t, given the values from s."""
        seen, front, out = np.zeros(self.n, bool), np.array([t]), []
        seen[t] = True
        while len(front):
            edges, many = self.edges_of(front, back=True)
            u = self.src[edges]
            on = (value[u] < FAR) & (value[u] + self.weighted(edges, w) == np.repeat(value[front], many))
            out.append(edges[on])
            u = np.unique(u[on])
            front = u[~seen[u]]
            seen[front] = True
        return np.concatenate(out)

    def graph(self) -> Graph:
        ids = self.ids.tolist()
        return Graph(zip((ids[u] for u in self.src.tolist()), (ids[v] for v in self.dst.tolist()), zip(*(c.tolist() for c in self.costs), strict=True), strict=True))

    def kept(self, nodes: np.ndarray) -> Arrays:
        """The network of the marked nodes, in the same order."""
        out, place = Arrays.__new__(Arrays), np.cumsum(nodes, dtype=np.int32) - 1
        on = nodes[self.src] & nodes[self.dst]
        out.ids, out.src, out.dst = self.ids[nodes], place[self.src[on]], place[self.dst[on]]
        out.n, out.costs = len(out.ids), [c[on] for c in self.costs]
        edge = np.cumsum(on, dtype=np.int32) - 1
        out.back = edge[self.back[on[self.back]]]
        out.start, out.back_start = (np.concatenate([[0], np.cumsum(np.bincount(e, minlength=out.n))]) for e in (out.src, out.dst))
        out.top = [int(c.max()) if len(c) else 0 for c in out.costs]
        out._least, out._held, out.told = OrderedDict(), OrderedDict(), OrderedDict()
        return out

    def turned(self) -> Arrays:
        return Arrays(self.ids[self.dst], self.ids[self.src], self.costs)

    def part(self, edges: np.ndarray) -> Arrays:
        return Arrays(self.ids[self.src[edges]], self.ids[self.dst[edges]], [c[edges] for c in self.costs])


class ArrayQuery(Query):
    """A query whose searches run over arrays, or with integers of any size where the sums need more than 64 bits."""

    def __init__(self, graph: Arrays, s: int, t: int, d: int, deadline: float | None = None):
        self.graph, self.s, self.t, self.d, self.search, self.deadline = graph, s, t, d, "astar", deadline
        self.zero, self.cut_short, self.settled = (0,) * d, False, 0
        self.a, self.b, self.wide = graph.number(s), graph.number(t), None

    def best(self, w: Sequence[int], cap: int | None):
        g = self.graph
        if self.s == self.t:
            return None if cap is not None and cap <= 0 else (self.zero, (self.s,))
        if self.a is None or self.b is None:
            return None
        least = [g.least(self.b, i) for i in range(self.d)]
        if least[0][self.a] >= FAR:
            return None
        none = least[0] >= FAR
        try:
            if sum(k * int(x.max(where=~none, initial=0)) for k, x in zip(w, least, strict=True)) >= FAR:
                raise OverflowError
            rest = np.zeros(g.n, np.int64)
            for k, x in zip(w, least, strict=True):
                if k:
                    rest += np.where(none, 0, x) * k
            rest[none] = FAR
            value, moved = g.sweep(self.a, w, self.b, rest, None if cap is None else cap - 1, late=self.late)
        except OverflowError:
            self.wide = self.wide or Query(g.graph(), self.s, self.t, self.d, "astar", self.deadline)
            return self.wide.best(w, cap)
        self.settled += moved
        if value[self.b] >= FAR:
            return None
        return self._least_of_equals(g.part(g.tight(self.a, self.b, value, w)))

    def value(self, w: Sequence[int]) -> int | None:
        """The least weighted sum, by a sweep over all nodes: neither guided nor capped."""
        g = self.graph
        if self.a is None or self.b is None:
            return 0 if self.s == self.t else None
        try:
            v = int(g.sweep(self.a, w, at_once=4)[0][self.b])
            return None if v >= FAR else v
        except OverflowError:
            found = Query(g.graph(), self.s, self.t, self.d, "dijkstra").best(w, None)
            return None if found is None else dot(w, found[0])

    def _least_of_equals(self, g: Arrays, few: int = 20_000):
        """Of all paths of a network the one of least (x, hops), then of least predecessors from the end."""
        for i in range(self.d):
            if len(g.src) <= few:
                break
            w = [int(k == i) for k in range(self.d)]
            a, b = g.number(self.s), g.number(self.t)
            g = g.part(g.tight(a, b, g.sweep(a, w, late=self.late)[0], w))
        # (x, hops) as one number: no sum along a path reaches the next place
        places = [c * g.n + 1 for c in g.top[: self.d]] + [g.n + 1]
        kind = np.int64 if prod(places) < FAR else object
        key = np.zeros(len(g.src), kind)
        for p, c in zip(places, [*g.costs[: self.d], np.ones(len(g.src), np.uint8)], strict=True):
            key = key * p + c.astype(kind)
        key, ends, start, goal = key.tolist(), g.dst.tolist(), g.start.tolist(), g.number(self.t)
        least, parents, heap = [None] * g.n, {}, [(0, -1, g.number(self.s))]
        while heap:
            f, parent, v = heapq.heappop(heap)
            if v in parents:
                continue
            parents[v] = parent
            if v == goal:
                path, x = [v], []
                while parents[path[-1]] >= 0:
                    path.append(parents[path[-1]])
                for p in places[::-1]:
                    f, r = divmod(f, p)
                    x.append(r)
                return tuple(x[:0:-1]), tuple(g.ids[path[::-1]].tolist())
            for e in range(start[v], start[v + 1]):
                u, h = ends[e], f + key[e]
                if u not in parents and (least[u] is None or h <= least[u]):
                    least[u] = h
                    heapq.heappush(heap, (h, v, u))
        return None
