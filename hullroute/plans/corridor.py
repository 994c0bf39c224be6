"""Searches of one query that only look where an earlier search leaves room: exact, for hulls of many vectors.

A searched weight vector has the values of the best ways through every node. The value of a node is concave in the
weights, so between searched weights it is at least their mixture: a node at which the mixture reaches the cap of a
search is on no path that the search may return. With two criteria this holds for all later weights of the interval
too, so every interval has a network of its own, and they shrink. If every edge has its like in the other direction,
the way back is searched by the same weights with the same values, so only its paths are looked for anew.
"""

from __future__ import annotations

import heapq
from bisect import bisect_left
from contextlib import suppress
from dataclasses import dataclass
from fractions import Fraction

import numpy as np

from .arrays import FAR, ArrayQuery, Arrays
from .dualcone import HullSearch, reduced
from .local import Answer, OutOfTime

#: Nodes up to which a sweep goes node by node: a narrow network has many short fronts.
FEW = 250_000
#: Pairs of nodes for which the findings are held until the way back is asked for.
TOLD = 4


@dataclass
class Interval:
    """Weights between two that have been searched: the network that is left, and what its nodes had at both."""

    low: tuple[int, int]
    high: tuple[int, int]
    part: Arrays
    at_low: np.ndarray
    at_high: np.ndarray


def values(g: Arrays, s: int, w, back: bool = False, late=None) -> np.ndarray:
    """Least weighted sums from node number s to all nodes (back: from all nodes to it)."""
    one = sum(k * c for k, c in zip(w, g.top, strict=False))
    if g.n > FEW or one * g.n >= FAR:
        return g.sweep(s, w, back=back, late=late)[0]
    order, start, ends = (g.back, g.back_start, g.src) if back else (None, g.start, g.dst)
    cost = g.weighted(np.arange(len(g.src)) if order is None else order, w).tolist()
    ends, start = (ends if order is None else ends[order]).tolist(), start.tolist()
    out, heap = [FAR] * g.n, [(0, s)]
    out[s] = 0
    while heap:
        f, v = heapq.heappop(heap)
        if f > out[v]:
            continue
        for e in range(start[v], start[v + 1]):
            h, u = f + cost[e], ends[e]
            if h < out[u]:
                out[u] = h
                heapq.heappush(heap, (h, u))
    return np.array(out, np.int64)


class CorridorQuery(ArrayQuery):
    """A query with two criteria. Whole sweeps, as the first searches of all queries are, are held by the network."""

    def __init__(self, graph: Arrays, s: int, t: int, d: int, search: str = "astar", deadline: float | None = None):
        if d != 2 or search != "astar":
            raise ValueError("two criteria and no other search")
        super().__init__(graph, s, t, d, deadline)
        self.intervals: list[Interval] = []  # in order of their weights
        self.ends: list[tuple[tuple[int, int], np.ndarray]] = []  # the outermost weights

        self.found: dict = {}  # the best ways by weights and cap
        self.way_back = graph.told.pop((self.b, self.a), {})
        if self.a is not None and self.b is not None and graph.mirrored:
            graph.told[self.a, self.b] = self.found
            while len(graph.told) > TOLD:
                graph.told.popitem(last=False)

    @staticmethod
    def first_weights(graph: Arrays, method: str) -> list[tuple[int, int]]:
        """The weights that every query of the method searches over the whole network."""
        return [(1, 0), _all_before(graph)] if method == "bicriteria" else [(1, 1), (0, 1), (1, 0)]

    def best(self, w, cap):
        if self.a is None or self.b is None or self.s == self.t:
            return super().best(w, cap)
        w = tuple(w)
        if (w, cap) in self.way_back:
            ways = self.way_back[w, cap]
            return None if ways is None else self._least_of_equals(ways.turned())
        try:
            if len(self.ends) < 2 or not _angle(self.ends[0][0]) <= _angle(w) <= _angle(self.ends[1][0]):
                ways = self._whole(w, cap)
            elif cap is None or (ways := self._within(w, cap)) is NotImplemented:
                return super().best(w, cap)
        except OverflowError:
            return super().best(w, cap)
        self.found[w, cap] = ways
        return None if ways is None else self._least_of_equals(ways)

    def _whole(self, w, cap):
        """The best ways by weights outside of those searched, over all of the network."""
        g = self.graph
        ahead = g.held(self.a, w, False, self.late)
        self.settled += g.n
        if ahead[self.b] >= FAR:
            return None
        back = g.held(self.b, w, True, self.late)
        here = np.where((ahead < FAR) & (back < FAR), ahead + back, FAR)
        ends = sorted([*self.ends, (w, here)], key=lambda e: _angle(e[0]))
        if len(ends) > 1:
            k = [e[0] for e in ends].index(w)
            (low, at_low), (high, at_high) = ends[max(0, k - 1) : max(0, k - 1) + 2]
            self.intervals.insert(0 if k == 0 else len(self.intervals), Interval(low, high, g, at_low, at_high))
            ends = [ends[0], ends[-1]]
        self.ends = ends
        return self._ways(g, ahead, back, w, cap)

    def within(self, low, high, method: str) -> Answer:
        """Members that are best for some weights between two, by the hull or by chords; the ends are searched as well."""
        low, high = reduced(low), reduced(high)
        with suppress(OutOfTime):
            ends = [self.best(low, None), self.best(high, None)]
            if ends[0] is None:
                return Answer(searches=1, settled=self.settled)
            if method == "bicriteria":
                return self._by_chords(*ends)
            run = _Between(2, self.best, (0, 1), "all", low)
            run.high, run.ends = _angle(high), ends
            with suppress(OutOfTime):
                run.run(self.late)
            return self._answer(run.cone, run.payloads, searches=run.searches, updates=run.updates, rounds=run.rounds)
        return Answer(settled=self.settled, timed_out=True)

    def _lexicographic_end(self):
        return self.best(_all_before(self.graph), None)

    def _within(self, w, cap):
        k = bisect_left(self.intervals, _angle(w), key=lambda i: _angle(i.high))
        at = self.intervals[k]
        if w in (at.low, at.high):
            return NotImplemented
        (a, b), (p, q) = at.low, at.high
        whole, first, last = a * q - b * p, w[0] * q - w[1] * p, a * w[1] - b * w[0]
        # doubles decide with room to spare: a node more does no harm
        keep = at.at_low * (first / whole) + at.at_high * (last / whole) < cap * (1 + 1e-9)
        keep &= (at.at_low < FAR) & (at.at_high < FAR)
        g = at.part.kept(keep)
        s, t = g.number(self.s), g.number(self.t)
        if s is None or t is None:
            return None
        ahead = values(g, s, w, late=self.late)
        self.settled += g.n
        if ahead[t] >= cap:
            return None
        back = values(g, t, w, True, self.late)
        here = np.where((ahead < FAR) & (back < FAR), ahead + back, FAR)
        self.intervals[k : k + 1] = [Interval(at.low, w, g, at.at_low[keep], here), Interval(w, at.high, g, here, at.at_high[keep])]
        return self._ways(g, ahead, back, w, cap)

    def _ways(self, g: Arrays, ahead: np.ndarray, back: np.ndarray, w, cap):
        least = ahead[g.number(self.t)]
        if least >= (FAR if cap is None else cap):
            return None
        on = (ahead[g.src] < FAR) & (back[g.dst] < FAR)
        edges = np.nonzero(on)[0]
        edges = edges[ahead[g.src[edges]] + g.weighted(edges, w) + back[g.dst[edges]] == least]
        return g.part(edges)


class _Between(HullSearch):
    """The hull-driven search with facets between two weights only, the ends being known."""

    def begin(self) -> bool:
        (first, path), (last, other) = self.ends
        self.searches = 2
        self._accept(first, path)
        if last != first:
            self._accept(last, other)
        return True

    def _accept(self, x, payload) -> None:
        super()._accept(x, payload)
        least = _angle(self.start)
        self.open = [f for f in self.open if least < _angle(f[0]) < self.high]


def _all_before(graph: Arrays) -> tuple[int, int]:
    """Weights that put any difference of the second cost before all of the first's."""
    most = np.zeros(graph.n, np.int64)
    np.maximum.at(most, graph.src, graph.costs[0])
    return 1, 1 + int(most.sum())


def _angle(w) -> Fraction:
    return Fraction(w[1], w[0] + w[1])
