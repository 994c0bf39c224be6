"""One path query in one task: the searches, the hull-driven method, and the methods it is compared with."""

from __future__ import annotations

import heapq
import time
from collections import defaultdict
from collections.abc import Callable, Iterable
from contextlib import suppress
from dataclasses import dataclass, field

from .dualcone import DualCone, HullSearch, Vector, dot, facet_normal, reduced

METHODS = ("hull", "stagewise", "stagewise_skip", "bicriteria", "label", "hull_after_pareto", "brute")
SEARCHES = ("astar", "dijkstra", "bidirectional")


class Graph:
    """Adjacency of a multicost network; of parallel edges of one pair all stay."""

    def __init__(self, edges: Iterable[tuple[int, int, Vector]]):
        self.out, self.into = defaultdict(list), defaultdict(list)
        self.d = None
        for u, v, c in edges:
            self.out[u].append((v, c))
            self.into[v].append((u, c))
            self.d = len(c)

    def bounds(self, t: int, i: int) -> dict[int, int]:
        """Least cost of criterion i from every node to t."""
        done, heap = {}, [(0, t)]
        while heap:
            g, v = heapq.heappop(heap)
            if v in done:
                continue
            done[v] = g
            for u, c in self.into[v]:
                if u not in done:
                    heapq.heappush(heap, (g + c[i], u))
        return done

    def all_bounds(self, t: int, d: int) -> dict[int, Vector]:
        each = [self.bounds(t, i) for i in range(d)]
        return {v: tuple(b[v] for b in each) for v in each[0]}


@dataclass
class Answer:
    members: list[tuple[Vector, tuple[int, ...]]] = field(default_factory=list)
    facets: list[tuple[Vector, int]] = field(default_factory=list)
    witnesses: list[Vector] = field(default_factory=list)
    searches: int = 0
    updates: int = 0
    systems: int = 0
    stages: int = 0
    rounds: int = 0
    settled: int = 0
    labels: int = 0
    seconds: float = 0.0
    timed_out: bool = False


class OutOfTime(Exception):
    """A search was given up; the method ends with what it has."""


class Query:
    """The network seen from one source and target with the first ``d`` criteria."""

    def __init__(self, graph: Graph, s: int, t: int, d: int, search: str = "astar", deadline: float | None = None):
        if search not in SEARCHES:
            raise ValueError(f"no search {search}")
        self.graph, self.s, self.t, self.d, self.search, self.deadline = graph, s, t, d, search, deadline
        self.zero = (0,) * d
        self.cut_short = False
        self.bounds = graph.all_bounds(t, d) if d else {}
        self.settled = 0

    def late(self) -> bool:
        """Is the time over? Asked only while there is work left, so a query that ends in time is never late."""
        if self.deadline is not None and time.monotonic() > self.deadline:
            self.cut_short = True
        return self.cut_short

    def best(self, w: Vector, cap: int | None) -> tuple[Vector, tuple[int, ...]] | None:
        """The path of least (w.x, x, hops), or None if none has w.x < cap (no cap: if none exists)."""
        if self.search == "bidirectional":
            return self._both_ends(w, cap)
        d, bounds, guided = self.d, self.bounds, self.search == "astar"
        if self.s not in bounds:
            return None
        zero = self.zero

        def entry(g: Vector, hops: int, v: int, parent: int):
            h = tuple(a + b for a, b in zip(g, bounds[v], strict=True)) if guided else g
            return dot(w, h), h, hops, parent, v, g

        heap, parents = [entry(zero, 0, self.s, -1)], {}
        while heap:
            f, _, hops, parent, v, g = heapq.heappop(heap)
            if cap is not None and f >= cap:
                return None
            if v in parents:
                continue
            parents[v] = parent
            self.settled += 1
            if self.settled % 1024 == 0 and self.late():
                raise OutOfTime
            if v == self.t:
                path = [v]
                while path[-1] != self.s:
                    path.append(parents[path[-1]])
                return g, tuple(path[::-1])
            for u, c in self.graph.out[v]:
                if u not in parents and u in bounds:
                    heapq.heappush(heap, entry(tuple(a + b for a, b in zip(g, c[:d], strict=True)), hops + 1, u, v))
        return None

    def _both_ends(self, w: Vector, cap: int | None):
        """Dijkstra from both ends; stops when no path through unsettled nodes can be better or equal."""
        d = self.d
        sides = [({}, {self.s: ((0, self.zero, 0), None)}, [((0, self.zero, 0), self.s)], self.graph.out), ({}, {self.t: ((0, self.zero, 0), None)}, [((0, self.zero, 0), self.t)], self.graph.into)]
        add = lambda a, b: (a[0] + b[0], tuple(x + y for x, y in zip(a[1], b[1], strict=True)), a[2] + b[2])
        best = (((0, self.zero, 0), self.s)) if self.s == self.t else None
        while sides[0][2] and sides[1][2] and best is None or best is not None and sides[0][2] and sides[1][2] and sides[0][2][0][0][0] + sides[1][2][0][0][0] <= best[0][0]:
            i = 0 if sides[0][2][0][0] <= sides[1][2][0][0] else 1
            done, seen, heap, step = sides[i]
            key, v = heapq.heappop(heap)
            if v in done:
                continue
            done[v] = key
            self.settled += 1
            if self.settled % 1024 == 0 and self.late():
                raise OutOfTime
            for u, c in step[v]:
                c = c[:d]
                new = add(key, (dot(w, c), c, 1))
                if u not in seen or new < seen[u][0]:
                    seen[u] = (new, v)
                    heapq.heappush(heap, (new, u))
                if u in sides[1 - i][1]:
                    whole = add(new, sides[1 - i][1][u][0])
                    if best is None or whole < best[0]:
                        best = (whole, u)
        if best is None or cap is not None and best[0][0] >= cap:
            return None
        path = [best[1]]
        while sides[0][1][path[-1]][1] is not None:
            path.append(sides[0][1][path[-1]][1])
        path = path[::-1]
        while sides[1][1][path[-1]][1] is not None:
            path.append(sides[1][1][path[-1]][1])
        cost = best[0][1]
        return cost, tuple(path)

    # --- methods ------------------------------------------------------------------------------------------------

    def hull(self, eps: tuple[int, int] = (0, 1), order: str = "fifo") -> Answer:
        num, den = eps
        # an answer of value >= cap closes the facet, so the search may stop there
        oracle = lambda w, b: self.best(w, None if b is None else -(-den * b // (den + num)))
        run = HullSearch(self.d, oracle, eps, order)
        with suppress(OutOfTime):
            run.run(self.late)
        return self._answer(run.cone, run.payloads, searches=run.searches, updates=run.updates, rounds=run.rounds)

    def _answer(self, cone: DualCone, paths: list, **more: int) -> Answer:
        members = sorted(zip(cone.points, paths, (cone.witness(k) for k in range(len(paths))), strict=True))
        return Answer([m[:2] for m in members], sorted(cone.open_facets()), [m[2] for m in members], systems=cone.created, settled=self.settled, timed_out=self.cut_short, **more)

    def bicriteria(self) -> Answer:
        """Two criteria: intervals between neighbours on the hull, split by the search along their chord."""
        if self.d != 2:
            raise ValueError("two criteria only")
        first = self.best((1, 0), None)
        if first is None:
            return Answer(searches=1, settled=self.settled)
        return self._by_chords(first, self._lexicographic_end())  # the last: least second cost, then least first cost

    def _by_chords(self, *ends) -> Answer:
        searches, found = 2, dict(ends)
        work = [(ends[0][0], ends[1][0])] if ends[0][0] != ends[1][0] else []
        while work and not self.late():
            a, b = work.pop()
            w = reduced((a[1] - b[1], b[0] - a[0]))
            try:
                hit = self.best(w, dot(w, a))
            except OutOfTime:
                break
            searches += 1
            if hit is not None:
                found[hit[0]] = hit[1]
                work += [(a, hit[0]), (hit[0], b)]
        cone = DualCone.from_points(sorted(found), 2)
        return self._answer(cone, [found[p] for p in cone.points], searches=searches, updates=len(found), stages=0)

    def _lexicographic_end(self):
        """The least (c2, c1): weights that put any difference of c2 before all of c1's; two of them are enough."""
        most = 1 + sum(max((c[0] for _, c in out), default=0) for out in self.graph.out.values())
        return self.best((1, most), None)

    def stagewise(self, on_negative: str = "rays") -> Answer:
        """Stages of d vectors (axis rays at first): search along the normal, replace each vector by what is found."""
        d = self.d
        paths: dict[Vector, tuple] = {}
        memo: dict[Vector, tuple | None] = {}
        searches = stages = systems = 0
        work, seen = [tuple(range(-d, 0))], set()
        points: list[Vector] = []
        while work and not self.late():
            stage = work.pop()
            if stage in seen:
                continue
            seen.add(stage)
            stages += 1
            rays = [k + d for k in stage if k < 0]
            vectors = [points[k] for k in stage if k >= 0]
            if len(rays) == d:
                w = (1,) * d
            else:
                systems += 1
                w = facet_normal(vectors, rays, d)
                if w is None:
                    continue
            extra: list[int] = []
            if min(w) < 0:
                if on_negative == "skip":
                    continue
                extra = [i for i, x in enumerate(w) if x < 0]
                w = reduced(max(0, x) for x in w)
                if not any(w):
                    continue
            b = min((dot(w, v) for v in vectors), default=None)
            if w not in memo:
                try:
                    memo[w] = self.best(w, None)
                except OutOfTime:
                    break
                searches += 1
            if memo[w] is None:
                break
            x, path = memo[w]
            fresh = x not in paths
            if fresh:
                paths[x] = path
                points.append(x)
            if b is None or dot(w, x) < b:
                k = points.index(x)
                work += [tuple(sorted({*stage} - {y} | {k})) for y in stage if k not in stage]
            for i in extra:
                if i - d not in stage:
                    work += [tuple(sorted({*stage} - {y} | {i - d})) for y in stage if y >= 0]
        cone = DualCone.from_points(points, d)
        good = cone.vertices()
        out = DualCone.from_points([points[k] for k in good], d)
        a = self._answer(out, [paths[p] for p in out.points], searches=searches, updates=len(points), stages=stages)
        a.systems = systems
        return a

    def stagewise_skip(self) -> Answer:
        """The cheap variant, which drops stages with a negative weight and may miss members."""
        return self.stagewise("skip")

    def label(self) -> Answer:
        """All pareto paths by label correcting: a label goes if it is dominated at its node or, with the least
        costs to the target added, by a path that has been found."""
        d, bounds = self.d, self.bounds
        if self.s not in bounds:
            return Answer(settled=0)
        at: dict[int, dict[Vector, tuple[int, Vector | None]]] = defaultdict(dict)
        at[self.s][self.zero] = (-1, None)
        heap, most, live = [(dot((1,) * d, bounds[self.s]), self.zero, self.s)], 0, 1
        dominated = lambda x, others: any(y != x and all(a <= b for a, b in zip(y, x, strict=True)) for y in others)
        while heap and not (self.settled % 64 == 0 and self.late()):
            _, g, v = heapq.heappop(heap)
            self.settled += 1
            if g not in at[v]:
                continue
            if v == self.t:
                continue
            for u, c in self.graph.out[v]:
                if u not in bounds:
                    continue
                x = tuple(a + b for a, b in zip(g, c[:d], strict=True))
                if x in at[u] or dominated(x, at[u]):
                    continue
                reach = tuple(a + b for a, b in zip(x, bounds[u], strict=True))
                if dominated(reach, at[self.t]):
                    continue
                gone = [y for y in at[u] if all(a <= b for a, b in zip(x, y, strict=True))]
                for y in gone:
                    del at[u][y]
                at[u][x] = (v, g)
                live += 1 - len(gone)
                most = max(most, live)
                heapq.heappush(heap, (dot((1,) * d, reach), x, u))
        members = []
        for x in sorted(at[self.t]):
            path, g, v = [self.t], x, self.t
            while v != self.s or g != self.zero:
                v, g = at[v][g]
                path.append(v)
            members.append((x, tuple(path[::-1])))
        return Answer(members, labels=most, settled=self.settled, timed_out=self.cut_short)

    def hull_after_pareto(self) -> Answer:
        every = self.label()
        cone = DualCone.from_points([x for x, _ in every.members], self.d)
        paths = dict(every.members)
        out = DualCone.from_points([cone.points[k] for k in cone.vertices()], self.d)
        a = self._answer(out, [paths[p] for p in out.points], updates=len(every.members))
        a.labels, a.timed_out = every.labels, every.timed_out
        return a

    def brute(self, pareto: bool = False) -> Answer:
        """All simple paths, then the definition."""
        found: dict[Vector, tuple[int, ...]] = {}
        stack = [(self.s, self.zero, (self.s,))]
        while stack and not self.late():
            v, g, path = stack.pop()
            if v == self.t:
                if g not in found or (len(path), path) < (len(found[g]), found[g]):
                    found[g] = path
                continue
            for u, c in self.graph.out[v]:
                if u not in path and u in self.bounds:
                    stack.append((u, tuple(a + b for a, b in zip(g, c[: self.d], strict=True)), (*path, u)))
        least = [x for x in found if not any(y != x and all(a <= b for a, b in zip(y, x, strict=True)) for y in found)]
        if pareto:
            return Answer([(x, found[x]) for x in sorted(least)])
        cone = DualCone.from_points(sorted(least), self.d)
        out = DualCone.from_points([cone.points[k] for k in cone.vertices()], self.d)
        return self._answer(out, [found[p] for p in out.points])


def answer(graph: Graph, s: int, t: int, d: int, method: str = "hull", eps: tuple[int, int] = (0, 1), order: str = "fifo", search: str = "astar", timeout_s: float | None = None, make: type[Query] = Query) -> Answer:
    """One query by one method, timed."""
    began = time.monotonic()
    q = make(graph, s, t, d, search, None if timeout_s is None else began + timeout_s)
    if method == "hull":
        a = q.hull(eps, order)
    elif method in METHODS:
        run: Callable[[], Answer] = getattr(q, method)
        try:
            a = run()
        except OutOfTime:  # not even its first searches were done
            a = Answer(settled=q.settled, timed_out=True)
    else:
        raise ValueError(f"no method {method}")
    a.seconds = time.monotonic() - began
    return a
