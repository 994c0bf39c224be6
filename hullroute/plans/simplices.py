"""One query with three criteria whose weights are cut into triangles: exact, for hulls of thousands of vectors.

The best ways through a node have values that are concave in the weights, so within a triangle they are at least the
mixture of the values at its corners. A path that a search along an open facet may still find lies on nodes whose
mixture is below the facet; all others leave the network of the triangle. The hull of a triangle is that of the vectors
best for some weights in it, with the corners in the place of the axes. Triangles whose networks are wide are halved,
which adds a corner. Networks of few nodes become webs, which drop edges in the same way and hold a chain of nodes as one
edge: what is left to search are the places where paths part, however long the paths are. What is best in a triangle is best for some weights at all, so the members are those of all
triangles; a corner or a point of an edge is a facet only where what touches it, from all sides, spans one.
"""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from contextlib import suppress
from copy import copy
from dataclasses import dataclass
from functools import cached_property
from heapq import heappop, heappush
from math import prod

import numpy as np

from .arrays import FAR, ArrayQuery, Arrays
from .corridor import values
from .dualcone import DualCone, Vector, dot, reduced
from .local import Answer

D = 3
#: Above the value of any way, and finite, as none of it must be none.
NO_WAY = 1e300
#: Nodes up to which the network of a triangle becomes a web; wider ones are halved.
WEB = 3_000
#: The same, where halving has not narrowed the network, as where paths are long.
WEB_LONG = 20_000
#: Edges up to which a web is searched facet by facet; wider ones are halved.
NARROW = 1_000
#: Open facets up to which halving does not pay.
FEW_FACETS = 3
#: Times that a triangle is halved although its network has not become narrower.
WIDE = 6
#: Nodes up to which a search with a tolerance goes node by node.
LISTED = 30_000


@dataclass
class Triangle:
    corners: tuple[Vector, ...]  # of one sum in the scale in which edges are halved
    part: Arrays | Web
    through: list[np.ndarray]  # by corner, what the best ways through each node cost; none with a web, which has its own
    points: list[Vector]  # known vectors that are best for some weights of it
    wide: int = 0  # how often halving has not narrowed the network


class Web:
    """A network whose chains are one edge each. ``edges``: (source, end, cost, (cost, hops) as one number, node before the
    end, what lies between: None, or two edges' betweens and the node where they meet); ``through``: by edge and corner, what
    the best ways through it cost at least."""

    def __init__(self, s: int, t: int, places: list[int], edges: list[tuple], through: list[Sequence[float]]):
        self.s, self.t, self.places, self.one = s, t, places, prod(places)
        self.edges, through = self._contracted(edges, through)
        self.through = np.array(through).reshape(-1, D)

    def _contracted(self, edges: list[tuple], through: list) -> tuple[list, list]:
        edges, through, gone = list(edges), list(through), set()
        ahead, back = {}, {}
        for k, e in enumerate(edges):
            ahead.setdefault(e[0], set()).add(k)
            back.setdefault(e[1], set()).add(k)
        work = list({*ahead, *back})

        def drop(k: int) -> None:
            u, v = edges[k][:2]
            gone.add(k)
            ahead[u].discard(k)
            back[v].discard(k)
            work.extend((u, v))

        none: set[int] = set()
        while work:
            v = work.pop()
            out, into = ahead.get(v, none), back.get(v, none)
            if v == self.s or v == self.t:
                for k in list(into if v == self.s else out):
                    drop(k)
            elif not out or not into:
                for k in [*out, *into]:
                    drop(k)
            elif len(out) == 1 == len(into):
                (i,), (j,) = into, out
                a, b = edges[i], edges[j]
                drop(i)
                drop(j)
                if a[0] != b[1]:
                    k = len(edges)
                    edges.append((a[0], b[1], tuple(p + q for p, q in zip(a[2], b[2], strict=True)), a[3] + b[3], v if b[5] is None else b[4], (a[5], v, b[5])))
                    through.append(tuple(map(max, through[i], through[j])))
                    ahead[a[0]].add(k)
                    back[b[1]].add(k)
        stay = [k for k in range(len(edges)) if k not in gone]
        return [edges[k] for k in stay], [through[k] for k in stay]

    @cached_property
    def near(self) -> tuple[dict[int, list[int]], dict[int, list[int]]]:
        """Edges by their source, and by their end."""
        out = {}, {}
        for k, e in enumerate(self.edges):
            for by, v in zip(out, e, strict=False):
                by.setdefault(v, []).append(k)
        return out

    def kept(self, keep: np.ndarray) -> Web:
        if keep.all():
            return self
        on = np.nonzero(keep)[0].tolist()
        return Web(self.s, self.t, self.places, [self.edges[k] for k in on], list(map(tuple, self.through[on].tolist())))

    def told(self, k: int, through: list[float]) -> Web:
        """The same edges with other values at a corner."""
        out = copy(self)
        out.through = self.through.copy()
        out.through[:, k] = through
        return out

    def ways(self, w: Vector, usable=None, limit: int | None = None) -> tuple[dict[int, int], dict[int, tuple]]:
        """By node: (w.x, x, hops) of the best way as one number, and of ways of the least such the one of least predecessors
        as (node before, edge). With ``limit`` only ways up to it, as far as the end."""
        one, edges, out = self.one, self.edges, self.near[0]
        least, parents, heap, a, b, c = {}, {}, [(0, -1, -1, self.s)], *w
        best = {self.s: 0}
        while heap:
            f, before, k, v = heappop(heap)
            if v in parents:
                continue
            parents[v], least[v] = (before, k), f
            if limit is not None and v == self.t:
                break
            for k in out.get(v, ()):
                if usable is None or usable[k]:
                    _, u, (x, y, z), tie, last, _ = edges[k]
                    h = f + (a * x + b * y + c * z) * one + tie
                    if u not in parents and (u not in best or h <= best[u]) and (limit is None or h <= limit):
                        best[u] = h
                        heappush(heap, (h, last, k, u))
        return least, parents

    def rests(self, w: Vector) -> dict[int, int]:
        """By node what the best way to the end costs."""
        edges, into, (a, b, c) = self.edges, self.near[1], w
        least, heap = {}, [(0, self.t)]
        while heap:
            f, v = heappop(heap)
            if v in least:
                continue
            least[v] = f
            for k in into.get(v, ()):
                u, _, (x, y, z), *_ = edges[k]
                if u not in least:
                    heappush(heap, (f + a * x + b * y + c * z, u))
        return least

    def found(self, least: dict[int, int], parents: dict[int, tuple]) -> tuple[Vector, list[int]]:
        """(x, numbers of the path's nodes) of the way to the end."""
        f, x = least[self.t], []
        for p in self.places[::-1]:
            f, r = divmod(f, p)
            x.append(r)
        path, v = [self.t], self.t
        while v != self.s:
            e = self.edges[parents[v][1]]
            work = [e[5]]
            while work:  # backwards
                m = work.pop()
                if isinstance(m, int):
                    path.append(m)
                elif m is not None:
                    work += m
            v = e[0]
            path.append(v)
        return tuple(x[:0:-1]), path[::-1]


def lattice(top: Sequence[int], m: int) -> tuple[list[Vector], list[tuple[int, int, int]]]:
    """Weights at the corners of m * m triangles that cover all weights, criteria scaled by their dearest edges; and the
    corners of each triangle."""
    scale = [prod(max(1, v) for k, v in enumerate(top) if k != i) for i in range(D)]
    at = {(i, j): k for k, (i, j) in enumerate((i, j) for i in range(m + 1) for j in range(m + 1 - i))}
    corners = [(i * scale[0], j * scale[1], (m - i - j) * scale[2]) for i, j in at]
    cells = [(at[i, j], at[i + 1, j], at[i, j + 1]) for i, j in at if i + j < m]
    cells += [(at[i + 1, j], at[i, j + 1], at[i + 1, j + 1]) for i, j in at if i + j < m - 1]
    return corners, cells


def shares(w: Vector, corners: Sequence[Vector]) -> list[float]:
    """w as a mixture of three corners."""
    det = lambda a, b, c: a[0] * (b[1] * c[2] - b[2] * c[1]) - a[1] * (b[0] * c[2] - b[2] * c[0]) + a[2] * (b[0] * c[1] - b[1] * c[0])
    a, b, c = corners
    whole = det(a, b, c)
    return [det(w, b, c) / whole, det(a, w, c) / whole, det(a, b, w) / whole]


def spans(w: Vector, touching: Iterable[Vector]) -> bool:
    """Do the vectors, with the axes along which the weights are zero, span a facet?"""
    first, *rest = touching
    rows = [tuple(a - b for a, b in zip(x, first, strict=True)) for x in rest]
    rows += [tuple(int(k == i) for k in range(D)) for i in range(D) if not w[i]]
    one = next((r for r in rows if any(r)), None)
    return one is not None and any(one[i] * r[j] != one[j] * r[i] for r in rows for i, j in ((0, 1), (0, 2), (1, 2)))


def together(found: dict[Vector, tuple[int, ...]], facets: Iterable[tuple[Vector, int, Iterable[Vector]]]) -> Answer:
    """The hull of what the triangles of all weights have found, with the facets' touching vectors."""
    at: dict[Vector, tuple[int, set[Vector]]] = {}
    for w, b, touching in facets:
        at.setdefault(w, (b, set()))[1].update(touching)
    if not at:  # no triangle had to be searched
        cone = DualCone.from_points(sorted(found), D)
        return Answer(list(zip(cone.points, (found[x] for x in cone.points), strict=True)), sorted(cone.open_facets()), [cone.witness(k) for k in range(len(found))])
    at = {w: x for w, x in at.items() if spans(w, x[1])}
    witness = {x: [0] * D for x in found}
    for w, (_, touching) in at.items():
        for x in touching:
            witness[x] = [a + b for a, b in zip(witness[x], w, strict=True)]
    members = sorted(found.items())
    return Answer(members, sorted((w, b) for w, (b, _) in at.items()), [tuple(witness[x]) for x, _ in members])


def _lists(g: Arrays):
    """(ties, ends, starts, places): what tells paths of equal sums apart, (x, hops) as one number, and the network."""
    places = [top * g.n + 1 for top in g.top[:D]] + [g.n + 1]  # no sum along a path reaches the next place
    tie = np.zeros(len(g.src), object if prod(places) >= FAR else np.int64)
    for p, c in zip(places, [*g.costs[:D], np.ones(len(g.src), np.uint8)], strict=True):
        tie = tie * p + c.astype(tie.dtype)
    return tie.tolist(), g.dst.tolist(), g.start.tolist(), places


class TriangleQuery(ArrayQuery):
    """What is best for some weights of a triangle, for one query in one task."""

    def __init__(self, graph: Arrays, s: int, t: int, d: int = D, deadline: float | None = None):
        super().__init__(graph, s, t, d, deadline)
        self.found: dict[Vector, tuple[int, ...]] = {}
        self.facets: dict[Vector, tuple[int, set[Vector]]] = {}
        self.searches = self.updates = self.systems = self.rounds = 0

    def corner(self, g: Arrays, w: Vector, top: int = FAR):
        """(what the best ways through every node cost, the best vector if it is below ``top``)."""
        w, s, t = reduced(w), g.number(self.s), g.number(self.t)
        ahead, back = values(g, s, w, late=self.late), values(g, t, w, True, self.late)
        self.searches, self.settled = self.searches + 1, self.settled + g.n
        through = np.where((ahead < FAR) & (back < FAR), ahead + back, FAR)
        if ahead[t] >= min(top, FAR):
            return through, None
        on = (ahead[g.src] < FAR) & (back[g.dst] < FAR)
        edges = np.nonzero(on)[0]
        edges = edges[ahead[g.src[edges]] + g.weighted(edges, w) + back[g.dst[edges]] == ahead[t]]
        x, path = self._least_of_equals(g.part(edges))
        self.found[x] = path
        return through, x

    def solve(self, triangle: Triangle) -> None:
        work = [triangle]
        while work:
            work += self._step(work.pop())

    def _step(self, c: Triangle) -> list[Triangle]:
        self.rounds += 1
        corners = [reduced(w) for w in c.corners]
        cone = DualCone.from_points(c.points, D, corners)
        if isinstance(c.part, Arrays) and (room := self._room(c, corners, cone.open_facets())):
            keep = np.logical_or.reduce(list(room.values()))
            g = c.part.kept(keep)
            c = Triangle(c.corners, g, [x[keep] for x in c.through], c.points, c.wide + 1 if 5 * g.n > 4 * c.part.n else 0)
            if g.n > (WEB_LONG if c.wide else WEB) and c.wide < WIDE and (halves := self._halved(c, self._near(cone))):
                return halves
            c = Triangle(c.corners, self._web(c, corners, list(room)), [], c.points)
        if isinstance(c.part, Web) and (room := self._usable(c.part, corners, cone.open_facets())):
            web = c.part.kept(np.logical_or.reduce(list(room.values())))
            c = Triangle(c.corners, web, [], c.points, c.wide + 1 if 5 * len(web.edges) > 4 * len(c.part.edges) else 0)
            if len(web.edges) > NARROW and len(room) > FEW_FACETS and c.wide < WIDE and (halves := self._halved(c, self._near(cone))):
                return halves
            self._search(web, corners, cone)
        self.systems += cone.created
        for (w, b), mask in cone.facets.items():
            if any(w):
                touching = self.facets.setdefault(w, (b, set()))[1]
                touching.update(p for k, p in enumerate(cone.points) if mask >> D + k & 1)
        return []

    @staticmethod
    def _near(cone: DualCone) -> list[Vector]:
        return [p for k, p in enumerate(cone.points) if any(m >> D + k & 1 for m in cone.facets.values())]

    def _web(self, c: Triangle, corners: Sequence[Vector], facets) -> Web:
        """The edges on which a path below a facet could lie, as a web."""
        g = c.part
        s, t = g.number(self.s), g.number(self.t)
        every, through = np.arange(len(g.src)), np.empty((len(g.src), D))
        for k, w in enumerate(corners):
            try:
                ahead, back = values(g, s, w, late=self.late), values(g, t, w, True, self.late)
                way = np.where((ahead[g.src] < FAR) & (back[g.dst] < FAR), ahead[g.src] + g.weighted(every, w) + back[g.dst], FAR)
            except OverflowError:  # what is known of the ends
                way = np.maximum(c.through[k][g.src], c.through[k][g.dst])
            through[:, k] = np.where(way >= FAR, np.inf, way)
        below = np.zeros(len(g.src), bool)
        fine = np.isfinite(through).all(1)
        through[~fine] = 0
        for w, b in facets:
            below |= through @ np.array(shares(w, corners)) < b * (1 + 1e-9)
        on = np.nonzero(below & fine)[0]
        places = [top * g.n + 1 for top in g.top[:D]] + [g.n + 1]  # no sum along a path reaches the next place
        edges = []
        for u, v, x, y, z in zip(g.src[on].tolist(), g.dst[on].tolist(), *(cost[on].tolist() for cost in g.costs[:D]), strict=True):
            edges.append((u, v, (x, y, z), ((x * places[1] + y) * places[2] + z) * places[3] + 1, u, None))
        web = Web(s, t, places, edges, list(map(tuple, through[on].tolist())))
        self.ids = g.ids
        return web

    def _usable(self, web: Web, corners: Sequence[Vector], facets) -> dict[tuple[Vector, int], np.ndarray]:
        """By facet, the edges on which a path below it could lie; facets that have none at an end are final."""
        facets, (out, into) = [f for f in facets if f[0] not in corners], web.near
        if not facets or web.s not in out or web.t not in into:
            return {}
        part = np.array([shares(w, corners) for w, _ in facets])
        below = part @ web.through.T < np.array([b * (1 + 1e-9) for _, b in facets])[:, None]
        fine = below[:, out[web.s]].any(1) & below[:, into[web.t]].any(1)
        return {f: row for f, row, ok in zip(facets, below, fine.tolist(), strict=True) if ok}

    def _web_corner(self, web: Web, w: Vector, top: int) -> tuple[list[float], Vector | None]:
        """As ``corner``, by edge."""
        w = reduced(w)
        (ahead, parents), back = web.ways(w), web.rests(w)
        self.searches, self.settled = self.searches + 1, self.settled + len(ahead)
        value = {v: f // web.one for v, f in ahead.items()}
        a, b, c = w
        through = [float(value[u] + a * x + b * y + c * z + back[v]) if u in value and v in back else NO_WAY for u, v, (x, y, z), *_ in web.edges]
        if web.t not in value or value[web.t] >= top:
            return through, None
        return through, self._take(web, ahead, parents)

    def _take(self, web: Web, least, parents) -> Vector:
        x, path = web.found(least, parents)
        self.found.setdefault(x, tuple(self.ids[path].tolist()))
        return x

    def _room(self, c: Triangle, corners: Sequence[Vector], facets) -> dict[tuple[Vector, int], np.ndarray]:
        """By facet, where a path below it could lie; facets that have no room are final."""
        g, out = c.part, {}
        s, t = g.number(self.s), g.number(self.t)
        if s is None or t is None:
            return out
        far = np.logical_or.reduce([x >= FAR for x in c.through])
        scaled = [x.astype(np.float64) for x in c.through]
        for w, b in facets:
            part = shares(w, corners)
            # doubles decide with room to spare: a node more does no harm
            below = ~far & (sum(a * x for a, x in zip(part, scaled, strict=True)) < b * (1 + 1e-9))
            if w not in corners and below[s] and below[t]:
                out[w, b] = below
        return out

    def _halved(self, c: Triangle, near: list[Vector]) -> list[Triangle]:
        """Two triangles, cut at the middle of the edge along which the least sum is known worst; none if it is known."""
        least = lambda w: min(dot(w, p) for p in near)
        at = [least(w) for w in c.corners]
        middle = {(i, j): tuple(a + b for a, b in zip(c.corners[i], c.corners[j], strict=True)) for i, j in ((0, 1), (0, 2), (1, 2))}
        gap, i, j = max((least(w) - at[i] - at[j], i, j) for (i, j), w in middle.items())
        if gap <= 0:
            return []
        w, out = middle[i, j], []
        if isinstance(c.part, Web):
            through, x = self._web_corner(c.part, w, least(reduced(w)))
        else:
            try:
                through, x = self.corner(c.part, w, least(reduced(w)))
            except OverflowError:
                return []  # a web knows another way
        near = near if x is None else [*near, x]
        for k in (i, j):
            corners = [tuple(2 * v for v in y) for y in c.corners]
            corners[k] = w
            if isinstance(c.part, Web):
                out.append(Triangle(tuple(corners), c.part.told(k, through), [], near, c.wide))
            else:
                out.append(Triangle(tuple(corners), c.part, [through if n == k else y for n, y in enumerate(c.through)], near, c.wide))
        return out

    def _search(self, web: Web, corners: Sequence[Vector], cone: DualCone) -> None:
        """The hull-driven search within a triangle."""
        known = set()
        while True:
            room = self._usable(web, corners, [f for f in cone.open_facets() if f[0] not in known])
            if not room:
                return
            for (w, b), usable in sorted(room.items(), key=lambda f: f[0]):
                if (w, b) not in cone.facets:
                    continue  # dropped by an earlier answer
                known.add(w)
                self.searches += 1
                least, parents = web.ways(w, usable.tolist(), b * web.one - 1)
                self.settled += len(least)
                if web.t in least:
                    cone.add(self._take(web, least, parents))
                    self.updates += 1

    def _below(self, g: Arrays, net, w: Vector, cap: int, room: np.ndarray):
        """The path of least (w.x, x, hops), then of least predecessors, if its w.x is below the cap."""
        self.searches += 1
        tie, ends, start, places = net
        s, t, one = g.number(self.s), g.number(self.t), prod(places)
        least, limit = [-1] * g.n, cap * one
        if sum(k * v for k, v in zip(w, g.top, strict=False)) < FAR:
            cost = g.weighted(np.arange(len(g.src)), w).tolist()
        else:
            cost = [dot(w, x) for x in zip(*(y.tolist() for y in g.costs[:D]), strict=True)]
        for v in np.nonzero(room)[0].tolist():
            least[v] = limit - 1
        parents, heap = {}, [(0, -1, s)]
        while heap:
            f, parent, v = heappop(heap)
            if v in parents:
                continue
            parents[v] = parent
            if v == t:
                self.settled += len(parents)
                path, x = [v], []
                while parents[path[-1]] >= 0:
                    path.append(parents[path[-1]])
                for p in places[::-1]:
                    f, r = divmod(f, p)
                    x.append(r)
                return tuple(x[:0:-1]), tuple(g.ids[path[::-1]].tolist())
            for e in range(start[v], start[v + 1]):
                u = ends[e]
                h = f + cost[e] * one + tie[e]
                if h <= least[u]:
                    if u not in parents:
                        least[u] = h
                        heappush(heap, (h, v, u))
        self.settled += len(parents)
        return None


class MixtureQuery(TriangleQuery):
    """A query whose searches look only where the mixture of the corners' values leaves room, for hulls with a tolerance,
    which are found in an order of their own. ``through``: by corner, what the best ways through every node cost, in
    32-bit floating point; ``points``: known vectors."""

    def __init__(self, graph: Arrays, s: int, t: int, corners: Sequence[Vector], cells, through: Sequence[np.ndarray], points: Sequence[Vector]):
        super().__init__(graph, s, t)
        self.corners, self.cells, self.through, self.points = [reduced(w) for w in corners], cells, through, points

    @staticmethod
    def rough(through: np.ndarray) -> np.ndarray:
        return np.where(through >= FAR, np.inf, through).astype(np.float32)

    def best(self, w: Vector, cap: int | None):
        known = 1 + min(dot(w, p) for p in self.points)  # a path below it is known
        cap = known if cap is None else min(cap, known)
        cell, part = next((c, a) for c in self.cells if min(a := shares(w, [self.corners[k] for k in c])) >= 0)
        scale = max(part)  # shares may be large
        used = [(np.float32(a / scale), self.through[k]) for k, a in zip(cell, part, strict=True) if a]
        # rough values decide with room to spare: a node more does no harm
        limit = np.float32(cap / scale * (1 + 1e-6))
        if sum(a * x[self.a] for a, x in used) >= limit:
            return None
        g = self.graph.kept(sum(a * x for a, x in used) < limit)
        if g.number(self.s) is None or g.number(self.t) is None:
            return None
        if g.n > LISTED:
            with suppress(OverflowError):
                s, t = g.number(self.s), g.number(self.t)
                value, moved = g.sweep(s, w)
                self.settled += moved
                return None if value[t] >= cap else self._least_of_equals(g.part(g.tight(s, t, value, w)))
        return self._below(g, _lists(g), w, cap, np.ones(g.n, bool))
