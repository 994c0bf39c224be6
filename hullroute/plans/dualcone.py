"""Facets of the convex hull of a growing set of cost vectors and the axis rays, in exact integers.

A weight vector w >= 0 and an offset b describe a half-space w.x >= b. Those that hold all known vectors form a
cone; its extreme rays are the hull's facets. Adding a vector drops the facets below which it lies and makes
one new facet from every adjacent pair of a dropped and a kept facet (double description). Ties, duplicates
and coplanar vectors need no special case.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Sequence
from fractions import Fraction
from math import gcd

Vector = tuple[int, ...]


def dot(w: Sequence[int], x: Sequence[int]) -> int:
    return sum(a * b for a, b in zip(w, x, strict=True))


def reduced(v: Iterable[int]) -> Vector:
    v = tuple(v)
    g = gcd(*v)
    return tuple(x // g for x in v) if g > 1 else v


def is_outside(w: Vector, b: int, x: Vector, eps: tuple[int, int] = (0, 1)) -> bool:
    """Does x beat the facet by more than the factor 1 + num/den?"""
    num, den = eps
    return (den + num) * dot(w, x) < den * b


class DualCone:
    """``facets``: {(w, b): bit mask of what it touches}; bits 0..d-1 are the axis rays, bit d+k is vector k.

    With ``corners`` only the weights between these d are looked at, which then stand in the place of the unit vectors."""

    def __init__(self, d: int, corners: Sequence[Vector] | None = None):
        self.d, self.points, self.facets, self.created = d, [], {}, 0
        self.corners = corners or [tuple(int(i == k) for i in range(d)) for k in range(d)]

    def add(self, x: Vector) -> tuple[list[tuple[Vector, int]], list[tuple[Vector, int]]]:
        """(dropped, created) facets."""
        d, bit = self.d, 1 << (self.d + len(self.points))
        self.points.append(tuple(x))
        axes = (1 << d) - 1
        if len(self.points) == 1:
            self.facets = {(w, dot(w, x)): (axes ^ (1 << k)) | bit for k, w in enumerate(self.corners)}
            self.facets[(0,) * d, -1] = axes  # the back facet
            self.created = d
            return [], [f for f in self.facets if any(f[0])]
        side = {f: dot(f[0], x) - f[1] for f in self.facets}
        below = [f for f, v in side.items() if v < 0]
        above = [f for f, v in side.items() if v > 0]
        masks = list(self.facets.values())
        new: dict[tuple[Vector, int], int] = {}
        for f in below:
            mf, vf = self.facets[f], -side[f]
            for g in above:
                both = mf & self.facets[g]
                if both.bit_count() < d - 1 or sum(both & m == both for m in masks) > 2:
                    continue
                vg = side[g]
                v = reduced([*(vg * a + vf * c for a, c in zip(f[0], g[0], strict=True)), vg * f[1] + vf * g[1]])
                new[v[:-1], v[-1]] = new.get((v[:-1], v[-1]), 0) | both | bit
        for f in below:
            del self.facets[f]
        for f, v in side.items():
            if v == 0:
                self.facets[f] |= bit
        self.facets |= new
        self.created += len(new)
        return below, list(new)

    @classmethod
    def from_points(cls, points: Iterable[Vector], d: int, corners: Sequence[Vector] | None = None) -> DualCone:
        cone = cls(d, corners)
        for p in points:
            cone.add(tuple(p))
        return cone

    def open_facets(self) -> list[tuple[Vector, int]]:
        return [f for f in self.facets if any(f[0])]

    def witness(self, k: int) -> Vector:
        """The summed weights of the facets at vector k: strictly positive and met by k alone if k is a vertex."""
        bit, out = 1 << (self.d + k), [0] * self.d
        for (w, _), m in self.facets.items():
            if m & bit:
                out = [a + c for a, c in zip(out, w, strict=True)]
        return tuple(out)

    def vertices(self) -> list[int]:
        """Numbers of the vectors that are vertices, the first of equal ones."""
        out = []
        for k, p in enumerate(self.points):
            w = self.witness(k)
            if min(w) > 0 and all(dot(w, q) > dot(w, p) or q == p for q in self.points) and p not in self.points[:k]:
                out.append(k)
        return out


def solve(a: list[list[int]], b: list[int]) -> list[Fraction] | None:
    """Exact solution of a square system, None if it is singular."""
    n = len(a)
    m = [[Fraction(v) for v in [*row, r]] for row, r in zip(a, b, strict=True)]
    for i in range(n):
        p = next((r for r in range(i, n) if m[r][i]), None)
        if p is None:
            return None
        m[i], m[p] = m[p], m[i]
        m[i] = [v / m[i][i] for v in m[i]]
        for r in range(n):
            if r != i and m[r][i]:
                m[r] = [v - m[r][i] * u for v, u in zip(m[r], m[i], strict=True)]
    return [row[-1] for row in m]


def facet_normal(vectors: Sequence[Vector], rays: Sequence[int], d: int) -> Vector | None:
    """Integer weights of the facet through the vectors and the axis rays: zero on the rays' axes, elsewhere from
    a linear system of the remaining size. None if the system is singular."""
    axes = [i for i in range(d) if i not in rays]
    x = solve([[v[i] for i in axes] for v in vectors], [1] * len(axes))
    if x is None:
        return None
    scale = 1
    for v in x:
        scale = scale * v.denominator // gcd(scale, v.denominator)
    w = [0] * d
    for i, v in zip(axes, x, strict=True):
        w[i] = int(v * scale)
    return reduced(w)


def from_bignum(points: Sequence[Vector], omega: int) -> list[int]:
    """Vertices when the axis rays are points at a large finite distance: a slower twin, for comparison."""
    d = len(points[0])
    cone = DualCone.from_points([*points, *(tuple(omega * (i == k) for i in range(d)) for k in range(d))], d)
    return [k for k in cone.vertices() if k < len(points)]


def full_hull_2d(points: Iterable[tuple[int, int]]) -> list[tuple[int, int]]:
    """All hull vertices in two dimensions, in every direction."""
    ps = sorted(set(points))
    if len(ps) < 3:
        return ps
    cross = lambda o, a, b: (a[0] - o[0]) * (b[1] - o[1]) - (a[1] - o[1]) * (b[0] - o[0])
    ends = []
    for seq in (ps, ps[::-1]):
        chain: list[tuple[int, int]] = []
        for p in seq:
            while len(chain) > 1 and cross(chain[-2], chain[-1], p) <= 0:
                chain.pop()
            chain.append(p)
        ends += chain[:-1]
    return ends


class HullSearch:
    """The hull-driven search over any oracle that minimises a weighted sum.

    ``oracle(w, cap)`` returns the lexicographically least (w.x, x) as (x, payload), or None if nothing beats
    ``cap``. Weights are reduced integers and none is searched twice: a facet whose weights have been searched is
    judged by the value found. ``order``: fifo, lifo, largest_gap or all (a round asks for every open facet).
    """

    def __init__(self, d: int, oracle: Callable, eps: tuple[int, int] = (0, 1), order: str = "fifo", start: Vector | None = None):
        if order not in ("fifo", "lifo", "largest_gap", "all"):
            raise ValueError(f"no order {order}")
        self.d, self.oracle, self.eps, self.order, self.start = d, oracle, eps, order, start or (1,) * d
        self.cone, self.payloads, self.known = DualCone(d), [], {}
        self.open: list[tuple[Vector, int]] = []
        self.closed: list[tuple[Vector, int]] = []
        self.searches = self.updates = self.rounds = 0
        self.events: list[tuple[str, Vector]] = []

    def _accept(self, x: Vector, payload) -> None:
        dropped, created = self.cone.add(x)
        self.payloads.append(payload)
        self.updates += 1
        gone = set(dropped)
        self.open = [f for f in self.open if f not in gone] + sorted(f for f in created if any(f[0]))
        self.closed = [f for f in self.closed if f not in gone]

    def close_known(self) -> None:
        """Close open facets whose weights have been searched."""
        still = []
        num, den = self.eps
        for w, b in self.open:
            if w in self.known and (self.known[w] is None or (den + num) * self.known[w] >= den * b):
                self.events.append(("known", w))
                self.closed.append((w, b))
            else:
                still.append((w, b))
        self.open = still

    def begin(self) -> bool:
        w = reduced(self.start)
        self.searches += 1
        found = self.oracle(w, None)
        if found is None:
            return False
        self.known[w] = dot(w, found[0])
        self.events.append(("new", w))
        self._accept(*found)
        return True

    def take(self, w: Vector, b: int, found) -> None:
        """The answer to a search: a new vector, or the facet is final."""
        self.searches += 1
        if (w, b) in self.open:
            self.open.remove((w, b))
            final = True
        else:
            final = False  # dropped by an earlier answer of the same round, so the hull may reach further by now
            b = min(b, *(dot(w, p) for p in self.cone.points))
        if found is None:
            self.known[w] = None
        else:
            self.known[w] = dot(w, found[0])
        if found is not None and is_outside(w, b, found[0], self.eps) and found[0] not in self.cone.points:
            self.events.append(("new", w))
            if final:
                self.open.append((w, b))  # so that the update drops it
            self._accept(*found)
            if final and (w, b) in self.open:
                self.open.remove((w, b))
        else:
            self.events.append(("old", w))
            if final:
                self.closed.append((w, b))

    def pick(self) -> tuple[Vector, int]:
        if self.order == "lifo":
            return self.open[-1]
        if self.order == "largest_gap":
            return max(self.open, key=lambda f: (Fraction(f[1], sum(f[0])), f))
        return self.open[0]

    def run(self, stop: Callable[[], bool] = lambda: False) -> HullSearch:
        if not self.begin():
            return self
        while not stop():
            self.close_known()
            if not self.open:
                break
            self.rounds += 1
            for w, b in sorted(self.open) if self.order == "all" else [self.pick()]:
                if self.order == "all" and w in self.known:
                    continue
                if stop():
                    break
                self.take(w, b, self.oracle(w, b))
        return self
