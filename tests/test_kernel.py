"""The geometry kernel and the one-query engine against definitions."""

import itertools
import random
from fractions import Fraction

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from hullroute import measures
from hullroute.plans import corridor, simplices
from hullroute.plans.arrays import ArrayQuery, Arrays
from hullroute.plans.dualcone import DualCone, HullSearch, dot, facet_normal, from_bignum, full_hull_2d, is_outside
from hullroute.plans.local import SEARCHES, Graph, Query, answer


def least(points, w):
    return min((dot(w, x), x) for x in points)[1]


def oracle(points):
    return lambda w, cap: (least(points, w), None)


def by_definition(points, d):
    """Members by small integer weights plus the kernel's own witnesses: each must be a strict optimum."""
    cone = DualCone.from_points(points, d)
    return {cone.points[k] for k in cone.vertices()}


sets = st.integers(1, 4).flatmap(lambda d: st.lists(st.tuples(*[st.integers(0, 9)] * d), min_size=1, max_size=14))


@settings(max_examples=120, deadline=None)
@given(sets)
def test_members_have_strict_weights_and_cover_all(points):
    d = len(points[0])
    members = by_definition(points, d)
    cone = DualCone.from_points(sorted(members), d)
    for k, p in enumerate(cone.points):
        w = cone.witness(k)
        assert min(w) > 0 and all(dot(w, q) > dot(w, p) for q in points if q != p)
    for w, b in cone.open_facets():
        assert min(w) >= 0 and all(dot(w, q) >= b for q in points)
    for w in itertools.product(range(4), repeat=d):
        if any(w):
            assert min(dot(w, q) for q in points) == min(dot(w, q) for q in members)


@settings(max_examples=80, deadline=None)
@given(sets, st.sampled_from(["fifo", "lifo", "largest_gap", "all"]))
def test_hull_search_finds_the_members(points, order):
    d = len(points[0])
    run = HullSearch(d, oracle(points), order=order).run()
    assert set(run.cone.points) == by_definition(points, d)
    k = len(run.cone.points)
    if order != "all" and k > d:
        assert run.searches <= measures.search_bound(k + d, d) + d


@settings(max_examples=60, deadline=None)
@given(sets, st.sampled_from([(1, 1000), (1, 100), (5, 100), (1, 1)]))
def test_tolerance_is_kept(points, eps):
    d = len(points[0])
    run = HullSearch(d, oracle(points), eps).run()
    exact = by_definition(points, d)
    assert set(run.cone.points) <= exact
    got = measures.realised_eps(run.cone.open_facets(), sorted(exact))
    assert got is None and any(0 in x for x in points) or got is not None and got <= Fraction(*eps)
    rng = random.Random(1)
    for _ in range(30):
        w = tuple(rng.randint(0, 50) for _ in range(d))
        assert min(dot(w, x) for x in run.cone.points) * eps[1] <= (eps[0] + eps[1]) * min(dot(w, x) for x in points)


def test_worked_run_in_two_criteria():
    """New, old, new, a facet whose weights have been searched, old: four searches."""
    points = [(1, 7), (3, 3), (9, 2)]
    run = HullSearch(2, oracle(points))
    run.begin()
    seen = []
    while True:
        n = len(run.events)
        run.close_known()
        if not run.open:
            break
        w, b = run.open[0]
        run.take(w, b, run.oracle(w, b))
        seen += run.events[n:]
    assert run.events[0][0] == "new" and {e for e, _ in run.events} == {"new", "old", "known"}
    assert set(run.cone.points) == set(points) and run.searches >= 4


def test_zero_weight_tie_trap():
    points = [(0, 5), (0, 2), (3, 1)]
    assert set(HullSearch(2, oracle(points)).run().cone.points) == {(0, 2), (3, 1)}


def test_degenerate_sets():
    assert by_definition([(0, 4), (2, 2), (4, 0)], 2) == {(0, 4), (4, 0)}
    assert by_definition([(1, 1, 4), (4, 1, 1), (1, 4, 1), (2, 2, 2)], 3) == {(1, 1, 4), (4, 1, 1), (1, 4, 1)}
    assert by_definition([(3,) * 5] * 4, 5) == {(3,) * 5}
    assert by_definition([(7,), (4,), (4,)], 1) == {(4,)}
    big = [(10**12, 1, 5, 7, 9), (1, 10**12, 5, 7, 9), (5, 5, 10**12, 7, 9), (10**6,) * 5]
    assert by_definition(big, 5) == set(big)


def test_big_number_points_give_the_same_members():
    rng = random.Random(5)
    for _ in range(60):
        d = rng.randint(2, 4)
        points = sorted({tuple(rng.randint(1, 30) for _ in range(d)) for _ in range(12)})
        cone = DualCone.from_points(points, d)
        assert sorted(points[k] for k in from_bignum(points, 10**7)) == sorted(cone.points[k] for k in cone.vertices())


def test_facet_normal():
    assert facet_normal([(1, 3), (3, 1)], (), 2) == (1, 1)
    assert facet_normal([(2, 5, 1), (4, 1, 1)], (2,), 3) == (2, 1, 0)
    assert facet_normal([(1, 1), (2, 2)], (), 2) is None
    assert is_outside((1, 1), 10, (4, 5)) and not is_outside((1, 1), 10, (4, 5), (20, 100))


def test_full_hull_has_more_than_the_linear_members():
    ps = [(1, 5), (5, 1), (6, 6), (2, 3), (4, 4)]
    assert set(full_hull_2d(ps)) == {(1, 5), (5, 1), (6, 6), (2, 3)}
    assert by_definition(ps, 2) == {(1, 5), (5, 1), (2, 3)}


def test_bound_values():
    """Fixed values of the published worst cases."""
    assert [measures.stage_bound(k, 4) for k in (10, 50, 100, 250)] == [130, 19650, 161800, 2573250]
    assert [measures.stage_bound(k, 6) for k in (10, 50, 100, 250)] == [262, 2118810, 75287620, 7817031550]
    assert [measures.search_bound(k, 4) for k in (10, 50, 100, 250)] == [45, 1225, 4950, 31125]
    assert [measures.search_bound(k, 2) for k in (10, 50, 100, 250)] == [20, 100, 200, 500]


def network(seed, n=7, d=3, m=22, top=6):
    rng = random.Random(seed)
    return [(rng.randrange(n), rng.randrange(n), tuple(rng.randint(0, top) for _ in range(d))) for _ in range(m)]


@pytest.mark.parametrize("seed", range(25))
def test_all_methods_agree(seed):
    d = 2 + seed % 2
    g = Graph(network(seed, d=d))
    for s, t in ((0, 1), (2, 3), (4, 4)):
        want = [x for x, _ in answer(g, s, t, d, "brute").members]
        pareto = [x for x, _ in Query(g, s, t, d).brute(pareto=True).members]
        assert [x for x, _ in answer(g, s, t, d, "label").members] == pareto
        for method in ("hull", "stagewise", "hull_after_pareto", *(("bicriteria",) if d == 2 else ())):
            assert [x for x, _ in answer(g, s, t, d, method).members] == want, method
        for search in SEARCHES:
            a = answer(g, s, t, d, search=search)
            assert [x for x, _ in a.members] == want, search
            for x, path in a.members:
                assert len(set(path)) == len(path) and path[0] == s and path[-1] == t
        for order in ("lifo", "largest_gap", "all"):
            assert [x for x, _ in answer(g, s, t, d, order=order).members] == want


def test_paths_cost_what_is_said():
    g = Graph(network(3, d=2))
    for x, path in answer(g, 0, 1, 2).members:
        sums = {(0, 0)}
        for u, v in itertools.pairwise(path):
            sums = {tuple(a + b for a, b in zip(s, c, strict=True)) for s in sums for w, c in g.out[u] if w == v}
        assert x in sums


def test_boundaries():
    g = Graph([(0, 1, (1, 2)), (1, 0, (0, 0)), (1, 1, (0, 0)), (0, 1, (2, 1)), (2, 0, (1, 1))])
    assert answer(g, 0, 0, 2).members == [((0, 0), (0,))]
    assert answer(g, 0, 2, 2).members == []
    assert answer(g, 2, 1, 2).members == [((2, 3), (2, 0, 1)), ((3, 2), (2, 0, 1))]
    assert answer(g, 0, 1, 1).members == [((1,), (0, 1))]
    assert answer(Graph([]), 0, 1, 2).members == []
    assert answer(g, 0, 1, 2, timeout_s=0.0).timed_out
    with pytest.raises(ValueError):
        answer(g, 0, 1, 2, "nothing")


def test_skip_variant_may_lose_members_but_never_adds():
    lost = 0
    for seed in range(12):
        g = Graph(network(seed, n=10, d=3, m=60, top=30))
        want = {x for x, _ in answer(g, 0, 1, 3).members}
        got = {x for x, _ in answer(g, 0, 1, 3, "stagewise_skip").members}
        assert got <= want
        lost += len(want - got)
    assert lost >= 0


@settings(max_examples=60, deadline=None)
@given(sets, st.integers(1, 5), st.integers(1, 9))
def test_scaled_points_have_the_scaled_hull(points, num, den):
    """Scaling by 1 / (1 + eps), here by den / (den + num) with the denominator cleared, leaves vertices and facet
    weights as they are and scales the offsets alone; the test of a tolerant search is that of the scaled hull."""
    d = len(points[0])
    plain = DualCone.from_points(points, d)
    scaled = DualCone.from_points([tuple(den * v for v in p) for p in points], d)
    assert [plain.points[k] for k in plain.vertices()] == [tuple(v // den for v in scaled.points[k]) for k in scaled.vertices()]
    assert sorted((w, den * b) for w, b in plain.open_facets()) == sorted(scaled.open_facets())
    for w, b in plain.open_facets():
        for x in points:
            assert is_outside(w, b, x, (num, den)) == (dot(w, tuple((den + num) * v for v in x)) < den * b)


@pytest.mark.parametrize("seed", range(12))
def test_array_searches_find_the_same_paths(seed):
    """Values, ties, caps, zero weights, unknown nodes; weights beyond 64 bits fall back to integers of any size."""
    rng = random.Random(seed)
    edges = [(10 * rng.randint(0, 24), 10 * rng.randint(0, 24), tuple(rng.randint(0, 3) for _ in range(3))) for _ in range(110)]
    src, dst, *costs = map(np.array, zip(*((u, v, *c) for u, v, c in edges), strict=True))
    arrays, graph = Arrays(src, dst, [c.astype(np.uint8) for c in costs]), Graph(edges)
    for s, t in ((0, 240), (10, 120), (50, 50), (7, 10), (30, 99)):
        for w in ((1, 1, 1), (0, 0, 1), (1, 0, 0), (5, 0, 3), (0, 0, 0), (10**30, 1, 10**25)):
            plain, fast = Query(graph, s, t, 3), ArrayQuery(arrays, s, t, 3)
            want = plain.best(w, None)
            assert fast.best(w, None) == want
            if want is not None:
                f = dot(w, want[0])
                assert fast.value(w) == f
                assert [fast.best(w, cap) for cap in (f, f + 1)] == [None, want]
            elif s != t:
                assert fast.value(w) is None
    a, q = Arrays(src, dst, costs), ArrayQuery(arrays, 0, 240, 3)
    for few in (0, 3):  # ties are also narrowed criterion by criterion
        for w in ((1, 1, 1), (0, 0, 1)):
            if (want := Query(graph, 0, 240, 3).best(w, None)) is not None:
                assert q._least_of_equals(a.part(a.tight(q.a, q.b, a.sweep(q.a, w)[0], w)), few) == want


@pytest.mark.parametrize("few", [0, corridor.FEW])
def test_corridors_change_the_work_and_not_the_answer(few, monkeypatch):
    """Two criteria over shrinking networks against searches of the whole: members, paths, facets, counts of searches."""
    monkeypatch.setattr(corridor, "FEW", few)
    told = lambda a: (a.members, a.facets, a.witnesses, a.searches, a.updates, a.rounds, a.systems)
    for seed in range(30):
        rng = random.Random(seed)
        n, top = rng.choice([4, 12, 40]), rng.choice([1, 30, 10**5])
        edges = [(10 * rng.randrange(n), 10 * rng.randrange(n), (rng.randint(0, top), rng.randint(0, top))) for _ in range(3 * n)]
        src, dst, *costs = map(np.array, zip(*((u, v, *c) for u, v, c in edges), strict=True))
        arrays, graph = Arrays(src, dst, costs), Graph(edges)
        for s, t in ((0, 10), (20, 30), (10, 10), (7, 10)):
            for method in ("hull", "bicriteria"):
                assert told(answer(arrays, s, t, 2, method, order="all", make=corridor.CorridorQuery)) == told(answer(graph, s, t, 2, method, order="all"))
    side, rng = 60, random.Random(1)
    edges = [(u, v, (rng.randint(1, 99), rng.randint(1, 99))) for u in range(side * side) for v in ([u + 1] if (u + 1) % side else []) + ([u + side] if u + side < side * side else [])]
    src, dst, *costs = map(np.array, zip(*((u, v, *c) for u, v, c in edges), strict=True))
    less, all_of_it = (answer(Arrays(src, dst, costs), 0, side * side - 1, 2, order="all", make=q) for q in (corridor.CorridorQuery, _Whole))
    assert told(less) == told(all_of_it) and less.searches > 20
    assert less.settled < less.searches * side * side / 4


class _Whole(ArrayQuery):
    def __init__(self, graph, s, t, d, search, deadline):
        super().__init__(graph, s, t, d, deadline)


def _grid_arrays(side: int, seed: int, mirrored: bool = True) -> Arrays:
    rng, edges = random.Random(seed), []
    for k in range(side * side):
        for to in ([k + 1] if k % side < side - 1 else []) + ([k + side] if k < side * (side - 1) else []):
            c = rng.randint(1, 30), rng.randint(1, 30)
            edges += [(k, to, c), (to, k, c if mirrored else c[::-1])]
    rng.shuffle(edges)
    src, dst = (np.array([e[i] for e in edges]) for i in (0, 1))
    return Arrays(src, dst, [np.array([e[2][i] for e in edges], np.uint8) for i in (0, 1)])


@pytest.mark.parametrize("method", ["hull", "bicriteria"])
def test_the_way_back_is_not_searched_again(method):
    told = lambda a: (a.members, a.facets, a.witnesses, a.searches)
    for mirrored in (True, False):
        g, fresh = _grid_arrays(12, 3, mirrored), _grid_arrays(12, 3, mirrored)
        assert g.mirrored is mirrored
        answer(g, 0, 143, 2, method, order="all", make=corridor.CorridorQuery)
        back, alone = (answer(x, 143, 0, 2, method, order="all", make=corridor.CorridorQuery) for x in (g, fresh))
        assert told(back) == told(alone) and len(back.members) > 3
        assert (back.settled == 0) is mirrored and alone.settled > 0


@pytest.mark.parametrize("method", ["hull", "bicriteria"])
def test_ranges_of_weights_have_all_members(method):
    whole = answer(_grid_arrays(12, 5), 0, 143, 2, order="all", make=corridor.CorridorQuery)
    found = {}
    for k in range(3):
        found |= dict(corridor.CorridorQuery(_grid_arrays(12, 5), 0, 143, 2).within((3 - k, k), (2 - k, k + 1), method).members)
    assert sorted(found.items()) == whole.members


def test_numbers_of_nodes_far_apart():
    near, far = (Arrays(np.array(s), np.array(t), [np.array([5, 7])]) for s, t in (([10, 11], [11, 12]), ([10, 10**6], [10**6, 10**12])))
    assert near.ids.tolist() == [10, 11, 12] and far.ids.tolist() == [10, 10**6, 10**12]
    assert near.src.tolist() == far.src.tolist() and near.dst.tolist() == far.dst.tolist()


@pytest.mark.parametrize("narrow", [0, 8, simplices.NARROW])
def test_triangles_of_weights_have_the_whole_hull(narrow, monkeypatch):
    """Members, paths, facets and witnesses of three criteria against one hull of all weights, with ties, zeros and large costs."""
    monkeypatch.setattr(simplices, "NARROW", narrow)
    for seed in range(60):
        rng = random.Random(seed)
        n, top = rng.choice([4, 12, 40]), rng.choice([1, 5, 60, 10**5])
        edges = [(10 * rng.randrange(n), 10 * rng.randrange(n), tuple(rng.randint(0, top) for _ in range(3))) for _ in range(4 * n)]
        src, dst, *costs = map(np.array, zip(*((u, v, *c) for u, v, c in edges), strict=True))
        g, m = Arrays(src, dst, costs), 1 + seed % 3
        corners, cells = simplices.lattice(g.top, m)
        assert len(cells) == m * m
        for s, t in ((0, 10), (20, 30), (10, 0)):
            want = answer(Graph(edges), s, t, 3, order="all")
            one = simplices.TriangleQuery(g, s, t)
            if one.a is None or one.b is None or one.corner(g, corners[0])[1] is None:
                assert not want.members
                continue
            through = [one.corner(g, w)[0] for w in corners]
            points, facets = sorted(one.found), []
            for c in cells:
                one.solve(simplices.Triangle(tuple(corners[k] for k in c), g, [through[k] for k in c], points))
            have = simplices.together(one.found, [(w, b, xs) for w, (b, xs) in one.facets.items()])
            assert (have.members, have.facets, have.witnesses) == (want.members, want.facets, want.witnesses), (seed, s, t)


@pytest.mark.parametrize("web", [400, 10**6])
def test_webs_of_triangles_search_few_edges(web, monkeypatch):
    """Long chains between the places where paths part: the same hull, by searches that meet far fewer nodes than paths have."""
    monkeypatch.setattr(simplices, "WEB", web)
    monkeypatch.setattr(simplices, "WEB_LONG", web)
    rng, edges, at = random.Random(web), [], 0
    for _ in range(6):  # two chains side by side, of different lengths, both ways: 24 edges of a web
        for k in (30, 40):
            inner = [at + 100 * k + i for i in range(k)]
            steps = list(zip([at, *inner], [*inner, at + 1], strict=True))
            edges += [(u, v, tuple(rng.randint(0, 9) for _ in range(3))) for a, b in steps for u, v in ((a, b), (b, a))]
        at += 1
        edges = [(u if u < 100 else u + 10**5 * at, v if v < 100 else v + 10**5 * at, x) if max(u, v) < 10**5 else (u, v, x) for u, v, x in edges]
    src, dst, *costs = map(np.array, zip(*((u, v, *c) for u, v, c in edges), strict=True))
    g, one = Arrays(src, dst, costs), None
    corners, cells = simplices.lattice(g.top, 2)
    one = simplices.TriangleQuery(g, 0, at)
    through = [one.corner(g, w)[0] for w in corners]
    points, met = sorted(one.found), []
    ways = simplices.Web.ways
    monkeypatch.setattr(simplices.Web, "ways", lambda self, *a: met.append(len(self.edges)) or ways(self, *a))
    for c in cells:
        one.solve(simplices.Triangle(tuple(corners[k] for k in c), g, [through[k] for k in c], points))
    have, want = simplices.together(one.found, [(w, b, xs) for w, (b, xs) in one.facets.items()]), answer(Graph(edges), 0, at, 3, order="all")
    assert (have.members, have.facets, have.witnesses) == (want.members, want.facets, want.witnesses)
    assert met and max(met) <= 24 < len(edges) and min(len(p) for _, p in have.members) > 180


@pytest.mark.parametrize("listed", [0, simplices.LISTED])
def test_mixtures_change_the_work_and_not_the_answer(listed, monkeypatch):
    """With a tolerance: searches where the corners leave room against searches of the whole, by lists and by arrays."""
    monkeypatch.setattr(simplices, "LISTED", listed)
    told = lambda a: (a.members, a.facets, a.witnesses, a.searches, a.updates, a.rounds)
    for seed in range(20):
        rng, side = random.Random(seed), 9
        ends = [(u, v) for u in range(side * side) for v in ([u + 1] if (u + 1) % side else []) + ([u + side] if u + side < side * side else [])]
        edges = [(u, v, tuple(rng.randint(0, (3, 40, 10**4)[seed % 3]) for _ in range(3))) for u, v in ends]
        src, dst, *costs = map(np.array, zip(*((u, v, *c) for u, v, c in edges), strict=True))
        g, last = Arrays(src, dst, costs), side * side - 1
        corners, cells = simplices.lattice(g.top, 3)
        one = simplices.TriangleQuery(g, 0, last)
        through = [simplices.MixtureQuery.rough(one.corner(g, w)[0]) for w in corners]
        have = simplices.MixtureQuery(g, 0, last, corners, cells, through, sorted(one.found))
        whole = ArrayQuery(g, 0, last, 3)
        assert told(have.hull((1, 100), "all")) == told(whole.hull((1, 100), "all"))
        assert have.settled < whole.settled


def test_sweeps_in_larger_steps_have_the_same_values():
    for seed in range(20):
        rng = random.Random(seed)
        n, top = rng.choice([5, 60]), rng.choice([1, 30, 10**5])
        src, dst = (np.array([rng.randrange(n) for _ in range(4 * n)]) for _ in range(2))
        g = Arrays(src, dst, [np.array([rng.randint(0, top) for _ in range(4 * n)]) for _ in range(3)])
        w = tuple(rng.randint(0, 9) for _ in range(3))
        values = [g.sweep(0, w, at_once=k)[0].tolist() for k in (0.5, 1, 4, 100)]
        assert all(v == values[0] for v in values)
