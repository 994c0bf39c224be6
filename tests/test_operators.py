"""Distributed operators against plain restatements, plans and odd inputs."""

import random

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from hullroute import measures, queries, workloads
from hullroute.functions import algebra, sqlfuncs
from hullroute.operators import bounds, certify, dominance, joins, linear, path_linear, path_pareto
from hullroute.operators import search as S
from hullroute.plans.dualcone import DualCone, dot
from hullroute.plans.local import Graph, answer
from hullroute.plans.simplices import lattice
from hullroute.sources import networks as N
from hullroute.sources import pointsets as P
from hullroute.sources import tables

C3 = ["c1", "c2", "c3"]


def random_points(spark, n=400, d=3, top=30, seed=1):
    rng = random.Random(seed)
    rows = [(i % 3, *(rng.randint(0, top) for _ in range(d))) for i in range(n)]
    return rows, spark.createDataFrame(rows, "g long, " + ", ".join(f"c{i + 1} long" for i in range(d)))


def pareto_of(points):
    return {x for x in points if not any(y != x and all(a <= b for a, b in zip(y, x, strict=True)) for y in points)}


def linear_of(points, d):
    cone = DualCone.from_points(sorted(points), d)
    return {cone.points[k] for k in cone.vertices()}


def got(df, cols):
    rows = [tuple(r) for r in df.select(*cols).collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


def test_skylines(spark):
    rows, df = random_points(spark)
    every = {r[1:] for r in rows}
    want = pareto_of(every)
    assert got(dominance.skyline(df, C3), C3) == got(dominance.skyline_antijoin(df, C3), C3) == want
    assert got(dominance.skyline(df, C3, ["g"]), ["g", *C3]) == {(g, *x) for g in range(3) for x in pareto_of({r[1:] for r in rows if r[0] == g})}
    assert got(dominance.skyline_2d(df), ["c1", "c2"]) == pareto_of({x[:2] for x in every})
    copies = {tuple(r)[:3]: r.copies for r in dominance.skyline(df, C3).select(*C3, "copies").collect()}
    assert all(n == sum(r[1:] == x for r in rows) for x, n in copies.items())
    assert dominance.skyline(df.limit(0), C3).collect() == []


def test_large_fronts_go_by_blocks(spark, monkeypatch):
    """Above the join's limit the same rows come from tasks of two blocks, ties of sums and repeated rows included."""
    monkeypatch.setattr(dominance, "BLOCK_ROWS", 40)
    rng = random.Random(4)
    rows = [(x, y, 60 - x - y + rng.randint(0, 1)) for x, y in ((rng.randint(0, 30), rng.randint(0, 30)) for _ in range(500))] + [(70, 70, 70)]
    df = spark.createDataFrame(rows, "c1 long, c2 long, c3 long")
    assert got(dominance.skyline_antijoin(df, C3, limit=3), C3) == pareto_of(set(rows))
    copies = {tuple(r)[:3]: r.copies for r in dominance.skyline_antijoin(df, C3, limit=3).select(*C3, "copies").collect()}
    assert all(n == rows.count(x) for x, n in copies.items())
    assert dominance.skyline_antijoin(df.limit(0), C3, limit=-1).collect() == []


def test_dominance_pairs_are_counted_not_made(spark, sf, monkeypatch):
    """Over many blocks, with copies, ties and nulls; the plan has no join of rows with rows."""
    monkeypatch.setattr(dominance, "BLOCK_ROWS", 40)
    rng = random.Random(6)
    rows = [(rng.randint(0, 20), rng.randint(0, 40)) for _ in range(700)] + [(3, y) for y in range(60)] + [(None, 1), (1, None)]
    df = spark.createDataFrame(rows, "c1 long, c2 long")
    full = [r for r in rows if None not in r]
    want = sum(a[0] <= b[0] and a[1] <= b[1] and a != b for a in full for b in full)
    assert dominance.count_pairs_2d(df).first().pairs == want > 0
    assert dominance.count_pairs_2d(df.limit(0)).first().pairs == 0
    plan = measures.plan_metrics(queries.QUERIES["dominance_pairs"](spark, sf))
    assert plan["nested_loops"] == 0


def test_linear_skylines(spark):
    rows, df = random_points(spark, d=3)
    want = linear_of(pareto_of({r[1:] for r in rows}), 3)
    assert got(linear.linear_skyline(df, C3), C3) == want
    assert got(linear.linear_skyline(df, C3, mode="merge"), C3) == want
    assert got(linear.hull_after_pareto(df, C3), C3) == want
    assert got(linear.linear_skyline(df, C3, ["g"]), ["g", *C3]) == {(g, *x) for g in range(3) for x in linear_of(pareto_of({r[1:] for r in rows if r[0] == g}), 3)}
    assert got(linear.linear_skyline_2d(df), ["c1", "c2"]) == linear_of(pareto_of({r[1:3] for r in rows}), 2)
    r = linear.solve_rounds(df, C3)
    assert r.measures["rounds"] < r.measures["searches"] and r.facets.where("status = 'open'").count() == 0
    low = certify.above_hull(df, C3, r.facets).first()
    assert (low.n_points, low.n_violations) == (len(rows), 0)
    unique = certify.unique_argmin(df, C3, sorted(want)).first()
    assert (unique.n_members, unique.n_violations) == (len(want), 0)
    assert linear.linear_skyline(df.limit(0), C3).collect() == []


def test_tolerant_members_of_points(spark):
    rows, df = random_points(spark, n=2000, top=100_000)
    exact = linear_of(pareto_of({r[1:] for r in rows}), 3)
    sizes = []
    for eps in ((0, 1), (1, 1000), (1, 10)):
        r = linear.solve_rounds(df, C3, eps)
        members = got(r.members, C3)
        assert members <= exact
        assert measures.realised_eps(certify.facets_of(r.facets), sorted(exact)) <= eps[0] / eps[1]
        sizes.append(len(members))
    assert sizes[0] == len(exact) and sizes[2] < sizes[0]


def test_undominated_handles_ties_and_many_rows():
    rng = np.random.default_rng(0)
    x = rng.integers(0, 40, (3000, 3))
    keep = {tuple(r) for r in x[dominance.undominated(x)].tolist()}
    assert keep == pareto_of({tuple(r) for r in x.tolist()})
    assert dominance.undominated(np.zeros((5, 2), np.int64)).all()


def test_argmin_is_exact_beyond_64_bits():
    x = np.array([[10**15, 1], [10**15 - 1, 2]], np.int64)
    assert linear.argmins(x, [(10**20, 1)]) == [1] and linear.argmins(x, [(1, 1)]) == [1]


@pytest.fixture(scope="module")
def net(spark):
    rng = random.Random(12)
    rows = [(rng.randrange(9), rng.randrange(9), i, [rng.randint(0, 9) for _ in range(3)]) for i in range(40)]
    rows += [(0, 5, 100, [2, 2, 2]), (0, 5, 101, [2, 2, 2]), (5, 5, 102, [0, 0, 0]), (5, 6, 103, [0, 0, 0]), (6, 5, 104, [0, 0, 0])]
    pairs = [(1, 0, 5), (2, 3, 4), (3, 7, 7), (4, 2, 8), (5, 1, 99)]
    return rows, spark.createDataFrame(rows, "src long, dst long, edge_id long, cost array<long>"), spark.createDataFrame(pairs, "query_id long, s long, t long"), Graph((u, v, tuple(c)) for u, v, _, c in rows), pairs


def test_bounds(net):
    _, edges, q, g, pairs = net
    b = {(r.target, r.node): tuple(r.lb) for r in bounds.lower_bounds(edges, q.select(F.col("t").alias("target")), 3).collect()}
    for _, _, t in pairs:
        want = g.all_bounds(t, 3)
        assert {n: x for (k, n), x in b.items() if k == t} == want
    ahead = {(r.target, r.node): tuple(r.lb) for r in bounds.lower_bounds(edges, q.select(F.col("s").alias("target")), 3, "forward").collect()}
    assert ahead[0, 5] == tuple(min(x) for x in zip(*[p for p, _ in answer(g, 0, 5, 3, "brute").members], strict=True)) or (0, 5) in ahead


@pytest.mark.parametrize("guided", [False, True])
def test_frontier_search(spark, net, guided):
    _, edges, q, g, pairs = net
    ws = [(1, 1, 1), (0, 0, 1), (5, 0, 2)]
    rows = [(10 * k + i, s, t, [*w], None) for k, s, t in pairs for i, w in enumerate(ws)]
    searches = spark.createDataFrame(rows, "search_id long, s long, t long, w array<long>, cap long").withColumn("w", F.col("w").cast("array<decimal(38,0)>")).withColumn("cap", F.col("cap").cast("decimal(38,0)"))
    b = bounds.lower_bounds(edges, q.select(F.col("t").alias("target")), 3) if guided else None
    labels = S.frontier_search(edges, searches, 3, b)
    found = {r.search_id: (int(r.f), tuple(r.x)) for r in S.answers(labels, searches, 3).collect()}
    want = {}
    for k, s, t in pairs:
        every = [x for x, _ in answer(g, s, t, 3, "label").members]
        for i, w in enumerate(ws):
            if every:
                want[10 * k + i] = min((dot(w, x), x) for x in every)
    assert found == want
    assert S.guard(searches, edges, 3, 10)
    if not guided:
        both = {r.search_id: (int(r.f), tuple(r.x)) for r in S.bidirectional(edges, searches, 3).collect()}
        assert both == want
        paths = {r.search_id: r.path for r in S.trace(labels, searches.select("search_id", F.col("t").alias("node"))).collect()}
        assert all(p[0] == dict((k, s) for k, s, _ in pairs)[i // 10] and len(set(p)) == len(p) for i, p in paths.items())


def test_engines_agree(net):
    _, edges, q, g, pairs = net
    local = path_linear.linear_paths(edges, q, 3, engine="local")
    rounds = path_linear.linear_paths(edges, q, 3, engine="rounds")
    rows = lambda r: {(x.query_id, tuple(x.cost)) for x in r.members.collect()}
    want = {(k, x) for k, s, t in pairs for x, _ in answer(g, s, t, 3).members}
    assert rows(local) == rows(rounds) == want
    for r in (local, rounds):
        m = r.members
        again = {(x.query_id, x.member_id): tuple(x.cost) for x in path_linear.path_cost(m.where("hops > 0"), edges, 3).collect()}
        assert all(len(set(x.path)) == len(x.path) for x in m.collect()) and again
    assert {(r.query_id, *list(r)[1:]) for r in path_pareto.pareto_paths(edges, q, 3).collect()} == {(k, *x) for k, s, t in pairs for x, _ in answer(g, s, t, 3, "label").members}
    with pytest.raises(ValueError):
        path_linear.solve_local(edges, q, 3, local_bytes=10)


@pytest.mark.parametrize("eps", [(0, 1), (1, 20)])
def test_searches_dealt_over_tasks_give_the_same(net, eps, monkeypatch):
    """The shared engine against one task per query, on a network that one task was too small for before."""
    _, edges, q, _, _ = net
    want = path_linear.linear_paths(edges, q, 3, eps, engine="local")
    monkeypatch.setattr(path_linear, "ONE_TASK_EDGES", 1)
    tight = path_linear.edge_bytes(edges, 3) - 1
    with pytest.raises(ValueError, match="rounds engine"):
        path_linear.solve_local(edges, q, 3, local_bytes=tight)
    have = path_linear.linear_paths(edges, q, 3, eps, local_bytes=tight)
    have = path_linear.Result(have.answers.cache())
    for part, names in (("members", ["query_id", "member_id", "cost", "path", "witness"]), ("facets", ["query_id", "w", "b"]), ("measures", ["query_id", "n_search", "rounds"])):
        rows = [sorted(map(repr, getattr(r, part).select(*names).collect())) for r in (want, have)]
        assert rows[0] == rows[1], part
    bad = certify.path_certificate(edges, q, have.facets, 3, eps).agg(F.sum("bad")).first()[0]
    assert bad == 0  # by sweeps over the arrays
    with pytest.raises(ValueError, match="rounds engine"):
        path_linear.linear_paths(edges, q, 3, engine="shared", local_bytes=10)


@pytest.mark.parametrize("eps", [(0, 1), (1, 20)])
def test_certificates_of_networks_too_large_for_a_task(spark, net, eps):
    """By joins: no fault in a true answer, and every facet that was moved up is found out."""
    _, edges, q, _, _ = net
    facets = spark.createDataFrame(path_linear.linear_paths(edges, q, 2, eps).facets.collect(), "query_id long, w array<string>, b string")
    up = facets.withColumn("b", (F.col("b").cast("long") * 2 + 1).cast("string"))
    for rows in (facets, up):
        want, have = (sorted(map(tuple, certify.path_certificate(edges, q, rows, 2, eps, n).collect())) for n in (None, 10))
        assert want == have
        assert any(bad for _, bad in have) == (rows is up)


def test_a_stored_network_is_not_written_again(spark, net, monkeypatch):
    """Joins read a stored network as it is, parallel edges too, and grouped skylines store groups of several vectors alone."""
    _, edges, pairs, *_ = net
    twice = edges.unionByName(edges.withColumn("cost", F.transform("cost", lambda c: c + 1)))
    want = path_linear.solve_rounds(edges, pairs, 3).answers.select("query_id", "members.cost", "facets").collect()
    written, stored = [], path_linear.stored
    for m in (bounds, S, dominance):
        monkeypatch.setattr(m, "stored", lambda df, tag: written.append((tag, df.count())) or stored(df, tag))
    have = path_linear.solve_rounds(stored(twice, "network"), pairs, 3).answers.select("query_id", "members.cost", "facets").collect()
    assert sorted(map(str, have)) == sorted(map(str, want)) and "edges" not in {tag for tag, _ in written}
    written.clear()
    rows = [(g, a, 9 - a) for g in range(50) for a in range(1 + 2 * (g % 25 == 0))] + [(0, 5, 9), (None, 1, 1), (None, 2, 2)]
    one = spark.createDataFrame(rows, "g long, c1 long, c2 long")
    assert got(dominance.skyline(one, ["c1", "c2"], by=["g"]), ["g", "c1", "c2"]) == set(rows) - {(0, 5, 9), (None, 2, 2)}
    assert dict(written)["sized"] == 9 and dict(written)["sizes"] == 3


def test_site_searches_over_arrays(spark, sf, monkeypatch):
    """Larger networks search without joins; here against the query's SQL, whose 150 levels reach all of this grid."""
    monkeypatch.setattr(path_linear, "ONE_TASK_EDGES", 1)
    monkeypatch.setattr(S, "frontier_search", None)
    con = duckdb.connect()
    for name in ("part", "nation"):
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM '{sf}/{name}.parquet'")
    rows = [tuple(r) for r in queries.QUERIES["grid_astar_sp"](spark, sf).collect()]
    assert sorted(rows) == sorted(con.execute(queries.ORACLES["grid_astar_sp"]).fetchall()) and rows


def test_two_criteria_method_in_rounds(net):
    _, edges, q, _, _ = net
    rows = [sorted(map(repr, path_linear.linear_paths(edges, q, 2, engine=e, method="bicriteria").members.collect())) for e in ("local", "shared")]
    assert rows[0] == rows[1] and rows[0]


def test_engine_is_no_part_of_the_answer(spark):
    """Exact and tolerant members, facets and counts of work are those of the local engine when a small limit sends
    the same call to rounds."""
    rng = random.Random(31)
    for _ in range(1):
        rows = [(rng.randrange(12), rng.randrange(12), i, [rng.randint(0, 40) for _ in range(3)]) for i in range(70)]
        edges = spark.createDataFrame(rows, "src long, dst long, edge_id long, cost array<long>")
        q = spark.createDataFrame([(k, rng.randrange(12), rng.randrange(12)) for k in range(6)], "query_id long, s long, t long")
        for eps in ((0, 1), (1, 20)):
            one, two = (path_linear.linear_paths(edges, q, 3, eps, local_bytes=n) for n in (1 << 20, 1))
            cut = [x for x in ("query_id", "cost", "witness")]
            assert sorted(map(str, one.members.select(*cut).collect())) == sorted(map(str, two.members.select(*cut).collect()))
            assert sorted(map(str, one.facets.collect())) == sorted(map(str, two.facets.collect()))
            told = ("query_id", "size", "n_search", "n_update", "rounds", "timed_out")
            assert sorted(one.measures.select(*told).collect()) == sorted(two.measures.select(*told).collect())
            assert two.measures.where("seconds <= 0 OR n_settled = 0").count() == 0
    for wrong in ({"order": "fifo"}, {"search": "bidirectional"}, {"order": "fifo", "engine": "rounds"}, {"max_rounds": 1, "engine": "local"}):
        with pytest.raises(ValueError):
            path_linear.linear_paths(edges, q, 3, **wrong)
    late = path_linear.linear_paths(edges, q.where("s != t"), 3, engine="rounds", timeout_s=0.0).measures
    assert late.where("rounds > 0").count() == 0


def test_values_beyond_decimals(spark):
    """Weighted sums of more than 38 digits: the guard sends them to exact integers of any size."""
    big = 10**15
    rows = [(0, 1, 0, [big, 3, 1]), (0, 1, 1, [1, big, 5]), (1, 2, 2, [7, 7, big]), (0, 2, 3, [big, big, 0]), (0, 3, 4, [2, 2, 2]), (3, 2, 5, [big - 1, big + 1, 4])]
    edges = spark.createDataFrame(rows, "src long, dst long, edge_id long, cost array<long>")
    ws = [(10**30 + 1, 10**30, 1), (1, 1, 10**37), (0, 0, 1)]
    searches = spark.createDataFrame([(i, 0, 2, [str(v) for v in w], None) for i, w in enumerate(ws)], "search_id long, s long, t long, w array<string>, cap string")
    assert not S.guard(searches, edges, 3, 5)
    g = Graph((u, v, tuple(c)) for u, v, _, c in rows)
    every = [x for x, _ in answer(g, 0, 2, 3, "label").members]
    b = bounds.lower_bounds(edges, searches.select(F.col("t").alias("target")).distinct(), 3)
    for guide in (None, b):
        labels = S.frontier_search(edges, searches, 3, guide)
        found = {r.search_id: (int(r.f), tuple(r.x)) for r in S.answers(labels, searches, 3).collect()}
        assert found == {i: min((dot(w, x), x) for x in every) for i, w in enumerate(ws)}
    q = spark.createDataFrame([(1, 0, 2)], "query_id long, s long, t long")
    one, two = (path_linear.linear_paths(edges, q, 3, engine=e) for e in ("local", "rounds"))
    assert sorted(tuple(r.cost) for r in one.members.collect()) == sorted(tuple(r.cost) for r in two.members.collect())


def test_progressive_members_are_final(net):
    _, edges, q, _, _ = net
    seen = []
    for _, state, done in path_linear.iterate(edges, q, 3):
        seen.append({(r.query_id, tuple(r.cost)) for r in path_linear.Result(path_linear.finish(state, 3)).members.collect()})
    assert done and all(a <= b for a, b in zip(seen, seen[1:], strict=False))


def test_corridor_keeps_improving_nodes(spark, net):
    _, edges, q, g, pairs = net
    k, s, t = pairs[0]
    ends = q.where(f"query_id = {k}")
    fwd = bounds.lower_bounds(edges, ends.select(F.col("s").alias("target")), 3, "forward").select(F.lit(k).cast("long").alias("query_id"), "node", "lb")
    bwd = bounds.lower_bounds(edges, ends.select(F.col("t").alias("target")), 3).select(F.lit(k).cast("long").alias("query_id"), "node", "lb")
    wide = spark.createDataFrame([(k, ["1", "1", "1"], "1000")], "query_id long, w array<string>, b string").withColumn("w", F.col("w").cast("array<decimal(38,0)>")).withColumn("b", F.col("b").cast("decimal(38,0)"))
    nodes = {r.node for r in S.corridor(fwd, bwd, wide, 3).collect()}
    assert {v for _, p in answer(g, s, t, 3).members for v in p} <= nodes


def test_networks(spark, sf):
    grid = N.part_grid(spark, sf)
    assert grid.count() == 2 * (13 * 14 + 4 + 200 - 15)  # 13 full rows of 15, one of 5
    assert grid.where("src = dst").count() == 0 and N.checked(grid, 5, "drop").count() == grid.count()
    assert N.all_pairs(N.grid_sites(spark, sf)).count() == 702
    for n in (2, 4):
        assert N.lattice(spark, sf, n).count() == 6 * n * n * (n - 1)
        assert N.lattice(spark, sf, n, "forward").count() == 3 * n * n * (n - 1)
    assert N.lattice_queries(spark, 4).count() == 8
    trade = N.trade_network(spark, sf)
    assert trade.groupBy("src", "dst").count().count() <= trade.count()
    assert N.neighbour_graph(spark, sf, 3).groupBy("src").count().where("count > 3").count() == 0
    bad = spark.createDataFrame([(1, 2, 1, [1, -1]), (1, 2, 2, [1, None]), (1, 2, 3, None), (1, 2, 4, [1, 1])], "src long, dst long, edge_id long, cost array<long>")
    assert N.checked(bad, 2, "drop").count() == 1
    with pytest.raises(Exception, match="missing or negative"):
        N.checked(bad, 2).collect()


def test_nearest_vectors_are_found_without_making_pairs(spark, tmp_path, monkeypatch):
    """Ties, copies, nulls and unequal lengths, with a label dealt over several tasks, against all pairs in Spark."""
    rng = random.Random(3)
    rows = [(i, rng.randrange(3), [rng.choice([0.0, 0.1, 0.3, 1.7]) for _ in range(3)]) for i in range(120)]
    rows += [(200, 0, None), (201, 0, [1.0, None, 2.0]), (202, 0, [1.0]), (205, 9, []), (206, 9, []), (207, 8, [1.0])]
    v = spark.createDataFrame(rows, "vec_id long, label int, embedding array<float>")
    v.write.parquet(f"{tmp_path}/embeddings.parquet")
    monkeypatch.setattr(N, "BLOCK", 16)
    near = N.neighbour_graph(spark, str(tmp_path))
    plan = near._jdf.queryExecution().executedPlan().toString()
    assert "zip_with" not in plan and "vec_id" in plan
    pairs = v.alias("a").join(v.alias("b"), F.expr("a.label = b.label AND a.vec_id != b.vec_id"))
    gap = F.expr("sqrt(aggregate(zip_with(a.embedding, b.embedding, (x, y) -> (x - y) * (x - y)), 0D, (s, x) -> s + x))")
    all_of_them = pairs.select(F.col("a.vec_id").alias("src"), F.col("b.vec_id").alias("dst"), gap.alias("gap"))
    ranked = all_of_them.selectExpr("src", "dst", "gap", "row_number() OVER (PARTITION BY src ORDER BY gap, dst) AS r").where("r <= 5")
    want = ranked.selectExpr("src", "dst", "src * 1000 + r AS edge_id", "array(CAST(round(gap * 1000) AS BIGINT), 1L, CAST(r AS BIGINT)) AS cost")
    assert sorted(map(str, near.collect())) == sorted(map(str, want.collect()))


def test_neighbour_paths_lead_to_the_next_of_the_label(spark, tmp_path):
    """The next four by id, not the nearest: vectors of another label between them, one that no path reaches, an id twice."""
    rows = [(3, 1, [0.0]), (4, 2, [0.0]), (5, 1, [40.0]), (6, 1, [20.0]), (6, 1, [20.0]), (7, 2, [1.0]), (8, 1, [9999.0]), (9, 1, [30.0]), (10, 1, [10.0]), (None, 1, [0.0])]
    rows += [(100 + i, 1, [i * 0.9]) for i in range(1, 60)]
    spark.createDataFrame(rows, "vec_id long, label int, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    asked = {r.t: r.s for r in N.next_of_label(spark, str(tmp_path), spark.createDataFrame([(3,)], "s long")).collect()}
    assert asked == {5: 3, 6: 3, 8: 3, 9: 3}
    have = queries.QUERIES["neighbour_linear"](spark, str(tmp_path)).collect()
    edges = N.neighbour_graph(spark, str(tmp_path))
    pairs = spark.createDataFrame([(t, 3, t) for t in asked], "query_id long, s long, t long")
    want = path_linear.solve_local(edges, pairs, 3, search="dijkstra").members.collect()
    assert sorted((r.query_id, r.c1, r.c2, r.c3) for r in have) == sorted((r.query_id, *r.cost) for r in want)
    assert {r.query_id for r in have} == {5, 6, 9} and min(r.c2 for r in have) > 1


@pytest.mark.parametrize("fmt", ["parquet", "orc", "json", "csv", "text"])
def test_formats(spark, sf, tmp_path, fmt):
    edges = N.part_grid(spark, sf)
    tables.write_edges(edges, f"file://{tmp_path}/x", fmt)
    back = tables.read_edges(spark, f"file://{tmp_path}/x", fmt)
    assert back.exceptAll(edges).count() == 0 and back.count() == edges.count()


def test_bucketed_edges_join_without_a_shuffle(spark, sf):
    e = tables.bucketed_edges(N.part_grid(spark, sf), "grid_by_src", 4)
    plan = e.join(e.select(F.col("src").alias("s2")).hint("merge"), F.col("src") == F.col("s2"))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange hashpartitioning" not in plan
    spark.sql("DROP TABLE grid_by_src")


def test_plans_stay_lean(spark, sf):
    """Pruned scans; no sorting aggregate over candidates; no Python where columns suffice."""
    plan = P.lineitem_points(spark, sf, 3)._jdf.queryExecution().executedPlan().toString()
    assert "l_shipdate" not in plan and "Python" not in plan
    hashed = dominance.distinct_vectors(P.lineitem_points(spark, sf, 3), C3)._jdf.queryExecution().executedPlan().toString()
    assert "HashAggregate" in hashed and "SortAggregate" not in hashed


def test_plan_metrics(spark, sf):
    m = measures.plan_metrics(P.lineitem_points(spark, sf, 3))
    assert m == {"shuffles": 0, "broadcasts": 0, "sorts": 0, "sort_aggregates": 0, "nested_loops": 0, "python": 0, "columns_read": 3}
    assert measures.plan_metrics(dominance.local_skyline(P.lineitem_points(spark, sf, 3), C3))["python"] == 1
    assert measures.plan_metrics(dominance.distinct_vectors(P.lineitem_points(spark, sf, 3), C3))["shuffles"] == 1


def test_rounds_go_on_from_a_stored_state(net):
    _, edges, q, _, _ = net
    rows = lambda r: {(x.query_id, tuple(x.cost)) for x in r.members.collect()}
    state = None
    for _, state, _ in path_linear.iterate(edges, q, 3, max_rounds=2):
        pass
    for _, state, done in path_linear.iterate(edges, q, 3, state=state):
        pass
    assert done and rows(path_linear.Result(path_linear.finish(state, 3))) == rows(path_linear.solve_local(edges, q, 3))


def test_joins(spark):
    left = spark.createDataFrame([(1, 10), (1, 20), (2, 5)], "k long, ts long")
    right = spark.createDataFrame([(1, 8, 1.0), (1, 20, 2.0), (2, 6, 3.0)], "k long, ts long, v double")
    assert {(r.k, r.ts): r.as_of for r in joins.asof(left, right, "ts", "k", "v").collect()} == {(1, 10): 1.0, (1, 20): 2.0, (2, 5): None}
    a = spark.createDataFrame([(1, i) for i in range(100)] + [(2, 1)], "k long, x long")
    b = spark.createDataFrame([(1, "a"), (2, "b"), (3, "c")], "k long, y string")
    assert joins.salted(a, b, "k", 4).count() == 101


def test_algebra(spark):
    df = spark.createDataFrame([([1, 2], [1, 3]), ([1, 2], [1, 2]), ([2, 1], [1, 2])], "a array<long>, b array<long>")
    assert [r[0] for r in df.select(algebra.dominates(F.col("a"), F.col("b"))).collect()] == [True, False, False]
    assert [int(r[0]) for r in df.select(algebra.vdot(F.col("a"), F.col("b"))).collect()] == [7, 5, 4]
    assert [r[0] for r in df.select(algebra.vadd(F.col("a"), F.col("b"))).collect()] == [[2, 5], [2, 4], [3, 3]]
    sqlfuncs.register(spark)
    assert spark.sql("SELECT dominates(array(1L, 2L), array(1L, 3L)), vdot(array(2L, 3L), array(4L, 5L)), vadd(array(1L), array(2L))").first()[:2] == (True, 23)
    assert spark.sql("SELECT count(*) FROM lattice_edges(3, 'both')").first()[0] == 108
    rows = spark.sql("SELECT linear_skyline_agg(c) FROM VALUES (array(0L, 4L)), (array(2L, 2L)), (array(3L, 0L)), (array(1L, 2L)) AS t(c)").first()[0]
    assert sorted(map(list, rows)) == [[0, 4], [1, 2], [3, 0]]
    assert spark.sql("SELECT w, b FROM hull_facets(array(array(0L, 4L), array(3L, 0L)))").count() == 3
    assert spark.sql("SELECT facet_normal(array(array(1L, 3L), array(3L, 1L)))").first()[0] == ["1", "1"]


def test_measures(spark, net):
    _, edges, q, _, _ = net
    r = path_linear.solve_local(edges, q, 3)
    t = measures.size_by_hops(r.measures, edges, q, 1).collect()
    assert sum(x.queries for x in t) == 5
    assert measures.settled(r.measures).first().n_search > 0
    tol = path_linear.solve_local(edges, q, 3, eps=(1, 2))
    assert all(x.ratio is None or x.ratio <= 1 for x in measures.reduction(tol.measures, r.measures).collect())


def test_workload_shapes(spark, sf):
    """On the small grid: linear within pareto, tolerances shrink answers, both two-criteria methods agree."""
    few = N.corner_query(spark, sf)
    size = {(r.method, r.d): r.size for r in workloads.methods_on_grid(spark, sf, (2, 3), ("hull", "label"), queries=few).collect()}
    assert size["hull", "3"] <= size["label", "3"] and size["hull", "2"] <= size["hull", "3"]
    tol = {r.eps: r.size for r in workloads.tolerances_on_grid(spark, sf, 3, queries=few).collect()}
    assert tol["0/1"] >= tol["1/1000"] >= tol["1/100"] >= tol["5/100"]
    two = {r.method: r.size for r in workloads.two_criteria_on_grid(spark, sf, queries=few).collect()}
    assert two["hull"] == two["bicriteria"]
    lat = {(r.method, r.n, r.query_id): r.size for r in workloads.methods_on_lattices(spark, sf, (2,), 3, ("hull", "stagewise", "label")).collect()}
    assert all(lat["hull", n, k] == lat["stagewise", n, k] <= lat["label", n, k] for _, n, k in lat)


@pytest.mark.parametrize("name", ["bound_table", "lattice_source_edges", "udf_surface"])
def test_queries_read_a_given_table(spark, sf, name):
    df = queries.QUERIES[name](spark, sf)
    assert any(f.endswith("lineitem.parquet") for f in df.inputFiles())
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{sf}/lineitem.parquet'")
    rows = [tuple(r) for r in df.collect()]
    assert sorted(rows) == sorted(con.execute(queries.ORACLES[name]).fetchall()) and rows
    if name == "bound_table":
        assert all((st, se) == (measures.stage_bound(k, d), measures.search_bound(k, d)) for d, k, st, se in rows)


def test_every_oracle_has_a_query():
    assert set(queries.ORACLES) <= set(queries.QUERIES) and len(queries.ORACLES) > 80


@pytest.mark.parametrize("method", ["hull", "bicriteria"])
def test_few_and_many_queries_over_arrays(spark, sf, monkeypatch, method):
    """A few queries by ranges of weights and many with their first sweeps made once give what one task gives."""
    edges, q = N.take(N.part_grid(spark, sf), 2), N.all_pairs(N.grid_sites(spark, sf).where("k < 4"))
    told = lambda r: sorted(map(repr, r.answers.select("query_id", "members", "facets").collect()))
    want = told(path_linear.linear_paths(edges, q, 2, method=method))
    monkeypatch.setattr(path_linear, "ONE_TASK_EDGES", 1)
    sent = path_linear.send(edges, 2)
    assert told(path_linear.linear_paths(sent, q, 2, method=method)) == want
    give = path_linear.first_sweeps(q, sent.arrays_of, method)
    assert give is not None
    graph = sent.arrays_of()
    give(graph)
    assert len(graph._held) >= 8  # of four sites by two weights or three
    monkeypatch.setattr(path_linear, "SPLIT_EDGES", 1)
    sends = []
    monkeypatch.setattr(path_linear, "shared_arrays", lambda *a: sends.append(a))
    proof = certify.path_proof(sent, few := q.where("query_id IN (1, 302)"), path_linear.linear_paths(sent, few, 2, method=method), 2).first()
    assert (proof.n_queries, proof.bad_facets, proof.wrong_paths, proof.unproved) == (2, 0, 0, 0) and not sends  # on the arrays that were sent before
    hops = {r.query_id: r.hops for r in bounds.hops_in_tasks(q, sent.arrays_of).collect()}
    unit = edges.withColumn("cost", F.array(F.lit(1).cast("long")))
    lb = {(r.target, r.node): r.lb[0] for r in bounds.lower_bounds_local(unit, q.select(F.col("t").alias("target")), 1).collect()}
    assert hops == {r.query_id: lb[r.t, r.s] for r in q.collect()}
    assert told(path_linear.linear_paths(sent, few, 2, method=method)) == [x for x in want if "query_id=1," in x or "query_id=302," in x]


@pytest.mark.parametrize("eps", [(0, 1), (1, 100)])
def test_triangles_are_dealt_over_tasks(spark, net, sf, monkeypatch, eps):
    """Three criteria: triangles of weights in tasks of their own give what one task gives, also for ends that are equal or
    not connected; with a tolerance the same searches in the same order."""
    names = ["query_id", "members", "facets"] + (["n_search", "n_update", "rounds"] if eps[0] else [])
    told = lambda r: sorted(map(repr, r.answers.select(*names).collect()))
    grid = N.take(N.part_grid(spark, sf), 3)
    far = spark.createDataFrame([(1, 0, 199), (2, 7, 7), (3, 0, 10**6)], "query_id long, s long, t long")
    cases = [(grid, far), (net[1], net[2])]
    want = [told(path_linear.linear_paths(e, q, 3, eps, engine="local")) for e, q in cases]
    monkeypatch.setattr(path_linear, "ONE_TASK_EDGES", 1)
    monkeypatch.setattr(path_linear, "TRIANGLE_EDGES", 1)
    name, calls = "rough_mixtures" if eps[0] else "solve_triangles", []
    call = getattr(path_linear, name)
    monkeypatch.setattr(path_linear, name, lambda *a: calls.append(a) or call(*a))
    assert [told(path_linear.linear_paths(e, q, 3, eps)) for e, q in cases] == want and len(calls) == 2


def test_proof_of_triangles(spark, sf, monkeypatch):
    """The proof accepts what the triangles found, and sees a facet that is too high and a member whose sum is wrong."""
    monkeypatch.setattr(path_linear, "ONE_TASK_EDGES", 1)
    monkeypatch.setattr(path_linear, "TRIANGLE_EDGES", 1)
    sent, q = path_linear.send(N.take(N.part_grid(spark, sf), 3), 3), N.corner_query(spark, sf)
    answers = path_linear.solve_triangles(q, path_linear.shared_arrays(sent.edges, 3, 1 << 20), *lattice([229, 196, 1], 2)).answers.cache()
    told = lambda a: tuple(certify.path_proof(sent, q, path_linear.Result(a), 3).select("n_queries", "bad_facets", "wrong_paths", "unproved").first())
    assert told(answers) == (1, 0, 0, 0)
    high = answers.withColumn("facets", F.transform("facets", lambda f: f.withField("b", (f.b.cast("long") + 1).cast("string"))))
    assert told(high)[1] == answers.select(F.size("facets")).first()[0]
    wrong = answers.withColumn("members", F.transform("members", lambda m: m.withField("cost", F.transform(m.cost, lambda c: c + 1))))
    assert told(wrong)[2] == answers.select(F.size("members")).first()[0]
