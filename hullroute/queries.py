"""The registered queries of the library and, where SQL can say the same, their twins."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import measures as A
from .functions import algebra, sqlfuncs
from .operators import bounds, certify, dominance, joins, linear, path_linear, path_pareto
from .operators import search as S
from .operators.shared import stored
from .plans import twins as T
from .plans.dualcone import DualCone, full_hull_2d
from .sources import lattice as lattice_source
from .sources import networks as N
from .sources import pointsets as P
from .sources.tables import register_views, table
from .streaming import growing

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
C2, C3, C5 = (["c1", "c2"], ["c1", "c2", "c3"], ["c1", "c2", "c3", "c4", "c5"])


def query(sql: str | None = None, name: str | None = None):
    def put(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql is not None:
            ORACLES[key] = sql
        return f

    return put


LINE = f"SELECT {T.PRICE} AS c1, CAST(50 - round(l_quantity) AS BIGINT) AS c2, 10 - {T.OFF} AS c3, {T.TAX} AS c4"
LINEITEM = f"li AS MATERIALIZED ({LINE}, l_returnflag, l_suppkey FROM lineitem)"
LINEITEM5 = f"li AS MATERIALIZED ({LINE}, {T.DELAY} AS c5, l_returnflag, l_suppkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"
ORDERS = f"op AS MATERIALIZED (SELECT o_orderkey AS point_id, {T.CENTS.format('o_totalprice')} AS c1, CAST(date_diff('day', CAST(o_orderdate AS DATE), CAST((SELECT max(o_orderdate) FROM orders) AS DATE)) AS BIGINT) AS c2 FROM orders)"
PART = "pp AS MATERIALIZED (SELECT p_partkey AS point_id, CAST(round(p_retailprice * 10) AS BIGINT) AS c1, CAST(50 - p_size AS BIGINT) AS c2 FROM part)"
SUPP = f"sp AS MATERIALIZED (SELECT s_suppkey AS point_id, 1000000 - {T.CENTS.format('s_acctbal')} AS c1, CAST(coalesce(n, 0) AS BIGINT) AS c2 FROM supplier LEFT JOIN (SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY 1) ON s_suppkey = l_suppkey)"
EVENTS = f"ep AS MATERIALIZED (SELECT event_id AS point_id, ts, user_id, event_type, {T.CENTS.format('value')} AS c1, 100 - CAST(json_extract_string(props, '$.k') AS BIGINT) AS c2 FROM events)"


def _with(ctes: str, body: str) -> str:
    return f"WITH {ctes}\n{body}"


def _picked(ctes: str, inner: str, names: list[str], keys: tuple[str, ...] = ()) -> str:
    return _with(f"{ctes},\nres AS ({T.pareto(inner, names, keys)})", f"SELECT {', '.join([*keys, *names])} FROM res")


# --- point sets -------------------------------------------------------------------------------------------------


@query(_with(PART, f"SELECT count(*) AS pairs FROM pp a JOIN pp b ON {T.beats('a', 'b', C2)}"))
def dominance_pairs(spark, sf):
    return dominance.count_pairs_2d(P.part_points(spark, sf))


@query(_picked(PART, "pp", C2))
def part_pareto_2d(spark, sf):
    return dominance.skyline_antijoin(P.part_points(spark, sf), C2).select(*C2)


@query(_picked(SUPP, "sp", C2))
def supplier_pareto(spark, sf):
    return dominance.skyline_antijoin(P.supplier_points(spark, sf), C2).select(*C2)


@query(_picked(LINEITEM, "li", C3))
def lineitem_pareto_3d(spark, sf):
    return dominance.skyline(P.lineitem_points(spark, sf, 3), C3).select(*C3)


@query(_picked(LINEITEM5, "li", C5))
def lineitem_pareto_5d(spark, sf):
    return dominance.skyline(P.lineitem_points(spark, sf, 5), C5).select(*C5)


@query(_picked(ORDERS, "op", C2))
def orders_pareto_2d_window(spark, sf):
    return dominance.skyline_2d(P.orders_points(spark, sf)).select(*C2)


@query(_picked(LINEITEM, "li", C3, ("l_suppkey",)))
def lineitem_pareto_by_supplier(spark, sf):
    return dominance.skyline(P.lineitem_points(spark, sf, 3, ("l_suppkey",)), C3, ["l_suppkey"]).select("l_suppkey", *C3)


@query(_with(f"{LINEITEM},\n{T.linear('li', 3)}", "SELECT c1, c2, c3 FROM members"))
def lineitem_linear_3d(spark, sf):
    return linear.linear_skyline(P.lineitem_points(spark, sf, 3), C3).select(*C3)


@query(_with(f"{LINEITEM},\n{T.linear('li', 3)}", "SELECT c1, c2, c3 FROM members"))
def lineitem_linear_3d_merge(spark, sf):
    return linear.linear_skyline(P.lineitem_points(spark, sf, 3), C3, mode="merge").select(*C3)


@query()
def lineitem_linear_5d(spark, sf):
    return linear.linear_skyline(P.lineitem_points(spark, sf, 5), C5).select(*C5)


@query(_with(f"{ORDERS},\n{T.linear('op', 2)}", "SELECT c1, c2 FROM members"))
def orders_linear_2d(spark, sf):
    return linear.linear_skyline_2d(P.orders_points(spark, sf)).select(*C2)


@query(_with(f"{PART},\n{T.linear('pp', 2)}", "SELECT c1, c2 FROM members"))
def part_linear_2d(spark, sf):
    return linear.linear_skyline_2d(P.part_points(spark, sf)).select(*C2)


@query(_with(f"{LINEITEM},\n{T.linear('li', 3, ('l_returnflag',))}", "SELECT l_returnflag, c1, c2, c3 FROM members"))
def lineitem_linear_by_flag(spark, sf):
    return linear.linear_skyline(P.lineitem_points(spark, sf, 3, ("l_returnflag",)), C3, ["l_returnflag"]).select("l_returnflag", *C3)


@query(_with(f"{LINEITEM},\n{T.linear('li', 3)}", "SELECT c1, c2, c3 FROM members"))
def lineitem_hull_after_pareto(spark, sf):
    return linear.hull_after_pareto(P.lineitem_points(spark, sf, 3), C3).select(*C3)


def _tolerant(num: int, den: int, name: str) -> None:
    """Every row within the tolerance of the answer's hull, and every member a true one."""

    def run(spark, sf):
        points = P.lineitem_points(spark, sf, 3)
        r = linear.solve_rounds(points, C3, (num, den))
        low = certify.above_hull(points, C3, r.facets, (num, den))
        out = r.members.select(*C3).exceptAll(linear.linear_skyline(points, C3).select(*C3)).agg(F.count(F.lit(1)).alias("outside"))
        return low.crossJoin(out).select("n_points", "n_violations", "outside")  # one row each

    query("SELECT count(*) AS n_points, CAST(0 AS BIGINT) AS n_violations, CAST(0 AS BIGINT) AS outside FROM lineitem", name)(run)


for _n, _d, _k in ((5, 100, "lineitem_tolerant_5pct"), (1, 100, "lineitem_tolerant_1pct"), (1, 1000, "lineitem_tolerant_01pct")):
    _tolerant(_n, _d, _k)


@query("SELECT CAST(0 AS BIGINT) AS tolerant_outside, CAST(0 AS BIGINT) AS linear_outside")
def inclusion_chain(spark, sf):
    p = P.lineitem_points(spark, sf, 3)
    return A.inclusion(linear.linear_skyline(p, C3, eps=(1, 100)), linear.linear_skyline(p, C3), dominance.skyline(p, C3), C3)


@query(_with(f"{LINEITEM},\n{T.linear('li', 3)}", "SELECT (SELECT count(*) FROM members) AS n_members, CAST(0 AS BIGINT) AS n_violations"))
def witness_is_unique_argmin(spark, sf):
    p = P.lineitem_points(spark, sf, 3)
    members = sorted(tuple(r) for r in linear.linear_skyline(p, C3).select(*C3).collect())  # the hull's vertices
    return certify.unique_argmin(p, C3, members)


@query(_with(f"{LINEITEM}", "SELECT count(*) AS n_points, CAST(0 AS BIGINT) AS n_violations FROM li"))
def all_points_above_hull(spark, sf):
    p = P.lineitem_points(spark, sf, 3)
    return certify.above_hull(p, C3, linear.solve_rounds(p, C3).facets)


@query(_with(f"{LINEITEM5}", "SELECT count(*) AS n_points, CAST(0 AS BIGINT) AS n_violations FROM li"))
def all_points_above_hull_5d(spark, sf):
    p = P.lineitem_points(spark, sf, 5)
    return certify.above_hull(p, C5, linear.solve_rounds(p, C5).facets)


WEIGHTS = [(1, {"c1": 1.0}), (2, {"c1": 0.01, "c2": 0.99}), (3, {"c1": 0.001, "c2": 0.3, "c3": 0.7}), (4, {"c3": 1.0, "c1": 0.00001})]


def _weights_sql() -> str:
    return "wt AS (SELECT * FROM (VALUES " + ", ".join(f"({i}, " + ", ".join(f"CAST({w.get(c, 0.0)} AS DOUBLE)" for c in C3) + ")" for i, w in WEIGHTS) + ") AS t(weight_id, w1, w2, w3))"


@query(_with(f"{LINEITEM},\n{_weights_sql()}", "SELECT CAST(weight_id AS BIGINT) AS weight_id, round(min(0.0 + w1 * c1 + w2 * c2 + w3 * c3), 6) AS least FROM li, wt GROUP BY 1"))
def best_for_weights(spark, sf):
    members = linear.linear_skyline(P.lineitem_points(spark, sf, 3), C3)
    w = spark.createDataFrame(WEIGHTS, "weight_id long, w map<string,double>")
    return linear.best_for(members, C3, w).select("weight_id", F.round("f", 6).alias("least"))


@query(_with(f"{PART}", "SELECT min(c1) AS least_zero, min(c1) AS least_lifted FROM pp"))
def weight_lift_keeps_argmin(spark, sf):
    """The optimum of the weights (1, 0) stays one when the zero is lifted: the gap between different costs is 1 at least."""
    p = P.part_points(spark, sf)
    top = F.broadcast(p.agg(F.greatest(F.max("c1"), F.max("c2")).alias("top")))
    w = algebra.lift_weights(F.array(F.lit(1.0), F.lit(0.0)), F.lit(1.0), F.col("top"))
    valued = p.crossJoin(top).select("c1", (w[0] * F.col("c1") + w[1] * F.col("c2")).alias("f"))
    return valued.agg(F.min("c1").alias("least_zero"), F.min_by("c1", "f").alias("least_lifted"))


@query(_with(f"{ORDERS},\nres AS ({T.pareto('op', C2)}),\n{T.linear('res', 2)}", "SELECT (SELECT count(*) FROM members) AS linear_members, (SELECT min(c1) FROM op) AS left_end"))
def full_vs_linear_hull_2d(spark, sf):
    p = P.orders_points(spark, sf)
    every = full_hull_2d([tuple(r) for r in _hull_candidates(p).collect()])
    cone = DualCone.from_points(every, 2)
    n = len(cone.vertices())
    return spark.createDataFrame([(n, min(x for x, _ in every))], "linear_members long, left_end long")


def _hull_candidates(p: DataFrame) -> DataFrame:
    """Per c2 the least and largest c1: all that can be a hull vertex; c2 has one value per day."""
    return p.groupBy("c2").agg(F.min("c1").alias("lo"), F.max("c1").alias("hi")).select(F.explode(F.array("lo", "hi")).alias("c1"), "c2").distinct()


@query(_with(f"{LINEITEM},\nw AS (SELECT * FROM (VALUES (1, 1, 1000, 1000), (2, 1, 0, 0), (3, 0, 1, 0), (4, 5, 30000, 90000)) AS t(i, w1, w2, w3))", "SELECT CAST(i AS BIGINT) AS weight_id, CAST(min(w1 * c1 + w2 * c2 + w3 * c3) AS BIGINT) AS least FROM li, w GROUP BY 1"))
def argmin_per_weight(spark, sf):
    ws = [(1, 1000, 1000), (1, 0, 0), (0, 1, 0), (5, 30000, 90000)]
    best = linear.wave(P.lineitem_points(spark, sf, 3), C3, ws)
    return spark.createDataFrame([(i + 1, sum(a * b for a, b in zip(w, x, strict=True))) for i, (w, x) in enumerate(zip(ws, best, strict=True))], "weight_id long, least long")


@query(_with(f"{ORDERS},\n{T.linear('op', 2)}", "SELECT count(*) AS facets FROM members"))
def facets_of_set(spark, sf):
    """Inner facets and the two that touch an axis ray: one more than there are members."""
    r = linear.solve_rounds(P.orders_points(spark, sf), C2)
    return r.facets.agg((F.count(F.lit(1)) - 1).alias("facets"))


# --- text, event and other point sets ---------------------------------------------------------------------------


@query(_with(f"{EVENTS}", f"SELECT event_type, c1, c2 FROM ({T.pareto('ep', C2, ('event_type',))})"))
def event_points(spark, sf):
    return dominance.skyline(P.event_points(spark, sf), C2, ["event_type"]).select("event_type", *C2)


@query(_picked("dp AS MATERIALIZED (SELECT greatest(0, 50000 - n_chars) AS c1, CAST(length(text) - length(replace(text, ' ', '')) AS BIGINT) AS c2, CAST(1 - quality AS BIGINT) AS c3, CAST(toxic AS BIGINT) AS c4 FROM documents JOIN labels USING (doc_id))", "dp", ["c1", "c2", "c3", "c4"]))
def document_points(spark, sf):
    return dominance.skyline(P.document_points(spark, sf), ["c1", "c2", "c3", "c4"]).select("c1", "c2", "c3", "c4")


@query(_picked("cp AS MATERIALIZED (SELECT greatest(0, 100 - count(*)) AS c1, CAST(sum(coalesce(length(text), 0)) AS BIGINT) AS c2 FROM conversations GROUP BY conv_id)", "cp", C2))
def conversation_points(spark, sf):
    return dominance.skyline_2d(P.conversation_points(spark, sf)).select(*C2)


@query(_picked("pg AS MATERIALIZED (SELECT CAST(coalesce(length(html), 0) AS BIGINT) AS c1, CAST(1000 - least(1000, (length(html) - length(replace(html, '<a ', ''))) // 3) AS BIGINT) AS c2, CAST(len(string_split(url, '/')) AS BIGINT) AS c3 FROM pages)", "pg", C3))
def page_points(spark, sf):
    return dominance.skyline(P.page_points(spark, sf), C3).select(*C3)


@query()
def embedding_linear_4d(spark, sf):
    c = ["c1", "c2", "c3", "c4"]
    return linear.linear_skyline(P.embedding_points(spark, sf, 4), c).select(*c)


# --- networks ---------------------------------------------------------------------------------------------------


def _flat(edges: DataFrame, d: int = 5) -> DataFrame:
    return edges.select("src", "dst", *(F.col("cost")[i].alias(f"c{i + 1}") for i in range(d)))


@query(_with(T.GRID, "SELECT src, dst, c1, c2, c3, c4, c5 FROM grid"))
def grid_edges(spark, sf):
    return _flat(N.part_grid(spark, sf))


@query(_with(T.RING, "SELECT src, dst, c1, c2, c3, c4, c5 FROM ring"))
def nation_edge_costs(spark, sf):
    return _flat(N.nation_ring(spark, sf))


#: Order lines per node of the 4 x 4 x 4 lattice: quarters of quantity, discount and tax.
CELLS = "cells AS MATERIALIZED (SELECT ((CAST(round(l_quantity) AS BIGINT) - 1) * 4 // 50) * 16 + (CAST(round(l_discount * 100) AS BIGINT) * 4 // 11) * 4 + CAST(round(l_tax * 100) AS BIGINT) * 4 // 9 AS node, count(*) AS lines FROM lineitem WHERE l_quantity BETWEEN 1 AND 50 AND l_discount BETWEEN 0 AND 0.1 AND l_tax BETWEEN 0 AND 0.08 GROUP BY 1)"
AXES = "(SELECT x, y, z, x * 16 + y * 4 + z AS id FROM range(4) t(x), range(4) u(y), range(4) v(z))"


@query(_with(CELLS, f"SELECT CAST(a.id AS BIGINT) AS src, CAST(b.id AS BIGINT) AS dst, c.lines AS src_lines, d.lines AS dst_lines FROM {AXES} a JOIN {AXES} b ON abs(a.x - b.x) + abs(a.y - b.y) + abs(a.z - b.z) = 1 JOIN cells c ON c.node = a.id JOIN cells d ON d.node = b.id"))
def lattice_source_edges(spark, sf):
    """Edges of the lattice source between nodes that order lines fall on, with the lines at both ends."""
    lattice_source.register(spark)
    edges = spark.read.format("lattice").option("n", "4").load().select("src", "dst")
    cell = F.expr("((CAST(round(l_quantity) AS BIGINT) - 1) * 4 div 50) * 16 + (CAST(round(l_discount * 100) AS BIGINT) * 4 div 11) * 4 + CAST(round(l_tax * 100) AS BIGINT) * 4 div 9")
    inside = table(spark, sf, "lineitem").where("l_quantity BETWEEN 1 AND 50 AND l_discount BETWEEN 0 AND 0.1D AND l_tax BETWEEN 0 AND 0.08D")
    cells = inside.groupBy(cell.alias("node")).agg(F.count(F.lit(1)).alias("lines"))  # 64 rows
    a, b = (cells.select(F.col("node").alias(k), F.col("lines").alias(f"{k}_lines")) for k in ("src", "dst"))
    return edges.join(a, "src").join(b, "dst").select("src", "dst", "src_lines", "dst_lines")


@query(_with(f"{T.RING},\nw AS (SELECT src, dst, 2 * c1 + 3 * c2 + 5 * c5 AS f FROM ring)", "SELECT src, dst, CAST(f AS BIGINT) AS f FROM w"))
def scalarised_edges(spark, sf):
    w = F.array(*(F.lit(v).cast("long") for v in (2, 3, 0, 0, 5)))
    return N.nation_ring(spark, sf).select("src", "dst", algebra.vdot(w, F.col("cost")).cast("long").alias("f"))


@query(_with(f"{T.RING},\n{T.shortest('ring', C5)}", "SELECT dst AS target, src AS node, c1, c2, c3, c4, c5 FROM short"))
def ring_bounds(spark, sf):
    edges = N.nation_ring(spark, sf)
    targets = edges.select(F.col("dst").alias("target")).union(edges.select("src")).distinct()
    b = bounds.lower_bounds(edges, targets, 5)
    return b.select("target", "node", *(F.col("lb")[i].alias(f"c{i + 1}") for i in range(5)))


@query(_with(f"{T.RING},\n{T.shortest('ring', C5)}", "SELECT count(*) AS n_edges, CAST(0 AS BIGINT) AS n_violations FROM ring"))
def bounds_consistent(spark, sf):
    """No edge lets a bound be more than its cost and the bound behind it."""
    edges = N.nation_ring(spark, sf)
    b = bounds.lower_bounds(edges, edges.select(F.col("dst").alias("target")).distinct(), 5)
    v = b.select("target", F.col("node").alias("dst"), F.col("lb").alias("after"))
    met = edges.join(b.withColumnRenamed("node", "src"), "src").join(v, ["target", "dst"])
    bad = F.exists(F.zip_with("lb", F.zip_with("cost", "after", lambda x, y: x + y), lambda p, q: p > q), lambda x: x)
    n = met.agg(F.countDistinct("src", "dst").alias("n_edges"), F.sum(bad.cast("long")).alias("n_violations"))
    return n


RING_WEIGHTS = [(1, 1, 1, 1, 1), (1, 0, 0, 0, 0), (3, 200, 10, 7, 1)]


def _ring_searches(spark, sf) -> DataFrame:
    pairs = N.ring_pairs(spark, sf)
    ws = spark.createDataFrame([(i, list(w)) for i, w in enumerate(RING_WEIGHTS)], "i long, w array<long>")
    return pairs.crossJoin(F.broadcast(ws)).select((F.col("query_id") * 10 + F.col("i")).alias("search_id"), "s", "t", F.col("w").cast("array<decimal(38,0)>").alias("w"), F.lit(None).cast("decimal(38,0)").alias("cap"))


def _ring_values_sql() -> str:
    fs = [" + ".join(f"{k} * c{j + 1}" for j, k in enumerate(w)) for w in RING_WEIGHTS]
    one = f"wr AS MATERIALIZED (SELECT src, dst, {', '.join(f'CAST({f} AS BIGINT) AS f{i}' for i, f in enumerate(fs))} FROM ring)"
    rows = " UNION ALL ".join(f"SELECT src * 1000 + dst * 10 + {i} AS search_id, f{i} AS f FROM short WHERE src <> dst" for i in range(len(fs)))
    return _with(f"{T.RING},\n{one},\n{T.shortest('wr', [f'f{i}' for i in range(len(fs))])}", rows)


@query(_ring_values_sql())
def ring_weighted_sp(spark, sf):
    s = _ring_searches(spark, sf)
    return S.answers(S.frontier_search(N.nation_ring(spark, sf), s, 5), s, 5).select("search_id", F.col("f").cast("long").alias("f"))


@query(_ring_values_sql())
def ring_astar_sp(spark, sf):
    s, edges = _ring_searches(spark, sf), N.nation_ring(spark, sf)
    b = bounds.lower_bounds(edges, s.select(F.col("t").alias("target")).distinct(), 5)
    return S.answers(S.frontier_search(edges, s, 5, b), s, 5).select("search_id", F.col("f").cast("long").alias("f"))


@query(_ring_values_sql())
def ring_bidirectional_sp(spark, sf):
    return S.bidirectional(N.nation_ring(spark, sf), _ring_searches(spark, sf), 5).select("search_id", F.col("f").cast("long").alias("f"))


@query(_with(f"{T.RING},\nu AS MATERIALIZED (SELECT src, dst, CAST(1 AS BIGINT) AS h FROM ring),\n{T.shortest('u', ['h'])}", "SELECT CAST(a.n_nationkey * 100 + b.n_nationkey AS BIGINT) AS query_id, h AS hops FROM nation a JOIN nation b ON a.n_nationkey <> b.n_nationkey LEFT JOIN short ON src = a.n_nationkey AND dst = b.n_nationkey"))
def ring_hops(spark, sf):
    return bounds.hops(N.nation_ring(spark, sf), N.ring_pairs(spark, sf))


def _members(spark, sf, d: int, method: str = "hull", **more) -> DataFrame:
    r = path_linear.solve_local(N.take(N.nation_ring(spark, sf), d), N.ring_pairs(spark, sf), d, method, **more)
    return r.members.select("query_id", *(F.col("cost")[i].alias(f"c{i + 1}") for i in range(d)))


def _ring_linear_sql(d: int) -> str:
    names = ", ".join(T.cols(d))
    pairs = "tagged AS MATERIALIZED (SELECT CAST(src * 100 + dst AS BIGINT) AS query_id, " + names + " FROM reach WHERE src <> dst)"
    return _with(f"{T.RING},\n{T.pareto_paths('ring', d)},\n{pairs},\n{T.linear('tagged', d, ('query_id',))}", f"SELECT query_id, {names} FROM members")


def _ring_pareto_sql(d: int) -> str:
    names = ", ".join(T.cols(d))
    return _with(f"{T.RING},\n{T.pareto_paths('ring', d)}", f"SELECT CAST(src * 100 + dst AS BIGINT) AS query_id, {names} FROM reach WHERE src <> dst")


for _d in (2, 3):
    query(_ring_linear_sql(_d), f"ring_linear_d{_d}")(lambda spark, sf, d=_d: _members(spark, sf, d))
    query(_ring_linear_sql(_d), f"ring_stagewise_d{_d}")(lambda spark, sf, d=_d: _members(spark, sf, d, "stagewise"))
    query(_ring_linear_sql(_d), f"ring_hull_after_pareto_d{_d}")(lambda spark, sf, d=_d: _members(spark, sf, d, "hull_after_pareto"))
query(None, "ring_linear_d5")(lambda spark, sf: _members(spark, sf, 5))
query(_ring_linear_sql(2), "ring_bicriteria")(lambda spark, sf: _members(spark, sf, 2, "bicriteria"))
for _s in ("dijkstra", "bidirectional"):
    query(_ring_linear_sql(3), f"ring_linear_by_{_s}")(lambda spark, sf, s=_s: _members(spark, sf, 3, search=s))
for _o in ("lifo", "largest_gap", "all"):
    query(_ring_linear_sql(3), f"ring_linear_order_{_o}")(lambda spark, sf, o=_o: _members(spark, sf, 3, order=o))
for _d in (2, 3, 5):
    query(_ring_pareto_sql(_d), f"ring_pareto_d{_d}")(lambda spark, sf, d=_d: _members(spark, sf, d, "label"))


@query(_ring_linear_sql(3))
def ring_linear_rounds_d3(spark, sf):
    """The round-synchronous engine over all pairs."""
    r = path_linear.solve_rounds(N.take(N.nation_ring(spark, sf), 3), N.ring_pairs(spark, sf), 3)
    return r.members.select("query_id", *(F.col("cost")[i].alias(f"c{i + 1}") for i in range(3)))


@query(_ring_pareto_sql(3))
def ring_pareto_frontier_d3(spark, sf):
    """The label method over DataFrames."""
    return path_pareto.pareto_paths(N.take(N.nation_ring(spark, sf), 3), N.ring_pairs(spark, sf), 3)


@query(_with(f"{T.RING},\n{T.pareto_paths('ring', 3)}", "SELECT count(*) AS n_points, CAST(0 AS BIGINT) AS n_violations FROM reach WHERE src <> dst"))
def ring_tolerant_certificate(spark, sf):
    """All pareto paths against the facets of the 1 % answers: none is below by more."""
    edges, pairs = N.take(N.nation_ring(spark, sf), 3), N.ring_pairs(spark, sf)
    r = path_linear.solve_local(edges, pairs, 3, eps=(1, 100))
    facets = r.facets.groupBy("query_id").agg(F.collect_list(F.struct(F.col("w").cast("array<decimal(38,0)>").alias("w"), F.col("b").cast("decimal(38,0)").alias("b"))).alias("fs"))
    every = path_linear.solve_local(edges, pairs, 3, "label").members.select("query_id", "cost")
    low = F.exists("fs", lambda f: (algebra.vdot(f["w"], F.col("cost")).cast("decimal(30,0)") * 101) < f["b"].cast("decimal(30,0)") * 100)
    return every.join(facets, "query_id").agg(F.count(F.lit(1)).alias("n_points"), F.sum(low.cast("long")).alias("n_violations"))


@query(_with(f"{T.RING},\n{T.pareto_paths('ring', 3)}", "SELECT count(*) AS paths, CAST(0 AS BIGINT) AS wrong FROM reach WHERE src <> dst"))
def path_cost_recomputed(spark, sf):
    """Costs of the paths, summed again from their edges."""
    edges = N.take(N.nation_ring(spark, sf), 3)
    m = path_linear.solve_local(edges, N.ring_pairs(spark, sf), 3, "label").members
    again = path_linear.path_cost(m, edges, 3).withColumnRenamed("cost", "sum")
    both = m.join(again, ["query_id", "member_id"], "left")
    return both.agg(F.count(F.lit(1)).alias("paths"), F.sum(F.when(F.col("cost") == F.col("sum"), 0).otherwise(1)).cast("long").alias("wrong"))


USER_WEIGHTS = ((1, 0, 0), (2, 300, 1), (1, 40, 9_000))


def _user_weights_sql() -> str:
    fs = ", ".join(f"CAST({' + '.join(f'{k} * c{j + 1}' for j, k in enumerate(w))} AS BIGINT) AS f{i}" for i, w in enumerate(USER_WEIGHTS))
    names = [f"f{i}" for i in range(len(USER_WEIGHTS))]
    rows = " UNION ALL ".join(f"SELECT CAST({i} AS BIGINT) AS weight_id, CAST(src * 100 + dst AS BIGINT) AS query_id, f{i} AS least FROM short WHERE src <> dst" for i in range(len(names)))
    return _with(f"{T.RING},\nuw AS MATERIALIZED (SELECT src, dst, {fs} FROM ring),\n{T.shortest('uw', names)}", rows)


@query(_user_weights_sql())
def ring_best_for_weights(spark, sf):
    """Users' weights pick from the members of each answer what a search along those weights would find."""
    shares = [(i, {f"c{j + 1}": float(k) for j, k in enumerate(w)}) for i, w in enumerate(USER_WEIGHTS)]
    weights = spark.createDataFrame(shares, "weight_id long, w map<string,double>")
    best = linear.best_for(_members(spark, sf, 3), C3, weights, ["query_id"])
    return best.select("weight_id", "query_id", F.col("f").cast("long").alias("least"))


@query("SELECT CAST(0 AS BIGINT) AS n_over FROM (SELECT 1)")
def ring_realised_eps(spark, sf):
    """Exact worst excess of the tolerant answers over all weights: how many are above their tolerance."""
    edges, pairs = N.take(N.nation_ring(spark, sf), 3), N.ring_pairs(spark, sf)
    exact = path_linear.solve_local(edges, pairs, 3).answers.select("query_id", F.col("members.cost").alias("costs"))
    over = None
    for num, den in ((5, 100), (1, 100), (1, 1000)):
        tol = path_linear.solve_local(edges, pairs, 3, eps=(num, den)).answers.select("query_id", "facets")
        judged = A.excess(tol.join(exact, "query_id"), num, den)
        over = judged if over is None else over.unionByName(judged)
    return over.agg(F.coalesce(F.sum(F.col("over").cast("long")), F.lit(0)).alias("n_over"))


@query("SELECT CAST(0 AS BIGINT) AS n_violations FROM (SELECT 1)")
def grid_certificate(spark, sf):
    """Every facet of the corner query's hull against an independent search along its weights."""
    sent, q = path_linear.send(N.take(N.part_grid(spark, sf), 3), 3), N.corner_query(spark, sf)
    r = path_linear.Result(stored(path_linear.linear_paths(sent, q, 3).answers, "answers"))
    return certify.path_certificate(sent, q, r.facets, 3).agg(F.coalesce(F.sum("bad"), F.lit(0)).alias("n_violations"))


def _relaxed_sql(levels: int) -> str:
    """Least cost per criterion from every node to the last one, relaxed level by level."""
    c = C5
    ctes = [T.GRID, "rb0 AS MATERIALIZED (SELECT max(p_partkey) AS node, " + ", ".join(f"CAST(0 AS BIGINT) AS {x}" for x in c) + " FROM part)"]
    for k in range(levels):
        ctes.append(f"rb{k + 1} AS MATERIALIZED (SELECT node, {', '.join(f'min({x}) AS {x}' for x in c)} FROM (SELECT node, {', '.join(c)} FROM rb{k} UNION ALL SELECT g.src, {', '.join(f'g.{x} + b.{x}' for x in c)} FROM grid g JOIN rb{k} b ON g.dst = b.node) GROUP BY node)")
    return _with(",\n".join(ctes), f"SELECT node, {', '.join(c)} FROM rb{levels}")


@query(_relaxed_sql(150))
def grid_bounds_d5(spark, sf):
    """Bounds of all nodes to the last, for five criteria, in one task per target."""
    edges = N.part_grid(spark, sf)
    b = bounds.lower_bounds_local(edges, N.corner_query(spark, sf).select(F.col("t").alias("target")), 5)
    return b.select("node", *(F.col("lb")[i].alias(f"c{i + 1}") for i in range(5)))


def _relaxed_grid_sum(levels: int = 150) -> str:
    """Least sum of all criteria from every site to the last node, relaxed level by level."""
    ctes = [T.GRID, "rs0 AS MATERIALIZED (SELECT max(p_partkey) AS node, CAST(0 AS BIGINT) AS f FROM part)"]
    for k in range(levels):
        ctes.append(f"rs{k + 1} AS MATERIALIZED (SELECT node, min(f) AS f FROM (SELECT node, f FROM rs{k} UNION ALL SELECT g.src, g.c1 + g.c2 + g.c3 + g.c4 + g.c5 + b.f FROM grid g JOIN rs{k} b ON g.dst = b.node) GROUP BY node)")
    sites = "sites AS (SELECT k, ((2 * k + 1) * n) // (2 * m) AS node FROM (SELECT count(*) AS n FROM part), (SELECT count(*) AS m FROM nation), range(25) r(k) UNION ALL SELECT 25, 0 UNION ALL SELECT 26, (SELECT count(*) - 1 FROM part))"
    return _with(",\n".join([*ctes, sites]), f"SELECT CAST(k AS BIGINT) AS search_id, f FROM sites JOIN rs{levels} USING (node) WHERE node <> (SELECT max(p_partkey) FROM part)")


def _hops_sql(levels: int) -> str:
    ctes = [T.GRID, "rh0 AS MATERIALIZED (SELECT max(p_partkey) AS node, CAST(0 AS BIGINT) AS hops FROM part)"]
    for k in range(levels):
        ctes.append(f"rh{k + 1} AS MATERIALIZED (SELECT node, min(hops) AS hops FROM (SELECT node, hops FROM rh{k} UNION ALL SELECT g.src, b.hops + 1 FROM grid g JOIN rh{k} b ON g.dst = b.node) GROUP BY node)")
    return _with(",\n".join(ctes), f"SELECT node, hops FROM rh{levels}")


@query(_hops_sql(100))
def grid_hops(spark, sf):
    unit = N.part_grid(spark, sf).withColumn("cost", F.array(F.lit(1).cast("long")))
    b = bounds.lower_bounds_local(unit, N.corner_query(spark, sf).select(F.col("t").alias("target")), 1)
    return b.select("node", F.col("lb")[0].alias("hops"))


@query(f"SELECT src, dst, c1, c2, c3, c4, c5 FROM (WITH tl AS MATERIALIZED (SELECT o_custkey * 2 AS src, l_suppkey * 2 + 1 AS dst, {T.QUANTITY} AS c1, {T.PRICE} AS c2, CAST(1 AS BIGINT) AS c3, {T.TAX} AS c4, CAST({T.DELAY} AS BIGINT) AS c5 FROM lineitem JOIN orders ON l_orderkey = o_orderkey), tp AS ({T.pareto('tl', C5, ('src', 'dst'))}) SELECT * FROM tp UNION ALL SELECT dst, src, c1, c2, c3, c4, c5 FROM tp)")
def trade_edges(spark, sf):
    return _flat(N.trade_network(spark, sf))


@query(_with(f"{T.RING},\n{T.shortest('ring', C5)},\nsm AS MATERIALIZED (SELECT src, dst, c1 + c2 + c3 + c4 + c5 AS f FROM ring),\n{T.shortest('sm', ['f']).replace('sh', 'sx').replace('sxort', 'shortest_sum')}", "SELECT CAST(a.src * 100 + b.dst AS BIGINT) AS query_id, a.dst AS node FROM short a JOIN short b ON a.dst = b.src JOIN shortest_sum s ON s.src = a.src AND s.dst = b.dst WHERE a.src <> b.dst AND a.c1 + a.c2 + a.c3 + a.c4 + a.c5 + b.c1 + b.c2 + b.c3 + b.c4 + b.c5 < s.f + 1000000"))
def ring_corridor(spark, sf):
    """Nodes that a path within 1,000,000 of the best sum may use, by the bounds of both sides."""
    edges, pairs = N.nation_ring(spark, sf), N.ring_pairs(spark, sf)
    back = bounds.lower_bounds(edges, pairs.select(F.col("t").alias("target")).distinct(), 5)
    ahead = bounds.lower_bounds(edges, pairs.select(F.col("s").alias("target")).distinct(), 5, "forward")
    one = edges.withColumn("cost", F.array(F.aggregate("cost", F.lit(0).cast("long"), lambda a, x: a + x)))
    sums = bounds.lower_bounds(one, pairs.select(F.col("t").alias("target")).distinct(), 1).select(F.col("target").alias("t"), F.col("node").alias("s"), F.col("lb")[0].alias("f"))
    dec = lambda c: F.col(c).cast("decimal(38,0)")
    facets = pairs.join(sums, ["s", "t"]).withColumn("b", F.col("f") + 1_000_000).select("query_id", F.array(*(F.lit(1).cast("decimal(38,0)") for _ in range(5))).alias("w"), dec("b").alias("b"))
    fwd = pairs.join(ahead.withColumnRenamed("target", "s"), "s").select("query_id", "node", "lb")
    bwd = pairs.join(back.withColumnRenamed("target", "t"), "t").select("query_id", "node", "lb")
    return S.corridor(fwd, bwd, facets, 5)


@query("SELECT CAST(0 AS BIGINT) AS n_differ FROM (SELECT 1)")
def lattice_methods_agree(spark, sf):
    """Members that one of the linear methods has and the hull-driven one has not, or the other way round."""
    want, off = _lattice(spark, sf, 4, 3, "hull"), None
    for m in ("stagewise", "hull_after_pareto"):
        have = _lattice(spark, sf, 4, 3, m)
        gone = want.exceptAll(have).unionAll(have.exceptAll(want))
        off = gone if off is None else off.unionAll(gone)
    return off.agg(F.count(F.lit(1)).alias("n_differ"))


@query("SELECT CAST(0 AS BIGINT) AS n_differ FROM (SELECT 1)")
def grid_methods_agree(spark, sf):
    """Corner to corner with two criteria: the hull-driven and the two-criteria method give the same costs."""
    sent = path_linear.send(N.take(N.part_grid(spark, sf), 2), 2)
    return _methods(sent, N.corner_query(spark, sf)).agg(F.coalesce(F.sum("n_differ"), F.lit(0)).cast("long").alias("n_differ"))


def _methods(sent, queries) -> DataFrame:
    """query_id, cost, in_hull, n_differ: how often each vector is a member by one method more than by the other, which
    run side by side."""
    one, two = (path_linear.linear_paths(sent, queries, 2, method=m).members.select("query_id", "cost", F.lit(n).alias("n")) for m, n in (("hull", 1), ("bicriteria", -1)))
    each = one.unionByName(two).groupBy("query_id", "cost")
    return each.agg((F.max("n") > 0).alias("in_hull"), F.abs(F.sum("n")).alias("n_differ"))


@query()
def neighbour_linear(spark, sf):
    """Linear skyline paths in the graph of nearest vectors, from the first to the next four of its label."""
    edges = stored(N.neighbour_graph(spark, sf), "near")
    reach = N.next_of_label(spark, sf, edges.agg(F.min("src").alias("s")))
    r = path_linear.linear_paths(edges, reach, 3)
    return r.members.select("query_id", *(F.col("cost")[i].alias(f"c{i + 1}") for i in range(3)))


@query()
def grid_linear_d2(spark, sf):
    return _grid(spark, sf, 2)


@query()
def grid_linear_d3(spark, sf):
    return _grid(spark, sf, 3)


def _grid(spark, sf, d: int, method: str = "hull", eps=(0, 1)) -> DataFrame:
    """The corner-to-corner query."""
    edges = N.take(N.part_grid(spark, sf), d)
    r = path_linear.linear_paths(edges, N.corner_query(spark, sf), d, eps, method=method)
    return r.members.select("member_id", *(F.col("cost")[i].alias(f"c{i + 1}") for i in range(d)), F.array_join(F.col("path").cast("array<string>"), ">").alias("path"))


@query()
def grid_bicriteria(spark, sf):
    return _grid(spark, sf, 2, "bicriteria")


for _e, _k in (((5, 100), "grid_tolerant_5pct"), ((1, 100), "grid_tolerant_1pct"), ((1, 1000), "grid_tolerant_01pct")):
    query(None, _k)(lambda spark, sf, e=_e: _grid(spark, sf, 3, eps=e))


def _lattice(spark, sf, n: int, d: int, method: str, mode: str = "both") -> DataFrame:
    edges = N.take(N.lattice(spark, sf, n, mode), d)
    q = N.lattice_queries(spark, n) if mode == "both" else N.lattice_queries(spark, n).where("query_id = 0")
    r = path_linear.solve_local(edges, q, d, method)
    return r.members.select("query_id", *(F.col("cost")[i].alias(f"c{i + 1}") for i in range(d)))


for _m in ("hull", "stagewise", "label", "hull_after_pareto"):
    query(None, f"lattice_{_m}")(lambda spark, sf, m=_m: _lattice(spark, sf, 4, 3, m))
query(None, "lattice_hull_d5")(lambda spark, sf: _lattice(spark, sf, 4, 5, "hull"))

LATTICE = f"""lines AS (SELECT row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS edge_id, {T.QUANTITY} AS c1, {T.PRICE} // 100000 AS c2, {T.OFF} + 1 AS c3 FROM lineitem),
nodes AS (SELECT x, y, z, x * 16 + y * 4 + z AS id FROM range(4) t(x), range(4) u(y), range(4) v(z)),
steps AS (SELECT * FROM (VALUES (1, 0, 0, 0), (0, 1, 0, 1), (0, 0, 1, 2)) AS t(a, b, c, i)),
le AS (SELECT id AS src, (x + a) * 16 + (y + b) * 4 + z + c AS dst, row_number() OVER (ORDER BY id, i) AS edge_id FROM nodes, steps WHERE x + a < 4 AND y + b < 4 AND z + c < 4),
lat AS MATERIALIZED (SELECT CAST(src AS BIGINT) AS src, CAST(dst AS BIGINT) AS dst, c1, c2, c3 FROM le JOIN lines USING (edge_id))"""


@query("WITH RECURSIVE " + LATTICE + ",\nwalk AS (SELECT CAST(0 AS BIGINT) AS node, CAST(0 AS BIGINT) AS c1, CAST(0 AS BIGINT) AS c2, CAST(0 AS BIGINT) AS c3 UNION ALL SELECT lat.dst, walk.c1 + lat.c1, walk.c2 + lat.c2, walk.c3 + lat.c3 FROM walk JOIN lat ON lat.src = walk.node),\nends AS MATERIALIZED (SELECT c1, c2, c3 FROM walk WHERE node = 63),\n" + T.linear("ends", 3) + "\nSELECT c1, c2, c3 FROM members")
def lattice_forward_linear(spark, sf):
    return _lattice(spark, sf, 4, 3, "hull", "forward").select(*C3)


@query("WITH RECURSIVE " + LATTICE + ",\nwalk AS (SELECT CAST(0 AS BIGINT) AS node, CAST(0 AS BIGINT) AS c1, CAST(0 AS BIGINT) AS c2, CAST(0 AS BIGINT) AS c3 UNION ALL SELECT lat.dst, walk.c1 + lat.c1, walk.c2 + lat.c2, walk.c3 + lat.c3 FROM walk JOIN lat ON lat.src = walk.node),\nends AS MATERIALIZED (SELECT c1, c2, c3 FROM walk WHERE node = 63),\nres AS (" + T.pareto("ends", C3) + ") SELECT c1, c2, c3 FROM res")
def lattice_forward_pareto(spark, sf):
    return _lattice(spark, sf, 4, 3, "label", "forward").select(*C3)


@query("WITH RECURSIVE " + LATTICE + ",\nwalk AS (SELECT CAST(0 AS BIGINT) AS node, CAST(0 AS BIGINT) AS c1, CAST(0 AS BIGINT) AS c2, CAST(0 AS BIGINT) AS c3 UNION ALL SELECT lat.dst, walk.c1 + lat.c1, walk.c2 + lat.c2, walk.c3 + lat.c3 FROM walk JOIN lat ON lat.src = walk.node),\nends AS MATERIALIZED (SELECT c1, c2, c3 FROM walk WHERE node = 63),\n" + T.linear("ends", 3) + "\nSELECT c1, c2, c3 FROM members", "lattice_forward_brute")
def _lattice_brute(spark, sf):
    return _lattice(spark, sf, 4, 3, "brute", "forward").select(*C3)


# --- proofs: an answer against searches of another kind, its paths and its witnesses -----------------------------

NO_FAULT = "CAST(0 AS BIGINT) AS bad_facets, CAST(0 AS BIGINT) AS wrong_paths, CAST(0 AS BIGINT) AS unproved"
SITE_PAIRS = "(SELECT count(*) * 2 AS m FROM (SELECT 1 FROM range(27) a(i) JOIN range(27) b(j) ON i < j))"


def _grid_proof(spark, sf, d: int, eps=(0, 1), queries=N.corner_query, method: str = "hull") -> DataFrame:
    sent, q = path_linear.send(N.take(N.part_grid(spark, sf), d), d), queries(spark, sf)
    r = path_linear.linear_paths(sent, q, d, eps, method=method)
    return certify.path_proof(sent, q, r, d, eps)


for _d in (2, 3):
    query(f"SELECT CAST(1 AS BIGINT) AS n_queries, {NO_FAULT}", f"proof_grid_linear_d{_d}")(lambda spark, sf, d=_d: _grid_proof(spark, sf, d))
query(f"SELECT CAST(1 AS BIGINT) AS n_queries, {NO_FAULT}", "proof_grid_bicriteria")(lambda spark, sf: _grid_proof(spark, sf, 2, method="bicriteria"))
for _e, _k in (((5, 100), "5pct"), ((1, 100), "1pct"), ((1, 1000), "01pct")):
    query(f"SELECT CAST(1 AS BIGINT) AS n_queries, {NO_FAULT}", f"proof_grid_tolerant_{_k}")(lambda spark, sf, e=_e: _grid_proof(spark, sf, 3, e))


def _lattice_proof(spark, sf, n: int, d: int, method: str = "hull") -> DataFrame:
    edges, q = N.take(N.lattice(spark, sf, n), d), N.lattice_queries(spark, n)
    r = path_linear.linear_paths(edges, q, d) if method == "hull" else path_linear.solve_local(edges, q, d, method)
    return certify.path_proof(edges, q, r, d)


for _m in ("hull", "stagewise", "hull_after_pareto"):
    query(f"SELECT CAST(8 AS BIGINT) AS n_queries, {NO_FAULT}", f"proof_lattice_{_m}")(lambda spark, sf, m=_m: _lattice_proof(spark, sf, 4, 3, m))
query(f"SELECT CAST(8 AS BIGINT) AS n_queries, {NO_FAULT}", "proof_lattice_hull_d5")(lambda spark, sf: _lattice_proof(spark, sf, 4, 5))


@query(f"SELECT CAST(600 AS BIGINT) AS n_queries, {NO_FAULT}")
def proof_ring_linear_d5(spark, sf):
    edges, q = N.nation_ring(spark, sf), N.ring_pairs(spark, sf)
    return certify.path_proof(edges, q, path_linear.linear_paths(edges, q, 5), 5)


def _far_customers(spark, sf) -> DataFrame:
    """From the first customer to the last, over the suppliers between them."""
    ends = table(spark, sf, "customer").agg(F.min("c_custkey").alias("a"), F.max("c_custkey").alias("b"))
    return ends.select(F.lit(1).cast("long").alias("query_id"), (F.col("a") * 2).alias("s"), (F.col("b") * 2).alias("t"))


@query()
def trade_linear_d3(spark, sf):
    """Linear skyline paths from customer to customer through the trade network."""
    edges, q = N.take(N.trade_network(spark, sf), 3), _far_customers(spark, sf)
    return path_linear.linear_paths(edges, q, 3).members.select(*(F.col("cost")[i].alias(f"c{i + 1}") for i in range(3)))


@query("SELECT CAST(1 AS BIGINT) AS n_queries, CAST(0 AS BIGINT) AS bad_facets")
def proof_trade_linear_d3(spark, sf):
    edges, q = stored(N.take(N.trade_network(spark, sf), 3), "trade"), _far_customers(spark, sf)
    r = path_linear.Result(stored(path_linear.linear_paths(edges, q, 3).answers, "answers"))
    bad = certify.path_certificate(edges, q, r.facets, 3).agg(F.coalesce(F.sum("bad"), F.lit(0)).alias("bad_facets"))
    return r.answers.agg(F.count(F.lit(1)).alias("n_queries")).crossJoin(bad)  # one row each


@query(_with(f"{T.RING},\n{T.pareto_paths('ring', 3)},\ntagged AS MATERIALIZED (SELECT CAST(src * 100 + dst AS BIGINT) AS query_id, c1, c2, c3 FROM reach WHERE src <> dst),\n{T.linear('tagged', 3, ('query_id',))}", "SELECT (SELECT count(*) FROM members) AS linear_size, (SELECT count(*) FROM tagged) AS pareto_size"))
def ring_reduction(spark, sf):
    """Sizes of the linear and of the pareto skylines of all ring pairs, whose ratio is the reduction."""
    edges, pairs = N.take(N.nation_ring(spark, sf), 3), N.ring_pairs(spark, sf)
    one, two = (path_linear.solve_local(edges, pairs, 3, m).measures.agg(F.sum("size").alias(n)) for m, n in (("hull", "linear_size"), ("label", "pareto_size")))
    return one.crossJoin(two)  # one row each


@query(f"SELECT m AS n_pairs, CAST(0 AS BIGINT) AS n_differ FROM {SITE_PAIRS}")
def grid_pairs_methods_agree(spark, sf):
    """All 702 pairs of sites with two criteria: members of the hull-driven and of the two-criteria method."""
    sent, q = path_linear.send(N.take(N.part_grid(spark, sf), 2), 2), N.all_pairs(N.grid_sites(spark, sf))
    both = _methods(sent, stored(q, "pairs"))
    return both.agg(F.countDistinct(F.when(F.col("in_hull"), F.col("query_id"))).alias("n_pairs"), F.coalesce(F.sum("n_differ"), F.lit(0)).cast("long").alias("n_differ"))


@query()
def grid_pairs_linear_d2(spark, sf):
    """Members of all 702 pairs, with two criteria."""
    edges, q = N.take(N.part_grid(spark, sf), 2), N.all_pairs(N.grid_sites(spark, sf))
    return path_linear.linear_paths(edges, q, 2).members.select("query_id", *(F.col("cost")[i].alias(f"c{i + 1}") for i in range(2)))


@query()
def grid_pairs_size_by_hops(spark, sf):
    """Sizes of the linear skylines by hop distance, over all 702 pairs with two criteria."""
    sent, q = path_linear.send(N.take(N.part_grid(spark, sf), 2), 2), N.all_pairs(N.grid_sites(spark, sf))
    r = path_linear.linear_paths(sent, q, 2)
    if sent.arrays_of is not None:
        away = bounds.hops_in_tasks(q, sent.arrays_of)
    else:
        unit = sent.edges.withColumn("cost", F.array(F.lit(1).cast("long")))
        away = bounds.lower_bounds_local(unit, q.select(F.col("t").alias("target")).distinct(), 1)
        away = q.join(away, (F.col("t") == F.col("target")) & (F.col("s") == F.col("node"))).select("query_id", F.col("lb")[0].alias("hops"))
    return A.size_by_hops(r.measures, sent.edges, q, 10, away).drop("avg_seconds")


@query(_relaxed_grid_sum())
def grid_astar_sp(spark, sf):
    """From every site to the last node along the sum of five criteria, guided by bounds: searches as joins, or on
    larger networks a task each over arrays."""
    edges = stored(N.part_grid(spark, sf), "grid")
    end = N.corner_query(spark, sf).select("t")
    sites = N.grid_sites(spark, sf).select(F.col("k").cast("long").alias("search_id"), F.col("node").alias("s"))
    asked = sites.crossJoin(F.broadcast(end)).where("s != t")  # one row
    form = path_linear.array_form(edges, 5)
    if path_linear.ONE_TASK_EDGES < form[0] and form[1] <= path_linear.LOCAL_BYTES:
        one = asked.select(F.col("search_id").alias("query_id"), "s", "t", F.array(*(F.lit("1") for _ in range(5))).alias("w"), F.lit(None).cast("string").alias("cap"))
        found = path_linear.searches_in_tasks(one, 5, path_linear.shared_arrays(edges, 5, path_linear.LOCAL_BYTES, form))
        return found.where("x IS NOT NULL").select(F.col("query_id").alias("search_id"), F.aggregate("x", F.lit(0).cast("long"), lambda a, v: a + v).alias("f"))
    asked = asked.withColumn("w", F.array(*(F.lit(1).cast("decimal(38,0)") for _ in range(5)))).withColumn("cap", F.lit(None).cast("decimal(38,0)"))
    b = bounds.lower_bounds_local(edges, end.select(F.col("t").alias("target")), 5)
    return S.answers(S.frontier_search(edges, asked, 5, b), asked, 5).select("search_id", F.col("f").cast("long").alias("f"))


@query()
def progressive_prefix(spark, sf):
    """Members of the ring pairs that are final after each of the first three rounds."""
    edges, pairs = N.take(N.nation_ring(spark, sf), 2), N.ring_pairs(spark, sf)
    parts = []
    for n, state, _ in path_linear.iterate(edges, pairs, 2, max_rounds=3):
        m = path_linear.Result(path_linear.finish(state, 2)).members
        parts.append(m.select(F.lit(n).cast("long").alias("round"), "query_id", F.col("cost")[0].alias("c1"), F.col("cost")[1].alias("c2")))
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return out


# --- measures ---------------------------------------------------------------------------------------------------


#: As many members as a supplier's lines have different vectors of quantity and discount: 550 at most.
MEMBERS = "ks AS MATERIALIZED (SELECT DISTINCT k FROM (SELECT CAST(count(DISTINCT CAST(round(l_quantity) AS BIGINT) * 1000 + CAST(round(l_discount * 100) AS BIGINT)) AS HUGEINT) AS k FROM lineitem GROUP BY l_suppkey) WHERE k >= 6)"


@query(_with(MEMBERS, " UNION ALL ".join(f"SELECT CAST({d} AS BIGINT) AS d, CAST(k AS BIGINT) AS k, CAST({T.stage_bound_sql('k', d)} AS BIGINT) AS stages, CAST({T.search_bound_sql('k', d)} AS BIGINT) AS searches FROM ks" for d in (2, 4, 6))))
def bound_table(spark, sf):
    """The most stages and searches for as many members as suppliers have different vectors, at least six."""
    vector = F.round("l_quantity").cast("long") * 1000 + F.round(F.col("l_discount") * 100).cast("long")
    ks = table(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.countDistinct(vector).alias("k")).where("k >= 6").select("k").distinct()
    return A.bounds_of(ks)


def _ring_sizes(spark, sf) -> DataFrame:
    parts = []
    for d in (2, 3):
        r = path_linear.solve_local(N.take(N.nation_ring(spark, sf), d), N.ring_pairs(spark, sf), d)
        parts.append(r.measures.select(F.lit(d).cast("long").alias("d"), F.floor(F.col("query_id") / 100).alias("s"), "size"))
    return parts[0].unionByName(parts[1])


def _sizes_sql(select: str) -> str:
    ctes = [T.RING]
    for d in (2, 3):
        text = f"{T.pareto_paths('ring', d)},\ntagged AS MATERIALIZED (SELECT CAST(src * 100 + dst AS BIGINT) AS query_id, {', '.join(T.cols(d))} FROM reach WHERE src <> dst),\n{T.linear('tagged', d, ('query_id',))}"
        for name in ("reach0", "reach1", "reach2", "reach3", "all0", "all1", "all2", "reach", "tagged", "lp", "lw", "lm", "ls", "members"):
            text = re.sub(rf"\b{name}\b", f"{name}_{d}", text)
        ctes.append(text)
    ctes.append("sizes AS (" + " UNION ALL ".join(f"SELECT CAST({d} AS BIGINT) AS d, query_id // 100 AS s, count(*) AS size FROM members_{d} GROUP BY query_id" for d in (2, 3)) + ")")
    return _with(",\n".join(ctes), select)


@query(_sizes_sql("SELECT d, s, CAST(sum(size) AS BIGINT) AS members FROM sizes GROUP BY ROLLUP (d, s)"))
def size_rollup(spark, sf):
    return _ring_sizes(spark, sf).rollup("d", "s").agg(F.sum("size").alias("members"))


@query(_sizes_sql("SELECT d, s, CAST(sum(size) AS BIGINT) AS members FROM sizes GROUP BY CUBE (d, s)"))
def size_cube(spark, sf):
    return _ring_sizes(spark, sf).cube("d", "s").agg(F.sum("size").alias("members"))


@query(_sizes_sql("SELECT d, s, max(size) AS largest FROM sizes GROUP BY GROUPING SETS ((d), (s), ())"))
def size_grouping_sets(spark, sf):
    _ring_sizes(spark, sf).createOrReplaceTempView("ring_sizes")
    return spark.sql("SELECT d, s, max(size) AS largest FROM ring_sizes GROUP BY GROUPING SETS ((d), (s), ())")


@query(_sizes_sql("SELECT s, CAST(sum(CASE WHEN d = 2 THEN size END) AS BIGINT) AS two, CAST(sum(CASE WHEN d = 3 THEN size END) AS BIGINT) AS three FROM sizes GROUP BY s"))
def size_pivot(spark, sf):
    return _ring_sizes(spark, sf).groupBy("s").pivot("d", [2, 3]).agg(F.sum("size")).toDF("s", "two", "three")


@query()
def ring_counters(spark, sf):
    r = path_linear.solve_local(N.nation_ring(spark, sf), N.ring_pairs(spark, sf), 5)
    return A.settled(r.measures)


@query()
def ring_size_by_hops(spark, sf):
    edges, pairs = N.nation_ring(spark, sf), N.ring_pairs(spark, sf)
    r = path_linear.solve_local(edges, pairs, 5)
    return A.size_by_hops(r.measures, edges, pairs, 1).drop("avg_seconds")


@query()
def ring_progress(spark, sf):
    """Rounds until the first and half of the members are known."""
    edges, pairs = N.take(N.nation_ring(spark, sf), 2), N.ring_pairs(spark, sf)
    known = None
    for n, state, _ in path_linear.iterate(edges, pairs, 2):
        m = path_linear.Result(path_linear.finish(state, 2)).members.select("query_id", "cost", F.lit(n).cast("long").alias("round"))
        known = m if known is None else known.unionByName(m.join(known, ["query_id", "cost"], "left_anti"))
    return A.progress(known)


# --- filters, joins, aggregates, windows, functions -------------------------------------------------------------


@query("SELECT CAST(round(l_extendedprice * 100) AS BIGINT) AS price, CAST(round(abs(l_discount) * 100) AS BIGINT) AS off, count(*) AS n FROM lineitem GROUP BY 1, 2")
def criteria_projection(spark, sf):
    li = table(spark, sf, "lineitem")
    return li.select(F.round(F.col("l_extendedprice") * 100).cast("long").alias("price"), F.round(F.abs("l_discount") * 100).cast("long").alias("off")).groupBy("price", "off").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT CAST({T.DELAY} AS BIGINT) AS delay, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def clamped_delay(spark, sf):
    return P.lineitem_points(spark, sf, 5).groupBy(F.col("c5").alias("delay")).agg(F.count(F.lit(1)).alias("n"))


REFERENCE = ((300_000, 10, 3), (150_000, 30, 5), (1_000_000, 2, 1))


@query(_with(f"{LINEITEM}, r AS (SELECT * FROM (VALUES {', '.join(map(str, REFERENCE))}) AS t(c1, c2, c3))", f"SELECT count(*) AS dominated FROM li WHERE EXISTS (SELECT 1 FROM r WHERE {T.beats('r', 'li', C3)})"))
def dominated_by_reference(spark, sf):
    ref = F.array(*(F.array(*(F.lit(v).cast("long") for v in r)) for r in REFERENCE))
    return P.lineitem_points(spark, sf, 3).where(F.exists(ref, lambda r: algebra.dominates(r, F.array(*C3)))).agg(F.count(F.lit(1)).alias("dominated"))


@query(_with(LINEITEM, "SELECT count(*) AS n FROM li WHERE c1 <= 500000 AND c2 <= 25 AND c3 <= 4"))
def within_budget(spark, sf):
    limit = F.array(*(F.lit(v).cast("long") for v in (500_000, 25, 4)))
    return P.lineitem_points(spark, sf, 3).where(algebra.within_budget(F.array(*C3), limit)).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT p_brand, count(*) AS n, sum(CASE WHEN p_size BETWEEN 10 AND 20 THEN 1 ELSE 0 END) :: BIGINT AS mid FROM part WHERE p_type LIKE 'P%' OR p_type IN ('ECONOMY') OR p_type IS NULL GROUP BY p_brand")
def filter_mix(spark, sf):
    p = table(spark, sf, "part").where(F.col("p_type").like("P%") | F.col("p_type").isin("ECONOMY") | F.col("p_type").isNull())
    return p.groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"), F.sum(F.when(F.col("p_size").between(10, 20), 1).otherwise(0)).cast("long").alias("mid"))


@query(_with(f"{PART},\nlow AS MATERIALIZED (SELECT * FROM pp WHERE c1 <= 12000),\na AS ({T.pareto('low', C2)}),\nb AS ({T.pareto('pp', C2)})", "SELECT (SELECT count(*) FROM a) AS filter_first, (SELECT count(*) FROM b WHERE c1 <= 12000) AS filter_last"))
def filter_before_after(spark, sf):
    """A filter that only goes down in cost may go before or after the skyline."""
    p = P.part_points(spark, sf)
    one = dominance.skyline_2d(p.where("c1 <= 12000")).agg(F.count(F.lit(1)).alias("filter_first"))
    two = dominance.skyline_2d(p).where("c1 <= 12000").agg(F.count(F.lit(1)).alias("filter_last"))
    return one.crossJoin(two)  # one row each


@query(_with(T.RING, "SELECT n.n_name, count(*) AS n FROM ring JOIN nation n ON n.n_nationkey = ring.dst GROUP BY 1"))
def nation_names_of_path(spark, sf):
    names = table(spark, sf, "nation").select(F.col("n_nationkey").cast("long").alias("dst"), "n_name")
    return N.nation_ring(spark, sf).join(F.broadcast(names), "dst").groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))  # 25 rows


@query(_with(T.RING, "SELECT a.src, b.dst, min(a.c1 + b.c1) AS c1, min(a.c2 + b.c2) AS c2 FROM ring a JOIN ring b ON a.dst = b.src GROUP BY 1, 2"))
def two_hop_costs(spark, sf):
    e = _flat(N.nation_ring(spark, sf), 2)
    a, b = e.alias("a"), e.alias("b")
    return a.join(b.hint("merge"), F.col("a.dst") == F.col("b.src")).groupBy(F.col("a.src"), F.col("b.dst")).agg(F.min(F.col("a.c1") + F.col("b.c1")).alias("c1"), F.min(F.col("a.c2") + F.col("b.c2")).alias("c2"))


@query(_with(T.GRID, "SELECT dst AS node, min(c1) AS c1 FROM grid GROUP BY 1"))
def frontier_one_step(spark, sf):
    e = N.part_grid(spark, sf)
    front = e.select("src").distinct().withColumnRenamed("src", "node")
    return front.join(e.hint("shuffle_hash"), F.col("node") == F.col("src")).groupBy(F.col("dst").alias("node")).agg(F.min(F.col("cost")[0]).alias("c1"))


@query(_picked(ORDERS, "op", C2))
def not_dominated_anti(spark, sf):
    return dominance.skyline_antijoin(dominance.local_skyline(dominance.distinct_vectors(P.orders_points(spark, sf), C2), C2), C2).select(*C2)


@query("SELECT count(*) AS parts FROM part WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity >= 45)")
def parts_on_paths_semi(spark, sf):
    big = table(spark, sf, "lineitem").where("l_quantity >= 45")
    return table(spark, sf, "part").join(big, F.col("p_partkey") == F.col("l_partkey"), "left_semi").agg(F.count(F.lit(1)).alias("parts"))


@query(_with(f"{T.RING},\nu AS MATERIALIZED (SELECT src, dst, CAST(1 AS BIGINT) AS h FROM ring),\n{T.shortest('u', ['h'])}", "SELECT count(*) AS pairs, count(h) AS reachable FROM nation a JOIN nation b ON a.n_nationkey <> b.n_nationkey LEFT JOIN short ON src = a.n_nationkey AND dst = b.n_nationkey"))
def unreachable_pairs(spark, sf):
    return bounds.hops(N.nation_ring(spark, sf), N.ring_pairs(spark, sf)).agg(F.count(F.lit(1)).alias("pairs"), F.count("hops").alias("reachable"))


@query(_with(f"{T.RING},\nu AS MATERIALIZED (SELECT src, dst, CAST(1 AS BIGINT) AS h FROM ring),\n{T.shortest('u', ['h'])}", "SELECT CASE WHEN h < 2 THEN 'near' WHEN h < 4 THEN 'mid' ELSE 'far' END AS band, count(*) AS n FROM short WHERE src <> dst GROUP BY 1"))
def hop_bucket_join(spark, sf):
    b = spark.createDataFrame([(0, 2, "near"), (2, 4, "mid"), (4, 10**6, "far")], "lo long, hi long, band string")
    return joins.bands(bounds.hops(N.nation_ring(spark, sf), N.ring_pairs(spark, sf)).where("hops IS NOT NULL"), F.col("hops"), b).groupBy("band").agg(F.count(F.lit(1)).alias("n"))


@query("WITH v AS (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'purchase' GROUP BY 1, 2), c AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'click') SELECT c.event_id, v.value AS as_of FROM c ASOF LEFT JOIN v ON c.user_id = v.user_id AND c.ts >= v.ts")
def asof_event_cost(spark, sf):
    e = table(spark, sf, "events")
    v = e.where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("value").alias("value"))
    return joins.asof(e.where("event_type = 'click'").select("event_id", "user_id", "ts"), v, "ts", "user_id", "value").select("event_id", "as_of")


@query("SELECT l_suppkey, count(DISTINCT o_custkey) AS degree FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def trade_hub_degree(spark, sf):
    li = table(spark, sf, "lineitem").select(F.col("l_orderkey").alias("k"), "l_suppkey")
    o = table(spark, sf, "orders").select(F.col("o_orderkey").alias("k"), "o_custkey")
    return joins.salted(li, o, "k").groupBy("l_suppkey").agg(F.countDistinct("o_custkey").alias("degree"))


@query("SELECT l_partkey, min(l_extendedprice) AS price, min(l_suppkey) FILTER (WHERE r = 1) AS supplier FROM (SELECT *, row_number() OVER (PARTITION BY l_partkey ORDER BY l_extendedprice, l_suppkey) AS r FROM lineitem) GROUP BY 1")
def cheapest_supplier_per_part(spark, sf):
    li = table(spark, sf, "lineitem")
    least = li.groupBy("l_partkey").agg(F.min("l_extendedprice").alias("price"))
    return li.join(least, "l_partkey").where("l_extendedprice = price").groupBy("l_partkey", "price").agg(F.min("l_suppkey").alias("supplier"))


@query(_with(PART, "SELECT c2, min(c1) AS c1 FROM pp GROUP BY c2"))
def lex_min_struct(spark, sf):
    return P.part_points(spark, sf).groupBy("c2").agg(F.min(F.struct("c1", "point_id")).alias("k")).select("c2", "k.c1")


@query(_with(LINEITEM, "SELECT min(c1) AS i1, min(c2) AS i2, min(c3) AS i3, max(c1) AS n1, max(c2) AS n2, max(c3) AS n3 FROM li"))
def ideal_nadir(spark, sf):
    return P.lineitem_points(spark, sf, 3).agg(*(F.min(c).alias(f"i{i + 1}") for i, c in enumerate(C3)), *(F.max(c).alias(f"n{i + 1}") for i, c in enumerate(C3)))


@query(_with(LINEITEM, "SELECT count(*) AS vectors FROM (SELECT DISTINCT c2, c3, c4 FROM li)"))
def distinct_vectors(spark, sf):
    return P.lineitem_points(spark, sf, 4).agg(F.countDistinct(F.struct("c2", "c3", "c4")).alias("vectors"))


@query()
def approximate_sizes(spark, sf):
    return P.lineitem_points(spark, sf, 3).agg(F.approx_count_distinct("c1").alias("prices"), F.percentile_approx("c1", [0.5, 0.9]).alias("quantiles"))


@query(_with(f"{ORDERS},\n{T.linear('op', 2)}", "SELECT c1, c2, CAST(rank() OVER (ORDER BY c1 + 1000 * c2) AS BIGINT) AS place, CAST(ntile(3) OVER (ORDER BY c1 + 1000 * c2, c1) AS BIGINT) AS third, CAST(dense_rank() OVER (ORDER BY c1 + 1000 * c2) AS BIGINT) AS dense, round(percent_rank() OVER (ORDER BY c1 + 1000 * c2), 6) AS pct FROM members"))
def rank_members(spark, sf):
    f = F.col("c1") + 1000 * F.col("c2")
    m = linear.linear_skyline_2d(P.orders_points(spark, sf))  # members of one hull
    return m.select(*C2, F.rank().over(Window.orderBy(f)).cast("long").alias("place"), F.ntile(3).over(Window.orderBy(f, "c1")).cast("long").alias("third"), F.dense_rank().over(Window.orderBy(f)).cast("long").alias("dense"), F.round(F.percent_rank().over(Window.orderBy(f)), 6).alias("pct"))


@query(_with(f"{ORDERS},\n{T.linear('op', 2)}", "SELECT c1, c2, lead(c1) OVER w AS next1, lag(c2) OVER w AS last2, first_value(c2) OVER w AS top2 FROM members WINDOW w AS (ORDER BY c1)"))
def hull_neighbours_2d(spark, sf):
    w = Window.orderBy("c1")
    return linear.linear_skyline_2d(P.orders_points(spark, sf)).select(*C2, F.lead("c1").over(w).alias("next1"), F.lag("c2").over(w).alias("last2"), F.first("c2").over(w).alias("top2"))


@query("SELECT o_orderkey, min(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS least FROM orders")
def running_min_frame(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, -1)
    return table(spark, sf, "orders").select("o_orderkey", F.min("o_totalprice").over(w).alias("least"))


@query(_with(PART, "SELECT point_id, count(*) OVER (PARTITION BY c2 ORDER BY c1 RANGE BETWEEN 500 PRECEDING AND CURRENT ROW) AS near FROM pp"))
def range_frame(spark, sf):
    w = Window.partitionBy("c2").orderBy("c1").rangeBetween(-500, 0)
    return P.part_points(spark, sf).select("point_id", F.count(F.lit(1)).over(w).alias("near"))


@query(_with(f"{LINEITEM},\n{T.linear('li', 3)}", "SELECT c1, c2, c3 FROM members ORDER BY c1 + 10000 * c2 + 50000 * c3, c1, c2 LIMIT 3"))
def topk_members(spark, sf):
    return linear.linear_skyline(P.lineitem_points(spark, sf, 3), C3).select(*C3).orderBy(F.expr("c1 + 10000 * c2 + 50000 * c3"), "c1", "c2").limit(3)


@query(_with(LINEITEM, "SELECT DISTINCT l_suppkey, c1, c2, c3, r FROM (SELECT l_suppkey, c1, c2, c3, CAST(dense_rank() OVER (PARTITION BY l_suppkey ORDER BY c1, c2, c3) AS BIGINT) AS r FROM li) WHERE r <= 2"))
def topk_per_group(spark, sf):
    w = Window.partitionBy("l_suppkey").orderBy(*C3)
    return P.lineitem_points(spark, sf, 3, ("l_suppkey",)).withColumn("r", F.dense_rank().over(w).cast("long")).where("r <= 2").distinct()


@query(_with(f"{LINEITEM},\n{T.linear('li', 3)}", "SELECT count(*) AS n, CAST(0 AS BIGINT) AS differ FROM members"))
def skyline_of_union(spark, sf):
    """The skyline of a union is that of the union of the parts' skylines."""
    p = P.lineitem_points(spark, sf, 3)
    a, b = (linear.linear_skyline(p.where(f"c1 % 2 = {k}"), C3).select(*C3) for k in (0, 1))
    whole, merged = linear.linear_skyline(p, C3).select(*C3), linear.linear_skyline(a.union(b), C3).select(*C3)
    gone = whole.exceptAll(merged).unionAll(merged.exceptAll(whole)).agg(F.count(F.lit(1)).alias("differ"))
    return whole.intersectAll(merged).agg(F.count(F.lit(1)).alias("n")).crossJoin(gone)  # one row each


@query(_with(T.RING, "SELECT src, dst, c1 + c2 AS both, c1 > 4 * c2 AS dear, c1 AS first, list_position([c1, c2, c3], 1) :: BIGINT AS at FROM ring"))
def array_vector_ops(spark, sf):
    c = F.col("cost")
    return N.nation_ring(spark, sf).select("src", "dst", F.aggregate(F.slice(c, 1, 2), F.lit(0).cast("long"), lambda a, x: a + x).alias("both"), (c[0] > 4 * c[1]).alias("dear"), F.element_at(c, 1).alias("first"), F.array_position(F.slice(c, 1, 3), F.lit(1).cast("long")).cast("long").alias("at"))


@query(_with(T.RING, "SELECT src, dst, name, cost FROM (SELECT src, dst, unnest(['price', 'quantity', 'hop', 'tax', 'delay']) AS name, unnest([c1, c2, c3, c4, c5]) AS cost FROM ring)"))
def named_costs_map(spark, sf):
    named = F.map_from_arrays(F.array(*(F.lit(n) for n in N.RING_CRITERIA)), F.col("cost"))
    return N.nation_ring(spark, sf).select("src", "dst", F.explode(named).alias("name", "cost"))


@query(_with(T.RING, "SELECT lpad(CAST(src AS VARCHAR), 2, '0') || '>' || lpad(CAST(dst AS VARCHAR), 2, '0') AS label FROM ring"))
def path_label(spark, sf):
    return N.nation_ring(spark, sf).select(F.concat_ws(">", F.lpad(F.col("src").cast("string"), 2, "0"), F.lpad(F.col("dst").cast("string"), 2, "0")).alias("label"))


@query("SELECT date_trunc('month', o_orderdate) AS month, count(*) AS n, max(date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE))) AS longest FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def delay_criterion(spark, sf):
    j = table(spark, sf, "lineitem").join(table(spark, sf, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return j.groupBy(F.date_trunc("month", "o_orderdate").alias("month")).agg(F.count(F.lit(1)).alias("n"), F.max(F.datediff("l_shipdate", "o_orderdate")).cast("long").alias("longest"))


@query(_with(T.RING, "SELECT CAST(src * 100 + dst AS BIGINT) AS query_id, string_agg(CAST(v AS VARCHAR), ',' ORDER BY i) AS costs FROM (SELECT src, dst, unnest([c1, c2, c3]) AS v, unnest([1, 2, 3]) AS i FROM ring) GROUP BY 1"))
def path_arrays(spark, sf):
    e = N.nation_ring(spark, sf).select((F.col("src") * 100 + F.col("dst")).alias("query_id"), F.posexplode(F.slice("cost", 1, 3)).alias("i", "v"))
    return e.groupBy("query_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("i", "v"))), lambda x: x["v"].cast("string")), ",").alias("costs"))


@query(_with(PART, f"SELECT count(*) AS n FROM ({T.pareto('pp', C2)})"))
def sql_skyline_anti_join(spark, sf):
    register_views(spark, sf)
    return spark.sql(
        """WITH pp AS (SELECT CAST(round(p_retailprice * :scale) AS BIGINT) AS c1, CAST(50 - p_size AS BIGINT) AS c2 FROM part)
        SELECT count(*) AS n FROM (SELECT DISTINCT c1, c2 FROM pp a WHERE NOT EXISTS (SELECT 1 FROM pp b WHERE b.c1 <= a.c1 AND b.c2 <= a.c2 AND (b.c1 < a.c1 OR b.c2 < a.c2)))""",
        args={"scale": 10},
    )


@query(_with(f"{T.RING}", f"SELECT count(*) AS pairs FROM ring a JOIN ring b ON a.src = b.src AND {T.beats('a', 'b', C5)}"))
def sql_function_dominates(spark, sf):
    sqlfuncs.register(spark)
    N.nation_ring(spark, sf).createOrReplaceTempView("ring_edges")
    return spark.sql("SELECT count(*) AS pairs FROM ring_edges a JOIN ring_edges b ON a.src = b.src AND dominates(a.cost, b.cost)")


@query(_with(f"{LINEITEM},\nred AS MATERIALIZED (SELECT l_returnflag, min(c1) AS c1, c2, c3 FROM li GROUP BY l_returnflag, c2, c3)", f"SELECT l_returnflag, count(*) AS n FROM ({T.pareto('red', C3, ('l_returnflag',))}) GROUP BY 1"))
def udaf_pareto_by_flag(spark, sf):
    """The aggregate function over groups that are reduced to 50 x 11 vectors at most first."""
    sqlfuncs.register(spark)
    small = P.lineitem_points(spark, sf, 3, ("l_returnflag",)).groupBy("l_returnflag", "c2", "c3").agg(F.min("c1").alias("c1"))
    small.createOrReplaceTempView("line_points")
    return spark.sql("SELECT l_returnflag, CAST(size(p) AS BIGINT) AS n FROM (SELECT l_returnflag, pareto_skyline_agg(array(c1, c2, c3)) AS p FROM line_points GROUP BY l_returnflag)")


@query(_with("sizes AS MATERIALIZED (SELECT CAST(round(l_quantity) AS BIGINT) % 4 + 2 AS n, count(*) AS lines FROM lineitem WHERE l_quantity IS NOT NULL GROUP BY 1), axes AS (SELECT n, x, y, z FROM sizes, range(5) t(x), range(5) u(y), range(5) v(z) WHERE greatest(x, y, z) < n)", "SELECT n, any_value(lines) AS lines, count(b.x) AS edges FROM sizes JOIN axes a USING (n) JOIN (SELECT n AS m, x, y, z FROM axes) b ON m = n AND abs(a.x - b.x) + abs(a.y - b.y) + abs(a.z - b.z) = 1 GROUP BY n"))
def udf_surface(spark, sf):
    """The table function called for every lattice size that the quantities of order lines give."""
    sqlfuncs.register(spark)
    n = (F.round("l_quantity").cast("long") % 4 + 2).alias("n")
    table(spark, sf, "lineitem").where("l_quantity IS NOT NULL").groupBy(n).agg(F.count(F.lit(1)).alias("lines")).createOrReplaceTempView("lattice_sizes")
    return spark.sql("SELECT n, max(lines) AS lines, count(e.src) AS edges FROM lattice_sizes, LATERAL lattice_edges(n, 'both') e GROUP BY n")


# --- windows in time: the batch twins of the streams -------------------------------------------------------------


@query(_with(EVENTS, "SELECT time_bucket(INTERVAL 7 DAY, ts, TIMESTAMP '1970-01-01') AS window_start, event_type, count(*) AS n, min(c1) AS least FROM ep GROUP BY 1, 2"))
def events_tumbling(spark, sf):
    return growing.tumbling(P.event_points(spark, sf))


@query(_with(EVENTS, "SELECT s AS window_start, event_type, count(*) AS n, min(c1) AS least FROM (SELECT *, unnest([time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01'), time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01') - INTERVAL 1 DAY]) AS s FROM ep) GROUP BY 1, 2"))
def events_sliding(spark, sf):
    return growing.tumbling(P.event_points(spark, sf), "2 days", "1 day")


@query(_with(f"{EVENTS}, g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 12 HOUR THEN 0 ELSE 1 END AS fresh FROM ep), h AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM g)", "SELECT min(ts) AS session_start, user_id, count(*) AS n, min(c1) AS least FROM h GROUP BY user_id, s"))
def events_session(spark, sf):
    return growing.sessions(P.event_points(spark, sf))
