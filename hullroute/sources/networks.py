"""Multicost networks on the given tables. Costs are integers that are minimised: ``cost`` has one per criterion."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .tables import table

#: Criteria of the networks, in the order in which they nest: two, three, five.
GRID_CRITERIA = ("time", "length", "crossings", "penalised_time", "energy")
RING_CRITERIA = ("price", "quantity", "hop", "tax", "delay")
RING_STEPS = (1, 2, 5, 23, 24)


def take(edges: DataFrame, d: int) -> DataFrame:
    """The network with its first ``d`` criteria."""
    return edges.withColumn("cost", F.slice("cost", 1, d))


def checked(edges: DataFrame, d: int, on_invalid: str = "raise") -> DataFrame:
    """Rows whose costs are ``d`` non-negative integers; others raise or are dropped."""
    fine = F.coalesce((F.size("cost") == d) & F.forall("cost", lambda c: c.isNotNull() & (c >= 0)), F.lit(False))
    if on_invalid == "drop":
        return edges.where(fine)
    return edges.withColumn("cost", F.when(fine, F.col("cost")).otherwise(F.raise_error(F.lit("a cost is missing or negative"))))


def grid_width(part: DataFrame) -> Column:
    return F.ceil(F.sqrt(F.count(F.lit(1)))).cast("long")


def part_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts row by row on a square grid with edges to the four neighbours: a road network's stand-in."""
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("k"), F.col("p_size").cast("long").alias("size"), "p_type")
    sized = part.crossJoin(F.broadcast(part.agg(grid_width(part).alias("w"))))  # one row
    x, y = F.col("k") % F.col("w"), F.floor(F.col("k") / F.col("w"))
    steps = F.array(*(F.struct(F.lit(a).alias("dx"), F.lit(b).alias("dy")) for a, b in ((1, 0), (-1, 0), (0, 1), (0, -1))))
    moves = sized.select("k", "size", "w", x.alias("x"), y.alias("y"), F.explode(steps).alias("m"))
    moves = moves.where(F.col("x") + F.col("m.dx") >= 0).where(F.col("x") + F.col("m.dx") < F.col("w"))
    to = (F.col("y") + F.col("m.dy")) * F.col("w") + F.col("x") + F.col("m.dx")
    ends = part.select(F.col("k").alias("dst"), F.col("size").alias("size_v"), F.col("p_type").alias("type_v"))
    e = moves.select(F.col("k").alias("src"), F.col("size").alias("size_u"), to.alias("dst")).join(ends, "dst")
    u, v = F.col("size_u"), F.col("size_v")
    length = 100 + (7 * (u + v)) % 97
    time = F.floor(12 * F.col("length") / (10 * (1 + (u + v) % 4))).cast("long") + 1
    crossings = F.when(v % 3 != 0, 1).otherwise(0).cast("long")
    e = e.withColumn("length", length).withColumn("time", time).withColumn("crossings", crossings)
    wait = F.when(F.regexp_extract("type_v", "^[A-Z]+", 0).isin("PROMO", "ECONOMY"), 30).otherwise(15)
    e = e.withColumn("penalised_time", F.col("time") + F.col("crossings") * wait)
    e = e.withColumn("energy", F.greatest(F.lit(0).cast("long"), F.floor(F.col("length") / 10).cast("long") + v - u))
    costs = F.array(*(F.col(c).cast("long") for c in GRID_CRITERIA))
    return e.select("src", "dst", (F.col("src") * 4 + F.when(F.col("dst") > F.col("src"), 0).otherwise(1)).alias("edge_id"), costs.alias("cost"))


def grid_sites(spark: SparkSession, sf_dir: str) -> DataFrame:
    """27 nodes of the grid: one per nation, spread evenly, and the first and last."""
    n = table(spark, sf_dir, "part").agg(F.count(F.lit(1)).alias("n"))
    nations = table(spark, sf_dir, "nation").agg(F.count(F.lit(1)).alias("m"))
    k = F.explode(F.sequence(F.lit(0), F.col("m") - 1)).alias("k")
    inner = n.crossJoin(nations).select("n", "m", k).select("k", F.floor((2 * F.col("k") + 1) * F.col("n") / (2 * F.col("m"))).cast("long").alias("node"))
    ends = n.select(F.explode(F.array(F.struct(F.lit(25).cast("long").alias("k"), F.lit(0).cast("long").alias("node")), F.struct(F.lit(26).cast("long").alias("k"), (F.col("n") - 1).alias("node")))).alias("x")).select("x.*")
    return inner.unionByName(ends)


def all_pairs(sites: DataFrame) -> DataFrame:
    """query_id, s, t: every ordered pair of different sites. The sites are a fixed small set."""
    a = sites.select(F.col("k").alias("i"), F.col("node").alias("s"))
    b = sites.select(F.col("k").alias("j"), F.col("node").alias("t"))
    return a.crossJoin(F.broadcast(b)).where("i != j").select((F.col("i") * 100 + F.col("j")).cast("long").alias("query_id"), "s", "t")


def corner_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").agg(F.lit(1).cast("long").alias("query_id"), F.min("p_partkey").alias("s"), F.max("p_partkey").alias("t"))


def nation_ring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nations of suppliers and customers; averages over the order lines between them, by integer division."""
    cents = F.round(F.col("l_extendedprice") * 100).cast("long")
    off = F.round(F.col("l_discount") * 100).cast("long")
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", (cents * (100 - off)).alias("price"), F.round("l_quantity").cast("long").alias("quantity"), F.round(F.col("l_tax") * 100).cast("long").alias("tax"), "l_shipdate")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    joined = (
        lines.join(orders, lines.l_orderkey == orders.o_orderkey)
        .join(table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
        .join(table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
        .where(((F.col("c_nationkey") - F.col("s_nationkey") + 25) % 25).isin(*RING_STEPS))
    )
    delay = F.greatest(F.lit(0), F.datediff("l_shipdate", "o_orderdate")).cast("long")
    n = F.count(F.lit(1))
    g = joined.groupBy(F.col("s_nationkey").cast("long").alias("src"), F.col("c_nationkey").cast("long").alias("dst")).agg(
        F.sum("price").alias("p"), F.sum("quantity").alias("q"), F.sum("tax").alias("x"), F.sum(delay).alias("y"), n.alias("n")
    )
    exact = lambda e: F.expr(f"CAST(({e}) AS BIGINT)")
    costs = F.array(exact("p div (100 * n)"), exact("(100 * q) div n"), F.lit(1).cast("long"), exact("(100 * x) div n"), exact("(100 * y) div n"))
    return g.select("src", "dst", (F.col("src") * 25 + F.col("dst")).alias("edge_id"), costs.alias("cost"))


def ring_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    nations = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("k"))
    return all_pairs(nations.withColumn("node", F.col("k")))


def lattice(spark: SparkSession, sf_dir: str, n: int, mode: str = "both") -> DataFrame:
    """n x n x n nodes; edge number k costs what order line number k says. ``forward`` has no cycles."""
    if mode not in ("both", "forward"):
        raise ValueError(f"no mode {mode}")
    nodes = spark.range(n**3).select("id", F.floor(F.col("id") / (n * n)).alias("x"), (F.floor(F.col("id") / n) % n).alias("y"), (F.col("id") % n).alias("z"))
    moves = [(1, 0, 0), (0, 1, 0), (0, 0, 1)] + ([(-1, 0, 0), (0, -1, 0), (0, 0, -1)] if mode == "both" else [])
    step = F.explode(F.array(*(F.struct(F.lit(a).alias("a"), F.lit(b).alias("b"), F.lit(c).alias("c"), F.lit(i).alias("i")) for i, (a, b, c) in enumerate(moves)))).alias("m")
    e = nodes.select("*", step).select("id", "m.i", *(F.col(p) + F.col(f"m.{q}") for p, q in zip("xyz", "abc", strict=True)))
    e = e.toDF("src", "i", "x", "y", "z")
    e = e.where(" AND ".join(f"{c} BETWEEN 0 AND {n - 1}" for c in "xyz"))
    e = e.select("src", (F.col("x") * n * n + F.col("y") * n + F.col("z")).cast("long").alias("dst"), "i")
    e = e.withColumn("edge_id", F.row_number().over(Window.orderBy("src", "i")).cast("long"))  # 6 n**3 rows
    m = 6 * n**3
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_quantity", "l_discount", "l_tax", "l_shipdate")
    order = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    first = lines.orderBy(*order).limit(m).withColumn("edge_id", F.row_number().over(Window.orderBy(*order)).cast("long"))
    first = first.join(table(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey"))
    cents = F.round(F.col("l_extendedprice") * 100).cast("long")
    costs = F.array(
        F.round("l_quantity").cast("long"), F.floor(cents / 100_000).cast("long"), F.round(F.col("l_discount") * 100).cast("long") + 1,
        F.round(F.col("l_tax") * 100).cast("long") + 1, F.greatest(F.lit(0), F.datediff("l_shipdate", "o_orderdate")).cast("long"),
    )
    return e.join(first.select("edge_id", costs.alias("cost")), "edge_id").select("src", "dst", "edge_id", "cost")


def lattice_queries(spark: SparkSession, n: int) -> DataFrame:
    """The four space diagonals in both directions."""
    m = n - 1
    corner = lambda x, y, z: ((x * n + y) * n + z) * 1
    ends = [((0, 0, 0), (m, m, m)), ((m, 0, 0), (0, m, m)), ((0, m, 0), (m, 0, m)), ((0, 0, m), (m, m, 0))]
    rows = [(2 * i + r, *[corner(*p) for p in (pair if r == 0 else pair[::-1])]) for i, pair in enumerate(ends) for r in (0, 1)]
    return spark.createDataFrame(rows, "query_id long, s long, t long")


def trade_network(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers and suppliers linked by order lines, both ways; of parallel edges only the undominated stay."""
    from ..operators.dominance import skyline

    cents = F.round(F.col("l_extendedprice") * 100).cast("long")
    lines = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey"))
    costs = [F.round("l_quantity").cast("long"), cents, F.lit(1).cast("long"), F.round(F.col("l_tax") * 100).cast("long"), F.greatest(F.lit(0), F.datediff("l_shipdate", "o_orderdate")).cast("long")]
    one = lines.select((F.col("o_custkey") * 2).alias("src"), (F.col("l_suppkey") * 2 + 1).alias("dst"), *(c.alias(f"c{i + 1}") for i, c in enumerate(costs)))
    least = skyline(one, [f"c{i}" for i in range(1, 6)], by=["src", "dst"]).select("src", "dst", F.array(*(f"c{i}" for i in range(1, 6))).alias("cost"))
    both = least.unionByName(least.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "cost"))
    return both.select("src", "dst", F.xxhash64("src", "dst", "cost").alias("edge_id"), "cost")


#: Vectors of a label that look for their neighbours in one task.
BLOCK = 2048


def neighbour_graph(spark: SparkSession, sf_dir: str, k: int = 5) -> DataFrame:
    """Vectors of one label joined to their k nearest by Euclidean distance; each label's vectors meet within the label."""
    v = table(spark, sf_dir, "embeddings").select("vec_id", "label", "embedding").where("vec_id IS NOT NULL AND label IS NOT NULL")
    single = v.schema["embedding"].dataType.elementType.typeName() == "float"
    many = v.groupBy("label").agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias("n"))
    dealt = v.join(many, "label").select("*", F.explode(F.sequence(F.lit(0), F.col("n") - 1)).alias("block"))
    dealt = dealt.withColumn("own", F.pmod(F.xxhash64("vec_id"), F.col("n")) == F.col("block"))

    def nearest(t: pa.Table) -> pa.Table:
        t = t.sort_by("vec_id").combine_chunks()
        found = neighbours(t.column("vec_id").to_numpy(), t.column("embedding").to_pylist(), t.column("own").to_numpy(zero_copy_only=False), k, np.float32 if single else np.float64)
        return pa.Table.from_arrays([pa.array(c, x) for c, x in zip(zip(*found, strict=True) if found else [[]] * 4, (pa.int64(), pa.int64(), pa.float64(), pa.int32()), strict=True)], ["src", "dst", "gap", "r"])

    near = dealt.groupBy("label", "block").applyInArrow(nearest, "src long, dst long, gap double, r int")
    costs = F.array(F.round(F.col("gap") * 1000).cast("long"), F.lit(1).cast("long"), F.col("r").cast("long"))
    return near.select("src", "dst", (F.col("src") * 1000 + F.col("r")).cast("long").alias("edge_id"), costs.alias("cost"))


def next_of_label(spark: SparkSession, sf_dir: str, first: DataFrame, n: int = 4) -> DataFrame:
    """query_id, s, t: from the vector ``s`` (one row) to the next ``n`` of its label in the order of their ids."""
    v = table(spark, sf_dir, "embeddings").select("vec_id", "label").where("vec_id IS NOT NULL AND label IS NOT NULL")
    own = v.join(F.broadcast(first), F.col("vec_id") == F.col("s")).select("s", F.col("label").alias("of")).distinct()  # one row, as many as s has labels
    later = v.join(F.broadcast(own), (F.col("label") == F.col("of")) & (F.col("vec_id") > F.col("s")))
    return later.select(F.col("vec_id").alias("query_id"), "s", F.col("vec_id").alias("t")).distinct().orderBy("t").limit(n)


def neighbours(ids: np.ndarray, vectors: list, own: np.ndarray, k: int, kind: type, rows: int = 64) -> list[tuple]:
    """(src, dst, gap, rank) of the vectors marked ``own``; ``ids`` ascend. Gaps are those of sums in order, of squares in
    the vectors' own type; equal ones go by id. Vectors of unequal lengths or with nulls have no gap, which comes first."""
    lengths = np.array([-1 if x is None or None in x else len(x) for x in vectors], np.int64)
    out = []
    for n in np.unique(lengths):
        at = np.nonzero(lengths == n)[0]
        strangers = np.nonzero(lengths != n)[0] if n >= 0 else np.arange(len(ids))
        if n >= 0:
            x = np.array([vectors[i] for i in at], kind).reshape(len(at), n)
            wide = x.astype(np.float64)
            size = (wide * wide).sum(1)
            plain = bool(np.isfinite(size).all()) and size.max() < 1e37
        mine = np.nonzero(own[at])[0]
        for lo in range(0, len(mine), rows):
            block = mine[lo : lo + rows]
            if n >= 0 and plain and len(at) > k + 1:
                rough = size[block][:, None] + size[None, :] - 2 * (wide[block] @ wide.T)
                rough[np.arange(len(block)), block] = np.inf
                limit = np.partition(rough, k - 1, axis=1)[:, k - 1]
                # what products and roundings may be off by; the nearest are then taken by exact gaps
                near = rough <= (limit * (1 + 1e-5) + 1e-11 * (size[block] + size.max()) + 1e-40 * n)[:, None]
            else:
                near = np.ones((len(block), len(at)), bool)
            for j, i in enumerate(block):
                first = [int(ids[p]) for p in strangers[: k + 1] if p != at[i]][:k]
                out += [(int(ids[at[i]]), p, None, r + 1) for r, p in enumerate(first)]
                if n < 0 or len(first) == k:
                    continue
                others = np.nonzero(near[j])[0]
                others = others[others != i]
                step = x[i] - x[others]
                gap = np.sqrt(np.add.accumulate((step * step).astype(np.float64), axis=1)[:, -1]) if n else np.zeros(len(others))
                best = np.lexsort((others, gap))[: k - len(first)]
                out += [(int(ids[at[i]]), int(ids[at[others[b]]]), float(gap[b]), len(first) + r + 1) for r, b in enumerate(best)]
    return out
