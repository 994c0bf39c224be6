"""All pareto-optimal paths by label correcting over DataFrames: the method that keeps everything."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.algebra import dominates_flat
from .bounds import lower_bounds
from .dominance import skyline
from .shared import stored


def pareto_paths(edges: DataFrame, queries: DataFrame, d: int, max_hops: int | None = None) -> DataFrame:
    """query_id, c1..cd: the pareto path costs of every query. A layer extends the new labels by one edge, drops
    what a path at the target dominates already, and keeps the skyline of old and new labels per (query, node)."""
    cs = [f"c{i + 1}" for i in range(d)]
    flat = stored(edges.select("src", "dst", *(F.col("cost")[i].alias(f"e{i + 1}") for i in range(d))), "edges")
    goal = stored(queries.select("query_id", "t"), "goals")
    bounds = stored(lower_bounds(edges, queries.select(F.col("t").alias("target")).distinct(), d), "bounds")
    lb = bounds.select(F.col("target").alias("bt"), F.col("node").alias("bn"), *(F.col("lb")[i].alias(f"b{i + 1}") for i in range(d)))
    labels = front = stored(queries.select("query_id", F.col("s").alias("node"), *(F.lit(0).cast("long").alias(c) for c in cs)), "labels")
    hops = 0
    while max_hops is None or hops < max_hops:
        hops += 1
        moved = front.join(goal, "query_id").where("node != t").join(flat, F.col("node") == F.col("src"))
        moved = moved.select("query_id", "t", F.col("dst").alias("node"), *((F.col(c) + F.col(f"e{i + 1}")).alias(c) for i, c in enumerate(cs)))
        moved = moved.join(lb, (F.col("t") == F.col("bt")) & (F.col("node") == F.col("bn")))
        ends = labels.join(goal, "query_id").where("node = t").select(F.col("query_id").alias("q"), *(F.col(c).alias(f"g{c}") for c in cs))
        above = dominates_flat([F.col(f"g{c}") for c in cs], [F.col(c) + F.col(f"b{i + 1}") for i, c in enumerate(cs)])
        moved = moved.join(ends, (F.col("query_id") == F.col("q")) & above, "left_anti").select("query_id", "node", *cs)
        merged = stored(skyline(labels.unionByName(moved), cols=cs, by=["query_id", "node"]).select("query_id", "node", *cs), "labels")
        front = stored(merged.join(labels, ["query_id", "node", *cs], "left_anti"), "front")
        labels = merged
        if front.isEmpty():
            break
    return labels.join(goal, "query_id").where("node = t").select("query_id", *cs)
