"""What is counted about answers: sizes, searches, guarantees, bounds."""

from __future__ import annotations

import re
from fractions import Fraction
from math import comb, factorial

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators.bounds import hops
from .plans.dualcone import Vector, dot


def search_bound(k: int, d: int) -> int:
    """Most searches of the hull-driven method for k members: members, and facets of a cyclic polytope of k vertices."""
    lo, hi = d // 2, -(-d // 2)
    return k + comb(k - hi, lo) + comb(k - lo - 1, hi - 1)


def stage_bound(k: int, d: int) -> int:
    """Most stages of the stagewise method for k members."""
    return k + comb(k, d - 1)


def bound_table(spark: SparkSession, ks=(10, 50, 100, 250), ds=(2, 4, 6)) -> DataFrame:
    return spark.createDataFrame([(d, k, stage_bound(k, d), search_bound(k, d)) for d in ds for k in ks], "d long, k long, stages long, searches long")


def bounds_of(ks: DataFrame, ds=(2, 4, 6)) -> DataFrame:
    """d, k, stages, searches for the numbers of members in ``ks`` (column k, the largest d at least; products of
    d - 1 factors have to fit 64 bits), as columns."""

    def choose(n: str, r: int) -> Column:
        return F.expr("CAST((" + " * ".join(["1", *(f"({n} - {i})" for i in range(r))]) + f") div {factorial(r)} AS BIGINT)")

    k, parts = F.col("k"), []
    for d in ds:
        lo, hi = d // 2, -(-d // 2)
        parts.append(F.struct(F.lit(d).cast("long").alias("d"), k, (k + choose("k", d - 1)).alias("stages"), (k + choose(f"(k - {hi})", lo) + choose(f"(k - {lo + 1})", hi - 1)).alias("searches")))
    return ks.select(F.explode(F.array(*parts)).alias("r")).select("r.*")


def size_by_hops(measures: DataFrame, edges: DataFrame, queries: DataFrame, width: int = 10, distances: DataFrame | None = None) -> DataFrame:
    """Sizes and counts per bucket of hop distance (``distances``: query_id, hops, where they are known)."""
    h = hops(edges, queries) if distances is None else distances
    bucket = (F.floor(F.col("hops") / width) * width).cast("long").alias("hop_bucket")
    return measures.join(h, "query_id").groupBy(bucket).agg(F.count(F.lit(1)).alias("queries"), F.avg("size").alias("avg_size"), F.max("size").alias("max_size"), F.avg("n_search").alias("avg_searches"), F.avg("seconds").alias("avg_seconds"), F.sum(F.col("timed_out").cast("long")).alias("timeouts"))


def realised_eps(facets: list[tuple[Vector, int]], members: list[Vector]) -> Fraction | None:
    """Exact worst excess of a tolerant answer: max over its facets (w, b) and true members y of b / (w.y) - 1.

    None: no finite guarantee (a facet of positive offset over a member of value zero)."""
    worst = Fraction(0)
    for w, b in facets:
        for y in members:
            v = dot(w, y)
            if v <= 0:
                if b > 0:
                    return None
                continue
            worst = max(worst, Fraction(b, v) - 1)
    return worst


def excess(pairs: DataFrame, num: int, den: int) -> DataFrame:
    """query_id, over: is the realised tolerance of an answer (facets) above num/den, given the true members (costs)?"""

    @F.arrow_udf("boolean")
    def over(facets: pa.Array, costs: pa.Array) -> pa.Array:
        out = []
        for fs, cs in zip(facets.to_pylist(), costs.to_pylist(), strict=True):
            got = realised_eps([(tuple(map(int, f["w"])), int(f["b"])) for f in fs], [tuple(c) for c in cs])
            out.append(got is None or got > Fraction(num, den))
        return pa.array(out, pa.bool_())

    return pairs.select("query_id", over("facets", "costs").alias("over"))


def inclusion(tolerant: DataFrame, linear: DataFrame, pareto: DataFrame, cols: list[str]) -> DataFrame:
    """Rows that break tolerant within linear within pareto: counts, both 0."""
    a = tolerant.select(*cols).exceptAll(linear.select(*cols)).agg(F.count(F.lit(1)).alias("tolerant_outside"))
    b = linear.select(*cols).exceptAll(pareto.select(*cols)).agg(F.count(F.lit(1)).alias("linear_outside"))
    return a.crossJoin(b)  # one row each


def reduction(small: DataFrame, large: DataFrame) -> DataFrame:
    """query_id, ratio of sizes."""
    return small.select("query_id", F.col("size").alias("a")).join(large.select("query_id", F.col("size").alias("b")), "query_id").select("query_id", F.try_divide("a", "b").alias("ratio"))


def progress(members: DataFrame) -> DataFrame:
    """query_id, rounds until the first and until half of the members (``round`` per member)."""
    n = members.groupBy("query_id").agg(F.count(F.lit(1)).alias("n"), F.array_sort(F.collect_list("round")).alias("r"))
    return n.select("query_id", F.get("r", F.lit(0)).alias("first_round"), F.get("r", F.floor((F.col("n") - 1) / 2).cast("int")).alias("half_round"), "n")


def plan_metrics(df: DataFrame) -> dict[str, int]:
    """What a plan will do, without running it: numbers of shuffles, broadcasts, sorts, aggregates that sort, nested
    loops, steps in Python, and files' columns that are read."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    lines = plan.splitlines()
    count = lambda *names: sum(any(re.search(rf"\b{n}\b", x) for n in names) for x in lines)
    read = [x for x in re.findall(r"ReadSchema: struct<([^>]*)", plan) if x]
    return {
        "shuffles": count("Exchange"), "broadcasts": count("BroadcastExchange"), "sorts": count("Sort"), "sort_aggregates": count("SortAggregate"),
        "nested_loops": count("BroadcastNestedLoopJoin", "CartesianProduct"), "python": count("MapInArrow", "FlatMapGroupsInArrow", "ArrowEvalPython", "BatchEvalPython", "MapInPandas", "FlatMapGroupsInPandas"), "columns_read": sum(len(x.split(",")) for x in read),
    }


def settled(result: DataFrame) -> DataFrame:
    """Work counters summed over queries."""
    return result.agg(*(F.sum(c).alias(c) for c in ("n_search", "n_update", "n_linsys", "n_stage", "n_settled", "n_labels")), F.max("rounds").alias("rounds"))
