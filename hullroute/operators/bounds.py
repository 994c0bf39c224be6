"""Least costs per criterion between all nodes and the targets, for all criteria and targets in one loop."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.arrays import FAR
from .shared import is_stored, stored


def lower_bounds(edges: DataFrame, targets: DataFrame, d: int, direction: str = "reverse", max_hops: int | None = None) -> DataFrame:
    """target, node, lb: for ``reverse`` from node to target, for ``forward`` from target to node.

    A round joins the nodes that changed with their edges, takes minima per (target, node) before and after the
    shuffle, and keeps improvements; the driver sees whether any are left.
    """
    near, far = ("dst", "src") if direction == "reverse" else ("src", "dst")
    cs = [f"c{i}" for i in range(d)]
    flat = edges.select(F.col(near).alias("near"), F.col(far).alias("far"), *(F.col("cost")[i].alias(f"e{i}") for i in range(d)))
    if not is_stored(edges):  # a stored network is read as it is: of parallel edges every step takes the least
        flat = stored(flat.groupBy("near", "far").agg(*(F.min(f"e{i}").alias(f"e{i}") for i in range(d))), "edges")
    labels = stored(targets.select(F.col("target").cast("long"), F.col("target").cast("long").alias("node"), *(F.lit(0).cast("long").alias(c) for c in cs)).distinct(), "bounds")
    front, hops = labels, 0
    while max_hops is None or hops < max_hops:
        hops += 1
        step = front.join(flat, front.node == flat.near).groupBy("target", F.col("far").alias("node")).agg(*(F.min(F.col(c) + F.col(f"e{i}")).alias(f"n{i}") for i, c in enumerate(cs)))
        old = labels.withColumnRenamed("target", "t").withColumnRenamed("node", "v")
        met = step.join(old, (step.target == old.t) & (step.node == old.v), "left")
        better = F.lit(False)
        for i, c in enumerate(cs):
            better |= F.col(c).isNull() | (F.col(f"n{i}") < F.col(c))
        front = stored(met.where(better).select("target", "node", *(F.least(f"n{i}", F.coalesce(c, f"n{i}")).alias(c) for i, c in enumerate(cs))), "front")
        if front.isEmpty():
            break
        labels = stored(labels.unionByName(front).groupBy("target", "node").agg(*(F.min(c).alias(c) for c in cs)), "bounds")
    return labels.select("target", "node", F.array(*cs).alias("lb"))


def lower_bounds_local(edges: DataFrame, targets: DataFrame, d: int) -> DataFrame:
    """The same from a graph of checked size, one task per target: no rounds, for networks of long paths."""
    from .path_linear import LOCAL_BYTES, shared_graph

    graph_of = shared_graph(edges, d, LOCAL_BYTES)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        graph = None
        for b in batches:
            graph = graph or graph_of()
            for t in b.column("target").to_pylist():
                lb = graph.all_bounds(t, d)
                yield pa.RecordBatch.from_arrays([pa.array([t] * len(lb), pa.int64()), pa.array(list(lb), pa.int64()), pa.array([list(x) for x in lb.values()], pa.list_(pa.int64()))], ["target", "node", "lb"])

    return targets.select("target").distinct().mapInArrow(run, "target long, node long, lb array<long>")


def hops_in_tasks(queries: DataFrame, arrays_of) -> DataFrame:
    """query_id, hops of the queries that have a path: a task per target over the arrays (see ``shared_arrays``)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            g, out, at = arrays_of().unit(), [], None
            for q, s, t in zip(*(b.column(c).to_pylist() for c in ("query_id", "s", "t")), strict=True):
                if at != t:
                    at, k = t, g.number(t)
                    away = None if k is None else g.sweep(k, (1,), back=True)[0]
                i = g.number(s)
                if away is not None and i is not None and away[i] < FAR or s == t:
                    out.append((q, 0 if s == t else int(away[i])))
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], pa.int64()) for i in (0, 1)], ["query_id", "hops"])

    tasks = max(1, queries.sparkSession.sparkContext.defaultParallelism * 4)
    return queries.repartition(tasks, "t").sortWithinPartitions("t").select("query_id", "s", "t").mapInArrow(run, "query_id long, hops long")


def hops(edges: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, hops: fewest edges between source and target, null if there is no path."""
    unit = edges.withColumn("cost", F.array(F.lit(1).cast("long")))
    b = lower_bounds(unit, queries.select(F.col("t").alias("target")).distinct(), 1)
    return queries.join(b, (queries.t == b.target) & (queries.s == b.node), "left").select("query_id", F.col("lb")[0].alias("hops"))
