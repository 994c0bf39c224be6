"""Proofs of results, computed apart from the methods that made them."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.dualcone import DualCone, Vector, dot
from .shared import stored


def facets_of(facets: DataFrame) -> list[tuple[Vector, int]]:
    """The facets of one hull as integers; a hull is small."""
    return [(tuple(int(v) for v in r["w"]), int(r["b"])) for r in facets.select("w", "b").collect()]


def above_hull(points: DataFrame, cols: Sequence[str], facets: DataFrame, eps: tuple[int, int] = (0, 1)) -> DataFrame:
    """n_points and n_violations: rows that lie below a facet (below b / (1 + eps) of it)."""
    hull, (num, den) = facets_of(facets), eps
    rough = np.array([w for w, _ in hull], np.float64).reshape(len(hull), len(cols)).T
    limit = np.array([den * b / (den + num) for _, b in hull])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            x = np.column_stack([b.column(c).to_numpy(zero_copy_only=False) for c in cols])
            low = np.zeros(len(x), bool)
            for at in range(0, len(x), 4096):
                part = x[at : at + 4096].astype(np.float64)
                # doubles clear what is well above a facet; the rest is judged in exact integers
                for r, f in zip(*np.nonzero(part @ rough < limit + 1e-12 * (np.abs(part) @ np.abs(rough) + np.abs(limit))), strict=True):
                    low[at + r] |= (den + num) * dot(hull[f][0], [int(v) for v in x[at + r]]) < den * hull[f][1]
            yield pa.RecordBatch.from_pydict({"n": [len(x)], "bad": [int(low.sum())]})

    return points.select(*cols).mapInArrow(run, "n long, bad long").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n_points"), F.coalesce(F.sum("bad"), F.lit(0)).alias("n_violations"))


def witnesses(members: Sequence[Vector]) -> list[Vector]:
    """Weights for which each member is the only best one."""
    cone = DualCone.from_points(members, len(members[0]))
    return [cone.witness(k) for k in range(len(members))]


def unique_argmin(points: DataFrame, cols: Sequence[str], members: Sequence[Vector]) -> DataFrame:
    """n_members and n_violations: members whose witness is not strictly positive or is met as well by another vector."""
    pairs = list(zip(members, witnesses(members), strict=True))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            x = np.column_stack([b.column(c).to_numpy(zero_copy_only=False) for c in cols]).astype(object)
            for i, (m, w) in enumerate(pairs):
                near = (x @ np.array(w, object) <= dot(w, m)).astype(bool)
                if min(w) <= 0 or (x[near] != np.array(m, object)).any():
                    yield pa.RecordBatch.from_pydict({"i": [i]})

    bad = points.select(*cols).mapInArrow(run, "i long")
    return bad.agg(F.lit(len(pairs)).cast("long").alias("n_members"), F.countDistinct("i").alias("n_violations"))


def path_certificate(edges: DataFrame, queries: DataFrame, facets: DataFrame, d: int, eps: tuple[int, int] = (0, 1), local_bytes: int | None = None) -> DataFrame:
    """query_id, bad: facets below which a search of another kind (unguided, without caps) finds a path. Networks that
    are too large to be sent to tasks are searched by joins. ``edges``: a network, or one that ``send`` has prepared."""
    from ..plans.arrays import ArrayQuery
    from ..plans.local import Query
    from . import search as S
    from .path_linear import LOCAL_BYTES, ONE_TASK_EDGES, Sent, array_form, shared_arrays, shared_graph

    sent = edges if isinstance(edges, Sent) else Sent(edges, array_form(edges, d))
    edges, form = sent.edges, sent.form
    (num, den), limit = eps, LOCAL_BYTES if local_bytes is None else local_bytes
    large = form[0] > ONE_TASK_EDGES
    if (form[1] if large else form[0] * 8 * (2 + d)) > limit:
        asked = facets.join(queries, "query_id").select("query_id", "s", "t", "w", "b").withColumn("search_id", F.monotonically_increasing_id())
        asked = stored(asked.withColumn("cap", F.lit(None).cast("string")), "facets")  # numbered once
        found = S.answers(S.frontier_search(edges, asked, d), asked, d).select("search_id", F.col("f").cast("string").alias("f"))

        @F.arrow_udf("bigint")
        def below(f: pa.Array, b: pa.Array) -> pa.Array:
            rows = zip(f.to_pylist(), b.to_pylist(), strict=True)
            return pa.array([int(x is not None and (den + num) * int(x) < den * int(y)) for x, y in rows], pa.int64())

        return asked.join(found, "search_id", "left").select("query_id", below("f", "b").alias("bad"))
    graph_of = sent.arrays_of if large and sent.arrays_of is not None else shared_arrays(edges, d, limit, form) if large else shared_graph(edges, d, limit)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        graph = None
        for b in batches:
            graph = graph or graph_of()
            bad = []
            for s, t, w, off in zip(*(b.column(c).to_pylist() for c in ("s", "t", "w", "b")), strict=True):
                w = tuple(map(int, w))
                if large:
                    least = ArrayQuery(graph, s, t, d).value(w)
                else:
                    found = Query(graph, s, t, d, "dijkstra").best(w, None)
                    least = None if found is None else dot(w, found[0])
                bad.append(int(least is not None and (den + num) * least < den * int(off)))
            yield pa.RecordBatch.from_arrays([b.column("query_id"), pa.array(bad, pa.int64())], ["query_id", "bad"])

    tasks = max(1, edges.sparkSession.sparkContext.defaultParallelism * 4)
    asked = facets.join(queries, "query_id").select("query_id", "s", "t", "w", "b").repartition(tasks)
    return asked.mapInArrow(run, "query_id long, bad long")


def path_proof(edges: DataFrame, queries: DataFrame, result, d: int, eps: tuple[int, int] = (0, 1)) -> DataFrame:
    """One row about an answer: n_queries; bad_facets, that an unguided search without caps gets below; wrong_paths,
    members whose path does not lead from s to t or does not add up to their cost; unproved, members whose witness
    is not positive or is met by another member as well."""
    from .path_linear import Sent, path_cost

    answers = stored(result.answers, "answers")
    proved = type(result)(answers)
    bad = path_certificate(edges, queries, proved.facets, d, eps).agg(F.coalesce(F.sum("bad"), F.lit(0)).alias("bad_facets"))
    members = proved.members
    again = path_cost(members.where("hops > 0"), edges.edges if isinstance(edges, Sent) else edges, d).withColumnRenamed("cost", "sum")
    ends = queries.select("query_id", "s", "t")
    told = members.join(again, ["query_id", "member_id"], "left").join(ends, "query_id")
    fine = (F.col("path")[0] == F.col("s")) & (F.element_at("path", -1) == F.col("t")) & ((F.col("hops") == 0) | (F.col("cost") == F.col("sum")))
    wrong = told.agg(F.count(F.when(~F.coalesce(fine, F.lit(False)), 1)).alias("wrong_paths"))

    @F.arrow_udf("bigint")
    def unproved(rows: pa.Array) -> pa.Array:
        out = []
        for ms in rows.to_pylist():
            costs = [tuple(m["cost"]) for m in ms]
            ws = [tuple(map(int, m["witness"])) for m in ms]
            out.append(sum(min(w) <= 0 or any(y != x and dot(w, y) <= dot(w, x) for y in costs) for w, x in zip(ws, costs, strict=True)))
        return pa.array(out, pa.int64())

    weak = answers.select(unproved("members").alias("n")).agg(F.count(F.lit(1)).alias("n_queries"), F.coalesce(F.sum("n"), F.lit(0)).alias("unproved"))
    return weak.crossJoin(bad).crossJoin(wrong)  # one row each
