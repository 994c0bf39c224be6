"""Linear skylines of tables of cost vectors: the members that are best for some weights, exactly or within a tolerance.

``rounds``: the hull's open facets of a round become one wave over the table; each task answers every weight
with its least vector, so the wave moves one row per weight and task, and the driver's kernel holds facets, never
points. ``merge``: the linear skyline of a union is that of the union of linear skylines; tasks reduce their rows,
fewer tasks reduce those, and so on. ``by``: one group per task after a salted reduction.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.dualcone import DualCone, HullSearch, Vector, dot
from .dominance import distinct_vectors, local_skyline, skyline, undominated
from .shared import stored

Eps = tuple[int, int]
_SAFE = 1 << 62


def argmins(x: np.ndarray, weights: Sequence[Vector]) -> list[int]:
    """Row of the lexicographically least (w.x, x) for each weight; int64 where it fits, exact integers else."""
    order = np.lexsort(x.T[::-1])
    s = x[order]
    top = int(np.abs(s).max()) if s.size else 0
    out = []
    for w in weights:
        if sum(abs(v) for v in w) * max(top, 1) < _SAFE:
            k = int(np.argmin(s @ np.array(w, np.int64)))
        else:
            k = _exact_argmin(s, w)
        out.append(int(order[k]))
    return out


def _exact_argmin(s: np.ndarray, w: Vector) -> int:
    """First row of least w.x in exact integers, among the rows that doubles can't tell from the least."""
    f, size = s.astype(np.float64) @ np.array(w, np.float64), np.abs(s).astype(np.float64) @ np.abs(np.array(w, np.float64))
    near = np.flatnonzero(f <= f.min() + 1e-12 * float(size.max()))
    return int(near[int(np.argmin(s[near].astype(object) @ np.array(w, object)))])


def solve_array(x: np.ndarray, eps: Eps = (0, 1), order: str = "fifo") -> HullSearch:
    """The hull-driven search over the rows of a matrix."""
    def oracle(w: Vector, cap: int | None):
        return tuple(int(v) for v in x[argmins(x, [w])[0]]), None

    return HullSearch(x.shape[1], oracle, eps, order).run()


def _linear_rows(x: np.ndarray, eps: Eps = (0, 1)) -> np.ndarray:
    """Mask of the rows that are members."""
    least = np.flatnonzero(undominated(x))
    members = set(solve_array(x[least], eps).cone.points) if len(least) else set()
    out = np.zeros(len(x), bool)
    out[[i for i in least if tuple(int(v) for v in x[i]) in members]] = True
    return out


@dataclass
class PointResult:
    members: DataFrame
    facets: DataFrame
    measures: dict[str, int]


def linear_skyline(df: DataFrame, cols: Sequence[str], by: Sequence[str] = (), eps: Eps = (0, 1), mode: str = "rounds") -> DataFrame:
    """Members as distinct vectors (with ``copies``)."""
    if by:
        return _grouped(df, cols, by, eps)
    if mode == "merge":
        return _merged(df, cols, eps)
    return solve_rounds(df, cols, eps).members


def _schema(df: DataFrame) -> str:
    return ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema)


def _grouped(df: DataFrame, cols: Sequence[str], by: Sequence[str], eps: Eps) -> DataFrame:
    least = skyline(df, cols, by)

    def per_group(key: tuple, t: pa.Table) -> pa.Table:
        return t.filter(pa.array(_linear_rows(np.column_stack([t.column(c).to_numpy() for c in cols]), eps)))

    return least.groupBy(*by).applyInArrow(lambda k, t: per_group(k, t), _schema(least))


def _merged(df: DataFrame, cols: Sequence[str], eps: Eps) -> DataFrame:
    d = distinct_vectors(df, cols)

    def reduce(last: bool):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held: pa.Table | None = None
            for b in batches:
                t = pa.Table.from_batches([b])
                held = t if held is None else pa.concat_tables([held, t])
                x = np.column_stack([held.column(c).to_numpy() for c in cols])
                held = held.filter(pa.array(_linear_rows(x)))
            if held is not None:
                if last and eps[0]:
                    held = held.filter(pa.array(_linear_rows(np.column_stack([held.column(c).to_numpy() for c in cols]), eps)))
                yield from held.combine_chunks().to_batches()

        return run

    part = local_skyline(d, cols).mapInArrow(reduce(False), _schema(d))
    tasks = max(2, df.sparkSession.sparkContext.defaultParallelism)
    while tasks > 1:  # a tree: the last task sees the hull members of at most eight
        tasks = -(-tasks // 8)
        part = part.repartition(tasks).mapInArrow(reduce(tasks == 1), _schema(d))
    return part


def wave(points: DataFrame, cols: Sequence[str], weights: Sequence[Vector]) -> list[Vector]:
    """The lexicographically least vector for each weight: one pass over the points, W rows per task, one shuffle of
    those by weight, one row per weight for the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: list[tuple | None] = [None] * len(weights)
        for b in batches:
            if b.num_rows:
                x = np.column_stack([b.column(c).to_numpy(zero_copy_only=False) for c in cols])
                for i, r in enumerate(argmins(x, weights)):
                    v = tuple(int(q) for q in x[r])
                    if best[i] is None or (dot(weights[i], v), v) < (dot(weights[i], best[i]), best[i]):
                        best[i] = v
        found = [(i, v) for i, v in enumerate(best) if v is not None]
        yield pa.RecordBatch.from_arrays([pa.array([i for i, _ in found], pa.int32()), *(pa.array([v[k] for _, v in found], pa.int64()) for k in range(len(cols)))], ["i", *cols])

    def least(key: tuple, t: pa.Table) -> pa.Table:
        w = weights[key[0].as_py()]
        vectors = list(zip(*(t.column(c).to_pylist() for c in cols), strict=True))
        return t.take([min(range(len(vectors)), key=lambda k: (dot(w, vectors[k]), vectors[k]))])

    schema = "i int, " + ", ".join(f"{c} long" for c in cols)
    each = points.select(*cols).mapInArrow(run, schema)
    rows = each.groupBy("i").applyInArrow(lambda k, t: least(k, t), schema).collect()
    best = {i: tuple(v) for i, *v in rows}
    return [best[i] for i in range(len(weights))] if best else []


def solve_rounds(df: DataFrame, cols: Sequence[str], eps: Eps = (0, 1), max_rounds: int | None = None) -> PointResult:
    """Waves over the locally reduced table until no facet is open."""
    spark = df.sparkSession
    points = stored(local_skyline(distinct_vectors(df, cols), cols), "points")
    answers: list[Vector] = []
    run = HullSearch(len(cols), lambda w, cap: (answers.pop(0), None) if answers else None, eps, "all")
    first = wave(points, cols, [run.start])
    answers += first
    if run.begin():
        while max_rounds is None or run.rounds < max_rounds:
            run.close_known()
            if not run.open:
                break
            run.rounds += 1
            asked = {}
            for f in sorted(run.open):
                if f[0] not in run.known:
                    asked[f[0]] = f
            for f, x in zip(asked.values(), wave(points, cols, list(asked)), strict=True):
                run.take(*f, (x, None))
    kind = ", ".join(f"{c} long" for c in cols)
    found = spark.createDataFrame([tuple(p) for p in run.cone.points], kind)
    members = points.join(F.broadcast(found), list(cols), "left_semi")  # members only: the hull's vertices
    facets = spark.createDataFrame([([str(v) for v in w], str(b), "open" if (w, b) in run.open else "closed") for w, b in sorted(run.cone.open_facets())], "w array<string>, b string, status string")
    return PointResult(members, facets, {"size": len(run.cone.points), "searches": run.searches, "updates": run.updates, "rounds": run.rounds, "facets": len(run.cone.open_facets())})


def hull_after_pareto(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    """The plain way: the whole pareto skyline, then the hull of what is left, of parts first."""
    least = skyline(df, cols)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(batches) if (batches := list(batches)) else None
        if t is not None and t.num_rows:
            x = np.column_stack([t.column(c).to_numpy() for c in cols])
            cone = DualCone.from_points([tuple(int(v) for v in r) for r in x], len(cols))
            mask = np.zeros(len(x), bool)
            mask[cone.vertices()] = True
            yield from t.filter(pa.array(mask)).combine_chunks().to_batches()

    # members of the whole hull are members of the hull of their part
    part = least.mapInArrow(run, _schema(least))
    return part.repartition(1).mapInArrow(run, _schema(least))


def linear_skyline_2d(df: DataFrame, c1: str = "c1", c2: str = "c2") -> DataFrame:
    """Two criteria: the two-criteria pareto pass, then the lower-left chain of every range and that of the chains."""
    from .dominance import _ranged_2d

    ranged = _ranged_2d(df, c1, c2)
    least = ranged.repartition("__part").drop("__part")

    def chain(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        batches = list(batches)
        if not batches or not (t := pa.Table.from_batches(batches)).num_rows:
            return
        t = t.sort_by(c1)
        x, y = t.column(c1).to_pylist(), t.column(c2).to_pylist()
        kept: list[int] = []
        for i in range(len(x)):
            while len(kept) > 1 and (x[kept[-1]] - x[kept[-2]]) * (y[i] - y[kept[-2]]) - (y[kept[-1]] - y[kept[-2]]) * (x[i] - x[kept[-2]]) <= 0:
                kept.pop()
            kept.append(i)
        yield from t.take(kept).combine_chunks().to_batches()

    return least.mapInArrow(chain, _schema(least)).coalesce(1).mapInArrow(chain, _schema(least))


def best_for(members: DataFrame, cols: Sequence[str], weights: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """For each row of ``weights`` (weight_id, w: map of criterion to share) the best member, ties by the vector; per
    answer if ``by`` names its keys. Few weights are sent to the members, many are met by a plain join."""
    cost = sum((F.coalesce(F.try_element_at("w", F.lit(c)), F.lit(0.0)) * F.col(c) for c in cols), F.lit(0.0))
    asked = F.broadcast(weights) if weights.count() <= MOST_WEIGHTS else weights
    joined = members.crossJoin(asked)  # a value for every member and weight is the question itself
    best = joined.select("weight_id", *by, F.struct(cost.alias("f"), *cols).alias("x")).groupBy("weight_id", *by).agg(F.min("x").alias("x"))
    return best.select("weight_id", *by, "x.f", *(F.col(f"x.{c}").alias(c) for c in cols))


#: Rows of weights up to which they are broadcast.
MOST_WEIGHTS = 10_000
