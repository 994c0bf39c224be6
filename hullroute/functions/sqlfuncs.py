"""SQL functions, aggregates and table functions of the library; ``register(spark)`` makes them callable by name."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..plans.dualcone import DualCone, facet_normal
from ..sources.lattice import slab

SQL = {
    "dominates": "(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS BOOLEAN RETURN forall(zip_with(a, b, (x, y) -> x <= y), p -> p) AND exists(zip_with(a, b, (x, y) -> x < y), p -> p)",
    "vdot": "(w ARRAY<BIGINT>, c ARRAY<BIGINT>) RETURNS BIGINT RETURN aggregate(zip_with(w, c, (x, y) -> x * y), 0L, (s, x) -> s + x)",
    "vadd": "(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS ARRAY<BIGINT> RETURN zip_with(a, b, (x, y) -> x + y)",
}


def _pareto(costs: list) -> list:
    every = sorted({tuple(c) for c in costs if c is not None})
    return [list(x) for x in every if not any(y != x and all(a <= b for a, b in zip(y, x, strict=True)) for y in every)]


def _linear(costs: list) -> list:
    least = [tuple(x) for x in _pareto(costs)]
    if not least:
        return []
    cone = DualCone.from_points(least, len(least[0]))
    return sorted(list(cone.points[k]) for k in cone.vertices())


class HullFacets:
    def eval(self, costs: list) -> Iterator[tuple]:
        points = [tuple(c) for c in costs]
        if points:
            for w, b in sorted(DualCone.from_points(points, len(points[0])).open_facets()):
                yield [str(x) for x in w], str(b)


class LatticeEdges:
    def eval(self, n: int, mode: str) -> Iterator[tuple]:
        for x in range(n):
            yield from slab(n, x, mode)


def register(spark: SparkSession) -> None:
    """For small groups; large point sets belong to operators.linear and operators.dominance."""
    for name, body in SQL.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")

    @F.pandas_udf("array<array<bigint>>")
    def pareto_skyline_agg(costs: pd.Series) -> list:
        return _pareto([list(c) for c in costs if c is not None])

    @F.pandas_udf("array<array<bigint>>")
    def linear_skyline_agg(costs: pd.Series) -> list:
        return _linear([[int(v) for v in c] for c in costs if c is not None])

    @F.pandas_udf("array<string>")
    def facet_weights(verts: pd.Series) -> pd.Series:
        def one(v) -> list[str] | None:
            rows = [tuple(int(x) for x in r) for r in v]
            w = facet_normal(rows, (), len(rows[0]))
            return None if w is None else [str(x) for x in w]

        return verts.map(one)

    for f, name in ((pareto_skyline_agg, "pareto_skyline_agg"), (linear_skyline_agg, "linear_skyline_agg"), (facet_weights, "facet_normal")):
        spark.udf.register(name, f)
    spark.udtf.register("hull_facets", F.udtf(HullFacets, returnType="w array<string>, b string"))
    spark.udtf.register("lattice_edges", F.udtf(LatticeEdges, returnType="src bigint, dst bigint, axis int"))
