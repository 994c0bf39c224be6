"""The experiment workloads on the given tables. Each returns rows to report: method, setting, sizes, counts, seconds."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .measures import size_by_hops
from .operators.path_linear import Result, solve_local
from .sources import networks as N

#: Seconds after which a query is given up and counted, as published.
TIMEOUT_S = 360.0
TOLERANCES = ((0, 1), (1, 1000), (1, 100), (5, 100))


def _told(r: Result, **what: str) -> DataFrame:
    m = r.measures
    for k, v in what.items():
        m = m.withColumn(k, F.lit(v))
    return m


def _union(parts: list[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b), parts)


def grid(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """The grid and its 702 queries."""
    return N.part_grid(spark, sf_dir), N.all_pairs(N.grid_sites(spark, sf_dir))


def methods_on_grid(spark: SparkSession, sf_dir: str, ds=(3, 5), methods=("hull", "stagewise", "label"), timeout_s: float = TIMEOUT_S, queries: DataFrame | None = None) -> DataFrame:
    """Sizes and run times of the methods on the grid; sizes of the label method are those of the pareto skyline."""
    edges, every = grid(spark, sf_dir)
    q = every if queries is None else queries
    return _union([_told(solve_local(N.take(edges, d), q, d, m, timeout_s=timeout_s), method=m, d=str(d)) for d in ds for m in methods])


def tolerances_on_grid(spark: SparkSession, sf_dir: str, d: int = 5, timeout_s: float = TIMEOUT_S, queries: DataFrame | None = None) -> DataFrame:
    """Effect of the tolerance on size and time."""
    edges, every = grid(spark, sf_dir)
    q = every if queries is None else queries
    return _union([_told(solve_local(N.take(edges, d), q, d, "hull", eps=e, timeout_s=timeout_s), method="tolerant", eps=f"{e[0]}/{e[1]}") for e in TOLERANCES])


def two_criteria_on_grid(spark: SparkSession, sf_dir: str, timeout_s: float = TIMEOUT_S, queries: DataFrame | None = None) -> DataFrame:
    """The hull-driven method against the special one for two criteria."""
    return methods_on_grid(spark, sf_dir, (2,), ("hull", "bicriteria"), timeout_s, queries)


def methods_on_lattices(spark: SparkSession, sf_dir: str, ns=(2, 4, 6, 8), d: int = 5, methods=("hull", "stagewise", "label"), timeout_s: float = TIMEOUT_S) -> DataFrame:
    """The lattices with eight diagonal queries each."""
    return _union([_told(solve_local(N.take(N.lattice(spark, sf_dir, n), d), N.lattice_queries(spark, n), d, m, timeout_s=timeout_s), method=m, n=str(n)) for n in ns for m in methods])


def criteria_sets(spark: SparkSession, sf_dir: str, queries: DataFrame | None = None) -> DataFrame:
    """Nested criteria: two, three, five."""
    return methods_on_grid(spark, sf_dir, (2, 3, 5), ("hull",), queries=queries)


def trade_pairs(spark: SparkSession, sf_dir: str, d: int = 3) -> DataFrame:
    """All ordered pairs of the nation ring."""
    return _told(solve_local(N.take(N.nation_ring(spark, sf_dir), d), N.ring_pairs(spark, sf_dir), d), method="hull", d=str(d))


def sizes_by_hops(spark: SparkSession, sf_dir: str, d: int = 3, method: str = "hull", width: int = 10) -> DataFrame:
    edges, q = grid(spark, sf_dir)
    return size_by_hops(solve_local(N.take(edges, d), q, d, method, timeout_s=TIMEOUT_S).measures, edges, q, width)
