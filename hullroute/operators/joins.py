"""Joins that the networks and reports need beyond plain equi-joins."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def asof(left: DataFrame, right: DataFrame, on: str, by: str, value: str, name: str = "as_of") -> DataFrame:
    """Each left row with the last ``value`` of its key at or before its time: one union, one window, no range join."""
    a = left.withColumn("__side", F.lit(1)).withColumn("__v", F.lit(None).cast(right.schema[value].dataType))
    b = right.select(on, by, F.col(value).alias("__v")).withColumn("__side", F.lit(0))
    both = a.unionByName(b, allowMissingColumns=True)
    upto = Window.partitionBy(by).orderBy(on, "__side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(name, F.last("__v", ignorenulls=True).over(upto)).where("__side = 1").drop("__side", "__v")


def bands(left: DataFrame, value: Column, edges: DataFrame) -> DataFrame:
    """Range join with a small table of bands (lo, hi, band), hi exclusive."""
    return left.join(F.broadcast(edges), (value >= F.col("lo")) & (value < F.col("hi")))


def salted(left: DataFrame, right: DataFrame, key: str, salts: int = 8, spread: Sequence[str] = ()) -> DataFrame:
    """Equi-join whose left side is dealt over ``salts`` parts per key; the right side is repeated for each."""
    mix = F.pmod(F.xxhash64(*(spread or [c for c in left.columns if c != key][:1] or [key])), F.lit(salts)).cast("int")
    a = left.withColumn("__salt", mix)
    b = right.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b, [key, "__salt"]).drop("__salt")
