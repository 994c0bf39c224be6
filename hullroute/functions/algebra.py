"""Column expressions over cost vectors: arrays at the interface, single columns in hot loops."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce
from operator import add, and_, or_

from pyspark.sql import Column
from pyspark.sql import functions as F


def dominates(a: Column, b: Column) -> Column:
    """a is nowhere above b and somewhere below it; both are arrays."""
    return F.forall(F.zip_with(a, b, lambda x, y: x <= y), lambda p: p) & F.exists(F.zip_with(a, b, lambda x, y: x < y), lambda p: p)


def dominates_flat(a: Sequence[Column], b: Sequence[Column]) -> Column:
    """The same over single columns: stays in generated code."""
    pairs = list(zip(a, b, strict=True))
    return reduce(and_, [x <= y for x, y in pairs]) & reduce(or_, [x < y for x, y in pairs])


def vdot(w: Column, c: Column) -> Column:
    """Weighted sum as an exact decimal."""
    zero = F.lit(0).cast("decimal(38,0)")
    return F.aggregate(F.zip_with(w, c, lambda x, y: (x.cast("decimal(19,0)") * y.cast("decimal(19,0)")).cast("decimal(38,0)")), zero, lambda s, x: (s + x).cast("decimal(38,0)"))


def vdot_flat(w: Sequence[int], cols: Sequence[Column]) -> Column:
    return reduce(add, [F.lit(int(k)) * c for k, c in zip(w, cols, strict=True)])


def vadd(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x + y)


def lift_weights(w: Column, gap: Column, highest: Column) -> Column:
    """Strictly positive weights with the same strict optimum: zero weights become gap / (2 k highest), k zeros."""
    zeros = F.size(F.filter(w, lambda x: x == 0))
    return F.transform(w, lambda x: F.when(x == 0, gap / (2 * zeros * highest)).otherwise(x.cast("double")))


def within_budget(cost: Column, limit: Column) -> Column:
    return F.forall(F.zip_with(cost, limit, lambda x, y: x <= y), lambda p: p)
