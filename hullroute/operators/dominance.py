"""Pareto skylines of tables of cost vectors.

Results are the distinct undominated vectors with ``copies``, the number of rows that have each. Skylines merge
(that of a union is that of the union of skylines), so every task first reduces its own rows and a shuffle only
moves what survives.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.algebra import dominates_flat
from .shared import stored

#: Above this many vectors on both sides the quadratic join gives way to tasks of two blocks each.
ANTI_JOIN_ROWS = 200_000
#: Vectors in a block.
BLOCK_ROWS = 20_000


def undominated(x: np.ndarray, block: int = 256) -> np.ndarray:
    """Mask of the undominated rows of an integer matrix. Sorted by sum, a row's dominators come before it."""
    order = np.lexsort([*x.T[::-1], x.sum(1)])
    s = x[order]
    keep = np.zeros(len(s), bool)
    kept = np.empty((0, x.shape[1]), x.dtype)
    for at in range(0, len(s), block):
        part = s[at : at + block]
        alive = np.ones(len(part), bool)
        for k in range(0, len(kept), 4096):
            some = kept[k : k + 4096]
            i = np.flatnonzero(alive)
            below = (some[None] <= part[i, None]).all(2) & (some[None] < part[i, None]).any(2)
            alive[i[below.any(1)]] = False
        i = np.flatnonzero(alive)
        p = part[i]
        inner = ((p[None] <= p[:, None]).all(2) & (p[None] < p[:, None]).any(2)).any(1)
        alive[i[inner]] = False
        keep[at : at + block] = alive
        kept = np.concatenate([kept, part[alive]])
    out = np.zeros(len(x), bool)
    out[order[keep]] = True
    return out


def distinct_vectors(df: DataFrame, cols: Sequence[str], by: Sequence[str] = ()) -> DataFrame:
    count = F.sum("copies") if "copies" in df.columns else F.count(F.lit(1))
    return df.groupBy(*by, *cols).agg(count.cast("long").alias("copies"))


def local_skyline(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    """Drop what some row of the same task dominates; batches fold into one survivor set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None
        for b in batches:
            t = pa.Table.from_batches([b])
            held = t if held is None else pa.concat_tables([held, t])
            x = np.column_stack([held.column(c).to_numpy() for c in cols])
            held = held.filter(pa.array(undominated(x)))
        if held is not None:
            yield from held.combine_chunks().to_batches()

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema)
    return df.mapInArrow(run, schema)


def skyline_antijoin(df: DataFrame, cols: Sequence[str], by: Sequence[str] = (), limit: int = ANTI_JOIN_ROWS) -> DataFrame:
    """By definition: vectors with no dominator. Above ``limit`` vectors a global one goes by blocks, not by a join."""
    d = stored(distinct_vectors(df, cols, by), "vectors")
    if not by and (n := d.count()) > limit:
        return _by_blocks(d, cols, n)
    a, b = d.alias("a"), d.alias("b")
    above = dominates_flat([F.col(f"b.{c}") for c in cols], [F.col(f"a.{c}") for c in cols])
    for c in by:
        above = (F.col(f"a.{c}") == F.col(f"b.{c}")) & above
    return a.join(b, above, "left_anti")


def _by_blocks(d: DataFrame, cols: Sequence[str], n: int, rows: int | None = None) -> DataFrame:
    """Stored distinct vectors without the dominated ones, whatever their number. Vectors are dealt to blocks in order
    of their sum; a dominator has a smaller sum, so block j is judged by blocks i <= j, every pair a task of two
    blocks. A task tells what it found dominated."""
    cols, blocks = list(cols), -(-n // (rows or BLOCK_ROWS))
    total = sum((F.col(c).cast("decimal(38,0)") for c in cols), F.lit(0).cast("decimal(38,0)"))
    shares = [k / blocks for k in range(1, blocks)]
    cuts = d.select(total.cast("double").alias("t")).approxQuantile("t", shares, 0.1 / blocks) if shares else []
    # equal sums never part: a block is told by how many cuts lie below the sum
    block = sum((F.when(total.cast("double") > F.lit(c), 1).otherwise(0) for c in sorted(set(cuts))), F.lit(0)).cast("int")
    placed = stored(d.select(*cols, block.alias("__block")), "blocks")
    top = len(set(cuts))
    mine = F.transform(F.sequence(F.lit(0), F.col("__block")), lambda i: F.struct(i.alias("i"), F.col("__block").alias("j"), F.lit(True).alias("judged")))
    later = F.col("__block") + 1
    others = F.when(later <= top, F.transform(F.sequence(later, F.greatest(later, F.lit(top))), lambda j: F.struct(F.col("__block").alias("i"), j.alias("j"), F.lit(False).alias("judged"))))
    met = placed.select(*cols, F.explode(F.concat(mine, F.coalesce(others, F.array().cast("array<struct<i:int,j:int,judged:boolean>>")))).alias("m"))

    def run(key: tuple, t: pa.Table) -> pa.Table:
        x, judged = np.column_stack([t.column(c).to_numpy() for c in cols]), t.column("judged").to_numpy(zero_copy_only=False)
        if key[0] == key[1]:
            bad = ~undominated(x)
        else:
            bad = judged & dominated_by(x, x[~judged])
        return t.select(cols).filter(pa.array(bad))

    schema = ", ".join(f"`{c}` {d.schema[c].dataType.simpleString()}" for c in cols)
    pairs = met.select(*cols, "m.i", "m.j", "m.judged").groupBy("i", "j")
    return d.join(pairs.applyInArrow(lambda k, t: run(k, t), schema), cols, "left_anti").select(*d.columns)


def dominated_by(x: np.ndarray, others: np.ndarray, block: int = 256) -> np.ndarray:
    """Mask of the rows of ``x`` that some row of ``others`` dominates."""
    out = np.zeros(len(x), bool)
    for at in range(0, len(others), 1024):
        some = others[at : at + 1024]
        for a in range(0, len(x), block):
            i = a + np.flatnonzero(~out[a : a + block])
            part = x[i]
            out[i] = ((some[None] <= part[:, None]).all(2) & (some[None] < part[:, None]).any(2)).any(1)
    return out


def skyline(df: DataFrame, cols: Sequence[str], by: Sequence[str] = (), fan_in: int = 8) -> DataFrame:
    """Reduce within tasks, over levels of fewer tasks, then by definition; per group if ``by`` is given.

    All criteria but the last are grouped first, which needs no Python: of rows that agree in them only the least
    stays. A level takes an eighth of the tasks of the one before, as long as there are more than eight. A group's
    vectors are dealt over tasks by hash, not by group, until they have been reduced: no group, however large, is
    one task before its skyline is left.
    """
    d = distinct_vectors(df, cols, by)
    if by:
        return _grouped(stored(d, "vectors"), list(cols), list(by))
    *head, last = cols
    if head:
        d = d.groupBy(*head).agg(F.min(last).alias(last), F.min_by("copies", last).alias("copies")).select(*d.columns)
    part = local_skyline(d, cols)
    tasks = df.sparkSession.sparkContext.defaultParallelism
    while tasks > fan_in:
        tasks = -(-tasks // fan_in)
        part = local_skyline(part.repartition(max(fan_in, tasks)), cols)
    return skyline_antijoin(part, cols)


def _grouped(d: DataFrame, cols: list[str], by: list[str], large: int = 1000, salts: int = 16) -> DataFrame:
    """Groups of one vector need nothing, small ones a join within the group, large ones salted tasks first. What is stored
    are the groups of several vectors alone."""
    sizes = d.groupBy(*(F.col(c).alias(f"__{c}") for c in by)).agg(F.count(F.lit(1)).alias("__n"))
    sizes = stored(sizes.where("__n > 1"), "sizes")
    match = F.lit(True)
    for c in by:
        match &= F.col(c).eqNullSafe(F.col(f"__{c}"))
    sized = stored(d.join(sizes, match).select(*d.columns, "__n"), "sized")
    one = d.join(sizes, match, "left_anti")
    few, many = (sized.where(c) for c in ("__n <= 64", "__n > 64"))
    a, b = few.alias("a"), few.alias("b")
    above = dominates_flat([F.col(f"b.{c}") for c in cols], [F.col(f"a.{c}") for c in cols])
    for c in by:
        above = F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}")) & above

    def per_group(key: tuple, t: pa.Table) -> pa.Table:
        return t.filter(pa.array(undominated(np.column_stack([t.column(c).to_numpy() for c in cols]))))

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in sized.schema)
    salt = F.when(F.col("__n") > large, F.pmod(F.xxhash64(*cols), F.lit(salts))).otherwise(0).cast("int")
    first = many.withColumn("__salt", salt).groupBy(*by, "__salt").applyInArrow(lambda k, t: per_group(k, t), schema + ", __salt int").drop("__salt")
    last = first.where(F.col("__n") > large).groupBy(*by).applyInArrow(lambda k, t: per_group(k, t), schema)
    done = [one, a.join(b, above, "left_anti"), first.where(F.col("__n") <= large), last]
    out = done[0].select(d.columns)
    for x in done[1:]:
        out = out.unionByName(x.select(d.columns))
    return out


def _ranged_2d(df: DataFrame, c1: str, c2: str) -> DataFrame:
    """The two-criteria skyline with __part, its range of c1. Ranges are passed over in parallel, each in order of
    (c1, c2); what a range has to beat from before it is one number, of which there are as many as ranges."""
    d = local_skyline(distinct_vectors(df, [c1, c2]), [c1, c2])
    ranged = stored(d.repartitionByRange(c1, c2).withColumn("__part", F.spark_partition_id()), "ranges")
    earlier = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)  # one row a range
    tops = ranged.groupBy("__part").agg(F.min(c2).alias("__low")).select("__part", F.min("__low").over(earlier).alias("__low"))
    before = Window.partitionBy("__part").orderBy(c1, c2).rowsBetween(Window.unboundedPreceding, -1)
    seen = ranged.withColumn("__least", F.min(c2).over(before)).join(F.broadcast(tops), "__part")
    least = F.least("__least", "__low")  # nulls count for nothing
    return seen.where(least.isNull() | (F.col(c2) < least)).select(*d.columns, "__part")


def skyline_2d(df: DataFrame, c1: str = "c1", c2: str = "c2") -> DataFrame:
    """Two criteria: in order of (c1, c2), a vector stays if c2 falls below all before. Tasks reduce their rows
    first, so the ordered pass sees survivors only."""
    return _ranged_2d(df, c1, c2).drop("__part")


def count_pairs_2d(df: DataFrame, c1: str = "c1", c2: str = "c2") -> DataFrame:
    """pairs: how many ordered pairs of rows there are of which the first dominates the second, none of them made.

    Equal vectors count once, times their copies. In the order of (c1, c2) a vector's dominators come before it, so
    its count is that of the rows before with a c2 not above. Within a block of that order one task counts; blocks
    meet in a tree, where a half needs of its left neighbour no more than the rows per value of c2.
    """
    d = stored(distinct_vectors(df.where(F.col(c1).isNotNull() & F.col(c2).isNotNull()), [c1, c2]), "vectors")
    blocks = max(1, -(-d.count() // BLOCK_ROWS))
    placed = stored(d.repartitionByRange(blocks, c1, c2).withColumn("__block", F.spark_partition_id()), "blocks")

    def run(t: pa.Table) -> pa.Table:
        x, y, n = (t.column(c).to_numpy() for c in (c1, c2, "copies"))
        return pa.table({"pairs": pa.array([_pairs_in_order(x, y, n)], pa.int64())})

    inside = placed.groupBy("__block").applyInArrow(lambda t: run(t), "pairs long")
    per = placed.groupBy("__block", c2).agg(F.sum("copies").alias("n"))
    levels = max(1, int(placed.agg(F.max("__block")).first()[0] or 0).bit_length())
    level = F.explode(F.array(*(F.struct(F.lit(k).alias("level"), F.shiftright("__block", k + 1).alias("pair"), F.shiftright("__block", k).bitwiseAND(1).alias("side")) for k in range(levels)))).alias("at")
    halves = per.select(level, c2, "n").groupBy("at.level", "at.pair", c2).agg(F.sum(F.when(F.col("at.side") == 0, F.col("n")).otherwise(0)).alias("left"), F.sum(F.when(F.col("at.side") == 1, F.col("n")).otherwise(0)).alias("right"))
    upto = Window.partitionBy("level", "pair").orderBy(c2).rowsBetween(Window.unboundedPreceding, 0)
    across = halves.select((F.sum("left").over(upto) * F.col("right")).alias("pairs"))
    return inside.unionByName(across).agg(F.coalesce(F.sum("pairs"), F.lit(0)).alias("pairs"))


def _pairs_in_order(x: np.ndarray, y: np.ndarray, n: np.ndarray, chunk: int = 512) -> int:
    """Pairs among different vectors (x, y) with n copies each of which the first is nowhere above the second."""
    order = np.lexsort([y, x])
    y, n = np.unique(y[order], return_inverse=True)[1], n[order]
    held, out = np.zeros(y.max() + 1 if len(y) else 1, np.int64), 0
    for at in range(0, len(y), chunk):
        b, k = y[at : at + chunk], n[at : at + chunk]
        out += int((np.cumsum(held)[b] * k).sum())
        before = np.tril(b[None] <= b[:, None], -1)
        out += int(((before @ k) * k).sum())
        np.add.at(held, b, k)
    return out
