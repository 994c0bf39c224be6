"""Weighted shortest paths for many searches at once, as rounds of joins over the frontier's edges."""

from __future__ import annotations

from collections.abc import Sequence

import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

from .shared import discard, is_stored, stored

EXACT = "decimal(38,0)"


#: Digits of a weighted sum that is kept as text.
DIGITS = 200


def _weighted(d: int, cols: Sequence[Column], wide: bool) -> Column:
    """Sum of w_i * cols_i: an exact decimal, or with ``wide`` a text of fixed width, which sorts like the number."""
    if wide:
        return _as_text(F.col("w"), F.array(*cols))
    out = F.lit(0).cast(EXACT)
    for i in range(d):
        out = (out + (F.col("w")[i].cast("decimal(19,0)") * cols[i].cast("decimal(19,0)")).cast(EXACT)).cast(EXACT)
    return out


@F.arrow_udf(StringType())
def _as_text(w: pa.Array, x: pa.Array) -> pa.Array:
    return pa.array([f"{sum(int(a) * b for a, b in zip(p, q, strict=True)):0{DIGITS}d}" for p, q in zip(w.to_pylist(), x.to_pylist(), strict=True)], pa.string())


def guard(searches: DataFrame, edges: DataFrame, d: int, hop_bound: int) -> bool:
    """Do all weighted sums fit decimals? (Weights and costs of paths in 18 digits, sums in 38.)"""
    top = searches.select(F.max(F.array_max(F.transform("w", lambda v: F.lpad(v.cast("string"), DIGITS, "0")))).alias("w")).first()[0]
    c = edges.select(F.max(F.array_max(F.slice("cost", 1, d)))).first()[0] or 0
    w = int(top or 0)
    return w < 10**18 and int(c) * hop_bound < 10**18 and w * int(c) * hop_bound * d < 10**37


def frontier_search(edges: DataFrame, searches: DataFrame, d: int, bounds: DataFrame | None = None, wide: bool | None = None) -> DataFrame:
    """Labels of all searches: search_id, node, f, c0.., hops, parent.

    ``searches``: search_id, s, t, w (array of decimals or texts), cap (same, or null: only paths with w.x < cap
    matter). With ``bounds`` (target, node, lb) a label goes if its value plus the weighted bound reaches the cap or
    exceeds the best value at the target (equal values stay, for the order among ties). The minimum per
    (search, node) is taken in two steps - the value in a hash aggregate, the ties among what reaches it - since
    a minimum of structs over all candidates would sort them.

    Values are decimals; where they might not fit (``guard``, with a path through every node as the longest), or
    with ``wide``, they are texts of fixed width that are computed in Arrow with integers of any size.
    """
    cs = [f"c{i}" for i in range(d)]
    flat = edges.select("src", "dst", *(F.col("cost")[i].alias(f"e{i}") for i in range(d)))
    flat = flat if is_stored(edges) else stored(flat, "edges")
    if wide is None:
        wide = not guard(searches, edges, d, flat.agg(F.approx_count_distinct("src", 0.02)).first()[0] * 11 // 10 + 2)
    kind = "string" if wide else EXACT
    cap = F.lpad(F.col("cap").cast("string"), DIGITS, "0") if wide else F.col("cap").cast(EXACT)
    asked = stored(searches.select("search_id", "s", "t", F.transform("w", lambda x: x.cast(kind)).alias("w"), cap.alias("cap")), "searches")
    zero = F.lit(0).cast("long")
    none = F.lit("0" * DIGITS) if wide else F.lit(0).cast(EXACT)
    labels = asked.select("search_id", F.col("s").alias("node"), none.alias("f"), *(zero.alias(c) for c in cs), F.lit(0).alias("hops"), F.lit(None).cast("long").alias("parent"))
    labels = front = stored(labels, "labels")
    key = F.struct("f", *cs, "hops", F.coalesce("parent", F.lit(-1)))
    lb = bounds.select(F.col("target").alias("bt"), F.col("node").alias("bn"), *(F.col("lb")[i].alias(f"b{i}") for i in range(d))) if bounds is not None else None
    while True:
        moved = front.join(flat, front.node == flat.src).join(asked, "search_id")
        sums = [(F.col(c) + F.col(f"e{i}")).alias(c) for i, c in enumerate(cs)]
        cand = moved.select("search_id", "t", "w", "cap", F.col("dst").alias("node"), *sums, (F.col("hops") + 1).alias("hops"), F.col("src").alias("parent"))
        cand = cand.withColumn("f", _weighted(d, [F.col(c) for c in cs], wide))
        if lb is not None:
            ends = asked.select(F.col("search_id").alias("sid"), F.col("t").alias("end"))
            best = labels.join(ends, (F.col("search_id") == F.col("sid")) & (F.col("node") == F.col("end"))).select("sid", F.col("f").alias("best"))
            cand = cand.join(lb, (F.col("t") == F.col("bt")) & (F.col("node") == F.col("bn"))).join(best, F.col("search_id") == F.col("sid"), "left")
            cand = cand.withColumn("reach", _weighted(d, [F.col(c) + F.col(f"b{i}") for i, c in enumerate(cs)], wide))
            cand = cand.where((F.col("cap").isNull() | (F.col("reach") < F.col("cap"))) & (F.col("best").isNull() | (F.col("reach") <= F.col("best"))))
        # read twice below; kept where it is made, and made again from stored tables if an executor goes
        cand = cand.select("search_id", "node", "f", *cs, "hops", "parent").persist(StorageLevel.MEMORY_AND_DISK)
        least = cand.groupBy("search_id", "node").agg(F.min("f").alias("m"))
        ties = cand.join(least, ["search_id", "node"]).where(F.col("f") == F.col("m"))
        one = ties.groupBy("search_id", "node").agg(F.min(key).alias("k"))
        old = labels.select("search_id", "node", key.alias("have"))
        new = one.join(old, ["search_id", "node"], "left").where(F.col("have").isNull() | (F.col("k") < F.col("have")))
        before, front = front, stored(new.select("search_id", "node", F.col("k.f").alias("f"), *(F.col(f"k.{c}").alias(c) for c in cs), F.col("k.hops").alias("hops"), F.col(f"k.col{d + 3}").alias("parent")), "front")
        cand.unpersist()
        if before is not labels:
            discard(before)
        if front.isEmpty():
            discard(front, flat, asked)
            return labels
        grown = stored(labels.join(front.select("search_id", "node"), ["search_id", "node"], "left_anti").unionByName(front), "labels")
        discard(labels)
        labels = grown


def answers(labels: DataFrame, searches: DataFrame, d: int) -> DataFrame:
    """search_id, f, x of the searches that reached their target."""
    t = searches.select("search_id", "t")
    return labels.join(t, "search_id").where("node = t").select("search_id", "f", F.array(*(F.col(f"c{i}") for i in range(d))).alias("x"), "hops")


def trace(labels: DataFrame, winners: DataFrame) -> DataFrame:
    """search_id, path for ``winners`` (search_id, node): paths double in length with every join, so the longest
    winner's hops (one number for the driver) say how many joins there are."""
    wanted = winners.select("search_id", F.col("node").alias("end"))
    seg = labels.select("search_id", "node", F.when(F.col("parent") >= 0, F.col("parent")).alias("up"), F.array("node").alias("nodes"))
    longest = labels.join(wanted, (labels.search_id == wanted.search_id) & (labels.node == wanted.end), "left_semi").agg(F.max("hops")).first()[0] or 0
    for k in range(int(longest).bit_length()):
        more = seg.select("search_id", F.col("node").alias("up"), F.col("up").alias("next"), F.col("nodes").alias("before"))
        seg = seg.join(more, ["search_id", "up"], "left").select("search_id", "node", F.col("next").alias("up"), F.concat(F.coalesce("before", F.array().cast("array<long>")), "nodes").alias("nodes"))
        if k % 2:  # each join doubles the plan
            seg = stored(seg, "seg")
    return seg.join(wanted, (seg.search_id == wanted.search_id) & (seg.node == wanted.end)).select(seg.search_id, F.col("nodes").alias("path"))


def bidirectional(edges: DataFrame, searches: DataFrame, d: int) -> DataFrame:
    """search_id, f, x by searching from both ends and meeting at a node of least sum."""
    ahead = frontier_search(edges, searches, d)
    turned = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "cost")
    back = frontier_search(turned, searches.select("search_id", F.col("t").alias("s"), F.col("s").alias("t"), "w", "cap"), d)
    cs = [f"c{i}" for i in range(d)]
    b = back.select("search_id", "node", F.col("f").alias("g"), *(F.col(c).alias(f"b{c}") for c in cs))
    both = ahead.join(b, ["search_id", "node"]).select("search_id", (F.col("f") + F.col("g")).cast(EXACT).alias("f"), *((F.col(c) + F.col(f"b{c}")).alias(c) for c in cs))
    return both.groupBy("search_id").agg(F.min(F.struct("f", *cs)).alias("k")).select("search_id", "k.f", F.array(*(F.col(f"k.{c}") for c in cs)).alias("x"))


def corridor(fwd: DataFrame, bwd: DataFrame, open_facets: DataFrame, d: int) -> DataFrame:
    """query_id, node: nodes through which some open facet may still be improved: w.(forward + backward bound) < b."""
    gap = F.zip_with("f.lb", "b.lb", lambda x, y: x + y)
    both = fwd.alias("f").join(bwd.alias("b"), (F.col("f.query_id") == F.col("b.query_id")) & (F.col("f.node") == F.col("b.node"))).select("f.query_id", "f.node", gap.alias("through"))
    value = F.lit(0).cast(EXACT)
    for i in range(d):
        value = (value + (F.col("w")[i].cast("decimal(19,0)") * F.col("through")[i].cast("decimal(19,0)")).cast(EXACT)).cast(EXACT)
    return both.join(open_facets, "query_id").where(value < F.col("b")).select("query_id", "node").distinct()
